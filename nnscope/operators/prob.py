"""Probability that each possible nearest neighbour is the nearest."""

from __future__ import annotations

from math import exp, pi

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BARS = 20


def gaussian_bars(bars: int = BARS) -> list[float]:
    """Masses of equally wide rings under a Gaussian of a third of the radius, cut off at the radius; the same for every radius."""
    at = [1 - exp(-((3 * k / bars) ** 2) / 2) for k in range(bars + 1)]
    return [(b - a) / at[-1] for a, b in zip(at, at[1:])]


def uniform_bars(bars: int = BARS) -> list[float]:
    return [(2 * k + 1) / bars**2 for k in range(bars)]


def ring_cdf(t: Column, length: Column, r: Column, masses: list[float] | Column) -> Column:
    """Chance that an object at this distance lies within ``t`` of the point; a ring counts by its middle circle.

    ``masses`` are those of the rings: one list for all objects, or an array column with each object's own.
    """

    def ring(mass: Column, middle: Column) -> Column:
        rho = r * middle
        cos = (rho * rho + length * length - t * t) / (2e0 * rho * length)
        return mass * F.acos(F.greatest(F.lit(-1e0), F.least(F.lit(1e0), cos))) / F.lit(pi)

    total = F.lit(0e0)
    if isinstance(masses, Column):
        total = F.aggregate(F.transform(masses, lambda m, k: ring(m, (k + 0.5) / F.size(masses))), total, lambda s, x: s + x)
    else:
        for k, m in enumerate(masses):
            total = total + ring(F.lit(m), F.lit((k + 0.5) / len(masses)))
    point = F.when(t >= length, 1e0).otherwise(0e0)
    return F.when(r > 0, F.when(length > 0, total).otherwise(F.least(F.lit(1e0), t / r))).otherwise(point)


#: Points of a step at which the others' chance is taken, and their weights.
RULES = {"midpoint": ((0.5, 1.0),), "trapezoid": ((0.0, 0.5), (1.0, 0.5)), "simpson": ((0.0, 1 / 6), (0.5, 4 / 6), (1.0, 1 / 6))}


def integrate(answers: DataFrame, masses: list[float] | str | None = None, steps: int = 100, rule: str = "midpoint") -> DataFrame:
    """``qid, oid, prob`` of verified answers (``qid, oid, cx, cy, r, qx, qy, dmin, bound``).

    Steps between the least ``dmin`` and the bound: an object's chance to lie
    within a step times the others' to lie beyond it, by one of ``RULES``. ``masses`` names
    an array column if every object has a distribution of its own. The product
    over the others is a sum of logarithms less one's own term, with certain
    losers counted apart; so a point with ``a`` answers costs ``a * steps`` rows.
    """
    masses = F.col(masses) if isinstance(masses, str) else masses or gaussian_bars()
    dx, dy = F.col("cx") - F.col("qx"), F.col("cy") - F.col("qy")
    by_q = Window.partitionBy("qid")
    rows = answers.withColumn("len", F.sqrt(dx * dx + dy * dy)).withColumn("lo", F.min("dmin").over(by_q)).withColumn("step", (F.col("bound") - F.col("lo")) / steps)
    rows = rows.withColumn("m", F.explode(F.sequence(F.lit(0), F.lit(steps - 1))))
    edge = lambda x: ring_cdf(F.col("lo") + (F.col("m") + x) * F.col("step"), F.col("len"), F.col("r"), masses)
    rows = rows.withColumn("within", edge(F.lit(1e0)) - F.when(F.col("m") > 0, edge(F.lit(0e0))).otherwise(0e0))
    points = F.array(*(F.struct(F.lit(x).alias("x"), F.lit(w).alias("w")) for x, w in RULES[rule]))
    rows = rows.withColumn("at", F.explode(points)).withColumn("beyond", 1e0 - edge(F.col("at.x")))
    rows = rows.withColumn("lost", (F.col("beyond") <= 1e-15).cast("int")).withColumn("ln", F.when(F.col("beyond") > 1e-15, F.log("beyond")).otherwise(0e0))
    at = Window.partitionBy("qid", "m", "at.x")
    others = F.when(F.sum("lost").over(at) - F.col("lost") > 0, 0e0).otherwise(F.exp(F.sum("ln").over(at) - F.col("ln")))
    one = F.count("*").over(at) == 1
    rows = rows.withColumn("part", F.when(one, F.when(F.col("m") == 0, 1e0).otherwise(0e0)).otherwise(F.col("within") * others) * F.col("at.w"))
    return rows.groupBy("qid", "oid").agg(F.sum("part").alias("prob"))


def discrete(samples: DataFrame, qpts: DataFrame, answers: DataFrame) -> DataFrame:
    """Exact probabilities for weighted sample positions ``oid, x, y, w``: ``qid, oid, prob``.

    A sample wins with the product of the others' shares that lie strictly
    farther, plus half a share where they lie equally far.
    """
    rows = answers.select("qid", "oid").join(qpts, "qid").join(samples, "oid")
    dx, dy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    rows = rows.withColumn("d", F.sqrt(dx * dx + dy * dy)).withColumn("w", F.col("w") / F.sum("w").over(Window.partitionBy("qid", "oid")))
    rows = rows.groupBy("qid", "oid", "d").agg(F.sum("w").alias("w"))
    a, b = rows.alias("a"), rows.select("qid", F.col("oid").alias("ob"), F.col("d").alias("db"), F.col("w").alias("wb")).alias("b")
    share = F.sum(F.when(F.col("db") > F.col("d"), F.col("wb")).when(F.col("db") == F.col("d"), F.col("wb") / 2e0).otherwise(0e0))
    per = a.join(b, "qid").where("ob <> oid").groupBy("qid", "oid", "d", "w", "ob").agg(share.alias("share"))
    alone = per.groupBy("qid", "oid", "d", "w").agg(F.sum(F.when(F.col("share") > 1e-15, F.log("share")).otherwise(0e0)).alias("ln"), F.sum((F.col("share") <= 1e-15).cast("int")).alias("lost"))
    won = alone.groupBy("qid", "oid").agg(F.sum(F.when(F.col("lost") > 0, 0e0).otherwise(F.col("w") * F.exp("ln"))).alias("prob"))
    single = answers.groupBy("qid").agg(F.count("*").alias("n"), F.min("oid").alias("oid")).where("n = 1").select("qid", "oid", F.lit(1e0).alias("prob"))
    return won.unionByName(single)


def monte_carlo(answers: DataFrame, trials: int = 2000, masses: list[float] | None = None) -> DataFrame:
    """``qid, oid, prob`` by drawing positions from hashes and counting who is nearest."""
    masses = masses or gaussian_bars()
    sums = [sum(masses[: k + 1]) for k in range(len(masses))]
    u = lambda k: F.pmod(F.xxhash64("qid", "oid", "t", F.lit(k)), F.lit(1 << 40)) / float(1 << 40)
    ring = sum((F.when(u(1) > s, 1).otherwise(0) for s in sums[:-1]), F.lit(0))
    rows = answers.withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(trials))))
    rows = rows.withColumn("rho", F.col("r") * (ring + 0.5) / len(masses)).withColumn("phi", u(2) * (2 * pi))
    dx, dy = F.col("cx") + F.col("rho") * F.cos("phi") - F.col("qx"), F.col("cy") + F.col("rho") * F.sin("phi") - F.col("qy")
    best = rows.withColumn("d", dx * dx + dy * dy).groupBy("qid", "t").agg(F.min_by("oid", F.struct("d", "oid")).alias("oid"))
    return best.groupBy("qid", "oid").agg((F.count("*") / float(trials)).alias("prob"))
