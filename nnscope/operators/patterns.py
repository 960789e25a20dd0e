"""Where objects can be nearest, how large these areas are, and how densely they overlap."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nnscope.functions import zorder
from nnscope.functions.exprs import of, square_in_zone
from nnscope.operators import knn
from nnscope.operators.cellgrid import Grid
from nnscope.sources.schema import DOMAIN, Domain


def answer_sets(uobj: DataFrame, qpts: DataFrame) -> DataFrame:
    """``qid, ids`` (ascending, comma-joined) and ``n``: the face of the diagram that each point lies in."""
    ids = F.sort_array(F.collect_set("oid"))
    return knn.possible(qpts, uobj).groupBy("qid").agg(F.concat_ws(",", F.transform(ids, lambda i: i.cast("string"))).alias("ids"), F.count("*").alias("n"))


def lattice(spark, step: int, domain: Domain = DOMAIN) -> DataFrame:
    n = int(domain.side // step)
    rows = spark.range(n * n).withColumnRenamed("id", "qid")
    return rows.select("qid", (F.lit(domain.x0) + (F.col("qid") % n) * float(step) + step / 2e0).alias("qx"), (F.lit(domain.y0) + F.floor(F.col("qid") / n) * float(step) + step / 2e0).alias("qy"))


def lattice_counts(uobj: DataFrame, step: int, domain: Domain = DOMAIN) -> DataFrame:
    """The lattice with ``n``, how many centres lie in each point's half-open square; the domain's far border belongs to the last ones."""
    n = int(domain.side // step)
    at = lambda c, low: F.least(F.lit(n - 1), F.floor((F.col(c) - low) / float(step)))
    inside = F.col("cx").between(domain.x0, domain.x0 + domain.side) & F.col("cy").between(domain.y0, domain.y0 + domain.side)
    dealt = uobj.where(inside).groupBy((at("cy", domain.y0) * n + at("cx", domain.x0)).alias("qid")).agg(F.count("*").alias("n"))
    return lattice(uobj.sparkSession, step, domain).join(dealt, "qid", "left").select("qid", "qx", "qy", F.coalesce("n", F.lit(0)).alias("n"))


def lattice_partitions(uobj: DataFrame, step: int, domain: Domain = DOMAIN) -> DataFrame:
    """``ids, n, points, area``: the answer sets met on a lattice and about how large their faces are."""
    sets = answer_sets(uobj, lattice(uobj.sparkSession, step, domain))
    return sets.groupBy("ids", "n").agg(F.count("*").alias("points"), (F.count("*") * float(step * step)).alias("area"))


def lattice_density(uobj: DataFrame, step: int, domain: Domain = DOMAIN) -> DataFrame:
    """``ids, n, area, density``: possible nearest objects per unit of area of each answer set."""
    return lattice_partitions(uobj, step, domain).select("ids", "n", "area", (F.col("n") / F.col("area")).alias("density"))


def object_stats(grid: Grid) -> DataFrame:
    """Per object: ``leaves``, ``area`` (at least the true one) and the box of the leaves that list it."""
    rows = grid.entries.select("node", "oid").join(F.broadcast(grid.leaves.select("node", "x0", "y0", "side")), "node")
    return rows.groupBy("oid").agg(
        F.count("*").alias("leaves"), F.sum(F.col("side") * F.col("side")).alias("area"), F.min("x0").alias("x0"), F.min("y0").alias("y0"),
        F.max(F.col("x0") + F.col("side")).alias("x1"), F.max(F.col("y0") + F.col("side")).alias("y1"),
    )


def save_stats(grid: Grid, path: str) -> None:
    """``object_stats`` as a table by id, so that a lookup reads the row groups of its ids only."""
    object_stats(grid).repartitionByRange("oid").sortWithinPartitions("oid").write.mode("overwrite").parquet(path)


def stored_stats(spark: SparkSession, path: str, oids: DataFrame) -> DataFrame:
    """Rows of a table of ``save_stats`` for the ids (``oid``) of a table."""
    return spark.read.parquet(path).join(oids.select("oid").distinct(), "oid", "left_semi")


def cell_shape(grid: Grid, oids: list[int]) -> DataFrame:
    """Squares of the leaves that list each of the given objects."""
    rows = grid.entries.select("node", "oid").where(F.col("oid").isin(oids)).join(F.broadcast(grid.leaves.select("node", "level", "x0", "y0", "side")), "node")
    return rows.select("oid", "node", "level", "x0", "y0", "side")


def density(grid: Grid, qrects: DataFrame) -> DataFrame:
    """Leaves that meet each region with their counted density: ``rid, node, n, density``."""
    hit = (F.col("l.x0") < F.col("q.x1")) & (F.col("l.x0") + F.col("l.side") > F.col("q.x0")) & (F.col("l.y0") < F.col("q.y1")) & (F.col("l.y0") + F.col("l.side") > F.col("q.y0"))
    rows = grid.leaves.alias("l").join(F.broadcast(qrects).alias("q"), hit)
    return rows.select("rid", "node", "n", (F.col("l.n") / (F.col("l.side") * F.col("l.side"))).alias("density"))


def nn_count(grid: Grid, qrects: DataFrame) -> DataFrame:
    """Objects that leaves meeting each region list: ``rid, objects``."""
    rows = density(grid, qrects).select("rid", "node").join(grid.entries.select("node", "oid"), "node")
    return rows.groupBy("rid").agg(F.count_distinct("oid").alias("objects"))


def large_cells(grid: Grid, quantile: float = 0.95) -> DataFrame:
    """Objects whose cell's area is above that quantile of all."""
    stats = object_stats(grid)
    mark = stats.agg(F.percentile_approx("area", quantile).alias("mark"))
    return stats.join(F.broadcast(mark)).where("area > mark").select("oid", "area")


def fixed_overlaps(uobj: DataFrame, level: int, domain: Domain = DOMAIN) -> DataFrame:
    """``node, x0, y0, side, oid``: squares of one level that no other object rules out for an object. For small sets."""
    spark = uobj.sparkSession
    n = 1 << level
    side = domain.side / n
    cells = spark.range(n * n).select((F.lit(domain.x0) + (F.col("id") % n) * side).alias("x0"), (F.lit(domain.y0) + F.floor(F.col("id") / n) * side).alias("y0"))
    cells = cells.withColumn("side", F.lit(side)).withColumn("node", zorder.node_of(F.col("x0"), F.col("y0"), level, domain))
    j = F.broadcast(uobj.select(*(F.col(c).alias(f"j{c}") for c in uobj.columns)))
    other = (F.col("jcx"), F.col("jcy"), F.col("jr"))
    out = square_in_zone(of(""), other, F.col("x0"), F.col("y0"), F.col("side")) & (F.col("joid") != F.col("oid"))
    return cells.join(F.broadcast(uobj), how="cross").join(j, out, "left_anti").select("node", "x0", "y0", "side", "oid")


def rank_sets(answers: DataFrame) -> DataFrame:
    w = Window.partitionBy("qid").orderBy("dmin", "oid")
    return answers.withColumn("rank", F.row_number().over(w))
