"""Distance joins as equi-joins on buckets; Spark would run them as nested loops otherwise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


#: Rows of a side that a join may broadcast.
FEW = 10_000


def dealt(df: DataFrame) -> DataFrame:
    """``df`` for joins by shuffles: Spark judges a table by its files, and a few MB of them can be a million rows in the driver."""
    return df.hint("merge")


def spread(df: DataFrame, n: int, *keys: str) -> DataFrame:
    """``df`` of about ``n`` objects dealt by ``keys`` for kernels: their cost is no matter of bytes, by which Spark would put partitions together."""
    return df.repartition(max(1, min(96, n // 500), n // 20_000), *keys)


def bucket(v: Column, width: float) -> Column:
    return F.floor(v / width).cast("int")


def covered(df: DataFrame, x: str, y: str, reach: Column, width: float) -> DataFrame:
    """Each row once per bucket that its circle of radius ``reach`` may touch: columns ``bx``, ``by``."""
    span = lambda c: F.sequence(bucket(F.col(c) - reach, width), bucket(F.col(c) + reach, width))
    return df.withColumn("bx", F.explode(span(x))).withColumn("by", F.explode(span(y)))


def distance_join(left: DataFrame, right: DataFrame, reach: Column, lx: str, ly: str, rx: str, ry: str, width: float) -> DataFrame:
    """Pairs with the right point within ``reach`` (of columns of ``left``) of the left one.

    Every pair comes once, as the right point lies in one bucket. Names of the
    two sides must differ. A bucket that many fall into is split by adaptive
    execution, as this is a plain join on ``bx``, ``by``. Neither side is
    broadcast, unless ``left`` is marked so.
    """
    a = covered(left.withColumn("reach_", reach), lx, ly, F.col("reach_"), width)
    b = right.withColumn("bx", bucket(F.col(rx), width)).withColumn("by", bucket(F.col(ry), width))
    dx, dy = F.col(lx) - F.col(rx), F.col(ly) - F.col(ry)
    return a.join(dealt(b), ["bx", "by"]).where(dx * dx + dy * dy <= F.col("reach_") * F.col("reach_")).drop("bx", "by", "reach_")


def near_width(df: DataFrame, x: str, y: str, share: float) -> float:
    """Bucket width that gives about ``share`` rows a bucket if these were spread evenly over their box."""
    n, x0, x1, y0, y1 = df.agg(F.count("*"), F.min(x), F.max(x), F.min(y), F.max(y)).first()
    if not n:
        return 1.0
    area = max(x1 - x0, 1e-9) * max(y1 - y0, 1e-9)
    return max((area * share / n) ** 0.5, 1e-6)
