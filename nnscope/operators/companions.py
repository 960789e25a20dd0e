"""Other queries on uncertain objects: probabilistic range, possible join, reverse neighbours, more dimensions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnscope.functions.exprs import dist_min
from nnscope.operators import knn
from nnscope.operators.prob import gaussian_bars, ring_cdf
from nnscope.operators.spatial import distance_join, near_width

_AT = ("cx", "cy", "r", "qx", "qy")


def prob_range(uobj: DataFrame, qpts: DataFrame, radius: float, tau: float, masses: list[float] | None = None) -> DataFrame:
    """``qid, oid, mass``: objects whose mass within ``radius`` of a point reaches ``tau``."""
    q = qpts.withColumn("reach", F.lit(float(radius)))
    top = uobj.agg(F.max("r")).first()[0] or 0.0
    pairs = distance_join(q, uobj, F.lit(float(radius + top)), "qx", "qy", "cx", "cy", max(radius + top, 1.0))
    dx, dy = F.col("cx") - F.col("qx"), F.col("cy") - F.col("qy")
    mass = ring_cdf(F.lit(float(radius)), F.sqrt(dx * dx + dy * dy), F.col("r"), masses or gaussian_bars())
    return pairs.withColumn("mass", mass).where(F.col("mass") >= tau).select("qid", "oid", "mass")


def possible_join(a: DataFrame, b: DataFrame, eps: float) -> DataFrame:
    """``oid_a, oid_b, certain``: pairs that can come within ``eps``, and whether they must."""
    top = b.agg(F.max("r")).first()[0] or 0.0
    left = a.select(F.col("oid").alias("oid_a"), F.col("cx").alias("ax"), F.col("cy").alias("ay"), F.col("r").alias("ar"))
    right = b.select(F.col("oid").alias("oid_b"), F.col("cx").alias("bx_"), F.col("cy").alias("by_"), F.col("r").alias("br"))
    width = max(near_width(b, "cx", "cy", 1), eps + 2 * top)
    pairs = distance_join(left, right, F.col("ar") + F.lit(float(eps + top)), "ax", "ay", "bx_", "by_", width)
    dx, dy = F.col("ax") - F.col("bx_"), F.col("ay") - F.col("by_")
    d = F.sqrt(dx * dx + dy * dy)
    return pairs.where(d - F.col("ar") - F.col("br") <= eps).select("oid_a", "oid_b", (d + F.col("ar") + F.col("br") <= eps).alias("certain"))


def reverse_pnn(uobj: DataFrame, qpts: DataFrame) -> DataFrame:
    """``qid, oid``: objects for which the point can be nearer than every other object.

    How far the nearest other object can be at most is found once an object,
    through buckets; then each object meets the stated, broadcast points.
    """
    centres = uobj.select(F.col("oid").alias("qid"), F.col("cx").alias("qx"), F.col("cy").alias("qy"))
    nearest = knn.possible(centres, uobj, skip_self=True).groupBy(F.col("qid").alias("oid")).agg(F.min("dmax").alias("other"))
    near = uobj.join(nearest, "oid", "left").join(F.broadcast(qpts), how="cross").withColumn("dmin", dist_min(*map(F.col, _AT)))
    return near.where(F.col("other").isNull() | (F.col("dmin") <= F.col("other") + F.col("r"))).select("qid", "oid")


def pnn_nd(vectors: DataFrame, qvecs: DataFrame) -> DataFrame:
    """Verification in any number of dimensions: ``vectors`` (oid, v, r), broadcast ``qvecs`` (qid, q)."""
    d = F.sqrt(F.aggregate(F.zip_with("v", "q", lambda a, b: (a.cast("double") - b.cast("double")) * (a.cast("double") - b.cast("double"))), F.lit(0e0), lambda s, x: s + x))
    rows = vectors.join(F.broadcast(qvecs), how="cross").withColumn("d", d)
    bound = rows.groupBy("qid").agg(F.min(F.col("d") + F.col("r")).alias("bound"))
    return rows.join(F.broadcast(bound), "qid").where(F.greatest(F.col("d") - F.col("r"), F.lit(0e0)) <= F.col("bound")).select("qid", "oid", "d")
