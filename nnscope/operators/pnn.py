"""Possible nearest neighbours: by definition, and by verifying what an index gives."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions.exprs import dist_max, dist_min
from nnscope.operators.cellgrid import Grid, leaf_lists

_AT = ("cx", "cy", "r", "qx", "qy")


def verify(pairs: DataFrame) -> DataFrame:
    """Keeps of ``qid, qx, qy, oid, cx, cy, r`` what no other row of the point rules out; adds ``dmin, dmax, bound``.

    The least ``dist_max`` is a grouped minimum, combined before its shuffle and
    joined back, so that no point's pairs are sorted or gathered in one task.
    """
    rows = pairs.withColumn("dmin", dist_min(*map(F.col, _AT))).withColumn("dmax", dist_max(*map(F.col, _AT)))
    return rows.join(rows.groupBy("qid").agg(F.min("dmax").alias("bound")), "qid").where("dmin <= bound")


def brute(uobj: DataFrame, qpts: DataFrame) -> DataFrame:
    """Every object against a stated, broadcast set of points: the bound first, then what is within it."""
    q = F.broadcast(qpts)
    pairs = uobj.join(q, how="cross")
    bound = pairs.groupBy("qid").agg(F.min(dist_max(*map(F.col, _AT))).alias("bound"))
    near = uobj.join(F.broadcast(qpts.join(bound, "qid")), how="cross")
    return near.withColumn("dmin", dist_min(*map(F.col, _AT))).withColumn("dmax", dist_max(*map(F.col, _AT))).where("dmin <= bound")


def with_grid(grid: Grid, qpts: DataFrame) -> DataFrame:
    return verify(leaf_lists(grid, qpts))


def verify_list(objs: Column, qx: Column, qy: Column) -> Column:
    """The same verification inside one row, for leaves stored as arrays."""
    far = F.array_min(F.transform(objs, lambda o: dist_max(o["cx"], o["cy"], o["r"], qx, qy)))
    return F.filter(objs, lambda o: dist_min(o["cx"], o["cy"], o["r"], qx, qy) <= far)


def threshold(answers: DataFrame, tau: float) -> DataFrame:
    return answers.where(F.col("prob") >= tau)


def topk(answers: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("qid").orderBy(F.col("prob").desc(), "oid")
    return answers.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
