"""Nearest objects of points through buckets, wider ones for points that find too few."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions.exprs import dist_max, dist_min
from nnscope.operators import tilewise
from nnscope.operators.spatial import FEW, bucket, dealt, distance_join, near_width
from nnscope.sources.schema import DOMAIN, Domain
from nnscope.sources.store import materialise


def _ring(points: DataFrame, uobj: DataFrame, width: float) -> DataFrame:
    """Pairs of a point and every object whose centre lies in the nine buckets round it."""
    near = lambda c: F.explode(F.array(*(bucket(F.col(c), width) + k for k in (-1, 0, 1))))
    a = points.withColumn("bx", near("qx")).withColumn("by", near("qy"))
    b = uobj.withColumn("bx", bucket(F.col("cx"), width)).withColumn("by", bucket(F.col("cy"), width))
    return a.join(dealt(b), ["bx", "by"]).drop("bx", "by")


def _sent(points: DataFrame):
    """How points go into a join: broadcast if they are few, else dealt like the objects."""
    return F.broadcast if points.limit(FEW + 1).count() <= FEW else dealt


def nearest(points: DataFrame, uobj: DataFrame, k: int, domain: Domain = DOMAIN, skip_self: bool = False) -> DataFrame:
    """The ``k`` objects of each point (qid, qx, qy) of least ``dist_min``, ties by id: ``qid, oid, cx, cy, r, dmin, rank``.

    A width settles a point if its k-th distance is below the width less the
    largest radius: every object outside the nine buckets is farther. A point
    that found ``k`` objects, but farther ones, needs no wider buckets: its
    answers lie within that distance. Only points with fewer go on with four
    times the width; what is settled is written, so each pass reads only the
    points still open. With ``skip_self`` a point's own id is left out.
    """
    top = uobj.agg(F.max("r")).first()[0] or 0.0
    width, done, open_ = near_width(uobj, "cx", "cy", max(k / 4, 1)), None, points
    rank, sent = Window.partitionBy("qid").orderBy("dmin", "oid"), _sent(points)
    width = max(width, 2 * top, domain.side / 1024)

    def best(pairs: DataFrame) -> DataFrame:
        if skip_self:
            pairs = pairs.where("qid <> oid")
        dmin = dist_min(F.col("cx"), F.col("cy"), F.col("r"), F.col("qx"), F.col("qy"))
        found = pairs.withColumn("dmin", dmin).withColumn("rank", F.row_number().over(rank)).where(F.col("rank") <= k)
        return materialise(found.select("qid", "oid", "cx", "cy", "r", "dmin", "rank"))

    while True:
        found = best(_ring(sent(open_), uobj, width))
        if width >= 2 * domain.side:
            return found if done is None else done.unionByName(found)
        full = materialise(found.groupBy("qid").agg(F.count("*").alias("n"), F.max("dmin").alias("far")).where(F.col("n") == k).select("qid", "far"))
        near, wide = full.where(F.col("far") <= width - top), full.where(F.col("far") > width - top)
        part = found.join(sent(near.select("qid")), "qid", "left_semi")
        reach = (F.col("far") + top) * (1 + 1e-9)
        part = part.unionByName(best(distance_join(sent(open_.select("qid", "qx", "qy").join(sent(wide), "qid")), uobj, reach, "qx", "qy", "cx", "cy", width)))
        done = part if done is None else done.unionByName(part)
        open_ = materialise(open_.join(sent(full.select("qid")), "qid", "left_anti"))
        if open_.isEmpty():
            return done
        width *= 4


def self_knn(uobj: DataFrame, k: int = 300, domain: Domain = DOMAIN) -> DataFrame:
    """``k`` nearest other objects of each object's own centre: ``oid, cand, cx, cy, r, dmin, rank``."""
    points = uobj.select(F.col("oid").alias("qid"), F.col("cx").alias("qx"), F.col("cy").alias("qy"))
    return nearest(points, uobj, k, domain, skip_self=True).select(F.col("qid").alias("oid"), F.col("oid").alias("cand"), "cx", "cy", "r", "dmin", "rank")


def self_knn_by_tiles(uobj: DataFrame, k: int = 300, domain: Domain = DOMAIN) -> DataFrame:
    """The rows of ``self_knn`` and, of the object itself, ``ox, oy, orad``.

    Found by tiles, which shuffle objects and no pairs; what a tile's margin cannot settle goes through ``nearest``.
    """
    out = materialise(tilewise.neighbours(uobj, k, domain))
    done, open_ = out.where("cand IS NOT NULL"), out.where("cand IS NULL").select("oid", "ox", "oy", "orad")
    if open_.isEmpty():
        return done
    near = nearest(open_.select(F.col("oid").alias("qid"), F.col("ox").alias("qx"), F.col("oy").alias("qy")), uobj, k, domain, skip_self=True)
    near = near.select(F.col("qid").alias("oid"), F.col("oid").alias("cand"), "cx", "cy", "r", "dmin", "rank")
    return done.unionByName(near.join(dealt(open_), "oid").select(done.columns))


def possible(points: DataFrame, uobj: DataFrame, domain: Domain = DOMAIN, skip_self: bool = False) -> DataFrame:
    """Possible nearest neighbours over a uniform grid: ``qid, oid, dmin, dmax``; with ``skip_self`` a point's own id is left out.

    The least ``dist_max`` within the nine buckets bounds the answers; it is
    final once bound plus largest radius fits into a bucket's width.
    """
    top = uobj.agg(F.max("r")).first()[0] or 0.0
    width, done, open_ = max(near_width(uobj, "cx", "cy", 2), 2 * top, domain.side / 1024), None, points
    sent = _sent(points)
    while True:
        at = (F.col("cx"), F.col("cy"), F.col("r"), F.col("qx"), F.col("qy"))
        pairs = _ring(sent(open_), uobj, width).withColumn("dmin", dist_min(*at)).withColumn("dmax", dist_max(*at))
        if skip_self:
            pairs = pairs.where("qid <> oid")
        pairs = pairs.join(sent(pairs.groupBy("qid").agg(F.min("dmax").alias("bound"))), "qid").where("dmin <= bound")
        found = materialise(pairs.select("qid", "oid", "dmin", "dmax", "bound"))
        final = found if width >= 2 * domain.side else found.where(F.col("bound") + top <= width)
        part = final.drop("bound")
        done = part if done is None else done.unionByName(part)
        if width >= 2 * domain.side:
            return done
        open_ = materialise(open_.join(sent(final.select("qid").distinct()), "qid", "left_anti"))
        if open_.isEmpty():
            return done
        width *= 4
