"""Candidate shapers: a cheap superset of the objects that shape a cell.

Anchors give a first region round an object, the farthest point of that region a
halo, and the corners of it the hull test. The halo is a distance join on
buckets and the hull a residual predicate of the same stage.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions import kernels
from nnscope.functions.exprs import sector
from nnscope.operators import tilecount, tilewise
from nnscope.operators.knn import nearest, self_knn, self_knn_by_tiles
from nnscope.operators.spatial import bucket, covered, dealt, distance_join
from nnscope.sources.schema import DOMAIN, Domain
from nnscope.sources.store import materialise

MODES = ("all_k", "sector_nearest", "sector_disjoint", "random")
NEIGHBOUR = "array<struct<oid:long,cx:double,cy:double,r:double>>"


def anchors(uobj: DataFrame, near: DataFrame, mode: str = "all_k", wedges: int = 8) -> DataFrame:
    """Chosen neighbours of each object: ``oid, cand, cx, cy, r`` (of the neighbour).

    ``all_k`` keeps every neighbour; the ``sector`` modes keep the nearest of
    each wedge (``disjoint``: of those that do not overlap the object);
    ``random`` keeps ``wedges`` of them by hash. An empty wedge has no anchor.
    """
    if "ox" not in near.columns:
        near = near.join(dealt(uobj.select("oid", F.col("cx").alias("ox"), F.col("cy").alias("oy"), F.col("r").alias("orad"))), "oid")
    rows = near.withColumn("dx", F.col("cx") - F.col("ox")).withColumn("dy", F.col("cy") - F.col("oy"))
    if mode == "sector_disjoint":
        rows = rows.where(F.sqrt(F.col("dx") * F.col("dx") + F.col("dy") * F.col("dy")) > F.col("r") + F.col("orad"))
    if mode in ("sector_nearest", "sector_disjoint"):
        w = Window.partitionBy("oid", "wedge").orderBy("dmin", "cand")
        rows = rows.withColumn("wedge", sector(F.col("dx"), F.col("dy"), wedges)).withColumn("n", F.row_number().over(w)).where("n = 1")
        return rows.select("oid", "cand", "cx", "cy", "r", "wedge")
    if mode == "random":
        w = Window.partitionBy("oid").orderBy(F.xxhash64("oid", "cand"))
        rows = rows.withColumn("n", F.row_number().over(w)).where(F.col("n") <= wedges)
    elif mode != "all_k":
        raise ValueError(f"anchor mode is one of {MODES}")
    return rows.select("oid", "cand", "cx", "cy", "r", F.lit(-1).alias("wedge"))


def _rows(a) -> np.ndarray:
    return np.array([[x["cx"], x["cy"], x["r"]] for x in a], float).reshape(-1, 3)


def initial_region(uobj: DataFrame, chosen: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    """``uobj`` with ``d`` (reach of the region that the anchors leave) and ``verts`` (its corners)."""
    lists = chosen.groupBy("oid").agg(F.collect_list(F.struct("cx", "cy", "r")).alias("near"))
    rows = uobj.join(dealt(lists), "oid", "left")

    def run(batches):
        for b in batches:
            d, verts = [], []
            for x, y, r, near in zip(b["cx"], b["cy"], b["r"], b["near"]):
                arcs = kernels.cell((x, y, r), _rows(near if near is not None else []), domain)
                v = kernels.corners((x, y), arcs)
                d.append(float(np.hypot(v[:, 0] - x, v[:, 1] - y).max()))
                verts.append([{"x": float(p[0]), "y": float(p[1])} for p in v])
            yield pd.DataFrame({"oid": b["oid"], "cx": b["cx"], "cy": b["cy"], "r": b["r"], "d": d, "verts": verts})

    return rows.mapInPandas(run, "oid long, cx double, cy double, r double, d double, verts array<struct<x:double,y:double>>")


def _lacking(uobj: DataFrame, out: DataFrame, k: int, domain: Domain, anchor_mode: str = "all_k") -> DataFrame:
    """First regions of the objects whose ``k`` nearest a tile could not settle."""
    open_ = materialise(out.where(F.col("lacks") == tilewise.NEIGHBOURS).select("oid", "cx", "cy", "r"))
    points = open_.select(F.col("oid").alias("qid"), F.col("cx").alias("qx"), F.col("cy").alias("qy"))
    near = nearest(points, uobj, k, domain, skip_self=True)
    near = near.select(F.col("qid").alias("oid"), F.col("oid").alias("cand"), "cx", "cy", "r", "dmin", "rank")
    return initial_region(open_, anchors(open_, near, anchor_mode) if anchor_mode != "all_k" else near, domain)


def first_regions(uobj: DataFrame, k: int, domain: Domain = DOMAIN, anchor_mode: str = "all_k") -> DataFrame:
    """``initial_region`` of the anchors among the ``k`` nearest of each object; all modes but ``random`` by tiles."""
    if anchor_mode not in tilewise.CHOSEN:
        return materialise(initial_region(uobj, anchors(uobj, self_knn_by_tiles(uobj, k, domain), anchor_mode), domain))
    out = materialise(tilewise.regions(uobj, k, domain, mode=anchor_mode))
    done = out.where(F.col("lacks") == tilewise.DONE).select("oid", "cx", "cy", "r", "d", "verts")
    if out.where(F.col("lacks") != tilewise.DONE).isEmpty():
        return done
    return done.unionByName(_lacking(uobj, out, k, domain, anchor_mode))


def candidate_counts(regions: DataFrame, uobj: DataFrame, use_hull: bool = True, tight: bool = False, domain: Domain = DOMAIN) -> DataFrame:
    """``oid, n``: sizes of the lists that ``halo`` and ``in_hull`` leave each region, without the lists."""
    return tilecount.counts(regions, uobj, use_hull, tight, domain)


def _lists(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("oid").agg(F.sort_array(F.collect_list(F.struct(F.col("cand").alias("oid"), F.col("ccx").alias("cx"), F.col("ccy").alias("cy"), F.col("cr").alias("r")))).alias("cands"))


def _by_tiles(uobj: DataFrame, domain: Domain, k: int) -> DataFrame:
    """``candidate_shapers`` of all ``k`` neighbours with both tests, by tiles."""
    out = materialise(tilewise.regions(uobj, k, domain, candidates=True))
    done = out.where(F.col("lacks") == tilewise.DONE).select("oid", "cx", "cy", "r", "d", "cands")
    if out.where(F.col("lacks") != tilewise.DONE).isEmpty():
        return done
    return done.unionByName(materialise(open_lists(uobj, out, domain, k)))


def open_lists(uobj: DataFrame, out: DataFrame, domain: Domain, k: int) -> DataFrame:
    """``oid, cx, cy, r, d, cands`` of the objects that tiles left open, by the joins."""
    regions = _open_regions(uobj, out, domain, k)
    return _listed(regions, _lists(in_hull(halo(regions, uobj))))


def open_shapers(uobj: DataFrame, out: DataFrame, domain: Domain, k: int) -> DataFrame:
    """``open_lists`` with no more candidates than ``tilewise.likely_shapers``: the same cells."""
    regions = _open_regions(uobj, out, domain, k)
    return _listed(regions, tilewise.likely_shapers(regions, uobj, domain))


def _open_regions(uobj: DataFrame, out: DataFrame, domain: Domain, k: int) -> DataFrame:
    wide, lacking = out.where(F.col("lacks") == tilewise.HALO).select("oid", "cx", "cy", "r", "d", "verts"), out.where(F.col("lacks") == tilewise.NEIGHBOURS)
    return materialise(wide if lacking.isEmpty() else wide.unionByName(_lacking(uobj, out, k, domain)))


def _listed(regions: DataFrame, lists: DataFrame) -> DataFrame:
    return regions.select("oid", "cx", "cy", "r", "d").join(dealt(lists), "oid", "left").withColumn("cands", F.coalesce("cands", F.array().cast(NEIGHBOUR)))


def halo(regions: DataFrame, uobj: DataFrame, tight: bool = False, width: float | None = None) -> DataFrame:
    """Pairs kept by the halo: centre within ``2 d - r`` (``tight``: also less the other's radius): ``oid, cand, ccx, ccy, cr`` and the region."""
    other = uobj.select(F.col("oid").alias("cand"), F.col("cx").alias("ccx"), F.col("cy").alias("ccy"), F.col("r").alias("cr"))
    reach = F.greatest(F.lit(0e0), 2e0 * F.col("d") - F.col("r"))
    if width is None:
        width = max(regions.select(F.percentile_approx(reach, 0.5)).first()[0] or 1.0, 1.0)
    pairs = distance_join(regions, other, reach, "cx", "cy", "ccx", "ccy", width).where("oid <> cand")
    if tight:
        dx, dy = F.col("cx") - F.col("ccx"), F.col("cy") - F.col("ccy")
        pairs = pairs.where(F.sqrt(dx * dx + dy * dy) <= 2e0 * F.col("d") - F.col("r") - F.col("cr"))
    return pairs


def in_hull(pairs: DataFrame) -> DataFrame:
    """Pairs whose other centre lies in a circle round a corner of the region through the object's own centre."""
    near = lambda x, y, v: (v["x"] - x) * (v["x"] - x) + (v["y"] - y) * (v["y"] - y)
    slack = 1 + 1e-9
    return pairs.where(F.exists("verts", lambda v: near(F.col("ccx"), F.col("ccy"), v) <= slack * near(F.col("cx"), F.col("cy"), v)))


def cover_join(regions: DataFrame, uobj: DataFrame, width: float | None = None) -> DataFrame:
    """Halo and hull test in one equi-join: the pairs of ``in_hull(halo(...))`` from fewer buckets.

    A region goes only to the buckets that its halo and one of its corners'
    circles touch, so a pair that the hull test drops is mostly never met.
    """
    other = uobj.select(F.col("oid").alias("cand"), F.col("cx").alias("ccx"), F.col("cy").alias("ccy"), F.col("r").alias("cr"))
    reach = F.greatest(F.lit(0e0), 2e0 * F.col("d") - F.col("r"))
    if width is None:
        width = max(regions.select(F.percentile_approx(reach, 0.5)).first()[0] or 1.0, 1.0)
    square = lambda x, y: x * x + y * y
    # How far a bucket's closed square is from a point, along one axis.
    off = lambda b, p: F.greatest(b * width - p, p - (b + 1) * width, F.lit(0e0))
    touched = lambda x, y, far: square(off(F.col("bx"), x), off(F.col("by"), y)) <= far * (1 + 1e-6)
    at = covered(regions.withColumn("reach_", reach), "cx", "cy", F.col("reach_"), width)
    at = at.where(touched(F.col("cx"), F.col("cy"), square(F.col("reach_"), F.lit(0e0))))
    at = at.where(F.exists("verts", lambda v: touched(v["x"], v["y"], square(v["x"] - F.col("cx"), v["y"] - F.col("cy")))))
    pairs = at.join(dealt(other.withColumn("bx", bucket(F.col("ccx"), width)).withColumn("by", bucket(F.col("ccy"), width))), ["bx", "by"]).where("oid <> cand")
    pairs = pairs.where(square(F.col("cx") - F.col("ccx"), F.col("cy") - F.col("ccy")) <= F.col("reach_") * F.col("reach_"))
    return in_hull(pairs).drop("bx", "by", "reach_")


def candidate_shapers(uobj: DataFrame, domain: Domain = DOMAIN, k: int = 300, anchor_mode: str = "all_k", wedges: int = 8, use_halo: bool = True, use_hull: bool = True, tight: bool = False, fused: bool = False) -> DataFrame:
    """``oid, cx, cy, r, d, cands``: the candidates of each object as an array, by id.

    ``use_halo`` and ``use_hull`` switch the two tests; ``fused`` runs both as one cover join.
    """
    if fused and (tight or not (use_halo and use_hull)):
        raise ValueError("the cover join is halo and hull test together")
    if anchor_mode == "all_k" and use_halo and use_hull and not (tight or fused):
        return _by_tiles(uobj, domain, k)
    near = self_knn(uobj, k, domain)
    regions = materialise(initial_region(uobj, anchors(uobj, near, anchor_mode, wedges), domain))
    if not use_halo:
        regions = regions.withColumn("d", F.lit(2 * domain.side))
    pairs = cover_join(regions, uobj) if fused else halo(regions, uobj, tight)
    if use_hull and not fused:
        pairs = in_hull(pairs)
    lists = _lists(pairs)
    return materialise(regions.select("oid", "cx", "cy", "r", "d").join(dealt(lists), "oid", "left").withColumn("cands", F.coalesce("cands", F.array().cast(NEIGHBOUR))))
