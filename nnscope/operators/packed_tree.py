"""Packed R-tree over the circles, as a baseline: tables of nodes, searched level by level."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions.exprs import dist_max, dist_min
from nnscope.operators.pnn import verify
from nnscope.sources.store import materialise

#: Ranges of a global sort.
BUCKETS = 256


@dataclass
class Tree:
    """``levels[0]`` holds the leaf pages (page, x0, y0, x1, y1, parent); the last holds the root. ``objects``: page, oid, cx, cy, r."""

    objects: DataFrame
    levels: list[DataFrame]
    fanout: int


def global_rank(df: DataFrame, by: str, tie: str, name: str) -> DataFrame:
    """Row number (from 0) by ``by``, then ``tie``, over a whole table, without one task that sorts it all.

    Rows fall into ranges between sampled quantiles of ``by``, so a cluster is
    spread over as many as it needs; the rows before a range are a sum over at
    most ``BUCKETS`` counts, and each range is numbered on its own.
    """
    marks = sorted(set(df.approxQuantile(by, [k / BUCKETS for k in range(1, BUCKETS)], 0.25 / BUCKETS)))
    held = F.array(*(F.lit(float(x)) for x in marks)).cast("array<double>")
    rows = df.withColumn("rk_b", F.size(F.filter(held, lambda x: x <= F.col(by))))
    before = Window.orderBy("rk_b").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("rk_b").agg(F.count("*").alias("n")).withColumn("rk_0", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    own = Window.partitionBy("rk_b").orderBy(by, tie)
    return rows.join(F.broadcast(counts), "rk_b").withColumn(name, F.col("rk_0") + F.row_number().over(own) - 1).drop("rk_b", "rk_0")


def build(uobj: DataFrame, fanout: int = 100) -> Tree:
    """Sort-tile packing: slabs by x, pages by y within a slab, parents over runs of pages."""
    n = max(1, uobj.count())
    pages = -(-n // fanout)
    slab = int(-(-(pages**0.5) // 1)) * fanout
    rows = global_rank(uobj, "cx", "oid", "nx").withColumn("slab", F.floor(F.col("nx") / slab).cast("long"))
    in_slab = Window.partitionBy("slab").orderBy("cy", "oid")
    rows = rows.withColumn("page", (F.col("slab") * (slab // fanout) + F.floor((F.row_number().over(in_slab) - 1) / fanout)).cast("long"))
    objects = materialise(rows.select("page", "oid", "cx", "cy", "r"))
    box = [F.min(F.col("cx") - F.col("r")).alias("x0"), F.min(F.col("cy") - F.col("r")).alias("y0"), F.max(F.col("cx") + F.col("r")).alias("x1"), F.max(F.col("cy") + F.col("r")).alias("y1")]
    parent = F.floor(F.col("page") / fanout).cast("long").alias("parent")
    levels = [materialise(objects.groupBy("page").agg(*box).select("*", parent))]
    while levels[-1].count() > 1:
        up = levels[-1].groupBy(F.col("parent").alias("page")).agg(*(getattr(F, "min" if c in ("x0", "y0") else "max")(c).alias(c) for c in ("x0", "y0", "x1", "y1")))
        levels.append(materialise(up.select("*", parent)))
    return Tree(objects, levels, fanout)


def box_min(qx: Column, qy: Column) -> Column:
    dx = F.greatest(F.col("x0") - qx, qx - F.col("x1"), F.lit(0e0))
    dy = F.greatest(F.col("y0") - qy, qy - F.col("y1"), F.lit(0e0))
    return F.sqrt(dx * dx + dy * dy)


def box_max(qx: Column, qy: Column) -> Column:
    dx = F.greatest(qx - F.col("x0"), F.col("x1") - qx)
    dy = F.greatest(qy - F.col("y0"), F.col("y1") - qy)
    return F.sqrt(dx * dx + dy * dy)


def frontier(tree: Tree, qpts: DataFrame) -> DataFrame:
    """``qid, qx, qy, page`` of the leaf pages that no page's far corner rules out.

    From the root down: a page stays if its near side is within the least far
    corner of the pages met so far (every page holds an object within it).
    """
    now = qpts.withColumn("page", F.lit(0).cast("long"))
    q = Window.partitionBy("qid")
    for level in reversed(tree.levels[:-1]):
        near = now.withColumnRenamed("page", "up").join(level, F.col("up") == F.col("parent"))
        near = near.withColumn("lo", box_min(F.col("qx"), F.col("qy"))).withColumn("bound", F.min(box_max(F.col("qx"), F.col("qy"))).over(q))
        now = near.where("lo <= bound").select("qid", "qx", "qy", "page")
    return now


def pnn(tree: Tree, qpts: DataFrame) -> DataFrame:
    return verify(frontier(tree, qpts).join(tree.objects, "page"))


def leaf_reads(tree: Tree, qpts: DataFrame) -> DataFrame:
    """Leaf pages that a best-first search reads for each point: those whose near side is within the final bound."""
    bound = pnn(tree, qpts).groupBy("qid").agg(F.max("bound").alias("bound"))
    pages = qpts.join(bound, "qid").join(F.broadcast(tree.levels[0]), box_min(F.col("qx"), F.col("qy")) <= F.col("bound"))
    return pages.groupBy("qid").agg(F.count("*").alias("reads"))


#: Objects of a tree whose pages a best-first search holds in each task.
MOST_OBJECTS = 1_000_000


def best_first(tree: Tree, qpts: DataFrame) -> DataFrame:
    """``qid, oids, reads`` by one priority queue a point: its answers, and the leaf pages it really opens.

    Nodes are taken by their near side until it is beyond the least far side of
    an object seen. The tree is broadcast, so it refuses more than ``MOST_OBJECTS``.
    """
    n = tree.objects.count()
    if n > MOST_OBJECTS:
        raise ValueError(f"{n} objects; a best-first search takes {MOST_OBJECTS}")
    boxes = [level.orderBy("page").toPandas() for level in tree.levels]
    held = tree.objects.orderBy("page", "oid").toPandas()
    pages = {p: g[["oid", "cx", "cy", "r"]].to_numpy() for p, g in held.groupby("page")}
    sides = [dict(zip(b["page"], b[["x0", "y0", "x1", "y1"]].to_numpy())) for b in boxes]
    below = [b.groupby("parent")["page"].apply(list).to_dict() for b in boxes[:-1]]
    shared = qpts.sparkSession.sparkContext.broadcast((pages, sides, below))

    def search(x: float, y: float) -> tuple[list[int], int]:
        pages, sides, below = shared.value
        near = lambda b: float(np.hypot(max(b[0] - x, x - b[2], 0), max(b[1] - y, y - b[3], 0)))
        top = len(sides) - 1
        queue = [(near(b), top, p) for p, b in sides[top].items()]
        heapq.heapify(queue)
        bound, seen, reads = np.inf, [], 0
        while queue and queue[0][0] <= bound:
            _, level, p = heapq.heappop(queue)
            if level:
                for child in below[level - 1][p]:
                    heapq.heappush(queue, (near(sides[level - 1][child]), level - 1, child))
                continue
            reads += 1
            o = pages[p]
            d = np.sqrt((x - o[:, 1]) ** 2 + (y - o[:, 2]) ** 2)
            bound = min(bound, float((d + o[:, 3]).min()))
            seen.append(np.column_stack((o[:, 0], np.maximum(d - o[:, 3], 0))))
        found = np.concatenate(seen) if seen else np.zeros((0, 2))
        return sorted(found[found[:, 1] <= bound, 0].astype(int).tolist()), reads

    def run(batches):
        for b in batches:
            got = [search(x, y) for x, y in zip(b["qx"], b["qy"])]
            yield pd.DataFrame({"qid": b["qid"], "oids": [g[0] for g in got], "reads": [g[1] for g in got]})

    return qpts.select("qid", "qx", "qy").mapInPandas(run, "qid long, oids array<long>, reads long")


def knn(tree: Tree, qpts: DataFrame, k: int) -> DataFrame:
    """``k`` objects of least ``dist_min`` of each point: the k-th far distance bounds the pages that matter."""
    at = (F.col("cx"), F.col("cy"), F.col("r"), F.col("qx"), F.col("qy"))
    counts = tree.objects.groupBy("page").agg(F.count("*").alias("n"))
    pages = qpts.join(F.broadcast(tree.levels[0].join(counts, "page")), how="cross").withColumn("lo", box_min(F.col("qx"), F.col("qy"))).withColumn("hi", box_max(F.col("qx"), F.col("qy")))
    upto = Window.partitionBy("qid").orderBy("hi", "page")
    enough = pages.withColumn("sum", F.sum("n").over(upto)).where(F.col("sum") - F.col("n") < k)
    bound = enough.groupBy("qid").agg(F.max("hi").alias("bound"))
    near = pages.join(bound, "qid").where("lo <= bound").select("qid", "qx", "qy", "page").join(tree.objects, "page")
    w = Window.partitionBy("qid").orderBy("dmin", "oid")
    return near.withColumn("dmin", dist_min(*at)).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def within(tree: Tree, qpts: DataFrame, radius: float, whole: bool = False) -> DataFrame:
    """Objects that may (``whole``: must) lie within ``radius`` of each point."""
    at = (F.col("cx"), F.col("cy"), F.col("r"), F.col("qx"), F.col("qy"))
    pages = F.broadcast(qpts).join(tree.levels[0], box_min(F.col("qx"), F.col("qy")) <= radius)
    rows = pages.select("qid", "qx", "qy", "page").join(tree.objects, "page")
    return rows.where((dist_max(*at) if whole else dist_min(*at)) <= radius)
