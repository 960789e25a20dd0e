"""Adaptive cell grid: a quad tree over cells, built level by level.

All frontier nodes of a level are split or kept together, so the result does
not depend on an order of insertion. Objects meet a child unless one candidate
rules out its whole square; that may keep too many and never too few. What
reaches the driver is one row per frontier node, bounded by the node budget.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import ceil, log

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions import kernels, zorder
from nnscope.functions.exprs import of, square_in_zone
from nnscope.operators import cells, knn, pruning, tilewise
from nnscope.operators.spatial import dealt
from nnscope.sources.schema import DOMAIN, Domain, check_uobj
from nnscope.sources.store import materialise

METHODS = ("prune_only", "refine", "full_clip")
#: Bits of a node's coordinates.
DEEPEST = 16


@dataclass
class Grid:
    """``leaves``: node, level, x0, y0, side, n, page_count. ``entries``: node, oid, cx, cy, r, page_no."""

    leaves: DataFrame
    entries: DataFrame
    domain: Domain
    nonleaf: int
    page: int


def overlaps(cands: Column, i, x0: Column, y0: Column, side: Column) -> Column:
    return ~F.exists(cands, lambda c: square_in_zone(i, of(c), x0, y0, side))


def split_counts(frontier: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    """Rows of the frontier (node, level, oid, ..., cands) dealt to the children that they may meet."""
    rows = frontier.withColumn("child", F.explode(zorder.children(F.col("node"))))
    x0, y0, side = zorder.square(F.col("child"), F.col("level") + 1, domain)
    # As a lambda's variable the square is computed once a row, not at every corner of every candidate.
    meets = F.transform(F.array(F.struct(x0.alias("x0"), y0.alias("y0"), side.alias("side"))), lambda s: overlaps(F.col("cands"), of(""), s["x0"], s["y0"], s["side"]))
    return rows.where(meets[0])


def descended_by(rows: DataFrame, level: int, levels: int, domain: Domain = DOMAIN) -> DataFrame:
    """``node, level, oid, cx, cy, r`` of every node met in the next levels below ``starts`` (nodes of ``level``), in one pass over the candidates."""

    def run(batches):
        for b in batches:
            oid, x, y, r = (b.column(c).to_numpy() for c in ("oid", "cx", "cy", "r"))
            cands, starts = b.column("cands"), b.column("starts")
            flat = cands.flatten()
            other = np.column_stack([flat.field(c).to_numpy() for c in ("cx", "cy", "r")]).reshape(-1, 3)
            begin = lambda a: np.concatenate(([0], np.cumsum(pc.list_value_length(a).to_numpy(zero_copy_only=False)))).astype(int)
            who, nodes, at = kernels.nodes_met(np.column_stack((x, y, r)), begin(cands), other, np.repeat(np.arange(len(oid)), np.diff(begin(starts))), starts.flatten().to_numpy(), level, levels, domain)
            yield pa.RecordBatch.from_pydict({"node": nodes, "level": at, "oid": oid[who], "cx": x[who], "cy": y[who], "r": r[who]})

    return rows.select("oid", "cx", "cy", "r", "cands", "starts").mapInArrow(run, "node long, level int, oid long, cx double, cy double, r double")


def build(rows: DataFrame, domain: Domain = DOMAIN, page: int = 100, max_nonleaf: int = 4000, t_split: float = 1.0, max_level: int = 12) -> Grid:
    """Grid over ``oid, cx, cy, r, cands``, a written table.

    A node splits if it holds more than a page, its split fraction is below
    ``t_split`` and the budget of inner nodes allows; the fullest go first, ties
    by node. Levels end at ``max_level``, 16 at most. Candidates are read once
    for as many levels as budget and objects suggest and once more for every
    two levels that full nodes go on for; only nodes and ids are written.
    """
    return _built(rows, lambda levels: materialise(descended_by(rooted(rows), 0, levels, domain)), lambda: rows, domain, page, max_nonleaf, t_split, max_level)


def build_by_tiles(uobj: DataFrame, domain: Domain = DOMAIN, k: int = 300, lists: Callable[[], DataFrame] | None = None, refine: bool = False, page: int = 100, max_nonleaf: int = 4000, t_split: float = 1.0, max_level: int = 12) -> Grid:
    """The grid that ``build`` makes of ``candidate_shapers`` of the ``k`` nearest, without writing candidates: the tiles that find them deal the objects to nodes.

    With ``refine`` it is the grid of their ``exact_shapers``. Only if full nodes go on below the first levels does it
    take candidates, from ``lists`` if given.
    """
    cands = lists or (lambda: pruning.candidate_shapers(uobj, domain, k))
    below = (lambda: exact_shapers(cands(), domain)) if refine else cands
    return _built(uobj, lambda levels: nodes_by_tiles(uobj, k, levels, domain, refine), below, domain, page, max_nonleaf, t_split, max_level)


def build_with_areas(uobj: DataFrame, domain: Domain = DOMAIN, k: int = 300, lists: Callable[[], DataFrame] | None = None, page: int = 100, max_nonleaf: int = 4000, t_split: float = 1.0, max_level: int = 12) -> tuple[Grid, DataFrame]:
    """The grid of ``build_by_tiles`` and the areas (``oid, area``) of all exact cells, found in the same tiles."""
    areas: list[DataFrame] = []

    def first(levels: int) -> DataFrame:
        out = materialise(tilewise.nodes(uobj, k, levels, domain, measure=True))
        done, open_ = out.where(F.col("lacks") == tilewise.DONE), out.where(F.col("lacks") != tilewise.DONE)
        areas.append(done.where("level = 0").select("oid", "area"))
        met = done.where("level > 0").select("node", "level", "oid", "cx", "cy", "r")
        if open_.isEmpty():
            return met
        rest = materialise(pruning.open_lists(uobj, open_, domain, k))
        areas.append(cells.measure(cells.envelope(rest, domain)).select("oid", "area"))
        return met.unionByName(materialise(descended_by(rooted(rest), 0, levels, domain)))

    grid = _built(uobj, first, lists or (lambda: pruning.candidate_shapers(uobj, domain, k)), domain, page, max_nonleaf, t_split, max_level)
    if not areas:  # a grid of one leaf
        areas.append(cells.measured(uobj, domain, k).select("oid", "area"))
    return grid, areas[0] if len(areas) == 1 else areas[0].unionByName(areas[1])


def rooted(rows: DataFrame) -> DataFrame:
    return rows.withColumn("starts", F.array(F.lit(1).cast("long")))


def nodes_by_tiles(uobj: DataFrame, k: int, levels: int, domain: Domain = DOMAIN, refine: bool = False) -> DataFrame:
    """``descended_by`` of the candidates of the ``k`` nearest (``refine``: of their exact shapers), from the root, in the tiles that find them; what these leave open takes its candidates by the joins."""
    out = materialise(tilewise.nodes(uobj, k, levels, domain, shapers=refine))
    done, open_ = out.where(F.col("lacks") == tilewise.DONE).select("node", "level", "oid", "cx", "cy", "r"), out.where(F.col("lacks") != tilewise.DONE)
    if open_.isEmpty():
        return done
    rest = exact_shapers(materialise(pruning.open_shapers(uobj, open_, domain, k)), domain) if refine else materialise(pruning.open_lists(uobj, open_, domain, k))
    return done.unionByName(materialise(descended_by(rooted(rest), 0, levels, domain)))


def _built(objects: DataFrame, first: Callable[[int], DataFrame], lists: Callable[[], DataFrame], domain: Domain, page: int, max_nonleaf: int, t_split: float, max_level: int) -> Grid:
    """The grid of ``build``: ``first`` gives the nodes met in that many levels below the root, ``lists`` the candidates for those further down."""
    if not 0 <= max_level <= DEEPEST:
        raise ValueError(f"max_level is {DEEPEST} at most, as a node's coordinates have that many bits")
    spark, keep = objects.sparkSession, ["node", "level", "oid", "cx", "cy", "r"]
    total = objects.count()
    levels = lambda n: max(1, ceil(log(max(n, 1), 4)))
    met = objects.select(F.lit(1).cast("long").alias("node"), F.lit(0).alias("level"), "oid", "cx", "cy", "r")
    last, deepest = met, 0
    sizes: list[dict[int, int]] = [{1: total}]
    inner = level = 0
    frontier, leaves = {1}, []
    while True:
        size = sizes[level]
        full = [n for n in frontier if size[n] > page]
        chosen: list[int] = []
        if full and level < max_level and inner < max_nonleaf:
            if level == deepest:
                more = 2 if level else min(levels(total / page) + 1, levels(3 * max_nonleaf + 1))
                more = min(more, max_level - level)
                if level:
                    wanted = F.broadcast(spark.createDataFrame([(n,) for n in full], "node long"))
                    starts = last.where(F.col("level") == level).join(wanted, "node", "left_semi").groupBy("oid").agg(F.collect_list("node").alias("starts"))
                    last = materialise(descended_by(lists().join(dealt(starts), "oid"), level, more, domain))
                else:
                    last = first(more)
                met, deepest = met.unionByName(last), level + more
                sizes += [{} for _ in range(more)]
                for lv, node, n in last.groupBy("level", "node").agg(F.count("*").alias("n")).collect():
                    sizes[lv][node] = n
            below = sizes[level + 1]
            least = lambda n: min(below.get(4 * n + k, 0) for k in range(4))
            chosen = sorted((n for n in full if least(n) / size[n] < t_split), key=lambda n: (-size[n], n))[: max_nonleaf - inner]
        leaves += list(frontier.difference(chosen))
        if not chosen:
            break
        inner += len(chosen)
        level += 1
        # A child without entries has no leaf: no point can lie in it, as every point has an answer.
        frontier = {c for n in chosen for c in range(4 * n, 4 * n + 4) if c in below}
    done = met.join(F.broadcast(spark.createDataFrame([(n,) for n in leaves], "node long")), "node", "left_semi")
    return finished(done.select(keep), domain, inner, page)


def finished(done: DataFrame, domain: Domain, inner: int, page: int) -> Grid:
    """The grid of leaf entries ``node, level, oid, cx, cy, r``."""
    entries = done.withColumn("page_no", F.floor((F.row_number().over(Window.partitionBy("node").orderBy("oid")) - 1) / page).cast("int"))
    entries = materialise(entries.repartitionByRange("node").sortWithinPartitions("node", "oid"))
    x0, y0, side = zorder.square(F.col("node"), F.col("level"), domain)
    leaves = entries.groupBy("node", "level").agg(F.count("*").alias("n"), (F.max("page_no") + 1).alias("page_count"))
    leaves = materialise(leaves.select("node", "level", x0.alias("x0"), y0.alias("y0"), side.alias("side"), "n", "page_count"))
    return Grid(leaves, entries, domain, inner, page)


def build_index(uobj: DataFrame, method: str = "prune_only", domain: Domain = DOMAIN, k: int = 300, anchor_mode: str = "all_k", overlap: str = "corners", **grid) -> Grid:
    """``prune_only``: candidates straight into the grid. ``refine``: exact shapers of the candidates first.
    ``full_clip``: every cell clipped by every other object, for small sets only; with ``overlap="exact"`` a leaf
    lists only objects whose exact cell meets its square. Raises on what is no table of uncertain objects."""
    check_uobj(uobj, domain)
    if overlap not in ("corners", "exact") or (overlap == "exact" and method != "full_clip"):
        raise ValueError("overlap is corners, or exact with full_clip")
    if method in ("prune_only", "refine") and anchor_mode == "all_k":
        return build_by_tiles(uobj, domain, k, refine=method == "refine", **grid)
    if method == "prune_only":
        return build(pruning.candidate_shapers(uobj, domain, k, anchor_mode), domain, **grid)
    if method == "refine":
        return build(exact_shapers(pruning.candidate_shapers(uobj, domain, k, anchor_mode), domain), domain, **grid)
    if method == "full_clip":
        exact = materialise(cells.full_clip(uobj, domain))
        out = build(_only(cells.with_all_others(uobj), cells.shapers(exact)), domain, **grid)
        if overlap == "corners":
            return out
        rows = out.entries.join(out.leaves.select("node", "x0", "y0", "side"), "node").join(exact.select("oid", "arcs"), "oid")
        return finished(cells.meeting(rows).select("node", "level", "oid", "cx", "cy", "r"), domain, out.nonleaf, out.page)
    raise ValueError(f"method is one of {METHODS}")


def exact_shapers(rows: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    return _only(rows, cells.shapers(cells.envelope(rows, domain)))


def _only(rows: DataFrame, shapers: DataFrame) -> DataFrame:
    kept = shapers.groupBy("oid").agg(F.collect_set("shaper").alias("kept"))
    rows = rows.join(kept, "oid", "left").withColumn("kept", F.coalesce("kept", F.array().cast("array<long>")))
    return materialise(rows.select("oid", "cx", "cy", "r", F.filter("cands", lambda c: F.array_contains("kept", c["oid"])).alias("cands")))


def locate(grid: Grid, qpts: DataFrame) -> DataFrame:
    """``qpts`` with ``node`` and ``level`` of the leaf that holds each point: its prefixes joined to the leaves.

    Points outside the domain lie in no leaf: they are left out and so have no
    answers, as cells end at the domain. Leaves are bounded by the node budget (three a split and one), so they are broadcast.
    """
    levels = [r[0] for r in grid.leaves.select("level").distinct().collect()]
    at = F.array(*(zorder.node_of(F.col("qx"), F.col("qy"), lv, grid.domain) for lv in sorted(levels)))
    d = grid.domain
    inside = F.col("qx").between(d.x0, d.x0 + d.side) & F.col("qy").between(d.y0, d.y0 + d.side)
    return qpts.where(inside).withColumn("node", F.explode(at)).join(F.broadcast(grid.leaves.select("node", "level")), "node")


def leaf_lists(grid: Grid, qpts: DataFrame) -> DataFrame:
    """Entries of the leaf under each point: ``qid, qx, qy, node, oid, cx, cy, r``."""
    return locate(grid, qpts).join(grid.entries.select("node", "oid", "cx", "cy", "r"), "node")


def descended(rows: DataFrame, grid: Grid) -> DataFrame:
    """``node, level, oid, cx, cy, r``: rows with ``cands`` dealt down to the leaves of a grid that they meet."""
    leaves = F.broadcast(grid.leaves.select("node", F.lit(True).alias("leaf")))
    frontier, out = rows.select(F.lit(1).cast("long").alias("node"), F.lit(0).alias("level"), "oid", "cx", "cy", "r", "cands"), None
    for level in range(grid.leaves.agg(F.max("level")).first()[0] + 1):
        at = materialise(frontier.join(leaves, "node", "left"))
        found = at.where("leaf").select("node", "level", "oid", "cx", "cy", "r")
        out = found if out is None else out.unionByName(found)
        frontier = split_counts(at.where("leaf IS NULL").drop("leaf"), grid.domain).select(F.col("child").alias("node"), (F.col("level") + 1).alias("level"), "oid", "cx", "cy", "r", "cands")
    return out


def upsert(grid: Grid, cands: DataFrame, delta: DataFrame, gone: DataFrame | None = None, k: int = 300) -> tuple[Grid, DataFrame]:
    """The grid and candidates after objects are put in or changed (``delta``) or taken out (``gone``: ``oid``).

    An object lies in the leaves that its candidates leave it. Those without a
    lost or changed candidate stay: new objects only shrink their cells. The
    others, and the new ones, take their ``k`` nearest objects as candidates
    and are dealt again; leaves are not split anew, but chain further pages.
    """
    lost = delta.select("oid") if gone is None else delta.select("oid").unionByName(gone.select("oid"))
    lost = materialise(lost.distinct())
    kept = cands.select("oid", "cx", "cy", "r", "cands").join(lost, "oid", "left_anti")
    now = materialise(kept.select("oid", "cx", "cy", "r").unionByName(delta.select("oid", "cx", "cy", "r")))
    check_uobj(now, grid.domain)
    hit = kept.select("oid", F.explode("cands.oid").alias("cand")).join(lost.withColumnRenamed("oid", "cand"), "cand", "left_semi").select("oid")
    again = materialise(hit.unionByName(delta.select("oid")).distinct())
    points = now.join(again, "oid", "left_semi").select(F.col("oid").alias("qid"), F.col("cx").alias("qx"), F.col("cy").alias("qy"))
    near = knn.nearest(points, now, k, grid.domain, skip_self=True)
    lists = near.groupBy(F.col("qid").alias("oid")).agg(F.sort_array(F.collect_list(F.struct("oid", "cx", "cy", "r"))).alias("cands"))
    fresh = now.join(again, "oid", "left_semi").join(lists, "oid", "left").withColumn("cands", F.coalesce("cands", F.array().cast(pruning.NEIGHBOUR)))
    fresh = materialise(fresh.select("oid", "cx", "cy", "r", "cands"))
    stay = grid.entries.join(lost.unionByName(again).distinct(), "oid", "left_anti").select("node", "level", "oid", "cx", "cy", "r")
    entries = stay.unionByName(descended(fresh, grid))
    out = finished(entries, grid.domain, grid.nonleaf, grid.page)
    return out, materialise(kept.join(again, "oid", "left_anti").unionByName(fresh))


def save(grid: Grid, path: str) -> None:
    """Leaf entries clustered by node, so that a node's rows lie in few row groups, and the leaves beside them."""
    grid.entries.repartitionByRange("node").sortWithinPartitions("node", "oid").write.mode("overwrite").parquet(f"{path}/entries")
    grid.leaves.write.mode("overwrite").parquet(f"{path}/leaves")


def load(spark, path: str, domain: Domain = DOMAIN, page: int = 100) -> Grid:
    leaves = spark.read.parquet(f"{path}/leaves")
    return Grid(leaves, spark.read.parquet(f"{path}/entries"), domain, (leaves.count() - 1) // 3, page)
