"""The grid in two tiers: tiles from a sample, then each tile's subtree inside one task.

A global budget of inner nodes leaves as many leaves however large the data are.
Here every tile has a budget of its own, so leaves grow with the data, and the
build takes one shuffle behind the dealing of objects to tiles.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnscope.functions import zorder
from nnscope.functions.exprs import of
from nnscope.operators.cellgrid import DEEPEST, Grid, finished, overlaps
from nnscope.sources.schema import DOMAIN, Domain
from nnscope.sources.store import materialise

#: Sampled centres that fix the tiles (this many rows reach the driver), and levels of tiles at most.
SAMPLE, TILE_LEVELS = 10_000, 6


def tiles(uobj: DataFrame, domain: Domain = DOMAIN, tile_objects: int = 20_000, seed: int = 1) -> list[set[int]]:
    """Nodes of each level, from the root on, that are cut further so that a tile holds about ``tile_objects`` centres."""
    n = uobj.count()
    share = min(1.0, SAMPLE / max(1, n))
    at = zorder.node_of(F.col("cx"), F.col("cy"), TILE_LEVELS, domain)
    seen: dict[int, int] = {}
    for r in uobj.sample(withReplacement=False, fraction=share, seed=seed).groupBy(at.alias("node")).count().collect():
        node = r["node"]
        while node:
            seen[node] = seen.get(node, 0) + r["count"]
            node >>= 2
    inner: list[set[int]] = []
    level = {1}
    while len(inner) < TILE_LEVELS and (cut := {k for k in level if seen.get(k, 0) / share > tile_objects}):
        inner.append(cut)
        level = {4 * k + c for k in cut for c in range(4)}
    return inner


def dealt(rows: DataFrame, inner: list[set[int]], domain: Domain = DOMAIN) -> DataFrame:
    """``rows`` (``oid, cx, cy, r, cands``) once for each tile that an object's cell may meet: ``tile``, ``level``."""
    out = rows.select(F.lit(1).cast("long").alias("tile"), F.lit(0).alias("level"), "oid", "cx", "cy", "r", "cands")
    for cut in inner:
        goes = F.col("tile").isin(sorted(cut))
        out = out.withColumn("child", F.explode(F.when(goes, zorder.children(F.col("tile"))).otherwise(F.array("tile")))).withColumn("goes", goes)
        x0, y0, side = zorder.square(F.col("child"), F.col("level") + 1, domain)
        meets = F.transform(F.array(F.struct(x0.alias("x0"), y0.alias("y0"), side.alias("side"))), lambda s: overlaps(F.col("cands"), of(""), s["x0"], s["y0"], s["side"]))
        out = out.where(~F.col("goes") | meets[0])
        out = out.select(F.col("child").alias("tile"), (F.col("level") + F.col("goes").cast("int")).alias("level"), "oid", "cx", "cy", "r", "cands")
    return out


def _square(node: int, level: int, domain: Domain) -> tuple[float, float, float]:
    side = domain.side / (1 << level)
    ix = sum(((node >> 2 * b) & 1) << b for b in range(level))
    iy = sum(((node >> 2 * b + 1) & 1) << b for b in range(level))
    return domain.x0 + ix * side, domain.y0 + iy * side, side


class Lists:
    """Objects and their candidates as flat arrays."""

    def __init__(self, x, y, r, cands):
        self.x, self.y, self.r = (np.asarray(v, float) for v in (x, y, r))
        self.size = np.array([len(c) for c in cands])
        self.start = np.concatenate(([0], np.cumsum(self.size)))
        self.cands = np.array([(c["cx"], c["cy"], c["r"]) for own in cands for c in own], float).reshape(-1, 3)

    def meeting(self, own: np.ndarray, x0: float, y0: float, side: float) -> np.ndarray:
        """Those of ``own`` that no single candidate rules out in the whole square."""
        who = np.repeat(np.arange(len(own)), self.size[own])
        at = np.arange(len(who)) - np.repeat(np.cumsum(self.size[own]) - self.size[own], self.size[own]) + np.repeat(self.start[own], self.size[own])
        c, out = self.cands[at], np.ones(len(who), bool)
        for px, py in ((x0, y0), (x0 + side, y0), (x0, y0 + side), (x0 + side, y0 + side)):
            near = np.maximum(np.sqrt((px - self.x[own]) ** 2 + (py - self.y[own]) ** 2) - self.r[own], 0)
            out &= near[who] > np.sqrt((px - c[:, 0]) ** 2 + (py - c[:, 1]) ** 2) + c[:, 2]
        return own[np.bincount(who[out], minlength=len(own)) == 0]


def subtree(lists: Lists, node: int, level: int, domain: Domain, page: int, max_nonleaf: int, t_split: float, max_level: int) -> tuple[list[tuple[int, int, np.ndarray]], int]:
    """Leaves ``(node, level, positions)`` under a node, the fullest split first, and the number of inner nodes."""
    heap = [(-len(lists.x), node, level, np.arange(len(lists.x)))]
    leaves, inner = [], 0
    while heap:
        minus, at, lv, own = heapq.heappop(heap)
        if -minus > page and lv < max_level and inner < max_nonleaf:
            x0, y0, side = _square(at, lv, domain)
            half = side / 2
            parts = [lists.meeting(own, x0 + half * (k & 1), y0 + half * (k >> 1), half) for k in range(4)]
            if min(map(len, parts)) < t_split * len(own):
                inner += 1
                for k, part in enumerate(parts):
                    if len(part):
                        heapq.heappush(heap, (-len(part), 4 * at + k, lv + 1, part))
                continue
        leaves.append((at, lv, own))
    return leaves, inner


def build(rows: DataFrame, domain: Domain = DOMAIN, page: int = 100, max_nonleaf: int = 4000, t_split: float = 1.0, max_level: int = 14, tile_objects: int = 20_000, seed: int = 1) -> Grid:
    """Grid over ``oid, cx, cy, r, cands`` whose budget ``max_nonleaf`` holds for each tile.

    Any tiles give the same answers; ``seed`` fixes the sample. A tile's rows,
    with their candidates, must fit into a task: about ``tile_objects`` times
    the share of neighbours that reach in.
    """
    if not 0 <= max_level <= DEEPEST:
        raise ValueError(f"max_level is {DEEPEST} at most")
    inner = tiles(rows, domain, tile_objects, seed)

    def run(group: pd.DataFrame) -> pd.DataFrame:
        lists = Lists(group["cx"], group["cy"], group["r"], list(group["cands"]))
        leaves, used = subtree(lists, int(group["tile"].iat[0]), int(group["level"].iat[0]), domain, page, max_nonleaf, t_split, max_level)
        out = [group.iloc[own][["oid", "cx", "cy", "r"]].assign(node=node, level=level, used=used) for node, level, own in leaves]
        return pd.concat(out)[["node", "level", "oid", "cx", "cy", "r", "used"]]

    found = materialise(dealt(rows, inner, domain).groupBy("tile").applyInPandas(run, "node long, level int, oid long, cx double, cy double, r double, used int"))
    # A tile's inner nodes come with each of its leaves; the tile is a prefix of the leaf, of which the shortest is enough to sum once.
    used = _inner_of_tiles(found, inner)
    return finished(found.drop("used"), domain, used + sum(map(len, inner)), page)


def _inner_of_tiles(found: DataFrame, inner: list[set[int]]) -> int:
    cut = {k for level in inner for k in level}
    depth = len(inner)
    prefix = F.col("node")
    steps = F.array(*(F.shiftright(prefix, 2 * k) for k in range(DEEPEST, -1, -1)))
    tile = F.element_at(F.filter(steps, lambda k: (k > 0) & ~k.isin(sorted(cut))) if depth else F.array(F.lit(1).cast("long")), 1)
    return found.groupBy(tile.alias("tile")).agg(F.max("used").alias("used")).agg(F.sum("used")).first()[0] or 0
