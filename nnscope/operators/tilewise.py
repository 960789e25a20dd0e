"""Neighbours, first regions, candidates and cells by tiles: one task holds a tile's objects and all others within a margin.

Pairs of an object and its neighbours are never shuffled, only the objects, a
few times each. An object whose neighbours or whose halo the margin cannot
settle is given back as open, and the joins of ``knn`` and ``pruning`` finish it.
"""

from __future__ import annotations

from math import pi

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnscope.functions import kernels
from nnscope.operators.spatial import bucket, covered, near_width, spread
from nnscope.sources.schema import DOMAIN, Domain

#: Objects of a tile on average, and neighbours apart from an object that tighten a region too wide for the margin.
TILE, APART = 500, 256
#: Pairs of an object and another that are compared at once.
PAIRS = 300_000
#: Objects of a tile for regions too wide for these.
WIDE = 20_000
#: What an open object lacks: nothing, the halo, the neighbours as well.
DONE, HALO, NEIGHBOURS = 0, 1, 2

SCHEMA = (
    "oid long, cx double, cy double, r double, d double, verts array<struct<x:double,y:double>>, "
    "cands array<struct<oid:long,cx:double,cy:double,r:double>>, lacks int"
)
NEAR = "oid long, ox double, oy double, orad double, cand long, cx double, cy double, r double, dmin double, rank int"
MEASURES = "oid long, cx double, cy double, r double, d double, verts array<struct<x:double,y:double>>, area double, reach double, arcs_n int, lacks int"
NODES = "oid long, cx double, cy double, r double, d double, verts array<struct<x:double,y:double>>, node long, level int, area double, lacks int"
#: Anchor modes that a tile can choose by.
CHOSEN = ("all_k", "sector_nearest", "sector_disjoint")


def _lists(sizes: list[int], fields: dict[str, np.ndarray]) -> pa.Array:
    ends = np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays([pa.array(v) for v in fields.values()], names=list(fields)))


def _nearest(dmin: np.ndarray, k: int) -> np.ndarray:
    """Places of the ``k`` least of each row; ties by place."""
    out = np.argpartition(dmin, k - 1, axis=1)[:, :k]
    far = np.take_along_axis(dmin, out, axis=1).max(axis=1)
    for row in np.flatnonzero((dmin <= far[:, None]).sum(axis=1) > k):
        less = np.flatnonzero(dmin[row] < far[row])
        out[row] = np.concatenate((less, np.flatnonzero(dmin[row] == far[row])[: k - len(less)]))
    return out


def _ordered(dmin: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Places of each row by ``dmin``, ties by place."""
    near = np.sort(near, axis=1)
    return np.take_along_axis(near, np.argsort(np.take_along_axis(dmin, near, axis=1), axis=1, kind="stable"), axis=1)


def _wedge(dx: np.ndarray, dy: np.ndarray) -> np.ndarray:
    """``exprs.sector`` of eight wedges."""
    steep = np.abs(dy) > np.abs(dx)
    quarter = [(dx > 0) & (dy >= 0), (dx <= 0) & (dy > 0), (dx < 0) & (dy <= 0)]
    return np.select(quarter, [np.where(steep, 1, 0), np.where(steep, 2, 3), np.where(steep, 5, 4)], np.where(steep, 6, 7))


def _first_of_wedges(wedge: np.ndarray, ok: np.ndarray) -> np.ndarray:
    """Marks the first place of each wedge in every row, among the places that are ``ok``."""
    out = np.zeros(wedge.shape, bool)
    for w in range(8):
        has = (wedge == w) & ok
        at = np.flatnonzero(has.any(axis=1))
        out[at, has[at].argmax(axis=1)] = True
    return out


def _apart(near: list[np.ndarray], far: np.ndarray, rows: np.ndarray, most: int) -> list[np.ndarray]:
    """The lists of ``near``, each with the ``most`` nearest by ``far`` (infinite: not to be taken) of its row."""
    out = []
    for i, row in zip(rows, far):
        apart = np.flatnonzero(row < np.inf)
        if len(apart) > most:
            apart = apart[np.argpartition(row[apart], most - 1)[:most]]
        out.append(np.concatenate((near[i], apart)))
    return out


def _begins(lists: list[np.ndarray]) -> np.ndarray:
    return np.concatenate(([0], np.cumsum([len(v) for v in lists]))).astype(int)


def _in_hull(x: np.ndarray, y: np.ndarray, verts: np.ndarray) -> np.ndarray:
    """``pruning.in_hull`` of others and corners, both seen from the object's own centre."""
    far = verts[:, 0] * verts[:, 0] + verts[:, 1] * verts[:, 1]
    return (verts @ np.vstack((x, y)) * 2 + 1e-9 * far[:, None]).max(axis=0) >= x * x + y * y


def tile(rows: dict[str, np.ndarray], k: int, margin: float, total: int, domain: Domain, candidates: bool, mode: str = "all_k", measure: bool = False, shapers: bool = False, lists: bool = False) -> dict[str, list]:
    """Regions by the neighbours that ``mode`` chooses, and candidates if asked for, of the ``own`` objects among ``rows``, which hold all within ``margin`` of those.

    With ``measure`` area, reach and number of arcs of the exact cell that the candidates leave are found at once; with
    ``shapers`` the candidates are those that shape it. Either gives no candidates unless ``lists`` is set, so
    outlines do for the regions.
    """
    by_id = np.argsort(rows["oid"], kind="stable")
    oid, x, y, r, own = (rows[c][by_id] for c in ("oid", "cx", "cy", "r", "own"))
    objects, top = np.column_stack((x, y, r)), r.max(initial=0.0)
    # One of several at the same place with the same radius shapes what all of them do.
    alone = np.zeros(len(oid), bool)
    alone[np.unique(objects, axis=0, return_index=True)[1]] = True
    whole = len(oid) == total
    sees = np.inf if whole else margin
    got: dict[str, list] = {c: [] for c in ("place", "d", "verts", "cands", "lacks", "cell")}
    places = np.flatnonzero(own)
    step = max(1, PAIRS // len(oid))
    for at in (places[s : s + step] for s in range(0, len(places), step)):
        dx, dy = x[at][:, None] - x, y[at][:, None] - y
        square = dx * dx + dy * dy
        gap = np.sqrt(square)
        dmin = np.maximum(gap - r, 0)
        dmin[np.arange(len(at)), at] = np.inf
        square[np.arange(len(at)), at] = np.inf
        n = min(k, len(oid) - 1)
        near = _nearest(dmin, n) if n else np.zeros((len(at), 0), int)
        far = np.take_along_axis(dmin, near, axis=1).max(axis=1, initial=0.0)
        chosen = np.ones(near.shape, bool)
        if mode != "all_k":
            near = _ordered(dmin, near)
            apart = np.take_along_axis(gap, near, axis=1) > r[near] + r[at][:, None] if mode == "sector_disjoint" else chosen
            chosen = _first_of_wedges(_wedge(x[near] - x[at][:, None], y[near] - y[at][:, None]), apart)
        del dmin
        lacks = np.full(len(at), DONE if whole else NEIGHBOURS, np.int32)
        lacks[(far < margin - top) & (n == k)] = DONE
        settled = np.flatnonzero(lacks == DONE)
        verts, d, cands, cell = [np.zeros((0, 2))] * len(at), np.zeros(len(at)), [np.zeros(0, int)] * len(at), np.zeros((len(at), 3))
        by = [v[c] for v, c in zip(near[settled], chosen[settled])]
        exact = np.ones(len(settled), bool)
        if candidates:
            # Which regions reach too far is told by outlines; those take others, and the outline for the region.
            round_ = _outlined(objects, at[settled], by, domain)
            d[settled] = _reaches(round_, objects[at[settled]])
            # First the nearest ones apart, then all that the tile holds.
            wide = still = np.flatnonzero(2 * d[settled] - r[at[settled]] > sees)
            for most in (APART, len(oid)):
                if len(still):
                    who = settled[still]
                    free = np.where((gap[who] > r + r[at[who]][:, None]) & (square[who] < np.inf), gap[who], np.inf)
                    tightened = _outlined(objects, at[who], _apart(by, free, still, most), domain)
                    round_[still] = tightened
                    d[who] = _reaches(tightened, objects[at[who]])
                    still = still[2 * d[who] - r[at[who]] > sees]
            exact[wide] = False
            if (measure or shapers) and not lists:
                exact[:] = False
            for i, v in zip(settled[~exact], round_[~exact]):
                verts[i] = v
        if exact.any():
            who, by = settled[exact], [v for v, e in zip(by, exact) if e]
            me = objects[at[who]]
            arcs = kernels.envelopes(me, _begins(by), objects[np.concatenate(by)], domain)
            for i, v in zip(who, np.split(arcs.corners(me), arcs.first[1:])):
                verts[i] = v
            d[who] = arcs.reach(me)
        if candidates:
            reach = np.maximum(0.0, 2 * d - r[at])
            lacks[(lacks == DONE) & (reach > sees)] = HALO
            done = np.flatnonzero(lacks == DONE)
            for i in done:
                c = np.flatnonzero(square[i] <= reach[i] * reach[i])
                cands[i] = c[_in_hull(x[c] - x[at[i]], y[c] - y[at[i]], verts[i] - objects[at[i], :2])]
            if measure or shapers:
                _shaped(objects, alone, at, done, cands, cell, verts, domain, shapers, lists)
        for c, v in zip(got, (at, d, verts, cands, lacks, cell)):
            got[c].extend(v)
    return got | {"oid": oid, "cx": x, "cy": y, "r": r}


def _shaped(objects: np.ndarray, alone: np.ndarray, at: np.ndarray, done: np.ndarray, cands: list[np.ndarray], cell: np.ndarray, verts: list[np.ndarray], domain: Domain, shapers: bool, keep: bool) -> None:
    """Puts the measures of exact cells into ``cell`` and, with ``shapers``, only shapers into ``cands``; unless ``keep`` is set other lists and corners are emptied."""
    begin = _begins([cands[i] for i in done])
    for p in kernels.parts_of(begin):
        who = done[p]
        lists = [cands[i][alone[cands[i]]] for i in who]
        flat, me = np.concatenate([np.zeros(0, int), *lists]), objects[at[who]]
        arcs = kernels.envelopes(me, _begins(lists), objects[flat], domain)
        cell[who] = np.column_stack((arcs.areas(), arcs.reach(me), arcs.n))
        if not keep:
            for i in who:
                cands[i], verts[i] = np.zeros(0, int), np.zeros((0, 2))
        if shapers:
            ours = arcs.owner >= 0
            pairs = np.unique(np.column_stack((arcs.of[ours], flat[arcs.owner[ours]])), axis=0)
            for i, c in zip(who, np.split(pairs[:, 1], np.searchsorted(pairs[:, 0], np.arange(1, len(who))))):
                cands[i] = c


def _outlined(objects: np.ndarray, at: np.ndarray, by: list[np.ndarray], domain: Domain) -> np.ndarray:
    return kernels.outlines(objects[at], _begins(by), objects[np.concatenate([np.zeros(0, int), *by])], domain)


def _reaches(verts: np.ndarray, me: np.ndarray) -> np.ndarray:
    return np.hypot(verts[:, :, 0] - me[:, None, 0], verts[:, :, 1] - me[:, None, 1]).max(axis=1)


def _dealt(uobj: DataFrame, k: int, domain: Domain):
    """Objects by tile (``bx, by, own``), the margin round a tile and the number of all."""
    total, top = uobj.agg(F.count("*"), F.max("r")).first()
    top = top or 0.0
    width = max(near_width(uobj, "cx", "cy", TILE), domain.side / 1024)
    margin = 2.2 * (width * width * k / (TILE * pi)) ** 0.5 + 4 * top
    own = (bucket(F.col("cx"), width) == F.col("bx")) & (bucket(F.col("cy"), width) == F.col("by"))
    at = covered(uobj.select("oid", "cx", "cy", "r"), "cx", "cy", F.lit(margin), width).withColumn("own", own)
    return spread(at, total, "bx", "by").groupBy("bx", "by"), margin, total


def _columns(t: pa.Table) -> dict[str, np.ndarray]:
    return {c: t.column(c).to_numpy() for c in ("oid", "cx", "cy", "r", "own")}


def _flat(parts: list, empty: np.ndarray) -> np.ndarray:
    return np.concatenate(parts) if parts else empty


def regions(uobj: DataFrame, k: int, domain: Domain = DOMAIN, candidates: bool = False, mode: str = "all_k") -> DataFrame:
    """``SCHEMA``: each object's region by its ``k`` nearest others and, if asked for, its candidates by halo and hull.

    With ``candidates`` a region that reaches beyond the margin (many of the
    nearest overlap the object and shape nothing) is tightened by the nearest
    ones apart from it; corners are then those of an outline round the region.
    """
    if mode not in CHOSEN:
        raise ValueError(f"a tile chooses by one of {CHOSEN}")
    dealt, margin, total = _dealt(uobj, k, domain)

    def run(t: pa.Table) -> pa.Table:
        got = tile(_columns(t), k, margin, total, domain, candidates, mode)
        at = np.array(got["place"], int)
        v, c = _flat(got["verts"], np.zeros((0, 2))), _flat(got["cands"], np.zeros(0, int))
        return pa.table({
            "oid": got["oid"][at], "cx": got["cx"][at], "cy": got["cy"][at], "r": got["r"][at], "d": np.array(got["d"], float),
            "verts": _lists([len(p) for p in got["verts"]], {"x": v[:, 0].copy(), "y": v[:, 1].copy()}),
            "cands": _lists([len(p) for p in got["cands"]], {n: got[n][c] for n in ("oid", "cx", "cy", "r")}),
            "lacks": np.array(got["lacks"], np.int32),
        })

    return dealt.applyInArrow(run, SCHEMA)


def measures(uobj: DataFrame, k: int, domain: Domain = DOMAIN) -> DataFrame:
    """``MEASURES``: area, reach and number of arcs of each object's exact cell, its candidates found and used inside the tile; corners only of open objects."""
    dealt, margin, total = _dealt(uobj, k, domain)

    def run(t: pa.Table) -> pa.Table:
        got = tile(_columns(t), k, margin, total, domain, True, measure=True)
        at, cell = np.array(got["place"], int), np.array(got["cell"], float).reshape(-1, 3)
        v = _flat(got["verts"], np.zeros((0, 2)))
        return pa.table({
            "oid": got["oid"][at], "cx": got["cx"][at], "cy": got["cy"][at], "r": got["r"][at], "d": np.array(got["d"], float),
            "verts": _lists([len(p) for p in got["verts"]], {"x": v[:, 0].copy(), "y": v[:, 1].copy()}),
            "area": cell[:, 0].copy(), "reach": cell[:, 1].copy(), "arcs_n": cell[:, 2].astype(np.int32), "lacks": np.array(got["lacks"], np.int32),
        })

    return dealt.applyInArrow(run, MEASURES)


def nodes(uobj: DataFrame, k: int, levels: int, domain: Domain = DOMAIN, shapers: bool = False, measure: bool = False) -> DataFrame:
    """``NODES``: quad-tree nodes of ``levels`` levels below the root that each object's candidates leave it, found inside the tile; of an open object one row without a node.

    With ``shapers`` those of the candidates that shape the exact cell decide. With ``measure`` the root comes too,
    once an object, with the ``area`` of that cell.
    """
    dealt, margin, total = _dealt(uobj, k, domain)

    def run(t: pa.Table) -> pa.Table:
        got = tile(_columns(t), k, margin, total, domain, True, measure=measure, shapers=shapers, lists=measure)
        place, lacks = np.array(got["place"], int), np.array(got["lacks"], np.int32)
        objects = np.column_stack([got[c] for c in ("cx", "cy", "r")])
        many = np.array([len(c) for c in got["cands"]], int)
        cands = objects[_flat(got["cands"], np.zeros(0, int))]
        done, open_ = np.flatnonzero(lacks == DONE), np.flatnonzero(lacks != DONE)
        who, node, level = kernels.nodes_met(objects[place], np.concatenate(([0], np.cumsum(many))), cands, done, np.ones(len(done), np.int64), 0, levels, domain)
        area = np.zeros(len(who))
        if measure:
            who, node, level = np.concatenate((done, who)), np.concatenate((np.ones(len(done), np.int64), node)), np.concatenate((np.zeros(len(done), np.int32), level))
            area = np.concatenate((np.array(got["cell"], float).reshape(-1, 3)[done, 0], area))
        rows = np.concatenate((who, open_))
        at, size = place[rows], np.zeros(len(rows), int)
        size[len(who) :] = [len(got["verts"][i]) for i in open_]
        v = _flat([got["verts"][i] for i in open_], np.zeros((0, 2)))
        return pa.table({
            "oid": got["oid"][at], "cx": got["cx"][at], "cy": got["cy"][at], "r": got["r"][at],
            "d": np.concatenate((np.zeros(len(who)), np.array(got["d"], float)[open_])), "verts": _lists(size, {"x": v[:, 0].copy(), "y": v[:, 1].copy()}),
            "node": pa.array(np.concatenate((node, np.zeros(len(open_), np.int64))), mask=np.arange(len(rows)) >= len(who)),
            "level": np.concatenate((level, np.zeros(len(open_), np.int32))), "area": np.concatenate((area, np.zeros(len(open_)))), "lacks": lacks[rows],
        })

    return dealt.applyInArrow(run, NODES)


def likely_shapers(regions: DataFrame, uobj: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    """``oid, cands``: of the candidates that halo and hull leave each region (``oid, cx, cy, r, d, verts``) those that shape its cell among the objects of one tile.

    What shapes a cell does so among fewer objects too, so all its shapers are there; other candidates are never
    written or joined. For regions too wide for the margins of tiles. Regions without candidates are left out.
    """
    width = max(near_width(uobj, "cx", "cy", WIDE), domain.side / 1024)
    reach = F.greatest(F.lit(0e0), 2e0 * F.col("d") - F.col("r"))
    box = uobj.agg(F.count("*"), *(f(bucket(F.col(c), width)) for c in ("cx", "cy") for f in (F.min, F.max))).first()
    a = covered(regions.select("oid", "cx", "cy", "r", "d", "verts").withColumn("reach_", reach), "cx", "cy", F.col("reach_"), width).drop("reach_")
    a = a.where(F.col("bx").between(box[1], box[2]) & F.col("by").between(box[3], box[4]))
    b = uobj.select("oid", "cx", "cy", "r", bucket(F.col("cx"), width).alias("bx"), bucket(F.col("cy"), width).alias("by"))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, x, y, r = (right.column(c).to_numpy() for c in ("oid", "cx", "cy", "r"))
        objects, parts = np.column_stack((x, y, r)), [(np.zeros(0, np.int64), np.zeros(0, int))]
        oid, d = left.column("oid").to_numpy(), left.column("d").to_numpy()
        me, verts = np.column_stack([left.column(c).to_numpy() for c in ("cx", "cy", "r")]), left.column("verts").to_pylist()
        for at in range(0, len(oid), 64):
            lists, some = [], slice(at, at + 64)
            for i in range(at, min(at + 64, len(oid))):
                dx, dy, far = x - me[i, 0], y - me[i, 1], max(0.0, 2 * d[i] - me[i, 2])
                c = np.flatnonzero((dx * dx + dy * dy <= far * far) & (ids != oid[i]))
                lists.append(c[_in_hull(dx[c], dy[c], np.array([[v["x"], v["y"]] for v in verts[i]]) - me[i, :2])])
            flat = np.concatenate(lists)
            arcs = kernels.envelopes(me[some], _begins(lists), objects[flat], domain)
            ours = arcs.owner >= 0
            pairs = np.unique(np.column_stack((arcs.of[ours], flat[arcs.owner[ours]])), axis=0)
            parts.append((oid[some][pairs[:, 0]], pairs[:, 1]))
        who, c = map(np.concatenate, zip(*parts))
        return pa.table({"oid": who, "cand": ids[c], "cx": x[c], "cy": y[c], "r": r[c]})

    sides = [spread(t, box[0], "bx", "by").groupBy("bx", "by") for t in (a, b)]
    found = sides[0].cogroup(sides[1]).applyInArrow(run, "oid long, cand long, cx double, cy double, r double")
    return found.groupBy("oid").agg(F.sort_array(F.collect_list(F.struct(F.col("cand").alias("oid"), "cx", "cy", "r"))).alias("cands"))


def neighbours(uobj: DataFrame, k: int, domain: Domain = DOMAIN) -> DataFrame:
    """``NEAR``: the ``k`` nearest others of each object; one row with a null ``cand`` for an object that its tile cannot settle."""
    dealt, margin, total = _dealt(uobj, k, domain)

    def run(t: pa.Table) -> pa.Table:
        rows = _columns(t)
        by_id = np.argsort(rows["oid"], kind="stable")
        oid, x, y, r, own = (rows[c][by_id] for c in ("oid", "cx", "cy", "r", "own"))
        top, whole, places = r.max(initial=0.0), len(oid) == total, np.flatnonzero(own)
        n, step = min(k, len(oid) - 1), max(1, 1_000_000 // len(oid))
        parts: dict[str, list] = {c: [] for c in ("me", "cand", "dmin", "rank")}
        for at in (places[s : s + step] for s in range(0, len(places), step)):
            dx, dy = x[at][:, None] - x, y[at][:, None] - y
            dmin = np.maximum(np.sqrt(dx * dx + dy * dy) - r, 0)
            dmin[np.arange(len(at)), at] = np.inf
            near = _ordered(dmin, _nearest(dmin, n)) if n else np.zeros((len(at), 0), int)
            far = np.take_along_axis(dmin, near, axis=1)
            settled = np.full(len(at), whole) | ((far[:, -1] < margin - top) if n == k and n else False)
            for c, v in (("me", np.repeat(at[settled], n)), ("cand", near[settled].ravel()), ("dmin", far[settled].ravel()), ("rank", np.tile(np.arange(1, n + 1), int(settled.sum())))):
                parts[c].append(v)
            for c, v in (("me", at[~settled]), ("cand", np.full(int((~settled).sum()), -1)), ("dmin", np.zeros(int((~settled).sum()))), ("rank", np.zeros(int((~settled).sum()), int))):
                parts[c].append(v)
        me, cand, rank = (_flat(parts[c], np.zeros(0, int)) for c in ("me", "cand", "rank"))
        return pa.table({
            "oid": oid[me], "ox": x[me], "oy": y[me], "orad": r[me], "cand": pa.array(oid[cand], mask=cand < 0), "cx": x[cand], "cy": y[cand], "r": r[cand],
            "dmin": _flat(parts["dmin"], np.zeros(0)), "rank": rank.astype(np.int32),
        })

    return dealt.applyInArrow(run, NEAR)
