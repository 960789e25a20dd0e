"""Exact cells: all points where an object can be the nearest."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions import kernels
from nnscope.operators import knn, pruning, tilewise
from nnscope.operators.pruning import NEIGHBOUR, _rows
from nnscope.sources.schema import DOMAIN, Domain
from nnscope.sources.store import materialise

ARCS = "array<struct<phi_lo:double,phi_hi:double,owner:long,a:double,b:double,k:double>>"
#: Objects that the quadratic builds take.
MOST_OBJECTS = 2000


def with_all_others(uobj: DataFrame, most: int = MOST_OBJECTS) -> DataFrame:
    """Every object with all others as its candidates; refuses more than ``most`` objects, as this is quadratic."""
    n = uobj.count()
    if n > most:
        raise ValueError(f"{n} objects; the full build takes {most}")
    everything = F.broadcast(uobj.agg(F.sort_array(F.collect_list(F.struct("oid", "cx", "cy", "r"))).alias("all")))
    return uobj.join(everything, how="cross").select("oid", "cx", "cy", "r", F.filter("all", lambda o: o["oid"] != F.col("oid")).cast(NEIGHBOUR).alias("cands"))


def _cells(rows: DataFrame, kernel, domain: Domain) -> DataFrame:
    def run(batches):
        for b in batches:
            out = []
            for oid, x, y, r, cands in zip(b["oid"], b["cx"], b["cy"], b["r"], b["cands"]):
                ids = [c["oid"] for c in cands]
                arcs = kernel((x, y, r), _rows(cands), domain)
                out.append([{"phi_lo": p, "phi_hi": q, "owner": int(ids[o]) if o >= 0 else o, "a": a, "b": bb, "k": k} for p, q, o, a, bb, k in arcs])
            yield pd.DataFrame({"oid": b["oid"], "cx": b["cx"], "cy": b["cy"], "r": b["r"], "arcs": out})

    return rows.select("oid", "cx", "cy", "r", "cands").mapInPandas(run, f"oid long, cx double, cy double, r double, arcs {ARCS}")


def _begin(lists: pa.Array) -> np.ndarray:
    return np.concatenate(([0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False)))).astype(int)


def _fields(flat: pa.Array, *names: str) -> list[np.ndarray]:
    return [flat.field(flat.type.get_field_index(n)).to_numpy(zero_copy_only=False) for n in names]


def envelope(rows: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    """Cells of ``oid, cx, cy, r, cands`` as upper envelopes; owners -1 to -4 are the domain's sides.

    Lists stay flat arrays: as Python rows those of one batch filled an executor.
    """

    def run(batches):
        for b in batches:
            flat, begin = b.column("cands").flatten(), _begin(b.column("cands"))
            me = np.column_stack([b.column(c).to_numpy() for c in ("cx", "cy", "r")])
            for p in kernels.parts_of(begin, 10 * kernels.EDGES_AT_ONCE):
                own = flat.slice(begin[p.start], begin[p.stop] - begin[p.start])
                ids, x, y, r = _fields(own, "oid", "cx", "cy", "r")
                arcs = kernels.envelopes(me[p], begin[p.start : p.stop + 1] - begin[p.start], np.column_stack((x, y, r)).reshape(-1, 3), domain)
                owner = arcs.owner.copy()
                owner[arcs.owner >= 0] = ids[arcs.owner[arcs.owner >= 0]]
                parts = {"phi_lo": arcs.lo, "phi_hi": arcs.hi, "owner": owner} | {c: arcs.t[:, i].copy() for i, c in enumerate("abk")}
                ends = np.append(arcs.first, len(arcs.of)).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays([pa.array(v) for v in parts.values()], names=list(parts)))
                mine = b.slice(p.start, p.stop - p.start)
                yield pa.RecordBatch.from_arrays([mine.column(c) for c in ("oid", "cx", "cy", "r")] + [lists], names=["oid", "cx", "cy", "r", "arcs"])

    return rows.select("oid", "cx", "cy", "r", "cands").mapInArrow(run, f"oid long, cx double, cy double, r double, arcs {ARCS}")


def full_clip(uobj: DataFrame, domain: Domain = DOMAIN, solver: str = "focal", most: int = MOST_OBJECTS) -> DataFrame:
    """Cells by subtracting the zone of every other object in turn; any order gives the same."""
    def clip(i, others, d):
        return kernels.clipped_cell(i, others, d, solver)

    return _cells(with_all_others(uobj, most), clip, domain)


def shapers(cells: DataFrame) -> DataFrame:
    """``oid, shaper``: objects that own a piece of a cell's border."""
    return cells.select("oid", F.explode(F.array_distinct(F.transform("arcs", lambda a: a["owner"]))).alias("shaper")).where("shaper >= 0")


def measure(cells: DataFrame) -> DataFrame:
    """``oid, area, reach, arcs_n`` of every cell."""
    def run(batches):
        for b in batches:
            flat, begin = b.column("arcs").flatten(), _begin(b.column("arcs"))
            lo, hi, owner, *t = _fields(flat, "phi_lo", "phi_hi", "owner", "a", "b", "k")
            me = np.column_stack([b.column(c).to_numpy() for c in ("cx", "cy")])
            arcs = kernels.Arcs(np.repeat(np.arange(b.num_rows), np.diff(begin)), lo, hi, owner, np.column_stack(t).reshape(-1, 3))
            yield pa.RecordBatch.from_pydict({"oid": b.column("oid"), "area": arcs.areas(), "reach": arcs.reach(me), "arcs_n": arcs.n.astype(np.int32)})

    return cells.select("oid", "cx", "cy", "arcs").mapInArrow(run, "oid long, area double, reach double, arcs_n int")


def measured(uobj: DataFrame, domain: Domain = DOMAIN, k: int = 300) -> DataFrame:
    """``measure(envelope(candidate_shapers(...)))`` of all objects, with neither candidates nor arcs written: a tile finds and uses them."""
    out = materialise(tilewise.measures(uobj, k, domain))
    done = out.where(F.col("lacks") == tilewise.DONE).select("oid", "area", "reach", "arcs_n")
    if out.where(F.col("lacks") != tilewise.DONE).isEmpty():
        return done
    return done.unionByName(measure(envelope(pruning.open_shapers(uobj, out, domain, k), domain)))


def meeting(rows: DataFrame) -> DataFrame:
    """Rows (``cx, cy, arcs, x0, y0, side`` and others) whose exact cell meets the square."""
    names = [c for c in rows.columns if c != "arcs"]
    kinds = ", ".join(f"{c} {rows.schema[c].dataType.simpleString()}" for c in names)

    def run(batches):
        for b in batches:
            keep = [
                kernels.cell_meets_square((x, y), [(a["phi_lo"], a["phi_hi"], a["owner"], a["a"], a["b"], a["k"]) for a in arcs], x0, y0, side)
                for x, y, arcs, x0, y0, side in zip(b["cx"], b["cy"], b["arcs"], b["x0"], b["y0"], b["side"])
            ]
            yield b.loc[keep, names]

    return rows.mapInPandas(run, kinds)


def radial_samples(pairs: DataFrame, directions: list[tuple[float, float]], domain: Domain = DOMAIN) -> DataFrame:
    """Border of cells in fixed directions without Python: ``oid, dir, inv`` (1 / distance) and ``owner``.

    ``pairs`` has ``oid, cx, cy, r, cand, ccx, ccy, cr``. Directions are given by
    cosine and sine; a grouped maximum over candidates, sides included.
    """
    dirs = F.array(*(F.struct(F.lit(k).alias("dir"), F.lit(c).alias("c"), F.lit(s).alias("s")) for k, (c, s) in enumerate(directions)))
    dx, dy, s = F.col("ccx") - F.col("cx"), F.col("ccy") - F.col("cy"), F.col("r") + F.col("cr")
    q = dx * dx + dy * dy - s * s
    edges = pairs.where(F.sqrt(dx * dx + dy * dy) > s).select("oid", F.col("cand").alias("owner"), (2e0 * dx / q).alias("a"), (2e0 * dy / q).alias("b"), (2e0 * s / q).alias("k"))
    x1, y1 = domain.x0 + domain.side, domain.y0 + domain.side
    side = lambda o, a, b: F.struct(F.lit(o).cast("long").alias("owner"), a.alias("a"), b.alias("b"), F.lit(0e0).alias("k"))
    zero = F.lit(0e0)
    border = pairs.select("oid", "cx", "cy").distinct().select("oid", F.explode(F.array(
        side(-1, 1e0 / (F.lit(x1) - F.col("cx")), zero), side(-2, -1e0 / (F.col("cx") - F.lit(domain.x0)), zero),
        side(-3, zero, 1e0 / (F.lit(y1) - F.col("cy"))), side(-4, zero, -1e0 / (F.col("cy") - F.lit(domain.y0))),
    )).alias("e")).select("oid", "e.*")
    rows = edges.unionByName(border).withColumn("d", F.explode(dirs)).withColumn("h", F.col("a") * F.col("d.c") + F.col("b") * F.col("d.s") - F.col("k"))
    return rows.groupBy("oid", F.col("d.dir").alias("dir")).agg(F.max("h").alias("inv"), F.max_by("owner", F.struct("h", "owner")).alias("owner"))


def members(uobj: DataFrame, qpts: DataFrame) -> DataFrame:
    """``qid, oid`` with the point in the object's cell: no other object rules it out.

    An object rules another out if its ``dist_max`` is below the other's
    ``dist_min``, and never itself; so the least ``dist_max`` of all decides, and
    only objects of the buckets round a point are met.
    """
    return knn.possible(qpts, uobj).select("qid", "oid")


def coverage(found: DataFrame, qpts: DataFrame) -> DataFrame:
    """Points in no cell; there are none."""
    return qpts.join(found, "qid", "left_anti")


def best_owner(samples: DataFrame) -> DataFrame:
    """``oid, shaper`` seen in at least one sampled direction."""
    w = Window.partitionBy("oid", "owner")
    return samples.where("owner >= 0").withColumn("seen", F.count("*").over(w)).select("oid", F.col("owner").alias("shaper"), "seen").distinct()
