"""Near-duplicate vectors by collision counting over sorted projections.

Every vector is projected on ``PROJECTIONS`` random directions. In each
projection the vectors are sorted, and two collide if one lies in the window of
half-width ``HALF`` round the other (the query). A pair's collisions are counted
over all projections; pairs that reach a count calibrated for recall at the
threshold are verified by their cosine in double precision.

One-dimensional windows that keep the links keep a quarter of all pairs of
vectors in many dimensions, so counting is confined to cells: a table of cells
takes some further projections, cut into intervals of ``WIDTH`` at random
offsets, and vectors that share all of them share a cell. Their number grows with the logarithm
of the number of vectors, so that unrelated vectors keep about ``CELL``
neighbours, and the number of tables is what a link at the threshold needs to
share a cell with a chance of ``1 - LOSS``. Work and copies so grow with the
number of vectors to the power of 1.2, not 2.

A pair counts in the first table whose cell it shares, which a task can tell
from the earlier cells that come with a vector; so no pair is ever a row. A task returns one row per
vector: how many it links to and the root of what it is joined with. Cells of
more than ``BLOCK`` vectors are dealt into blocks that meet two by two.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import ceil, comb, erf, exp, log, pi, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import connected_components, discard, materialise, table

PROJECTIONS = 32
#: Half-width of a window, and the share of true links that the count and the cells may each lose.
HALF = 0.45
COUNT_LOSS, LOSS = 1e-5, 1e-4
#: Length of a cell's intervals, and unrelated neighbours of a vector in its cell.
WIDTH, CELL = 2.0, 1024
#: Vectors of a block of a cell.
BLOCK = 4096
SEED = 20


def hit_rate(cosine: float, half: float = HALF) -> float:
    """Chance that a pair of unit vectors at this cosine collides in one projection."""
    return erf(half / (sqrt(2 * (1 - cosine)) * sqrt(2)))


def least_count(cosine: float, n: int = PROJECTIONS, loss: float = COUNT_LOSS) -> int:
    """Largest count that a pair at ``cosine`` misses with a chance of ``loss`` at most."""
    p, below = hit_rate(cosine), 0.0
    for c in range(n + 1):
        below += comb(n, c) * p**c * (1 - p) ** (n - c)
        if below > loss:
            return c
    return n


def share_rate(cosine: float, width: float = WIDTH) -> float:
    """Chance that a pair of unit vectors at this cosine shares an interval of one projection."""
    u = width / sqrt(2 * (1 - cosine))
    return erf(u / sqrt(2)) - sqrt(2 / pi) / u * (1 - exp(-u * u / 2))


def table_shape(n: int, cosine: float) -> tuple[int, int]:
    """Projections of a cell and number of tables for ``n`` vectors."""
    depth = max(0, ceil(log(max(1, n) / CELL) / -log(share_rate(0.0)))) if n > CELL else 0
    return depth, 1 if not depth else ceil(log(LOSS) / log(1 - share_rate(cosine) ** depth))


@dataclass
class Cells:
    """Directions and offsets of all tables for vectors of one length."""

    depth: int
    tables: int
    axes: np.ndarray
    offsets: np.ndarray

    @classmethod
    def of(cls, dims: int, depth: int, tables: int, seed: int = SEED) -> Cells:
        r = np.random.default_rng([seed, dims])
        return cls(depth, tables, r.normal(size=(dims, depth * tables)), r.uniform(0, WIDTH, depth * tables))

    def keys(self, units: np.ndarray) -> np.ndarray:
        """The cell of each vector in each table, as 32-bit hashes; equal hashes are one cell."""
        at = np.floor((units @ self.axes + self.offsets) / WIDTH).astype(np.int64).reshape(-1, self.tables, self.depth)
        h = np.zeros(at.shape[:2], np.uint64)
        for k in range(self.depth):
            h = (h ^ at[:, :, k].view(np.uint64)) * np.uint64(0xD1342543DE82EF95) + np.uint64(k + 1)
            h ^= h >> np.uint64(29)
        return (h >> np.uint64(32)).astype(np.uint32).view(np.int32)


def counted_axes(dims: int, seed: int = SEED) -> np.ndarray:
    return np.random.default_rng([seed, dims, 1]).normal(size=(dims, PROJECTIONS))


def unit_vectors(packed: list[bytes], dims: int) -> np.ndarray:
    """Unit vectors in double precision of packed floats or doubles."""
    raw = b"".join(packed)
    x = np.frombuffer(raw, np.float64 if len(raw) == 8 * dims * len(packed) else np.float32).reshape(-1, dims).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def windows(values: np.ndarray, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rank of each value in sorted order, and for each query the first rank and the length of its window."""
    order = np.argsort(values, kind="stable")
    rank = np.empty(len(values), np.int32)
    rank[order] = np.arange(len(values), dtype=np.int32)
    held = values[order]
    low = np.searchsorted(held, queries - HALF, side="left")
    return rank, low.astype(np.int32), (np.searchsorted(held, queries + HALF, side="right") - low).astype(np.int32)


def collisions(queries: np.ndarray, others: np.ndarray, rows: int = 256) -> Iterator[tuple[int, np.ndarray]]:
    """Collisions of every query (rows of projections) with every other row, some queries at a time."""
    kind = np.int16 if len(others) < 1 << 15 else np.int32
    found = [tuple(x.astype(kind) for x in windows(others[:, k], queries[:, k])) for k in range(others.shape[1])]
    view = np.uint16 if kind is np.int16 else np.uint32
    for i in range(0, len(queries), rows):
        hits = np.zeros((min(rows, len(queries) - i), len(others)), np.int8)
        for rank, low, size in found:  # the rank lies in the window: one comparison, as what is below wraps round
            hits += (rank[None, :] - low[i : i + rows, None]).view(view) < size[i : i + rows, None].view(view)
        yield i, hits


def link_cell(unit: np.ndarray, proj: np.ndarray, copies: np.ndarray, side: np.ndarray | None, earlier: np.ndarray, cosine: float, count: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (in vectors) and root of every row, by pairs that share no ``earlier`` cell.

    With ``side`` only rows of different sides meet.
    """
    n = len(unit)
    links, root = np.zeros(n, np.int64), np.arange(n)
    a = np.arange(n) if side is None else np.flatnonzero(side == 0)
    b = a if side is None else np.flatnonzero(side == 1)
    if not len(a) or not len(b):
        return links, root
    for i, hits in collisions(proj[a], proj[b]):
        x, y = np.nonzero(hits >= count)
        x, y = a[x + i], b[y]
        if side is None:
            x, y = x[x < y], y[x < y]
        for j in range(0, len(x), 1 << 15):
            u, w = x[j : j + (1 << 15)], y[j : j + (1 << 15)]
            ok = (np.einsum("ij,ij->i", unit[u], unit[w]) >= cosine) & ~(earlier[u] == earlier[w]).any(axis=1)
            u, w = u[ok], w[ok]
            np.add.at(links, u, copies[w])
            np.add.at(links, w, copies[u])
            while len(u):  # hook the higher root to the lower until none differs
                ru, rw = root[u], root[w]
                differ = ru != rw
                u, w, ru, rw = u[differ], w[differ], ru[differ], rw[differ]
                np.minimum.at(root, np.maximum(ru, rw), np.minimum(ru, rw))
                while (root != root[root]).any():
                    root = root[root]
    return links, root


def _classes(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """Valid vectors: ``id``, ``dims`` and ``packed`` (floats as floats, all else as doubles)."""
    value = F.col(vec_col)
    kind = "float" if vectors.schema[vec_col].dataType.elementType.simpleString() == "float" else "double"
    bad = F.exists(value, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) | ~F.exists(value, lambda x: x != 0)
    rows = vectors.where(F.col(id_col).isNotNull() & value.isNotNull() & ~F.coalesce(bad, F.lit(True)))
    rows = rows.select(F.col(id_col).cast("long").alias("id"), F.transform(value, lambda x: x.cast(kind) + F.lit(0.0).cast(kind)).alias("v"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(1)
            flat, at = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
            packed = [flat[i:j].tobytes() for i, j in zip(at[:-1], at[1:])]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(at).astype(np.int32)), pa.array(packed, pa.binary())], ["id", "dims", "packed"])

    return rows.mapInArrow(run, "id long, dims int, packed binary")


def _dealt(classes: DataFrame, depth: int, tables: int) -> DataFrame:
    """A row of each class for each of its cells: ``dims, number, cell, id, copies, packed`` and the cells in ``earlier`` tables."""
    if not depth:
        return classes.select("dims", F.lit(0).alias("number"), F.lit(0).alias("cell"), "id", "copies", "packed", F.array().cast("array<int>").alias("earlier"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[int, Cells] = {}
        for batch in batches:
            for i in range(0, batch.num_rows, 1024):
                part = batch.slice(i, 1024)
                dims = part.column(1).to_numpy()
                found = np.zeros((part.num_rows, tables), np.int32)
                for d in np.unique(dims):
                    own = np.flatnonzero(dims == d)
                    cells = made.setdefault(int(d), Cells.of(int(d), depth, tables))
                    found[own] = cells.keys(unit_vectors(part.column(2).take(pa.array(own)).to_pylist(), int(d)))
                lists = pa.ListArray.from_arrays(np.arange(0, found.size + 1, tables, dtype=np.int32), pa.array(found.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), part.column(3), lists], ["id", "dims", "packed", "copies", "cells"])

    rows = classes.select("id", "dims", "packed", "copies").mapInArrow(run, "id long, dims int, packed binary, copies long, cells array<int>")
    rows = rows.select("*", F.posexplode("cells").alias("number", "cell"))
    return rows.select("dims", "number", "cell", "id", "copies", "packed", F.slice("cells", F.lit(1), F.col("number")).alias("earlier"))


def near_vectors(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", cosine: float = 0.95) -> DataFrame:
    """``id``, ``n_links``, ``component_id``, ``kept`` of every row of ``vectors``.

    Vectors that are null, empty, zero or hold a null or non-finite component
    link with nothing, as do vectors of different length with each other and
    rows with a null id (``component_id`` null, kept). Equal vectors are linked
    and compared with others once. Rows that share an id count as vectors of
    their own in ``n_links`` and fall into one component. Other columns are not
    read; an empty table gives an empty result.
    """
    valid = materialise(_classes(vectors, id_col, vec_col))
    classes = materialise(valid.groupBy("dims", "packed").agg(F.min("id").alias("id"), F.count("*").alias("copies")))
    depth, tables = table_shape(classes.count(), cosine)
    dealt = _dealt(classes, depth, tables)
    sizes = dealt.groupBy("dims", "number", "cell").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks")).where("blocks > 1")
    sizes = materialise(sizes)
    # Few cells are large; only their rows are copied, once per block of their cell.
    dealt = dealt.join(sizes, ["dims", "number", "cell"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("id", "packed"), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("dims", "number", "cell", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "id", "copies", "packed", "earlier")
    count = least_count(cosine)

    def link(group: pa.Table) -> pa.Table:
        i, j, d, number = (group.column(c)[0].as_py() for c in ("i", "j", "dims", "number"))
        out = ["id", "links", "root"]
        if group.num_rows < 2:
            return pa.table([pa.array([], pa.int64())] * 3, names=out)
        side = None if i == j else (group["block"].to_numpy() != i).astype(int)
        unit = unit_vectors(group["packed"].to_pylist(), d)
        earlier = group["earlier"].combine_chunks().flatten().to_numpy().reshape(len(unit), number)
        links, root = link_cell(unit, unit @ counted_axes(d), group["copies"].to_numpy(), side, earlier, cosine, count)
        ids, some = group["id"].to_numpy(), links > 0
        return pa.table([ids[some], links[some], ids[root[some]]], names=out)

    found = materialise(dealt.groupBy("dims", "number", "cell", "i", "j").applyInArrow(link, "id long, links long, root long"))
    same = valid.select("id", "dims", "packed").join(classes.select("dims", "packed", F.col("id").alias("rep"), "copies"), ["dims", "packed"]).select("id", "dims", "packed", "rep", "copies")
    same = materialise(same.select("id", "rep", "copies"))
    parts = connected_components(
        found.select(F.col("root").alias("a"), F.col("id").alias("b")).unionByName(same.select(F.col("rep").alias("a"), F.col("id").alias("b")))
    )
    for done in (valid, classes, sizes):
        discard(done)
    far = found.groupBy("id").agg(F.sum("links").alias("links"))
    per_row = (
        same.join(far.withColumnRenamed("id", "rep"), "rep", "left")
        .select("id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
        .groupBy("id").agg(F.max("n_links").alias("n_links"))
    )
    ids = vectors.select(F.col(id_col).cast("long").alias("id"))
    out = ids.join(per_row, "id", "left").join(parts.withColumnRenamed("node", "id"), "id", "left")
    return out.select(
        "id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "id").alias("component_id"),
        F.coalesce(F.coalesce("component", "id") == F.col("id"), F.lit(True)).alias("kept"),
    )


def op6_embedding_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings")).withColumnRenamed("id", "vec_id")


#: Every pair of vectors compared; reachability by recursion.
OP6_SQL = """
WITH RECURSIVE v AS MATERIALIZED (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c))) = 0
    AND len(list_filter(embedding, lambda c: c <> 0)) > 0),
e AS MATERIALIZED (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id < b.vec_id AND len(a.x) = len(b.x)
  WHERE list_cosine_similarity(a.x, b.x) >= 0.95),
g AS MATERIALIZED (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r AS (SELECT a, b FROM g UNION SELECT r.a, g.b FROM r JOIN g ON r.b = g.a),
c AS (SELECT a AS vec_id, min(least(a, b)) AS least_id FROM r GROUP BY a),
n AS (SELECT a AS vec_id, count(*) AS n_links FROM g GROUP BY a)
SELECT d.vec_id, coalesce(n_links, 0) AS n_links, coalesce(least_id, d.vec_id) AS component_id,
       coalesce(coalesce(least_id, d.vec_id) = d.vec_id, TRUE) AS kept
FROM embeddings d LEFT JOIN n ON d.vec_id = n.vec_id LEFT JOIN c ON d.vec_id = c.vec_id
"""
