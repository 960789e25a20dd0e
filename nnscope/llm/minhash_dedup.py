"""Near-duplicate documents: SuperMinHash, banding, verification, union-find.

Signatures. Every shingle puts the values ``rank + fraction`` into the slots of
a signature in the order of its own permutation of them, and a slot keeps its
least value. All shingles take rank 0 first, then rank 1, and so on; once every
slot holds a value below the next rank, no later one can enter, so a text with
many shingles stops after two or three ranks. The permutations are affine maps
of a prime number of slots: any rank is computed directly, for few shingles all
at once.

Grouping. Equal sets are one class. Classes that share a band meet in a
family (components of the shared-band graph, through the smallest id of each
bucket, so a bucket costs as many edges as it has members). Each family's full
shingle sets are compared exactly, within tasks of bounded size. A task joins
what it links by union-find, and so compares no pair whose ends are joined
already and gives one edge per document, not per pair.

A family with more shingles than ``BLOCK_SHINGLES`` is dealt into blocks. They
are joined within, then the roots of all blocks among each other; what is in
the family's largest part by then is compared with the rest only, and the rest
with itself. So a family of copies of one text costs its own size, whatever
that is; only a family whose parts stay apart costs the square of their blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import connected_components, discard, materialise, table
from nnscope.llm.shingles import WordHasher, mixed, shingle_set

#: Slots of a signature (a prime), bands and slots of a band. A pair at 0.85 shares no band once in two million.
SLOTS, BANDS, ROWS = 127, 25, 5
#: Shingles of a block of a family (8 bytes each, two blocks a task).
BLOCK_SHINGLES = 1 << 20
#: Standard errors by which a signature's estimate may fall short of a true link.
SLACK = 4.7

_U = np.uint64
_STEP = _U(0x9E3779B97F4A7C15)
_FEW = 48


def _ranks(x: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Slots and values of the elements at the given ranks (outer product)."""
    a = (x % _U(SLOTS - 1)) + _U(1)
    b = (x >> _U(20)) % _U(SLOTS)
    slot = (b[:, None] + a[:, None] * ranks[None, :]) % _U(SLOTS)
    value = (ranks << _U(56))[None, :] | (mixed(x[:, None] + (ranks + _U(1))[None, :] * _STEP) >> _U(8))
    return slot.astype(np.intp), value


_ALL_RANKS = np.arange(SLOTS, dtype=np.uint64)


def signature(shingles: np.ndarray) -> np.ndarray:
    """SuperMinHash signature of a set of 64-bit shingles; all ones for an empty set."""
    out = np.full(SLOTS, ~_U(0))
    if len(shingles) <= _FEW:
        if len(shingles):
            slot, value = _ranks(shingles, _ALL_RANKS)
            np.minimum.at(out, slot.ravel(), value.ravel())
        return out
    for i in range(0, len(shingles), 1 << 15):
        part = shingles[i : i + (1 << 15)]
        for j in range(SLOTS):
            if j and int(out.max()) >> 56 < j:
                break
            slot, value = _ranks(part, _ALL_RANKS[j : j + 1])
            np.minimum.at(out, slot[:, 0], value[:, 0])
    return out


def band_keys(signatures: np.ndarray) -> np.ndarray:
    """A 64-bit key of each band of each signature, the band's number included."""
    v = mixed(signatures[:, : BANDS * ROWS].reshape(-1, BANDS, ROWS))
    odd = mixed(np.arange(1, ROWS + 1, dtype=np.uint64) * _STEP) | _U(1)
    key = (v * odd).sum(axis=2, dtype=np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64) * _STEP
    return mixed(key).view(np.int64)


def _parts(batches: Iterator[pa.RecordBatch], size: int = 256) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(0, batch.num_rows, size):
            yield batch.slice(i, size)


def signatures(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``id``, ``n_shingles``, ``cls`` (digest of the set, null if empty), ``bands``, ``sig`` (low 16 bits of each slot)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for part in _parts(batches):
            counts, classes, sigs = [], [], []
            for words in hasher.texts(part.column(1).to_pylist()):
                s, digest = shingle_set(words)
                counts.append(len(s))
                classes.append(digest)
                sigs.append(signature(s))
            sig = np.stack(sigs)
            bands = band_keys(sig)
            low = (mixed(sig) & _U(0xFFFF)).astype("<u2")
            yield pa.RecordBatch.from_arrays(
                [
                    part.column(0), pa.array(counts, pa.int64()), pa.array(classes, pa.binary()),
                    pa.ListArray.from_arrays(np.arange(0, BANDS * len(sig) + 1, BANDS, dtype=np.int32), pa.array(bands.ravel())),
                    pa.array([x.tobytes() for x in low], pa.binary()),
                ],
                ["id", "n_shingles", "cls", "bands", "sig"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n_shingles long, cls binary, bands array<long>, sig binary")


def _sets(members: DataFrame) -> DataFrame:
    """The columns of ``members`` with ``text`` replaced by its shingle set, packed, where ``cls`` is that set's digest."""
    names = [c for c in members.columns if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for part in _parts(batches):
            made = [shingle_set(w) for w in hasher.texts(part.column("text").to_pylist())]
            packed = [x.tobytes() for x, _ in made]
            own = [digest == c.as_py() for (_, digest), c in zip(made, part.column("cls"))]
            out = pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(packed, pa.binary())], [*names, "shingles"])
            yield out.filter(pa.array(own, pa.bool_()))

    kinds = ", ".join(f"{c} {members.schema[c].dataType.simpleString()}" for c in names)
    return members.select(*names, "text").mapInArrow(run, f"{kinds}, shingles binary")


def link_block(sig: np.ndarray, sets: list[np.ndarray], percent: int, side: np.ndarray | None = None, root: np.ndarray | None = None) -> np.ndarray:
    """Position of the component root of each row, by exact links of ``percent`` or more.

    With ``side``, rows of one side are compared with rows of the other only;
    ``root`` tells what is joined before. The rows are of different sets, so
    two single shingles that agree in their first hash are no link.
    """
    n = len(sets)
    root = np.arange(n) if root is None else root.copy()
    size = np.array([len(s) for s in sets])
    need = percent / 100
    least = need - SLACK * np.sqrt(need * (1 - need) / SLOTS)
    for r in range(n):
        if side is not None and side[r]:
            continue
        other = np.arange(r + 1, n) if side is None else np.flatnonzero(side)
        other = other[(root[other] != root[r]) & (size[other] + size[r] > 2) & (100 * np.minimum(size[other], size[r]) >= percent * np.maximum(size[other], size[r]))]
        if not len(other):
            continue
        alike = (sig[other] == sig[r]).mean(axis=1)
        order = np.argsort(-alike, kind="stable")
        order = order[alike[order] >= least]
        for i in range(0, len(order), 64):
            some = other[order[i : i + 64]]
            some = some[root[some] != root[r]]
            if not len(some):
                continue
            both = np.concatenate([sets[k] for k in some])
            at = np.minimum(np.searchsorted(sets[r], both), size[r] - 1)
            starts = np.concatenate(([0], np.cumsum(size[some])[:-1]))
            shared = np.add.reduceat((sets[r][at] == both).astype(np.int64), starts)
            for k in some[100 * shared >= percent * (size[some] + size[r] - shared)]:
                if root[k] != root[r]:
                    root[root == root[k]] = root[r]
    return root


def _linked(rows: DataFrame, keys: list[str], percent: int) -> DataFrame:
    """Edges ``a, b`` of each group by ``keys`` of ``id, sig, shingles``; ``side`` and ``part`` (joined before) may be null."""

    def link(group: pd.DataFrame) -> pd.DataFrame:
        ids = group["id"].to_numpy()
        packed = [np.frombuffer(x, np.uint64) for x in group["shingles"]]
        sig = np.frombuffer(b"".join(group["sig"]), "<u2").reshape(len(ids), SLOTS)
        side = None if group["side"].isna().any() else group["side"].to_numpy(int)
        before = np.arange(len(ids))
        if not group["part"].isna().any():
            _, first, which = np.unique(group["part"].to_numpy(), return_index=True, return_inverse=True)
            before = first[which]
        root = link_block(sig, packed, percent, side, before)
        new = np.flatnonzero((root != before) & (before == np.arange(len(ids))))
        return pd.DataFrame({"a": ids[root[new]], "b": ids[new]})

    return rows.groupBy(*keys).applyInPandas(link, "a long, b long")


def _dealt(rows: DataFrame, salt: str, name: str, by: list[str]) -> DataFrame:
    """``rows`` with ``name`` (a block of about ``BLOCK_SHINGLES`` shingles) and ``name_n`` (blocks), for each group by ``by``."""
    blocks = rows.groupBy(*by).agg(F.ceil(F.sum("n") / BLOCK_SHINGLES).cast("int").alias(f"{name}_n"))
    return rows.join(blocks, by).withColumn(name, F.pmod(F.xxhash64("cls", F.lit(salt)), F.col(f"{name}_n")).cast("int"))


def _links(sets: DataFrame, percent: int) -> DataFrame:
    """Edges ``a, b`` that join what is linked within every family (``family, block, block_n, id, cls, n, sig, shingles``)."""
    null = lambda rows: rows.withColumn("side", F.lit(None).cast("int")).withColumn("part", F.lit(None).cast("long"))
    inside = materialise(_linked(null(sets), ["family", "block"], percent))
    large = sets.where("block_n > 1").drop("block", "block_n")
    if large.isEmpty():
        return inside
    roots = _dealt(large.join(inside.select(F.col("b").alias("id")).distinct(), "id", "left_anti"), "roots", "block", ["family"])
    among = materialise(_linked(null(roots), ["family", "block"], percent))
    own = inside.join(large.select(F.col("id").alias("b")).distinct(), "b", "left_semi")
    parts = connected_components(own.select("a", "b").unionByName(among)).select(F.col("node").alias("id"), F.col("component").alias("part"))
    rows = large.join(parts, "id", "left").withColumn("part", F.coalesce("part", "id"))
    weight = rows.groupBy("family", "part").agg(F.sum("n").alias("w")).groupBy("family").agg(F.max_by("part", F.struct("w", "part")).alias("main"), F.count("*").alias("parts"))
    apart = materialise(rows.join(weight.where("parts > 1").drop("parts"), "family").withColumn("rest", F.col("part") != F.col("main")).drop("main"))
    rows = _dealt(apart, "rest", "block", ["family", "rest"])
    counts = rows.groupBy("family").agg(F.max(F.when(F.col("rest"), F.col("block_n"))).alias("rests"), F.max(F.when(~F.col("rest"), F.col("block_n"))).alias("mains"))
    rows = rows.join(counts, "family")
    upto = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    base = rows.where(~F.col("rest")).withColumn("j", F.explode(upto("rests"))).withColumn("i", F.col("block")).withColumn("side", F.lit(0))
    against = rows.where("rest").withColumn("i", F.explode(upto("mains"))).withColumn("j", F.col("block")).withColumn("side", F.lit(1))
    # Blocks of the rest with each other, below zero: -1 - i for the smaller number.
    other = rows.where("rest").withColumn("other", F.explode(upto("rests"))).withColumn("i", -1 - F.least("block", "other")).withColumn("j", F.greatest("block", "other"))
    other = other.withColumn("side", F.when(F.col("i") != -1 - F.col("j"), (F.col("block") == F.col("j")).cast("int"))).drop("other")
    across = materialise(_linked(base.unionByName(against).unionByName(other), ["family", "i", "j"], percent))
    discard(apart)
    return inside.unionByName(among).unionByName(across)


def _families(classes: DataFrame) -> DataFrame:
    rows = classes.select("id", F.explode("bands").alias("key"))
    buckets = rows.groupBy("key").agg(F.min("id").alias("leader"), F.count("*").alias("n")).where("n > 1").select("key", "leader")
    edges = rows.join(buckets, "key").where("id <> leader").select(F.col("leader").alias("a"), F.col("id").alias("b"))
    return connected_components(edges)


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 80) -> DataFrame:
    """``id``, ``n_shingles``, ``component_id``, ``kept`` of every row of ``docs``.

    Words are runs of non-space, A-Z lower-cased; a set is the distinct
    five-word shingles of the whole text (of fewer words: all of them as one).
    Two texts are linked if ``100 * |A and B| >= percent * |A or B|``, checked on
    the full sets; ``component_id`` is the smallest id reachable by links.

    Null and empty texts, and texts of white space, have no shingles and no
    links. A row with a null id links with nothing: its ``component_id`` is
    null and it is kept. Rows that share an id are one document: linked to each
    other and to all that any of them links to. Columns other than the two are
    not read; an empty table gives an empty result.
    """
    t = materialise(signatures(docs, id_col, text_col))
    classes = materialise(
        t.where("cls is not null and id is not null").groupBy("cls")
        .agg(F.min("id").alias("id"), F.any_value("n_shingles").alias("n"), F.any_value("bands").alias("bands"), F.any_value("sig").alias("sig"))
    )
    families = materialise(_families(classes).select(F.col("node").alias("id"), F.col("component").alias("family")))
    members = _dealt(classes.select("id", "cls", "n", "sig").join(families, "id"), "inside", "block", ["family"])
    # The row that holds a class's smallest id has its text; the digest tells it from others of that id.
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    sets = materialise(_sets(members.join(texts, "id").dropDuplicates(["id", "cls", "text"])))
    linked = materialise(_links(sets, percent))
    discard(sets)
    # The rows of a class, and rows of one id, are linked as they are.
    same = t.where("cls is not null").join(classes.select("cls", F.col("id").alias("rep")), "cls").where("id <> rep").select(F.col("rep").alias("a"), F.col("id").alias("b"))
    parts = connected_components(linked.unionByName(same))
    discard(linked)
    discard(classes)
    discard(families)
    out = t.select("id", "n_shingles").join(parts.withColumnRenamed("node", "id"), "id", "left")
    return out.select(
        "id", "n_shingles", F.coalesce("component", "id").alias("component_id"),
        F.coalesce(F.col("component") == F.col("id"), F.lit(True)).alias("kept"),
    )


def one_of_each(docs: DataFrame, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each group of near-duplicates: the one of the smallest id.

    Of rows that share an id the one with the smallest text stays; rows with
    null ids, and empty texts of their own ids, all stay.
    """
    found = materialise(near_duplicates(docs, percent=percent))
    lost = found.where("not kept").select("id").distinct()
    left = docs.join(lost, docs["doc_id"] == lost["id"], "left_anti")
    shared = found.where("id is not null").groupBy("id").agg(F.count("*").alias("n")).where("n > 1").select("id")
    if shared.isEmpty():
        return left
    names = ["text", *(c for c in docs.columns if c != "text")]
    once = left.join(shared, left["doc_id"] == shared["id"], "left_semi").groupBy("doc_id").agg(F.min(F.struct(*names)).alias("row")).select("row.*")
    return left.join(shared, left["doc_id"] == shared["id"], "left_anti").unionByName(once)


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"), percent=85)
    return found.withColumnRenamed("id", "doc_id")


#: Every pair of texts that share a shingle, compared on their full sets; reachability by recursion.
OP7_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN []
                                    WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
                                    ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i : i + 4], ' ')) END) AS shingles
  FROM w),
x AS MATERIALIZED (SELECT doc_id, len(shingles) AS n, unnest(shingles) AS shingle FROM s WHERE doc_id IS NOT NULL),
p AS (
  SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS common
  FROM x a JOIN x b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY ALL),
e AS MATERIALIZED (SELECT a, b FROM p WHERE 100 * common >= 85 * (na + nb - common)),
g AS MATERIALIZED (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r AS (SELECT a, b FROM g UNION SELECT r.a, g.b FROM r JOIN g ON r.b = g.a),
c AS (SELECT a AS doc_id, min(least(a, b)) AS least_id FROM r GROUP BY a)
SELECT s.doc_id, CAST(len(shingles) AS BIGINT) AS n_shingles, coalesce(least_id, s.doc_id) AS component_id,
       coalesce(coalesce(least_id, s.doc_id) = s.doc_id, TRUE) AS kept
FROM s LEFT JOIN c ON s.doc_id = c.doc_id
"""
