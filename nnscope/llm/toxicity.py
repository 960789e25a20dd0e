"""Toxicity by averaged subword embeddings and a linear softmax.

A word is the bag of its character n-grams (of its UTF-8 bytes, with marks at
both ends) and of itself; each hashes to a row of an embedding table. A word's
vector is the mean of its rows, a text's the mean over its words, and a linear
softmax on it gives the two classes. Table and softmax are trained jointly in
numpy on a bounded sample of whole texts, so a misspelling never seen shares
most rows with the word it comes from. Only rows that tell the classes of the
sample apart beyond chance have a vector; all others would learn its texts by
heart. As all is linear up to the softmax, a trained table folds into one
number per row: scoring sums these over the distinct words of a batch once, and
averages per text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import discard, materialise, table, text_or_empty
from nnscope.llm.sampling import per_label, remainder
from nnscope.llm.shingles import WordHasher, eights, mixed

#: Rows of the embedding table (a power of two), length of a row, lengths of n-grams.
BUCKETS_LOG2, DIMS, GRAMS = 18, 12, (3, 4, 5, 6)
#: Training texts a class, and least steps of the training.
SAMPLE, STEPS = 1500, 600
#: Training texts in which a subword must occur to have a vector, standard errors by which its share must differ
#: between the classes (by chance about one row of the table passes in ten samples), and subwords with a vector at most.
LEAST_TEXTS, APART, FEATURES = 4, 5.0, 8192
#: Pull of vectors to zero at each step, times the rate.
DECAY = 0.1
#: Factor on the mean, so that a text with a few telling words among hundreds can be told.
SCALE = 48.0
THRESHOLD = 0.7
#: Bytes of text scored at a time.
BLOCK = 1 << 20

_NOT_WORD = np.ones(256, bool)
_NOT_WORD[list(range(48, 58)) + list(range(97, 123)) + list(range(128, 256))] = False


class Subwords:
    """Rows of the embedding table for the distinct words of a byte string (lower case)."""

    def __init__(self):
        self.words = WordHasher(_NOT_WORD, lanes=1)

    def __call__(self, data: bytes):
        """Start of every word, its distinct word's number, and rows and owners of all subwords of the distinct words."""
        b = np.frombuffer(data, np.uint8)
        h, start, end = self.words.spans(b)
        h, first, which = np.unique(h[0], return_index=True, return_inverse=True)
        size = (end - start)[first] + 2
        offset = np.concatenate(([0], np.cumsum(size)))
        owner = np.repeat(np.arange(len(first)), size)
        inner = np.arange(offset[-1]) - offset[owner]
        marked = b[np.clip(start[first][owner] + inner - 1, 0, max(0, len(b) - 1))] if len(b) else np.zeros(0, np.uint8)
        marked = np.where(inner == 0, 60, np.where(inner == size[owner] - 1, 62, marked)).astype(np.uint8)
        at, left = eights(marked), size[owner] - inner
        keys, owners = [h], [np.arange(len(first))]
        for n in GRAMS:
            ok = np.flatnonzero(left >= n)
            keys.append((at[ok] & np.uint64((1 << 8 * n) - 1)) | np.uint64(n << 56))
            owners.append(owner[ok])
        return start, which, (mixed(np.concatenate(keys)) >> np.uint64(64 - BUCKETS_LOG2)).astype(np.intp), np.concatenate(owners), len(first)


@dataclass
class Model:
    """Log-odds that each row adds, and those of an empty text."""

    weight: np.ndarray
    bias: float

    def score(self, texts: list[str], subwords: Subwords) -> np.ndarray:
        total, count = np.zeros(len(texts)), np.zeros(len(texts))
        held, who, size = [], [], 0
        for d, text in enumerate(texts):
            for part in _blocks(text.lower().encode()):
                held.append(part)
                who.append(d)
                size += len(part)
                if size > BLOCK:
                    self._add(held, who, total, count, subwords)
                    held, who, size = [], [], 0
        self._add(held, who, total, count, subwords)
        z = np.clip(self.bias + SCALE * total / np.maximum(count, 1), -500, 500)
        return 1 / (1 + np.exp(-z))

    def _add(self, held, who, total, count, subwords):
        if not held:
            return
        start, which, rows, owners, n = subwords(b" ".join(held))
        if not len(start):
            return
        word = np.bincount(owners, self.weight[rows], n) / np.bincount(owners, minlength=n)
        ends = np.cumsum([len(x) + 1 for x in held])
        of = np.array(who)[np.searchsorted(ends, start, side="right")]
        total += np.bincount(of, word[which], len(total))
        count += np.bincount(of, minlength=len(total))


def _blocks(data: bytes) -> Iterator[bytes]:
    begin = 0
    while len(data) - begin > BLOCK:
        cut = max(data.rfind(b" ", begin + 1, begin + BLOCK), data.rfind(b"\n", begin + 1, begin + BLOCK))
        cut = cut if cut > 0 else begin + BLOCK
        yield data[begin:cut]
        begin = cut
    yield data[begin:]


def bag(text: str, subwords: Subwords) -> tuple[np.ndarray, np.ndarray]:
    """Rows of a text and the weight of each in its mean."""
    rows, weights, words = [np.zeros(0, np.intp)], [np.zeros(0)], 0
    for part in _blocks(text.lower().encode()):
        start, which, found, owners, n = subwords(part)
        share = np.bincount(which, minlength=n) / np.maximum(1, np.bincount(owners, minlength=n))
        u, back = np.unique(found, return_inverse=True)
        rows.append(u)
        weights.append(np.bincount(back, share[owners], len(u)))
        words += len(start)
    u, back = np.unique(np.concatenate(rows), return_inverse=True)
    return u.astype(np.int32), (np.bincount(back, np.concatenate(weights), len(u)) / max(1, words)).astype(np.float32)


def telling(pos: np.ndarray, neg: np.ndarray, n_pos: int, n_neg: int) -> np.ndarray:
    """Standard errors by which the share of texts that hold a subword differs between the classes; 0 for rare ones."""
    p = (pos + neg) / max(1, n_pos + n_neg)
    z = np.abs(pos / max(1, n_pos) - neg / max(1, n_neg)) / np.sqrt(np.maximum(p * (1 - p), 1e-9) * (1 / max(1, n_pos) + 1 / max(1, n_neg)))
    return np.where(pos + neg >= LEAST_TEXTS, z, 0.0)


def chosen(z: np.ndarray) -> np.ndarray:
    """Rows that get a vector, ascending: those beyond ``APART``, the most telling ``FEATURES`` of them."""
    rows = np.flatnonzero(z >= APART)
    return np.sort(rows[np.argsort(-z[rows], kind="stable")[:FEATURES]])


def train(bags: list[tuple[np.ndarray, np.ndarray]], toxic: list[int], steps: int = STEPS, batch: int = 64, rate: float = 0.01, seed: int = 5) -> Model:
    """Adam over the rows that a batch touches and over the softmax; both classes weigh the same.

    Rows that are in no bag keep a zero vector.
    """
    r = np.random.default_rng(seed)
    y = np.array(toxic)
    used = np.unique(np.concatenate([u for u, _ in bags])) if bags else np.zeros(0, int)
    weigh = (len(y) / (2 * np.bincount(y, minlength=2))).astype(np.float32)
    embed = np.zeros((1 << BUCKETS_LOG2, DIMS), np.float32)
    embed[used] = r.normal(0, 0.02, (len(used), DIMS))
    out, bias = r.normal(0, 0.5, (DIMS, 2)).astype(np.float32), np.zeros(2, np.float32)
    m, v = np.zeros_like(embed), np.zeros_like(embed)
    mo, vo, mb, vb, step = np.zeros_like(out), np.zeros_like(out), np.zeros_like(bias), np.zeros_like(bias), 0
    for _ in range(max(2, -(-steps * batch // len(bags)))):
        order = r.permutation(len(bags))
        for i in range(0, len(order), batch):
            some = order[i : i + batch]
            rows, back = np.unique(np.concatenate([bags[k][0] for k in some]), return_inverse=True)
            x = np.zeros((len(some), len(rows)), np.float32)
            x[np.repeat(np.arange(len(some)), [len(bags[k][0]) for k in some]), back] = np.concatenate([bags[k][1] for k in some]) * SCALE
            e = embed[rows]
            h = x @ e
            z = h @ out + bias
            p = np.exp(z - z.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(some)), y[some]] -= 1
            p *= weigh[y[some]][:, None] / len(some)
            ge, go, gb = x.T @ (p @ out.T), h.T @ p, p.sum(axis=0)
            step += 1
            c1, c2 = 1 - 0.9**step, 1 - 0.999**step
            m[rows] += 0.1 * (ge - m[rows])
            v[rows] += 0.001 * (ge * ge - v[rows])
            embed[rows] = (1 - rate * DECAY) * e - rate * (m[rows] / c1) / (np.sqrt(v[rows] / c2) + 1e-6)
            for w, g, a, b in ((out, go, mo, vo), (bias, gb, mb, vb)):
                a += 0.1 * (g - a)
                b += 0.001 * (g * g - b)
                w -= rate * (a / c1) / (np.sqrt(b / c2) + 1e-8)
    side = out[:, 1] - out[:, 0]
    return Model((embed @ side).astype(np.float32), float(bias[1] - bias[0]))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = SAMPLE) -> Model:
    """Train on about ``sample`` labelled whole texts of each class.

    The sample is drawn from the labels, so that at most four times ``sample``
    ids are broadcast; its texts are written once. Executors count in how many
    of them each subword occurs, and only weights of the chosen subwords reach
    the driver. Null labels and null or empty texts teach nothing; without both
    classes, or without a telling subword, all scores are 0.5.
    """
    rows = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).select(F.col(id_col).alias("tx_id"), F.col(label_col).cast("int").alias("tx_label")).distinct()
    drawn = F.broadcast(per_label(rows, "tx_label", "tx_id", sample, "toxicity"))
    texts = docs.select(F.col(id_col).alias("tx_own"), F.col(text_col).alias("tx_text")).where(F.length("tx_text") > 0)
    taught = materialise(texts.join(drawn, F.col("tx_own") == F.col("tx_id")).select("tx_text", "tx_label"))
    sizes = {r[0]: r[1] for r in taught.groupBy("tx_label").count().collect()}
    none = Model(np.zeros(1 << BUCKETS_LOG2, np.float32), 0.0)
    if len(sizes) < 2:
        return none

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        subwords, seen = Subwords(), np.zeros((2, 1 << BUCKETS_LOG2), np.int64)
        for b in batches:
            for text, label in zip(b.column(0), b.column(1)):
                seen[label.as_py(), bag(text.as_py(), subwords)[0]] += 1
        some = np.flatnonzero(seen.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(seen[1, some]), pa.array(seen[0, some])], ["row", "pos", "neg"])

    counts = taught.mapInArrow(count, "row long, pos long, neg long").groupBy("row").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    counts = counts.where(F.col("pos") + F.col("neg") >= LEAST_TEXTS).toPandas()
    z = np.zeros(1 << BUCKETS_LOG2)
    z[counts["row"].to_numpy()] = telling(counts["pos"].to_numpy(), counts["neg"].to_numpy(), sizes[1], sizes[0])
    keep = chosen(z)
    if not len(keep):
        discard(taught)
        return none

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        subwords, held = Subwords(), np.zeros(1 << BUCKETS_LOG2, bool)
        held[keep] = True
        for b in batches:
            bags = [bag(t.as_py(), subwords) for t in b.column(0)]
            bags = [(u[held[u]], w[held[u]]) for u, w in bags]
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([u for u, _ in bags], pa.list_(pa.int32())), pa.array([w for _, w in bags], pa.list_(pa.float32()))], ["label", "rows", "weights"])

    got = taught.mapInArrow(describe, "label int, rows array<int>, weights array<float>").toArrow()
    discard(taught)
    made = [(y, np.array(u, np.int32), np.array(w, np.float32)) for y, u, w in zip(got["label"].to_pylist(), got["rows"].to_pylist(), got["weights"].to_pylist())]
    made.sort(key=lambda x: (x[0], x[1].tobytes(), x[2].tobytes()))  # rows come in any order
    return train([(u, w) for _, u, w in made], [y for y, _, _ in made])


def score(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with ``toxic_score`` (0 to 1) and ``toxic_pred`` of the whole text of each row.

    Null and empty texts, and texts without words, get the score of no words.
    Equal texts score alike, up to the rounding of sums; an empty table gives
    an empty result. Columns of these two names are replaced, others pass.
    """
    names = [c for c in docs.columns if c not in ("toxic_score", "toxic_pred")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        subwords = Subwords()
        for whole in batches:
            for i in range(0, whole.num_rows, 512):
                part = whole.slice(i, 512)
                s = model.score([t or "" for t in part.column(text_col).to_pylist()], subwords)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(s, pa.float64()), pa.array((s >= threshold).astype(np.int32))], [*names, "toxic_score", "toxic_pred"])

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names)
    return docs.select(*names).mapInArrow(run, f"{kinds}, toxic_score double, toxic_pred int")


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", text_or_empty().alias("text"))
    labels = table(spark, sf_dir, "labels").select("doc_id", "toxic")
    fold = remainder("doc_id", 3)
    model = fit(docs, labels.where(fold != 1))
    return score(docs.withColumn("held_out", fold == 1), model).select("doc_id", "held_out", F.col("toxic_score").alias("score"), F.col("toxic_pred").alias("predicted"))
