"""Language identification by a byte convolutional network.

Texts are cut into windows of ``WINDOW`` bytes. Bytes are embedded, filters of
several widths run over a window, each filter's largest response is pooled and
a softmax gives the languages; a text's score is the mean over all its windows,
weighted by their bytes. The network is trained in numpy on the driver, on a
sample of labelled texts whose size is bounded by a parameter.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import table
from nnscope.llm.sampling import per_label, remainder

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 16
DIMS = 6
#: Labelled texts a language, windows drawn from each, and passes over them.
SAMPLE, DRAWS, EPOCHS = 500, 2, 8
#: Windows that go through the network at a time.
BATCH = 128
UNKNOWN = "und"


@dataclass
class ByteConvNet:
    labels: list[str]
    embed: np.ndarray
    filters: list[np.ndarray]
    bias: np.ndarray
    out: np.ndarray
    out_bias: np.ndarray

    @classmethod
    def fresh(cls, labels: list[str], seed: int = 7) -> ByteConvNet:
        r = np.random.default_rng(seed)
        f = lambda *s: r.normal(0, 1 / np.sqrt(s[0]), s).astype(np.float32)
        embed = r.normal(0, 1, (256, DIMS)).astype(np.float32)
        embed[0] = 0
        return cls(labels, embed, [f(w * DIMS, FILTERS) for w in WIDTHS], np.zeros(len(WIDTHS) * FILTERS, np.float32), f(len(WIDTHS) * FILTERS, len(labels)), np.zeros(len(labels), np.float32))

    def pooled(self, windows: np.ndarray, where: bool = False):
        """Largest response of each filter in each window, and at which byte."""
        e = self.embed[windows]
        n = len(windows)
        best, at = [], []
        for w, f in zip(WIDTHS, self.filters):
            span = WINDOW - w + 1
            col = np.lib.stride_tricks.as_strided(e, (n, span, w * DIMS), (e.strides[0], e.strides[1], e.itemsize))
            r = (col.reshape(n * span, w * DIMS) @ f).reshape(n, span, FILTERS)
            if where:
                at.append(r.argmax(axis=1))
                best.append(np.take_along_axis(r, at[-1][:, None, :], axis=1)[:, 0])
            else:
                best.append(r.max(axis=1))
        h = np.concatenate(best, axis=1) + self.bias
        return e, np.maximum(h, 0), at

    def probabilities(self, windows: np.ndarray) -> np.ndarray:
        z = self.pooled(windows)[1] @ self.out + self.out_bias
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def train(self, windows: np.ndarray, targets: np.ndarray, epochs: int, batch: int = 64, rate: float = 0.004, seed: int = 11) -> None:
        r = np.random.default_rng(seed)
        weights = [self.embed, *self.filters, self.bias, self.out, self.out_bias]
        m, v, step = [np.zeros_like(x) for x in weights], [np.zeros_like(x) for x in weights], 0
        for _ in range(epochs):
            order = r.permutation(len(windows))
            for i in range(0, len(order), batch):
                x, y = windows[order[i : i + batch]], targets[order[i : i + batch]]
                e, h, at = self.pooled(x, where=True)
                z = h @ self.out + self.out_bias
                p = np.exp(z - z.max(axis=1, keepdims=True))
                p /= p.sum(axis=1, keepdims=True)
                p[np.arange(len(y)), y] -= 1
                p /= len(y)
                dh = (p @ self.out.T) * (h > 0)
                grads = [np.zeros_like(self.embed)]
                rows = np.arange(len(x))[:, None]
                for k, (w, f) in enumerate(zip(WIDTHS, self.filters)):
                    g = dh[:, k * FILTERS : (k + 1) * FILTERS]
                    place = at[k][:, :, None] + np.arange(w)
                    seen = e[rows[:, :, None], place].reshape(len(x), FILTERS, w * DIMS)
                    grads.append(np.einsum("bf,bfk->kf", g, seen, optimize=True))
                    back = (g[:, :, None] * f.T[None]).reshape(-1, DIMS)
                    np.add.at(grads[0], x[rows[:, :, None], place].ravel(), back)
                grads[0][0] = 0
                grads += [dh.sum(axis=0), h.T @ p, p.sum(axis=0)]
                step += 1
                for q, (wt, g) in enumerate(zip(weights, grads)):
                    m[q] += 0.1 * (g - m[q])
                    v[q] += 0.01 * (g * g - v[q])
                    wt -= rate * (m[q] / (1 - 0.9**step)) / (np.sqrt(v[q] / (1 - 0.99**step)) + 1e-8)


def windows_of(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """All windows of a text, the last padded with zero bytes, and the bytes in each."""
    n = max(1, -(-len(data) // WINDOW))
    flat = np.zeros(n * WINDOW, np.uint8)
    flat[: len(data)] = np.frombuffer(data, np.uint8)
    size = np.full(n, WINDOW, np.float64)
    size[-1] = len(data) - (n - 1) * WINDOW
    return flat.reshape(n, WINDOW), size


def has_letter(text_col: str) -> Column:
    return F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False))


def fit(labelled: DataFrame, id_col: str, text_col: str, lang_col: str, sample: int = SAMPLE) -> ByteConvNet | None:
    """A network trained on about ``sample`` texts a language (``DRAWS`` windows of each); None without any labelled text."""
    rows = labelled.where(F.col(lang_col).isNotNull() & has_letter(text_col))
    at = lambda k: (F.pmod(F.xxhash64(F.col(id_col), F.lit(k)), F.greatest(F.lit(1), F.length(text_col) - WINDOW + 1)) + 1).cast("int")
    rows = rows.select(F.col(id_col).alias("own"), F.xxhash64(id_col, text_col).alias("h"), F.col(lang_col).alias("lang"), *(F.substring(F.col(text_col), at(k), F.lit(WINDOW)).alias(f"w{k}") for k in range(DRAWS)))
    got = sorted(per_label(rows, "lang", "own", sample, "language").collect(), key=lambda r: (r["h"], r["lang"], r["w0"]))
    labels = sorted({r["lang"] for r in got})
    if not labels:
        return None
    data = [(r[f"w{k}"].encode()[:WINDOW], labels.index(r["lang"])) for r in got for k in range(DRAWS)]
    net = ByteConvNet.fresh(labels)
    net.train(np.concatenate([windows_of(b)[0] for b, _ in data]), np.array([y for _, y in data]), EPOCHS)
    return net


def predict(docs: DataFrame, net: ByteConvNet | None, text_col: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred`` and ``lang_score`` (0 to 1) for the whole text of each row.

    ``und`` with score 1 if the text is null, empty or has no letter, and with
    score 0 if there was nothing to learn from. Rows with equal ids or texts
    are predicted alike; an empty table gives an empty result. Columns of
    these two names are replaced, all others pass unchanged.
    """
    names = [c for c in docs.columns if c not in ("lang_pred", "lang_score")]
    mark = "letters"
    while mark in docs.columns:
        mark += "_"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, 512):
                part = whole.slice(i, 512)
                lang, score = _score(part.column(text_col), part.column(mark))
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), lang, score], [*names, "lang_pred", "lang_score"])

    def _score(texts: pa.Array, letters: pa.Array) -> tuple[pa.Array, pa.Array]:
        k = 1 if net is None else len(net.labels)
        total, weight = np.zeros((len(texts), k)), np.zeros(len(texts))
        held, owner, sizes, n = [], [], [], 0

        def flush():
            nonlocal held, owner, sizes, n
            if not held:
                return
            x, who, size = np.concatenate(held), np.concatenate(owner), np.concatenate(sizes)
            for i in range(0, len(x), BATCH):
                p = net.probabilities(x[i : i + BATCH]) * size[i : i + BATCH, None]
                np.add.at(total, who[i : i + BATCH], p)
            np.add.at(weight, who, size)
            held, owner, sizes, n = [], [], [], 0

        for d, (text, ok) in enumerate(zip(texts, letters)):
            if net is None or not ok.as_py():
                continue
            data = text.as_py().encode()
            for i in range(0, len(data), BATCH * 16 * WINDOW):  # a long text in pieces
                x, size = windows_of(data[i : i + BATCH * 16 * WINDOW])
                held.append(x)
                owner.append(np.full(len(x), d))
                sizes.append(size)
                n += len(x)
                if n >= BATCH * 16:
                    flush()
        flush()
        best = total.argmax(axis=1)
        known = np.array(letters.to_pylist(), bool) & (net is not None)
        score = np.where(known, total[np.arange(len(texts)), best] / np.maximum(weight, 1), 0.0 if net is None else 1.0)
        lang = [net.labels[b] if ok else UNKNOWN for b, ok in zip(best, known)]
        return pa.array(lang, pa.string()), pa.array(np.clip(score, 0, 1), pa.float64())

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names)
    return docs.select(*names, has_letter(text_col).alias(mark)).mapInArrow(run, f"{kinds}, lang_pred string, lang_score double")


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", folds: int = 4, held: int = 2) -> DataFrame:
    """Fit on the labelled rows outside the held fold, predict all rows; adds ``held_out``, ``lang_pred``, ``lang_score``."""
    fold = remainder(id_col, folds)
    net = fit(docs.where(fold != held).select(id_col, text_col, lang_col), id_col, text_col, lang_col)
    rows = docs.withColumn("held_out", fold == held)
    return predict(rows, net, text_col)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs).select("doc_id", "held_out", "lang_pred", F.col("lang_score").alias("score"))
