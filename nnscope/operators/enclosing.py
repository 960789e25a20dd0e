"""Objects of any shape as circles: the answers of the circles contain those of the shapes."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from nnscope.functions.kernels import enclosing_circle, enclosing_circles, hull


def bbox_circle(df: DataFrame, key: str = "oid", x: str = "x", y: str = "y") -> DataFrame:
    """Circle round the bounding box: looser, but a plain aggregate. ``oid, cx, cy, r``."""
    box = df.groupBy(key).agg(F.min(x).alias("x0"), F.max(x).alias("x1"), F.min(y).alias("y0"), F.max(y).alias("y1"))
    dx, dy = F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")
    return box.select(F.col(key).alias("oid"), ((F.col("x0") + F.col("x1")) / 2e0).alias("cx"), ((F.col("y0") + F.col("y1")) / 2e0).alias("cy"), (F.sqrt(dx * dx + dy * dy) / 2e0).alias("r"))


#: Samples of a key that a batch holds before only those on their hull go on.
MANY = 16


def _thinned(t: pa.Table) -> pa.Table:
    """Samples by key, of keys with many only those on their convex hull: no others can touch the smallest circle."""
    oid, x, y = (t.column(c).to_numpy() for c in ("oid", "x", "y"))
    by = np.lexsort((y, x, oid))
    oid, x, y = oid[by], x[by], y[by]
    new = np.append(True, (np.diff(oid) != 0) | (np.diff(x) != 0) | (np.diff(y) != 0))[: len(oid)]
    oid, x, y = oid[new], x[new], y[new]
    first = np.flatnonzero(np.append(True, np.diff(oid) != 0))[: len(oid)]
    n, keep = np.diff(np.append(first, len(oid))), np.ones(len(oid), bool)
    more = []
    for at in np.flatnonzero(n > MANY):
        rows = slice(first[at], first[at] + n[at])
        keep[rows] = False
        h = hull(np.column_stack((x[rows], y[rows])))
        more.append((np.full(len(h), oid[first[at]]), h[:, 0], h[:, 1]))
    oid, x, y = (np.concatenate((v[keep], *parts)) for v, parts in zip((oid, x, y), list(zip(*more)) or [()] * 3))
    by = np.argsort(oid, kind="stable")
    return pa.table({"oid": oid[by], "x": x[by], "y": y[by]})


def _circles(t: pa.Table) -> pa.RecordBatch:
    """Circles of whole keys, in order of these."""
    oid, x, y = (t.column(c).to_numpy() for c in ("oid", "x", "y"))
    first = np.flatnonzero(np.append(True, np.diff(oid) != 0))[: len(oid)]
    n, out = np.diff(np.append(first, len(oid))), np.zeros((len(first), 3))
    for many in np.unique(n):
        at = np.flatnonzero(n == many)
        p = np.stack([v[first[at][:, None] + np.arange(many)] for v in (x, y)], axis=2)
        out[at] = enclosing_circles(p) if many <= MANY // 2 else [enclosing_circle(q) for q in p]
    of = np.repeat(np.arange(len(first)), n)
    gap = np.hypot(x - out[of, 0], y - out[of, 1])
    r = np.maximum.reduceat(gap, first) if len(first) else gap
    return pa.RecordBatch.from_pydict({"oid": oid[first], "cx": out[:, 0].copy(), "cy": out[:, 1].copy(), "r": r})


def mbc(df: DataFrame, key: str = "oid", x: str = "x", y: str = "y") -> DataFrame:
    """Smallest circle round the samples of each key: ``oid, cx, cy, r``.

    Samples of a key meet in one task, sorted by key, where they pass by batch by batch; of a key's samples only those
    on their hull go there and are held. The radius is the farthest of them from the circle's centre.
    """
    kinds = "oid long, x double, y double"

    def thin(batches):
        for b in batches:
            yield from _thinned(pa.Table.from_batches([b])).to_batches()

    def run(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            t = _thinned(t if held is None else pa.concat_tables((held, t)))
            oid = t.column("oid").to_numpy()
            begin = int(np.searchsorted(oid, oid[-1])) if len(oid) else 0
            held = t.slice(begin)
            yield _circles(t.slice(0, begin))
        if held is not None and held.num_rows:
            yield _circles(held)

    rows = df.select(F.col(key).cast("long").alias("oid"), F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y"))
    dealt = rows.mapInArrow(thin, kinds).repartition("oid").sortWithinPartitions("oid")
    return dealt.mapInArrow(run, "oid long, cx double, cy double, r double")


@F.pandas_udf(DoubleType())
def mbc_radius(x: pd.Series, y: pd.Series) -> float:
    """Grouped aggregate: radius of the smallest circle round the points of a bounded group."""
    return enclosing_circle(np.column_stack((x, y)))[2]


def sample_answers(samples: DataFrame, qpts: DataFrame) -> DataFrame:
    """Possible nearest objects by their sample positions: ``qid, oid``."""
    dx, dy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    d = samples.join(F.broadcast(qpts), how="cross").groupBy("qid", "oid").agg(F.min(F.sqrt(dx * dx + dy * dy)).alias("lo"), F.max(F.sqrt(dx * dx + dy * dy)).alias("hi"))
    bound = d.groupBy("qid").agg(F.min("hi").alias("bound"))
    return d.join(bound, "qid").where("lo <= bound").select("qid", "oid")
