"""Bounded, repeatable samples of labelled rows for fitting a classifier."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(id_col: str, n: int) -> Column:
    """crc32 of the id as text, modulo ``n``; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(n))


def per_label(rows: DataFrame, label: str, id_col: str, bound: int, seed: str) -> DataFrame:
    """About ``bound`` rows of each label, by a hash of the id, at most twice ``bound`` times the number of labels in all.

    A label's share is its bound over its count, so that no label has to be
    gathered or sorted; labels are few (a class each) and are counted first.
    Should more than the bound be drawn (repeated ids draw alike), those of the
    least hashes stay, rows that tie by their values, so that reruns agree.
    """
    counts = {r[0]: r["count"] for r in rows.groupBy(label).count().collect()}
    if not counts:
        return rows.limit(0)
    share = F.create_map(*(x for k, n in counts.items() for x in (F.lit(k), F.lit(min(1.0, bound / n)))))
    draw = F.pmod(F.xxhash64(F.col(id_col), F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    return rows.where(draw < F.element_at(share, F.col(label))).orderBy(draw, *rows.columns).limit(2 * bound * len(counts))
