"""Spans of regular-expression matches, inside Catalyst."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from nnscope.llm.common import let

_BLOCK = 256


def running_sums(values: Column) -> Column:
    """Inclusive running sums of an array of longs, in two levels so that long arrays stay far below quadratic work."""
    zero, add = F.lit(0).cast("long"), lambda s, x: s + x
    blocks = lambda a: F.transform(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / _BLOCK).cast("int")), lambda b: F.aggregate(F.slice(a, b * _BLOCK + 1, F.lit(_BLOCK)), zero, add))
    bases = lambda s: F.transform(s, lambda x, b: F.aggregate(F.slice(s, F.lit(1), b), zero, add))
    block = lambda i: F.floor(i / _BLOCK).cast("int")
    sums = lambda a: let(let(blocks(a), bases), lambda base: F.transform(a, lambda x, i: F.get(base, block(i)) + F.aggregate(F.slice(a, block(i) * _BLOCK + 1, F.pmod(i, F.lit(_BLOCK)) + 1), zero, add)))
    return let(values, lambda a: F.when(F.size(a) > 0, sums(a)).otherwise(F.array().cast("array<bigint>")))


#: Characters of the text before a match that are kept with it.
NEAR = 32


def _found(text: Column, pattern: str, body, otherwise: Column) -> Column:
    """``body(matches, gaps)``, both arrays, where the pattern matches; there is one gap more than matches."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    return let(found, lambda m: F.when(F.size(m) > 0, let(F.split(text, pattern, -1), lambda g: body(m, g))).otherwise(otherwise))


def _around(m: Column, g: Column, i: Column, joined: bool):
    gap = F.concat(F.coalesce(F.get(m, i - 1), F.lit("")), F.get(g, i)) if joined else F.get(g, i)
    return F.right(gap, F.lit(NEAR)).alias("before"), F.left(F.get(g, i + 1), F.lit(1)).alias("after")


def matches(text: Column, pattern: str, joined: bool = False) -> Column:
    """Array of ``match``, ``start``, ``end``, ``before``, ``after`` of the leftmost non-overlapping matches.

    Positions are code points, the end exclusive. Splitting at a pattern gives
    the gaps between its matches, so gaps and matches in turn add up to
    positions; ``before`` is the end of the gap before a match (``joined``: of the
    match before it and the gap) and ``after`` the first character behind it. No
    match may be empty.
    """

    def placed(m, g):
        steps = F.transform(m, lambda x, i: (F.length(F.get(g, i)) + F.when(i > 0, F.length(F.get(m, i - 1))).otherwise(0)).cast("long"))
        one = lambda s: lambda x, i: F.struct(x.alias("match"), F.get(s, i).alias("start"), (F.get(s, i) + F.length(x)).alias("end"), *_around(m, g, i, joined))
        return let(running_sums(steps), lambda s: F.transform(m, one(s)))

    return _found(text, pattern, placed, F.array().cast("array<struct<match:string,start:bigint,end:bigint,before:string,after:string>>"))


def rewrite(text: Column, pattern: str, put, joined: bool = False) -> Column:
    """``text`` with each match replaced by ``put`` of its ``match``, ``before`` and ``after``."""

    def put_in(m, g):
        part = lambda x, i: F.concat(F.get(g, i), put(F.struct(x.alias("match"), *_around(m, g, i, joined))))
        return F.concat(F.array_join(F.transform(m, part), ""), F.element_at(g, -1))

    return _found(text, pattern, put_in, text)
