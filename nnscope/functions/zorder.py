"""Quad-tree nodes as integers: a leading one, then two bits a level along the Z-curve."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from nnscope.sources.schema import DOMAIN, Domain


def _spread(v: Column) -> Column:
    """The low 16 bits of ``v`` with a zero between each two."""
    for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask).cast("long"))
    return v


def _gather(v: Column) -> Column:
    v = v.bitwiseAND(F.lit(0x55555555).cast("long"))
    for shift, mask in ((1, 0x33333333), (2, 0x0F0F0F0F), (4, 0x00FF00FF), (8, 0x0000FFFF)):
        v = v.bitwiseOR(F.shiftright(v, shift)).bitwiseAND(F.lit(mask).cast("long"))
    return v


def index(v: Column, low: float, level: int, side: float) -> Column:
    """Column or row of the square that holds a coordinate; the domain's far border belongs to the last."""
    n = 1 << level
    return F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((v - low) * n / side))).cast("long")


def node_of(x: Column, y: Column, level: int, domain: Domain = DOMAIN) -> Column:
    """Node of a level (at most 16) whose half-open square holds the point."""
    ix, iy = index(x, domain.x0, level, domain.side), index(y, domain.y0, level, domain.side)
    return (F.lit(1 << 2 * level).cast("long") + _spread(ix) + F.shiftleft(_spread(iy), 1)).cast("long")


def square(node: Column, level: Column, domain: Domain = DOMAIN) -> tuple[Column, Column, Column]:
    """Lower left corner and side of a node's square."""
    side = F.lit(domain.side) / F.pow(F.lit(2e0), level)
    z = node - F.pow(F.lit(4e0), level).cast("long")
    return F.lit(domain.x0) + _gather(z) * side, F.lit(domain.y0) + _gather(F.shiftright(z, 1)) * side, side


def children(node: Column) -> Column:
    return F.transform(F.array(*(F.lit(k) for k in range(4))), lambda k: F.shiftleft(node, 2) + k)
