"""Geometry of uncertain objects as columns; all stays inside generated code.

An object is given by its columns ``(cx, cy, r)``; ``j`` dominates ``i`` at a point
if even its far side is nearer than ``i``'s near side. Zones are open and answers
closed, so ties are answers.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def gap(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    dx, dy = ax - bx, ay - by
    return F.sqrt(dx * dx + dy * dy)


def dist_min(cx, cy, r, qx, qy) -> Column:
    return F.greatest(gap(qx, qy, cx, cy) - r, F.lit(0e0))


def dist_max(cx, cy, r, qx, qy) -> Column:
    return gap(qx, qy, cx, cy) + r


def of(row, prefix: str = ""):
    """``(cx, cy, r)`` of a struct or, for a string, of the columns with that prefix."""
    if isinstance(row, str):
        return tuple(F.col(f"{row}{c}") for c in ("cx", "cy", "r"))
    return row["cx"], row["cy"], row["r"]


def dominated(i, j, qx, qy) -> Column:
    """Whether the point lies in the zone where ``j`` rules out ``i``."""
    return dist_min(*i, qx, qy) > dist_max(*j, qx, qy)


def zone_empty(i, j) -> Column:
    """Overlapping, touching or coincident objects never rule each other out."""
    return gap(i[0], i[1], j[0], j[1]) <= i[2] + j[2]


def edge_kind(i, j) -> Column:
    return F.when(zone_empty(i, j), "none").when(i[2] + j[2] == 0, "bisector").otherwise("hyperbola")


def edge_params(i, j) -> Column:
    """Half axis ``a``, half focal distance ``c``, ``b``, centre and direction of the edge; null where there is none."""
    length = gap(i[0], i[1], j[0], j[1])
    a, c = (i[2] + j[2]) / 2e0, length / 2e0
    return F.when(
        ~zone_empty(i, j),
        F.struct(
            a.alias("a"), F.sqrt(c * c - a * a).alias("b"), c.alias("c"), ((i[0] + j[0]) / 2e0).alias("mx"), ((i[1] + j[1]) / 2e0).alias("my"),
            ((j[0] - i[0]) / length).alias("ux"), ((j[1] - i[1]) / length).alias("uy"),
        ),
    )


def polar_triple(i, j) -> Column:
    """``(a, b, k)`` with ``1 / rho = a cos + b sin - k`` for the edge seen from the centre of ``i``; null without an edge."""
    dx, dy, s = j[0] - i[0], j[1] - i[1], i[2] + j[2]
    q = dx * dx + dy * dy - s * s
    return F.when(~zone_empty(i, j), F.struct((2 * dx / q).alias("a"), (2 * dy / q).alias("b"), (2 * s / q).alias("k")))


def square_in_zone(i, j, x0, y0, side) -> Column:
    """Whether the whole square is ruled out for ``i`` by ``j``: zones are convex, so its corners decide."""
    corners = ((x0, y0), (x0 + side, y0), (x0, y0 + side), (x0 + side, y0 + side))
    out = F.lit(True)
    for x, y in corners:
        out = out & dominated(i, j, x, y)
    return out


def sector(dx: Column, dy: Column, wedges: int = 8) -> Column:
    """Number of the wedge of a direction; eight equal ones by comparisons alone, so that engines agree to the bit."""
    if wedges == 8:
        steep = F.abs(dy) > F.abs(dx)
        return (
            F.when((dx > 0) & (dy >= 0), F.when(~steep, 0).otherwise(1))
            .when((dx <= 0) & (dy > 0), F.when(steep, 2).otherwise(3))
            .when((dx < 0) & (dy <= 0), F.when(~steep, 4).otherwise(5))
            .otherwise(F.when(steep, 6).otherwise(7))
        )
    turn = F.pmod(F.atan2(dy, dx) / (2 * 3.141592653589793) + 1, F.lit(1e0))
    return F.floor(turn * wedges).cast("int")
