"""Registration of queries and the SQL pieces that their twins share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.operators import cellgrid, packed_tree, pruning
from nnscope.sources import fixtures as fx

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
_KEPT: dict[tuple, object] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def micro(c: Column | str, scale: float = 1e6) -> Column:
    """A number as a whole count of its ``scale``-th parts, so that engines compare equal."""
    c = F.col(c) if isinstance(c, str) else c
    return F.floor(c * scale + 0.5).cast("long")


def m(text: str, scale: str = "1e6") -> str:
    return f"CAST(floor(({text}) * {scale} + 0.5) AS BIGINT)"


def once(spark: SparkSession, key: tuple, make):
    """What ``make`` gives, kept for the session: indexes are tables on disk, used by many queries."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


#: Pages of 20 and 64 neighbours suit the small fixtures; the defaults of ``cellgrid`` are for large ones.
SMALL = {"page": 20, "max_nonleaf": 4000}
K = 64


def candidates(spark, sf_dir, name="customer_u", **kw):
    return once(spark, (sf_dir, name, "cands", *sorted(kw.items())), lambda: pruning.candidate_shapers(fx.objects(spark, sf_dir, name), k=K, **kw))


def grid(spark, sf_dir, name="customer_u", method="prune_only", **kw) -> cellgrid.Grid:
    def make():
        if method in ("prune_only", "refine"):
            return cellgrid.build_by_tiles(fx.objects(spark, sf_dir, name), k=K, lists=lambda: candidates(spark, sf_dir, name), refine=method == "refine", **(SMALL | kw))
        return cellgrid.build_index(fx.objects(spark, sf_dir, name), "full_clip", **(SMALL | kw))

    return once(spark, (sf_dir, name, method, *sorted(kw.items())), make)


def grid_with_areas(spark, sf_dir, name="customer_u"):
    """The plain ``grid`` and the areas of exact cells, from one pass; the grid is kept like that of ``grid``."""
    g, areas = once(spark, (sf_dir, name, "areas"), lambda: cellgrid.build_with_areas(fx.objects(spark, sf_dir, name), k=K, lists=lambda: candidates(spark, sf_dir, name), **SMALL))
    return once(spark, (sf_dir, name, "prune_only"), lambda: g), areas


def tree(spark, sf_dir, name="customer_u", fanout=100) -> packed_tree.Tree:
    return once(spark, (sf_dir, name, "tree", fanout), lambda: packed_tree.build(fx.objects(spark, sf_dir, name), fanout))


GAP = "sqrt((cx - qx) * (cx - qx) + (cy - qy) * (cy - qy))"


def pnn_ctes(name: str = "customer_u", n: int | None = 50, q: str | None = None) -> str:
    """``o``, ``q``, ``d`` (all distances) and ``a`` (answers) of the definition."""
    return f"""
WITH o AS ({fx.objects_sql(name)}), q AS ({q or fx.qpts_sql(n)}),
d AS (SELECT qid, qx, qy, oid, cx, cy, r, greatest({GAP} - r, 0e0) AS dmin, {GAP} + r AS dmax FROM o CROSS JOIN q),
b AS (SELECT *, min(dmax) OVER (PARTITION BY qid) AS bound FROM d),
a AS (SELECT * FROM b WHERE dmin <= bound)"""


def ids_sql(name: str = "customer_u") -> str:
    return pnn_ctes(name) + " SELECT qid, oid FROM a"
