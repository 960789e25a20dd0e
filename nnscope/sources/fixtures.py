"""Uncertain objects, query points and query regions from the given tables.

Every fixture is a projection written in expressions that Spark SQL and DuckDB
evaluate alike, so the same text serves the engine and its checks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def place(key: str, a: int, b: int) -> str:
    """A spread of keys over [0, 10000)."""
    return f"(({key} * {a} + {b}) % 10007) * 1e4 / 10007"


#: Multipliers of the twelve uniform numbers that add up to a Gaussian one.
MX = (7919, 104729, 15485, 611953, 82301, 350377, 27644, 437669, 94847, 179426, 256203, 49979)
MY = (611, 90001, 333667, 7057, 451289, 62989, 137, 700001, 23456, 51437, 198491, 874651)


def gaussian(key: str, multipliers, sigma: float) -> str:
    u = " + ".join(f"(({key} * {m} + {(31 * m + 17 * t) % 1000003}) % 1000003) / 1000003e0" for t, m in enumerate(multipliers, 1))
    return f"least(greatest(5000e0 + {sigma}e0 * ({u} - 6e0), 1e0), 9999e0)"


_DAYS = "datediff(CAST(o_orderdate AS DATE), DATE '1995-01-01')"
_DAYS_DUCK = "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))"
_SECONDS = "(hour(ts) * 3600 + minute(ts) * 60 + second(ts))"

#: name: (table, oid, cx, cy, r, where)
OBJECTS = {
    "customer_u": ("customer", "c_custkey", "(c_acctbal + 1000) * 1e4 / 11000", place("c_custkey", 7919, 1234), "20e0", "TRUE"),
    "supplier_u": ("supplier", "s_suppkey", "(s_acctbal + 1000) * 1e4 / 11000", place("s_suppkey", 7919, 1234), "20e0", "TRUE"),
    "orders_u": ("orders", "o_orderkey", "o_totalprice / 50e0", f"{_DAYS} * 4e0 + o_orderkey % 4", "20e0", "TRUE"),
    "orders_v": ("orders", "o_orderkey", "o_totalprice / 50e0", f"{_DAYS} * 4e0 + o_orderkey % 4", "5e0 + 5e0 * (o_orderkey % 8)", "TRUE"),
    "events_s": ("events", "event_id", "least(value * 20e0, 9999e0)", f"{_SECONDS} / 8.64e0", "20e0", "TRUE"),
    "part_l": ("part", "p_partkey", "(p_retailprice - 900e0) * 99e0 + 50", "p_size * 200e0 - 100", "20e0", "TRUE"),
    "docs_s": ("documents", "doc_id", "least(n_chars / 2e0, 9999e0)", place("doc_id", 7919, 1234), "20e0", "TRUE"),
    "embed_c": ("embeddings", "vec_id", "least(greatest(5000e0 + 1e4 * CAST(embedding[0] AS DOUBLE), 1e0), 9999e0)", "least(greatest(5000e0 + 1e4 * CAST(embedding[1] AS DOUBLE), 1e0), 9999e0)", "20e0", "TRUE"),
    "points_0": ("customer", "c_custkey", "(c_acctbal + 1000) * 1e4 / 11000", place("c_custkey", 7919, 1234), "0e0", "TRUE"),
    "nation25": ("nation", "n_nationkey", place("n_nationkey", 3001, 1500), place("n_nationkey", 4007, 2500), "50e0 * (n_nationkey % 4)", "TRUE"),
    "toy7": ("nation", "n_nationkey", place("n_nationkey", 3001, 1500), place("n_nationkey", 4007, 2500), "100e0 + 50e0 * (n_nationkey % 4)", "n_nationkey < 7"),
    "toy2": ("region", "r_regionkey", "CASE r_regionkey WHEN 0 THEN 2000e0 ELSE 8000e0 END", "5000e0", "CASE r_regionkey WHEN 0 THEN 200e0 ELSE 400e0 END", "r_regionkey < 2"),
    "toy3": ("region", "r_regionkey", "CASE r_regionkey WHEN 0 THEN 2000e0 WHEN 1 THEN 8000e0 ELSE 5000e0 END", "CASE r_regionkey WHEN 0 THEN 3000e0 WHEN 1 THEN 3500e0 ELSE 8000e0 END", "CASE r_regionkey WHEN 0 THEN 200e0 WHEN 1 THEN 300e0 ELSE 400e0 END", "r_regionkey < 3"),
}
for _sigma in (1500, 2000, 2500, 3000):
    OBJECTS[f"orders_g{_sigma}"] = ("orders", "o_orderkey", gaussian("o_orderkey", MX, _sigma), gaussian("o_orderkey", MY, _sigma), "20e0", "TRUE")


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def objects(spark: SparkSession, sf_dir: str, name: str, r: float | None = None) -> DataFrame:
    table, oid, cx, cy, radius, where = OBJECTS[name]
    radius = radius if r is None else f"{r}e0"
    return read(spark, sf_dir, table).where(where).selectExpr(f"CAST({oid} AS BIGINT) AS oid", f"CAST({cx} AS DOUBLE) AS cx", f"CAST({cy} AS DOUBLE) AS cy", f"CAST({radius} AS DOUBLE) AS r")


def objects_sql(name: str, r: float | None = None) -> str:
    table, oid, cx, cy, radius, where = OBJECTS[name]
    radius = radius if r is None else f"{r}e0"
    text = f"SELECT CAST({oid} AS BIGINT) AS oid, CAST({cx} AS DOUBLE) AS cx, CAST({cy} AS DOUBLE) AS cy, CAST({radius} AS DOUBLE) AS r FROM {table} WHERE {where}"
    return text.replace(_DAYS, _DAYS_DUCK).replace("embedding[1]", "embedding[2]").replace("embedding[0]", "embedding[1]")


_QPTS = ("CAST(event_id AS BIGINT) AS qid", f"{place('event_id', 6151, 811)} AS qx", f"{place('event_id', 3571, 97)} AS qy")


def qpts(spark: SparkSession, sf_dir: str, n: int | None = 50) -> DataFrame:
    """``n`` uniform query points, or with None one of every event."""
    events = read(spark, sf_dir, "events")
    return (events if n is None else events.where(f"event_id < {n}")).selectExpr(*_QPTS)


def qpts_sql(n: int | None = 50) -> str:
    return f"SELECT {', '.join(_QPTS)} FROM events" + ("" if n is None else f" WHERE event_id < {n}")


def _qrects(side: float) -> tuple[str, ...]:
    x, y = f"{place('n_nationkey', 3001, 1500)} * 0.8e0", f"{place('n_nationkey', 4007, 2500)} * 0.8e0"
    return ("CAST(n_nationkey AS BIGINT) AS rid", f"{x} AS x0", f"{y} AS y0", f"{x} + {side}e0 AS x1", f"{y} + {side}e0 AS y1")


def qrects(spark: SparkSession, sf_dir: str, side: float = 500) -> DataFrame:
    return read(spark, sf_dir, "nation").where("n_nationkey < 10").selectExpr(*_qrects(side))


def qrects_sql(side: float = 500) -> str:
    return f"SELECT {', '.join(_qrects(side))} FROM nation WHERE n_nationkey < 10"


_SAMPLES = (
    "CAST(l_orderkey AS BIGINT) AS oid",
    "least(greatest(o_totalprice / 50e0 + (l_discount - 0.05e0) * 800, 1e0), 9999e0) AS x",
    f"least(greatest({_DAYS} * 4e0 + o_orderkey % 4 + (l_tax - 0.04e0) * 1000, 1e0), 9999e0) AS y",
    "l_quantity AS w",
)


def samples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weighted positions of each order, one of each of its lines."""
    line, order = read(spark, sf_dir, "lineitem"), read(spark, sf_dir, "orders")
    return line.join(order, line["l_orderkey"] == order["o_orderkey"]).selectExpr(*_SAMPLES)


def samples_sql() -> str:
    return f"SELECT {', '.join(_SAMPLES).replace(_DAYS, _DAYS_DUCK)} FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
