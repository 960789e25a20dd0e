"""Types of the engine's tables and a check of uncertain objects."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UOBJ = "oid long, cx double, cy double, r double"
QPTS = "qid long, qx double, qy double"
QRECTS = "rid long, x0 double, y0 double, x1 double, y1 double"


@dataclass(frozen=True)
class Domain:
    x0: float = 0.0
    y0: float = 0.0
    side: float = 1e4


DOMAIN = Domain()


def check_uobj(df: DataFrame, domain: Domain = DOMAIN) -> DataFrame:
    """``df`` if it is a table of uncertain objects; raises ValueError naming what is wrong, in one pass and one shuffle of ids."""
    missing = [c for c in ("oid", "cx", "cy", "r") if c not in df.columns]
    if missing:
        raise ValueError(f"columns are missing: {missing}")
    bad = lambda c: F.sum(F.coalesce(c, F.lit(True)).cast("long"))
    inside = F.col("cx").between(domain.x0, domain.x0 + domain.side) & F.col("cy").between(domain.y0, domain.y0 + domain.side)
    row = df.agg(
        bad(F.col("oid").isNull()).alias("null id"),
        bad(F.isnan("cx") | F.isnan("cy") | F.isnan("r") | F.col("cx").isNull() | F.col("cy").isNull() | F.col("r").isNull()).alias("null or NaN"),
        bad(F.col("r") < 0).alias("negative radius"), bad(~inside).alias("centre outside the domain"),
    ).first().asDict()
    row["repeated id"] = df.groupBy("oid").count().where("count > 1").count()
    wrong = {k: n for k, n in row.items() if n}
    if wrong:
        raise ValueError(f"not uncertain objects: {wrong}")
    return df
