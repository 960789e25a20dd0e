"""SQL names for the methods: scalar functions, table functions, a query text."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION nn_dist_min(cx DOUBLE, cy DOUBLE, r DOUBLE, qx DOUBLE, qy DOUBLE) RETURNS DOUBLE RETURN greatest(sqrt((qx - cx) * (qx - cx) + (qy - cy) * (qy - cy)) - r, 0e0)",
    "CREATE OR REPLACE TEMPORARY FUNCTION nn_dist_max(cx DOUBLE, cy DOUBLE, r DOUBLE, qx DOUBLE, qy DOUBLE) RETURNS DOUBLE RETURN sqrt((qx - cx) * (qx - cx) + (qy - cy) * (qy - cy)) + r",
    "CREATE OR REPLACE TEMPORARY FUNCTION nn_dominated(icx DOUBLE, icy DOUBLE, ir DOUBLE, jcx DOUBLE, jcy DOUBLE, jr DOUBLE, qx DOUBLE, qy DOUBLE) RETURNS BOOLEAN RETURN greatest(sqrt((qx - icx) * (qx - icx) + (qy - icy) * (qy - icy)) - ir, 0e0) > sqrt((qx - jcx) * (qx - jcx) + (qy - jcy) * (qy - jcy)) + jr",
)

#: Over views ``nn_objects`` (oid, cx, cy, r) and ``nn_points`` (qid, qx, qy, a stated set).
PNN = """
WITH b AS (SELECT /*+ BROADCAST(q) */ qid, min(nn_dist_max(cx, cy, r, qx, qy)) AS bound FROM nn_objects CROSS JOIN nn_points q GROUP BY qid)
SELECT /*+ BROADCAST(p) */ p.qid, oid FROM nn_objects JOIN (SELECT q.qid, qx, qy, bound FROM nn_points q JOIN b ON q.qid = b.qid) p
ON nn_dist_min(cx, cy, r, qx, qy) <= bound
"""


@udtf(returnType="ix: long, iy: long")
class CoverCells:
    """Grid cells of a level that the box of a circle touches: ``cover_cells(x, y, radius, level)`` over [0, 10000)."""

    def eval(self, x: float, y: float, radius: float, level: int):
        n = 1 << level
        side = 1e4 / n
        span = lambda c: range(max(0, int((c - radius) // side)), min(n - 1, int((c + radius) // side)) + 1)
        for iy in span(y):
            for ix in span(x):
                yield ix, iy


def register(spark: SparkSession) -> None:
    for text in FUNCTIONS:
        spark.sql(text)
    spark.udtf.register("cover_cells", CoverCells)
