import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from nnscope.plans import registry
from nnscope.plans.base import pnn_ctes
from nnscope.streaming import streams
from nnscope.sources import fixtures as fx


def test_stream_equals_batch(spark, sf):
    q = registry.queries()
    a = {tuple(r) for r in q["stream_pnn"](spark, sf).collect()}
    assert a == {tuple(r) for r in q["stream_pnn_batch"](spark, sf).collect()}


def test_changes_equal_batch(spark, sf):
    q = registry.queries()
    a = {(r["user_id"], r["qid"], r["ids"]) for r in q["stream_set_changes"](spark, sf).collect()}
    assert a == {(r["user_id"], r["event_id"], r["ids"]) for r in q["answer_set_changes"](spark, sf).collect()}


def test_windows_close(spark, sf):
    assert streams.hot_once(spark, sf).count() > 0


def test_source_types(spark, sf):
    assert dict(streams.source(spark, sf).dtypes)["ts"] == "timestamp" and fx.qpts(spark, sf, None).count() > 0


#: 10,000 events, five times the prefix that some queries keep, against 100 suppliers.
WHOLE = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def whole():
    c = duckdb.connect()
    for t in ("events", "supplier"):
        c.execute(f"create view {t} as select * from read_parquet('{WHOLE}/{t}.parquet')")
    return c


CHANGES = pnn_ctes("supplier_u", None) + """, s AS (SELECT qid, string_agg(CAST(oid AS VARCHAR), ',' ORDER BY oid) AS ids FROM a GROUP BY qid),
e AS (SELECT user_id, event_id, ids, lag(ids) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM s JOIN events ON qid = event_id)
SELECT user_id, event_id, ids FROM e WHERE before IS NULL OR before <> ids"""


@pytest.mark.parametrize("name", ["answer_set_changes_all", "stream_set_changes"])
def test_changes_of_every_event(spark, whole, name):
    got = {tuple(r) for r in registry.queries()[name](spark, WHOLE).collect()}
    assert got == set(whole.sql(CHANGES).fetchall()) and max(r[1] for r in got) > 9000


@pytest.mark.parametrize("name", ["stream_pnn_all", "stream_pnn_all_batch"])
def test_answers_of_every_event(spark, whole, name):
    got = {tuple(r) for r in registry.queries()[name](spark, WHOLE).collect()}
    assert got == set(whole.sql(pnn_ctes("supplier_u", None) + " SELECT qid, count(*) FROM a GROUP BY qid").fetchall()) and len(got) == 10000


def hours(whole):
    sql = pnn_ctes("supplier_u", None) + " SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT), oid, count(*) FROM a JOIN events ON qid = event_id GROUP BY 1, 2"
    return set(whole.sql(sql).fetchall())


def hot_rows(spark, at):
    return {tuple(r) for r in streams.hot_once(spark, at).select(F.unix_timestamp("start"), "oid", "n").collect()}


def test_every_hour_of_every_event(spark, whole):
    assert hot_rows(spark, WHOLE) == hours(whole)


def test_hours_of_files_in_no_order(spark, whole, tmp_path):
    """Later events in the file read first: none of the earlier ones is late."""
    (tmp_path / "events.parquet").mkdir()
    for k, where in enumerate(("event_id >= 5000", "event_id < 5000")):
        at = tmp_path / "events.parquet" / f"{k}.parquet"
        whole.sql(f"SELECT * FROM events WHERE {where}").write_parquet(str(at))
        os.utime(at, (1_700_000_000 + 100 * k,) * 2)
    (tmp_path / "supplier.parquet").symlink_to(f"{WHOLE}/supplier.parquet")
    assert hot_rows(spark, str(tmp_path)) == hours(whole)


def test_changes_across_arrow_batches(spark, tmp_path):
    """One user's rows in several Arrow batches and in no order: what changes is judged in order of time."""
    n = 400
    rows = pd.DataFrame({"qid": range(n), "s": [(k * 149) % n for k in range(n)]})
    rows["ids"] = (rows["s"] // 100).astype(str)
    made = spark.createDataFrame(rows).select("qid", F.timestamp_seconds(F.col("s") + 1704067200).alias("ts"), F.lit(1).cast("long").alias("user_id"), "ids")
    made.coalesce(1).write.parquet(str(tmp_path / "sets"))
    size = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "50")
    try:
        got = streams.run_once(streams.changes(spark.readStream.schema(made.schema).parquet(str(tmp_path / "sets")))).collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
    assert sorted(r["ids"] for r in got) == ["0", "1", "2", "3"]
