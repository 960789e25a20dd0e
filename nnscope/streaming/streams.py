"""Query points as a stream over static objects: answers, hot windows, changes of answer sets."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nnscope.operators import cellgrid, pnn
from nnscope.plans.base import grid as kept_grid
from nnscope.sources import fixtures as fx
from nnscope.sources.store import materialise, new_path

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """Events as a file stream with query points; ``ts`` as an instant, as watermarks need."""
    # A file source reads folders and globs; the bracket makes one of a single file.
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(f"{sf_dir}/events.parque[t]")
    return rows.select(
        F.col("event_id").alias("qid"), F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type",
        F.expr(f"{fx.place('event_id', 6151, 811)} AS qx"), F.expr(f"{fx.place('event_id', 3571, 97)} AS qy"),
    )


def deduplicated(points: DataFrame, late: str = "10 minutes") -> DataFrame:
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark(["qid"])


def _found(points: DataFrame, grid) -> DataFrame:
    """Stateless: ``points`` with ``found``, the answers in the leaf under each, whose entries are one written array."""
    lists = materialise(grid.entries.groupBy("node").agg(F.collect_list(F.struct("oid", "cx", "cy", "r")).alias("objs")))
    return cellgrid.locate(grid, points).join(lists, "node").withColumn("found", pnn.verify_list(F.col("objs"), F.col("qx"), F.col("qy")))


def answers(points: DataFrame, grid) -> DataFrame:
    return _found(points, grid).select("qid", "ts", "user_id", F.explode("found").alias("o")).select("qid", "ts", "user_id", "o.oid")


def hot(found: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Answers per object and window of event time; what comes later than ``late`` behind closed windows is dropped."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return found.withWatermark("ts", late).groupBy(window, "oid").agg(F.count("*").alias("n"))


def changes(found_sets: DataFrame) -> DataFrame:
    """``user_id, qid, ids`` whenever a user's answer set differs from the one before: one string of state a user.

    A user's rows of one trigger are put in order together; those of a later
    trigger count as later.
    """

    def step(key, batches, state: GroupState):
        before = state.get[0] if state.exists else None
        rows = []
        # A group comes in several Arrow batches, in no order.
        for qid, ids in pd.concat(list(batches)).sort_values(["ts", "qid"])[["qid", "ids"]].itertuples(index=False):
            if ids != before:
                rows.append((key[0], qid, ids))
            before = ids
        if before is not None:
            state.update((before,))
        yield pd.DataFrame(rows, columns=["user_id", "qid", "ids"])

    return found_sets.groupBy("user_id").applyInPandasWithState(step, "user_id long, qid long, ids string", "ids string", "append", GroupStateTimeout.NoTimeout)


def answer_sets(points: DataFrame, grid) -> DataFrame:
    ids = F.transform(F.sort_array(F.transform("found", lambda o: o["oid"])), lambda i: i.cast("string"))
    return _found(points, grid).select("qid", "ts", "user_id", F.concat_ws(",", ids).alias("ids"))


def run_once(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there into a table and read that."""
    spark = df.sparkSession
    path = new_path(spark)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}-state").foreachBatch(write).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(path).drop("batch") if _any(spark, path) else spark.createDataFrame([], df.schema)


def _any(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def write_answers(points: DataFrame, grid, path: str) -> None:
    """Answers through a static grid into a table, a batch at a time; a repeated batch replaces its own files."""

    def write(batch: DataFrame, number: int) -> None:
        pnn.with_grid(grid, batch.select("qid", "qx", "qy")).select("qid", "oid").write.mode("overwrite").parquet(f"{path}/batch={number}")

    points.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}-state").foreachBatch(write).start().awaitTermination()


#: More files than a table has: one trigger takes all.
ALL_FILES = 2**31 - 1


def span(spark: SparkSession, sf_dir: str) -> str:
    """A bound on lateness that covers the finite table, however its files lie in time."""
    seconds = fx.read(spark, sf_dir, "events").agg(F.unix_timestamp(F.max(F.col("ts").cast("timestamp"))) - F.unix_timestamp(F.min(F.col("ts").cast("timestamp")))).first()[0]
    return f"{(seconds or 0) + 2} seconds"


def answers_once(spark: SparkSession, sf_dir: str, below: int | None = None) -> DataFrame:
    """Answers a point, of all events or of those with an id below ``below``."""
    points = source(spark, sf_dir)
    points = points if below is None else points.where(F.col("qid") < below)
    return run_once(answers(deduplicated(points, span(spark, sf_dir)), kept_grid(spark, sf_dir, "supplier_u"))).groupBy("qid").agg(F.count("*").alias("n"))


def hot_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every window of the finite table, those open at its end too: the last, which is the largest, count of each."""
    found = hot(answers(source(spark, sf_dir), kept_grid(spark, sf_dir, "supplier_u")), late=span(spark, sf_dir))
    counts = run_once(found.select(F.col("window.start").alias("start"), "oid", "n"), "update")
    return counts.groupBy("start", "oid").agg(F.max("n").alias("n"))


def changes_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes over all events; in one trigger, as files may lie in time as they like."""
    return run_once(changes(answer_sets(source(spark, sf_dir, ALL_FILES), kept_grid(spark, sf_dir, "supplier_u"))))
