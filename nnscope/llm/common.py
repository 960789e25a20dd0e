"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """Folder that driver and executors share, as the cluster names it.

    Only where ``spark.checkpoint.dir`` is unset and Spark runs in this very
    process (``local``: tests, a laptop) is a temporary folder of this machine
    taken; on a cluster that raises.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        named = spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        named = "file://" + tempfile.mkdtemp(prefix="nnscope-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def materialise(df: DataFrame) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back.

    This cuts the lineage: a lost executor costs no recomputation of what
    lies before, and a plan that uses the table twice computes it once.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/nnscope/{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written[path] = spark
    out = spark.read.schema(df.schema).parquet(path)
    out._nnscope_path = path
    return out


#: Tables written and not yet deleted, with their sessions.
_written: dict[str, SparkSession] = {}


def discard(df: DataFrame) -> None:
    """Delete a table that ``materialise`` wrote and that nothing reads any more."""
    path = getattr(df, "_nnscope_path", None)
    if path:
        _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    _written.pop(path, None)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def written() -> set[str]:
    """Tables that ``materialise`` wrote and nothing has deleted."""
    return set(_written)


def discard_since(mark: set[str], *keep: DataFrame) -> None:
    """Delete what was written since ``written()`` gave ``mark``, but for the tables ``keep``; no other result may read them."""
    kept = {getattr(df, "_nnscope_path", None) for df in keep}
    for path in [p for p in _written if p not in mark and p not in kept]:
        _delete(_written[path], path)


def let(value: Column, body) -> Column:
    """``body`` of ``value``, with ``value`` computed once however often it is used.

    Catalyst copies a column into every place that names it, also into
    lambdas that run once per element; a lambda's own variable is not copied.
    """
    return F.element_at(F.transform(F.array(value), body), 1)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def connected_components(edges: DataFrame, max_rounds: int = 50) -> DataFrame:
    """Smallest node of the component of every node that has an edge.

    ``edges`` has long columns ``a`` and ``b``; returns ``node``, ``component``.
    Alternates the large-star and the small-star step over edge rows, each a
    grouped minimum (combined before its shuffle) and a join that adaptive
    execution may split where one node holds many edges. No node's neighbours
    are ever gathered in one row, and every round starts from a written table.
    Null ends and loops are ignored; an empty input gives an empty result.
    """
    now = materialise(
        edges.where("a is not null and b is not null and a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct()
    )
    seen = None
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = (
            both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
            .where("u <> v").distinct()
        )
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(low, "u")
            .select(F.explode(F.array(F.struct(F.col("v").alias("x"), F.col("m").alias("m")), F.struct(F.col("u").alias("x"), F.col("m").alias("m")))).alias("e"))
            .select(F.greatest("e.x", "e.m").alias("u"), F.least("e.x", "e.m").alias("v"))
            .where("u <> v").distinct()
        )
        new = materialise(small)
        discard(now)
        now = new
        sign = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if sign == seen:
            break
        seen = sign
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component").unionByName(
        roots.select("node", F.col("node").alias("component"))
    )
