"""Mixing sources to target weights.

Every document gets a hash-random key; within a source the documents are
ordered by that key, the words before each are a prefix sum, and the source is
cut where the prefix reaches its budget. Prefix sums are taken in two levels:
sums per key range (combined before the shuffle), then row by row in the single
range that holds the cut. The number of ranges grows with the table, so that a
range holds some thousand rows at any size. Ranges before
the cut are taken whole and ranges behind it not at all, so that texts move
nowhere but for the rows of one range of each source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nnscope.llm.common import WORD, materialise, table

#: Rows of a key range about; ranges are the first hex digits of the key, ``LEAST_DIGITS`` or more.
RANGE_ROWS, LEAST_DIGITS = 4096, 3
#: Sources whose cuts are broadcast (about 100 bytes each); beyond that they are joined by shuffle.
BROADCAST_SOURCES = 200_000
WEIGHTS = (3, 1, 2)
SHARE = 1.5
MOST = 2.0


def words(text: str = "text") -> Column:
    """Number of words of a text; null counts as empty."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def _key(id_col: str, seed: str) -> Column:
    return F.md5(F.concat(F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit(f":{seed}")))


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """Target of each source from ``source``, ``source_size`` (one row a source).

    Sources by code point, null last, take ``weights`` in turn and share
    ``share`` times all sizes. A target stops at ``most`` times its source's
    size; the excess goes to the others by weight, until none is above. Sorted
    by size over weight, the stopped sources are a prefix, so one running sum
    finds them without iterating. Windows here hold one row a source.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = F.lit(list(weights)).cast("array<double>")
    everything = Window.partitionBy()
    s = (
        sizes.withColumn("weight", F.get(turn, F.pmod(F.row_number().over(order) - 1, F.lit(len(weights)))))
        .withColumn("room", F.lit(float(most)) * F.col("source_size"))
        .withColumn("all_size", F.sum("source_size").over(everything))
        .withColumn("all_weight", F.sum("weight").over(everything))
    )
    by_ratio = Window.orderBy(F.col("room") / F.col("weight"), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn(
        "level",
        (F.lit(float(share)) * F.col("all_size") - F.coalesce(F.sum("room").over(before), F.lit(0.0)))
        / (F.col("all_weight") - F.coalesce(F.sum("weight").over(before), F.lit(0.0))),
    )
    fits = F.col("level") <= F.col("room") / F.col("weight")
    return (
        s.withColumn("level", F.first(F.when(fits, F.col("level")), ignorenulls=True).over(by_ratio.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
        .withColumn("target", F.coalesce(F.least("room", F.col("level") * F.col("weight")), F.col("room")))
        .select("source", "source_size", "target")
    )


def cuts(sized: DataFrame, **mix) -> DataFrame:
    """Per source: size, target, whole copies, the range of the cut and the words to take from it.

    ``sized`` has ``source``, ``size``, ``mix_range``.
    """
    ranges = sized.groupBy("source", "mix_range").agg(F.sum("size").alias("range_size"))
    ranges = materialise(ranges)
    plan = targets(ranges.groupBy("source").agg(F.sum("range_size").alias("source_size")), **mix)
    plan = plan.withColumn("budget", F.floor(F.col("target") + 0.5).cast("long")).withColumn(
        "copies", F.when(F.col("source_size") > 0, F.floor(F.col("budget") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    ).withColumn("rest", F.col("budget") - F.col("copies") * F.col("source_size"))
    upto = Window.partitionBy("source").orderBy("mix_range").rowsBetween(Window.unboundedPreceding, -1)
    placed = ranges.withColumn("range_before", F.coalesce(F.sum("range_size").over(upto), F.lit(0)))
    cut = (
        placed.alias("p").join(plan.alias("s"), F.col("p.source").eqNullSafe(F.col("s.source")))
        .where("p.range_before <= s.rest and s.rest < p.range_before + p.range_size")
        .select(F.col("s.source").alias("source"), F.col("p.mix_range").alias("cut_range"), (F.col("s.rest") - F.col("p.range_before")).alias("cut_rest"))
    )
    return (
        plan.alias("s").join(cut.alias("c"), F.col("s.source").eqNullSafe(F.col("c.source")), "left")
        .select("s.source", "s.source_size", "s.target", "s.copies", "c.cut_range", F.coalesce("c.cut_rest", F.lit(0)).alias("cut_rest"))
    )


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix", boundary: str = "split", **weights) -> DataFrame:
    """Every row of ``docs`` with how much of it the mix takes.

    Adds ``mix_size`` (words), ``mix_source_size``, ``mix_target`` (words its
    source should give), ``mix_copies`` (whole copies taken) and ``mix_words``
    (words of one further, cut copy). ``boundary="split"`` cuts the last
    document of a source inside, so that a source gives its rounded target
    exactly; ``"nearest"`` takes it whole or not, whichever is nearer.

    Null or empty texts have size 0 and take part with whole copies only; a
    null source is a source, sorted last; rows that share an id tie on the key
    and are told apart by their text; rows equal in both are interchangeable.
    An empty table gives an empty result. Columns of the names that are added,
    or that begin with ``mix_`` in any case, are dropped; others pass unchanged. Reruns agree, as keys are hashes of the ids and ``seed``.
    """
    docs = docs.select(*(F.col(f"`{c}`") for c in docs.columns if not c.lower().startswith("mix_")))
    digits, n = LEAST_DIGITS, docs.count()
    while n > RANGE_ROWS * 16**digits and digits < 32:
        digits += 1
    sized = docs.withColumn("mix_key", _key(id_col, seed)).withColumn("mix_range", F.substring("mix_key", 1, digits))
    plan = cuts(sized.select(F.col(source_col).alias("source"), words(text_col).alias("size"), "mix_range"), **weights)
    plan = materialise(plan.select(*(F.col(c).alias(f"mix_{c}") for c in plan.columns)))
    if plan.count() <= BROADCAST_SOURCES:
        plan = F.broadcast(plan)
    rows = sized.join(plan, sized[source_col].eqNullSafe(plan["mix_source"])).withColumn("mix_size", words(text_col))
    at_cut = F.coalesce(F.col("mix_range") == F.col("mix_cut_range"), F.lit(False))
    outside = rows.where(~at_cut).withColumn(
        "mix_words", F.when(F.col("mix_range") < F.coalesce("mix_cut_range", F.lit("")), F.col("mix_size")).otherwise(F.lit(0)).cast("long")
    )
    upto = Window.partitionBy(source_col).orderBy("mix_key", id_col, text_col).rowsBetween(Window.unboundedPreceding, -1)
    left = F.col("mix_cut_rest") - F.coalesce(F.sum("mix_size").over(upto), F.lit(0))
    inside = rows.where(at_cut).withColumn("mix_words", F.greatest(F.lit(0), F.least(F.col("mix_size"), left)).cast("long"))
    if boundary == "nearest":
        inside = inside.withColumn("mix_words", F.when(2 * F.col("mix_words") > F.col("mix_size"), F.col("mix_size")).otherwise(F.lit(0)).cast("long"))
    full = (F.col("mix_words") == F.col("mix_size")) & (F.col("mix_words") > 0)
    return (
        outside.unionByName(inside)
        .withColumn("mix_copies", F.col("mix_copies") + full.cast("long"))
        .withColumn("mix_words", F.when(full, F.lit(0)).otherwise(F.col("mix_words")).cast("long"))
        .select(*docs.columns, "mix_size", "mix_source_size", "mix_target", "mix_copies", "mix_words")
    )


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each document as often as it is taken, whole, with the columns of ``docs``."""
    taken = mix(docs, boundary="nearest", **options)
    names = [c for c in docs.columns if not c.lower().startswith("mix_")]
    return taken.where("mix_copies > 0").withColumn("mix_copy", F.explode(F.sequence(F.lit(1).cast("long"), "mix_copies"))).select(*names)


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select(
        "doc_id",
        F.col("mix_size").alias("size"),
        F.col("mix_source_size").alias("source_size"),
        F.col("mix_target").alias("target"),
        (F.col("mix_copies") * F.col("mix_size") + F.col("mix_words")).alias("taken"),
    )


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, source, text, md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':mix') AS k,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (
  SELECT *, CAST(CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS DOUBLE) AS weight,
         2e0 * source_size AS room
  FROM s),
v AS (
  SELECT *, (1.5e0 * CAST(sum(source_size) OVER () AS DOUBLE)
             - coalesce(sum(room) OVER (ORDER BY room / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0e0))
            / (sum(weight) OVER ()
             - coalesce(sum(weight) OVER (ORDER BY room / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0e0)) AS level
  FROM w),
t AS (
  SELECT source, source_size,
         coalesce(least(room, first_value(CASE WHEN level <= room / weight THEN level END IGNORE NULLS)
           OVER (ORDER BY room / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) * weight), room) AS target
  FROM v),
b AS (
  SELECT *, CAST(floor(target + 0.5e0) AS BIGINT) AS budget FROM t),
c AS (
  SELECT *, CASE WHEN source_size > 0 THEN budget // source_size ELSE 0 END AS copies FROM b),
p AS (
  SELECT d.doc_id, d.size, c.source_size, c.target, c.copies, c.budget - c.copies * c.source_size AS rest,
         CAST(coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.text ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before
  FROM d JOIN c ON d.source IS NOT DISTINCT FROM c.source)
SELECT doc_id, size, source_size, target,
       CAST(copies * size + greatest(0, least(size, rest - before)) AS BIGINT) AS taken
FROM p
"""
