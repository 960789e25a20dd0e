"""Document fingerprints by one-permutation MinHash, inside Catalyst.

Each word shingle is hashed once; its top bits name one of ``BINS`` bins and a
bin keeps its least hash. Sorting the hashes puts bins and their minima in
order. An empty bin takes the value of the first bin that is not empty in a
pseudo-random order of its own (optimal densification): the bin with the least
hash of (empty bin, bin). Of every bin the ``BITS`` lowest bits are stored.
Two fingerprints agree by chance in one of ``2**BITS`` bins, which the
likeness corrects for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nnscope.llm.common import WORD, let, materialise, table

#: log2 of the bins, and stored bits of each.
BINS_LOG2, BITS = 7, 8
BINS = 1 << BINS_LOG2
WIDTH = 5
#: Rows of a range about, ranges at most (a short row of each is broadcast), and sampled rows that make a mark.
RANGE_ROWS, MOST_RANGES, PER_MARK = 1024, 200_000, 16
_SHIFT = 64 - BINS_LOG2


def _shingles(text: Column) -> Column:
    words = F.regexp_extract_all(F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(WORD), F.lit(0))
    several = lambda h: F.transform(F.sequence(F.lit(0), F.size(h) - WIDTH), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(WIDTH))))
    return let(
        F.transform(words, lambda w: F.xxhash64(w)),
        lambda h: F.when(F.size(h) >= WIDTH, several(h)).when(F.size(h) > 0, F.array(F.xxhash64(h))).otherwise(F.array().cast("array<bigint>")),
    )


def fingerprint(text: Column) -> Column:
    """``BINS`` small numbers (tinyint: the stored bits less 128); an empty array for a text without words."""
    bin_of = lambda x: (F.shiftright(x, _SHIFT) + BINS // 2).cast("int")
    least = lambda s: F.filter(s, lambda x, i: (i == 0) | (F.shiftright(x, _SHIFT) != F.shiftright(F.get(s, i - 1), _SHIFT)))
    donor = lambda j, bins: F.array_min(F.transform(bins, lambda k: F.xxhash64(j * BINS + k).bitwiseAND(F.lit(-BINS)) + k)).bitwiseAND(F.lit(BINS - 1)).cast("int")
    stored = lambda x: (x.bitwiseAND(F.lit((1 << BITS) - 1)) - 128).cast("tinyint")

    def dense(f: Column) -> Column:
        def filled(bins: Column) -> Column:
            at = lambda j: F.array_position(bins, j)
            full = lambda j: F.when(at(j) > 0, j).otherwise(donor(j, bins))
            return F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda j: stored(F.get(f, (F.array_position(bins, full(j)) - 1).cast("int"))))

        return let(F.transform(f, bin_of), filled)

    minima = let(F.sort_array(_shingles(text)), least)
    return let(minima, lambda f: F.when(F.size(f) > 0, dense(f)).otherwise(F.array().cast("array<tinyint>")))


def packed(print_: Column) -> Column:
    """The stored bits as hexadecimal text, ``BITS / 4`` digits a bin."""
    return F.array_join(F.transform(print_, lambda v: F.lpad(F.hex(v.cast("int") + 128), BITS // 4, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard likeness, 0 to 1; texts without words are alike to each other and to no other."""
    agree = F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, x: s + x)
    chance = 1 / (1 << BITS)
    unbiased = (agree / float(BINS) - chance) / (1 - chance)
    return F.when((F.size(a) > 0) & (F.size(b) > 0), F.greatest(F.lit(0.0), unbiased)).otherwise((F.size(a) == F.size(b)).cast("double"))


def ranged(rows: DataFrame, key: Column) -> DataFrame:
    """``rows`` with ``nx_range``: ranges of ``key`` in ascending order of about ``RANGE_ROWS`` rows, whatever its distribution.

    Marks are every ``PER_MARK``-th of a sample of keys, which is bounded by the
    number of ranges. A row finds its range in two steps, first among about the
    square root of all marks, then among those between two of them.
    """
    n = rows.count()
    ranges = min(MOST_RANGES, -(-n // RANGE_ROWS))
    if ranges < 2:
        return rows.withColumn("nx_range", F.lit(0).cast("long"))
    keyed = rows.withColumn("nx_key", key)
    draw = F.pmod(F.xxhash64("nx_key", F.lit("mark")), F.lit(max(1, n // (ranges * PER_MARK)))) == 0
    number = F.row_number().over(Window.orderBy("nx_key"))
    marks = keyed.where(draw).select("nx_key").withColumn("nx_no", number).where(F.col("nx_no") % PER_MARK == 0)
    fan = max(2, int(ranges**0.5))
    marks = materialise(marks.groupBy(F.floor(F.col("nx_no") / (PER_MARK * fan)).alias("nx_group")).agg(F.sort_array(F.collect_list("nx_key")).alias("nx_marks")))
    heads = marks.agg(F.sort_array(F.collect_list(F.struct(F.get("nx_marks", F.lit(0)).alias("head"), "nx_group"))).alias("nx_heads"))
    upto = lambda marks, of: F.size(F.filter(marks, lambda m: of(m) <= F.col("nx_key")))
    group = F.get("nx_heads", upto(F.col("nx_heads"), lambda m: m["head"]) - 1)["nx_group"]
    out = keyed.join(F.broadcast(heads), how="cross").withColumn("nx_group", F.coalesce(group, F.lit(-1))).drop("nx_heads").join(F.broadcast(marks), "nx_group", "left")
    inner = F.when(F.col("nx_marks").isNull(), 0).otherwise(upto(F.col("nx_marks"), lambda m: m))
    return out.withColumn("nx_range", F.col("nx_group") * (2 * fan) + inner).drop("nx_group", "nx_marks", "nx_key")


def with_next(rows: DataFrame, id_col: str, text_col: str, derive) -> DataFrame:
    """``derive(rows)`` with ``next_<c>`` of every column ``c`` but the id, from the next row (after the last, the first).

    Rows go by ascending id (null first), those that share an id by a hash of
    their text. They are dealt by ranges of the two, so each text is shuffled
    once and no task sorts more than a range; equal rows alone stay together.
    The first row of each range is also given to the range before it, and
    ``derive`` is applied to it only then.
    """
    key = F.struct(F.col(id_col).isNotNull().alias("some"), F.coalesce(F.col(id_col), F.lit(0)).alias("id"), F.xxhash64(text_col).alias("hash"))
    placed = ranged(rows, key).withColumn("nx_key", key)
    everything = Window.partitionBy().orderBy("nx_range")
    heads = (
        placed.groupBy("nx_range").agg(F.min("nx_key").alias("nx_head"))
        .withColumn("nx_before", F.coalesce(F.lag("nx_range").over(everything), F.max("nx_range").over(Window.partitionBy())))
        .select(F.col("nx_range").alias("nx_own"), "nx_head", "nx_before")
    )
    first = placed.join(F.broadcast(heads), (F.col("nx_range") == F.col("nx_own")) & (F.col("nx_key") == F.col("nx_head")))
    lent = first.groupBy(F.col("nx_before").alias("nx_range")).agg(*(F.first(c).alias(c) for c in [*rows.columns, "nx_key"]))
    both = derive(placed).withColumn("nx_lent", F.lit(0)).unionByName(derive(lent).withColumn("nx_lent", F.lit(1)))
    ahead = Window.partitionBy("nx_range").orderBy("nx_lent", "nx_key")
    carry = [c for c in both.columns if c not in (id_col, "nx_range", "nx_key", "nx_lent")]
    return both.select("*", *(F.lead(c).over(ahead).alias(f"next_{c}") for c in carry)).where("nx_lent = 0").drop("nx_lent", "nx_range", "nx_key")


def fingerprints(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with ``fingerprint`` (packed) of the whole text of each row; null counts as empty, equal texts agree."""
    return docs.withColumn("fingerprint", packed(fingerprint(F.coalesce(F.col(text_col), F.lit("")))))


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text, of its edited text and how like these and the next text's are.

    The edited text has its last quarter (rounded down, in code points)
    replaced by as many first ones, or all, of the next text by ascending id.
    Null texts are empty; null ids come first; rows that share an id go by a
    hash of their text; the single row of a table is its own next. An empty
    table gives an empty result; columns other than the two are not read.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = with_next(rows, "id", "text", lambda r: r.withColumn("print", fingerprint(F.col("text"))))
    rows = rows.withColumn("n_chars", F.length("text").cast("long"))
    cut = F.floor(F.col("n_chars") / 4).cast("int")
    rows = rows.withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), (F.col("n_chars") - cut).cast("int")), F.substring(F.col("next_text"), F.lit(1), cut)))
    rows = rows.select("id", "n_chars", "print", "next_print", F.sha2("edited", 256).alias("edited_sha256"), fingerprint(F.col("edited")).alias("edited_print"))
    return rows.select(
        F.col("id").alias(id_col), "n_chars", "edited_sha256", packed(F.col("print")).alias("fingerprint"), packed(F.col("edited_print")).alias("edited_fingerprint"),
        likeness(F.col("print"), F.col("edited_print")).alias("near_edited"), likeness(F.col("print"), F.col("next_print")).alias("near_next"),
    )


def op8_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_fingerprints(table(spark, sf_dir, "documents"))
