"""Token counts without token ids.

The sentencepiece model joins no pieces across the start of a run of spaces
(checked against its vocabulary when it is loaded), so a text's count is the
sum over its pre-tokens: a run of spaces and what follows it up to the next.

Every task lists the distinct pre-tokens of its texts, the lists are merged by
a grouped sum, and the pieces of each distinct pre-token are counted once, into
a table. The most widespread pre-tokens (``HOT`` of them at most, so the size
of what is broadcast is bounded) meet the documents' frequencies in the tasks
that read the texts; these hot keys are never shuffled. All other frequencies
are joined to the table and summed by document. They are joined on a 64-bit
hash of the pre-token, which is shorter; should two pre-tokens of the table
hash alike, the join is done again on the pre-tokens themselves. Nothing holds
ids; the sums are exact however the pre-tokens divide into hot and others.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import discard, materialise, table

#: Pre-tokens whose counts are broadcast, and bytes of one at most (longer ones are joined by shuffle): 16 MB in all.
HOT, HOT_BYTES = 1 << 17, 128
#: Distinct pre-tokens that a task holds before it gives them away.
HELD = 500_000
LIMIT = 4096
SPACE = "▁"


def pretokens(text: str) -> Counter:
    """Frequencies of a text's pre-tokens, each without the one space that begins it."""
    text = " " + text
    if "  " not in text and SPACE not in text:
        return Counter(text[1:].split(" "))
    return Counter(t[1:] for t in re.findall(f"[ {SPACE}]+[^ {SPACE}]*", text))


def short_key(pretoken):
    return F.xxhash64(pretoken)


class PieceCounter:
    """Number of pieces of pre-tokens or texts under one sentencepiece model."""

    def __init__(self, model_file: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model_file)
        pieces = (self.model.id_to_piece(i) for i in range(self.model.get_piece_size()))
        #: Whether pre-tokens are independent; if not, a text is its own only pre-token.
        self.splits = not any(re.search(f"[^{SPACE}]{SPACE}", p) for p in pieces) and len(self.model.encode(" a  b ")) == len(
            self.model.encode(" a")) + len(self.model.encode(" b")) + 1

    def split(self, text: str) -> Counter:
        if not text:
            return Counter()
        return pretokens(text) if self.splits else Counter((text,))

    def counts(self, found: list[str]) -> list[int]:
        # The model itself puts one space before what it encodes; a lone space would be nothing to it.
        return [n if t else 1 for t, n in zip(found, map(len, self.model.encode(found, num_threads=1)))]


def vocabulary(texts: DataFrame, model_file: str) -> DataFrame:
    """``pretoken, docs, n`` of every distinct pre-token of the column ``text``: its documents and its pieces, counted once."""

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter, held = PieceCounter(model_file), Counter()

        def given() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], ["pretoken", "docs"])

        for batch in batches:
            for text in batch.column(0):
                held.update(counter.split(text.as_py()).keys())
                if len(held) > HELD:
                    yield given()
                    held.clear()
        yield given()

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = PieceCounter(model_file)
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(counter.counts(part.column(0).to_pylist()), pa.int64())], ["pretoken", "docs", "n"])

    distinct = texts.select("text").mapInArrow(listed, "pretoken string, docs long").groupBy("pretoken").agg(F.sum("docs").alias("docs"))
    return distinct.mapInArrow(counted, "pretoken string, docs long, n long")


def count_tokens(docs: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT) -> DataFrame:
    """``id_col``, ``n_bytes`` (UTF-8), ``n_tokens``, ``over_limit`` (``n_tokens > limit``) of every row.

    Null or empty texts have 0 bytes and 0 tokens; rows with equal or null ids
    give a row each; other columns are not read; an empty table gives an empty
    result. Texts are counted whole, however long.
    """
    texts = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    words = materialise(vocabulary(texts, model_file))
    some = words.where(F.octet_length("pretoken") <= HOT_BYTES).orderBy(F.desc("docs"), "pretoken").limit(HOT).select("pretoken", "n").toArrow()
    hot = docs.sparkSession.sparkContext.broadcast(dict(zip(some["pretoken"].to_pylist(), some["n"].to_pylist())))

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter, known = PieceCounter(model_file), hot.value
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                n_bytes, sums, rare = [], [], []
                for text in part.column(1).to_pylist():
                    total, others = 0, []
                    for t, k in counter.split(text).items():
                        n = known.get(t)
                        if n is None:
                            others.append({"pretoken": t, "times": k})
                        else:
                            total += n * k
                    n_bytes.append(len(text.encode()))
                    sums.append(total)
                    rare.append(others)
                kind = pa.list_(pa.struct([("pretoken", pa.string()), ("times", pa.int64())]))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n_bytes, pa.int64()), pa.array(sums, pa.int64()), pa.array(rare, kind)], ["id", "n_bytes", "hot", "rare"])

    kind = docs.schema[id_col].dataType.simpleString()

    def joined(key) -> tuple[DataFrame, DataFrame]:
        per_doc = texts.mapInArrow(summed, f"id {kind}, n_bytes long, hot long, rare array<struct<pretoken:string,times:long>>")
        per_doc = per_doc.withColumn("rare", F.transform("rare", lambda r: F.struct(key(r["pretoken"]).alias("key"), r["times"].alias("times"))))
        # Written, so that a row's number is the same whoever reads it.
        per_doc = materialise(per_doc.withColumn("row", F.monotonically_increasing_id()))
        rare = per_doc.select("row", F.explode("rare").alias("r")).select("row", "r.key", "r.times")
        by_key = words.groupBy(key(F.col("pretoken")).alias("key")).agg(F.max("n").alias("n"), (F.count("*") > 1).alias("clash"))
        others = rare.join(by_key, "key").groupBy("row").agg(F.sum(F.col("n") * F.col("times")).alias("others"), F.max("clash").alias("clash"))
        return per_doc, materialise(others)

    per_doc, others = joined(short_key)
    if not others.where("clash").isEmpty():
        discard(per_doc)
        discard(others)
        per_doc, others = joined(lambda c: c)
    discard(words)
    n = F.col("hot") + F.coalesce("others", F.lit(0))
    return per_doc.select("row", "id", "n_bytes", "hot").join(others, "row", "left").select(F.col("id").alias(id_col), "n_bytes", n.alias("n_tokens"), (n > limit).alias("over_limit"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nnscope import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
