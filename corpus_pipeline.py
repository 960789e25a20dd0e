"""A training corpus from ``documents``: five stages, each a table for the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm import bpe_codec, language_id, minhash_dedup, mixing, secret_scan
from nnscope.llm.common import discard, discard_since, materialise, table, written

#: A text is rejected if its best language's mean probability covers less than this share of the way from chance to certainty.
LEAST_ABOVE_CHANCE = 0.15


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects texts without letters (null and empty ones too) or of no language that was learned; a missing language is filled in.

    Repeated rows and ties fare alike; with no labelled text nothing is learned
    and nothing with a letter goes; an empty table gives an empty one. Further
    columns pass, whatever their names.
    """
    net = language_id.fit(docs, "doc_id", "text", "lang")
    found = language_id.predict(docs.drop("lang_pred", "lang_score"), net)
    chance = 1 / len(net.labels) if net else 0.0
    least = chance + LEAST_ABOVE_CHANCE * (1 - chance) if net else 0.0
    letters = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    found = found.where(letters & (F.col("lang_score") >= least - 1e-9))
    known = F.when(F.col("lang_pred") != language_id.UNKNOWN, F.col("lang_pred"))
    found = found.withColumn("lang", F.coalesce("lang", known))
    # A column named like one that a prediction adds is dropped; ``documents`` has none.
    return found.select(*(c for c in docs.columns if c in found.columns))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts with a similarity of 0.8 or more: the one of the smallest id.

    Texts without words (null, empty) are in no group and stay, as do rows with
    a null id; of rows that share an id one stays; an empty table stays so.
    """
    return minhash_dedup.one_of_each(docs, percent=80).select(*docs.columns)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets give way to a mark and ``n_chars`` follows; every document stays.

    Null and empty texts pass as they are; repeated rows are treated alike; an
    empty table stays so; other columns pass, whatever their names.
    """
    clean = secret_scan.redact(docs, secret_scan.trained(docs))
    return clean.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target asks for.

    A null source is a source; texts without words come as often as their
    source is taken whole; ties on the key go by id and text; an empty table
    stays so. Columns that begin with ``mix_`` are dropped.
    """
    return mixing.mixed_documents(docs)


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id``, ``n_tokens``, ``ids`` (binary, little-endian unsigned 32-bit) of every row; null and empty texts have no ids."""
    from nnscope import _tokenizer_assets as tokenizers

    return bpe_codec.encode(docs, tokenizers.path("byte_bpe_50k.tiktoken"), tokenizers.PATTERN).select("doc_id", "n_tokens", "ids")


STAGES = [
    ("language_id", keep_known_languages),
    ("near_duplicates", drop_near_duplicates),
    ("secrets", redact_secrets),
    ("mixing", mix_sources),
    ("byte_bpe", encode_texts),
]

#: Trained models and a vocabulary file decide; SQL has neither.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        before = written()
        done, docs = docs, materialise(stage(spark, docs, sf_dir))
        discard_since(before, docs)
        discard(done)
    return STAGES[-1][1](spark, docs, sf_dir)
