"""Secret scanning with a random forest against false positives, inside Catalyst.

A broad pattern proposes candidates. Each is described by its length, the
changes between kinds of characters, the share of it that words cover (parts of
common names, and the most widespread words of the corpus itself), whether it
stands in a path, and the words before it; a random forest trained on labelled
findings removes the false positives. The forest is grown on the driver
from a bounded number of described findings and applied as arrays of node
numbers: every tree has full depth, so a candidate takes ``DEPTH`` look-ups in each.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import let, table
from nnscope.llm.secret_findings import FINDINGS, labelled_findings
from nnscope.llm.spans import matches, rewrite

_OF = "[A-Za-z0-9+/_-]"
_WORD = "token|secret|api[_ -]?key|access[_ -]?key|passw(?:or)?d|passwd|pwd|auth{}|bearer|credential{}|private[_ -]?key"
#: An assignment to a secret word; look-behinds must be bounded. The short one first, as few places pass it.
_ASSIGNED = r"(?<=[:=>]\s{0,3}[\"']?)(?<=(?i:" + _WORD.replace("{}", r"\w{0,16}") + r")_?\d{0,4}[\"']?\s{0,3}(?::=|=>|==?|:)\s{0,3}[\"']?)"
#: What is assigned to a secret word, from six characters on: up to its closing quote, or without quotes up to a
#: separator; a web token of two or three parts; a run of token characters with a digit in it, wherever it stands; what
#: stands for a password in an address; a private key, to its last line if that follows. '=' ends a run only as padding.
_TOKEN_PART = "[A-Za-z0-9_-]{8,}+"
CANDIDATE = (
    rf"(?<!{_OF})eyJ{_TOKEN_PART}(?:\.{_TOKEN_PART}){{1,2}}+|(?<=:)(?<=://[^\s/:@]{{1,32}}:)[^\s/:@]{{4,64}}+(?=@)|{_ASSIGNED}(?:(?<=\")[^\s\"]{{6,}}+(?=\")|(?<=')[^\s']{{6,}}+(?=')|(?![:=>])[^\s\"'&;,<>(){{}}\[\]]{{6,}}+)"
    rf"|(?<!{_OF})(?=[A-Za-z+/_-]*+[0-9]){_OF}{{16,}}+(?:={{1,2}}+(?![\"']?{_OF}))?+"
    r"|-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----(?:[^-]{0,20000}+-----END [A-Z ]{0,20}PRIVATE KEY-----)?+"
)
TREES, DEPTH, FEATURES_A_SPLIT = 32, 6, 5
#: Words of the dictionary at most, texts that hold one at least, and texts of which one in so many must.
DICTIONARY, LEAST_TEXTS, RARE = 2000, 3, 1000
SURE = 0.5
MARK = "<SECRET>"
#: Common words and parts of names, formats of known issuers, words around secrets and around others.
COMMON = "the|and|for|with|that|this|ing|tion|ent|you|your|here|test|example|sample|dummy|change|secret|token|key|pass|word|user|name|file|index|image|path|page|data|report|version|http|https|html|null|none|true|false|xxxx|0000|1234|abcd"
KNOWN = r"^(?:(?:AKIA|ASIA)[0-9A-Z]{16}$|gh[pousr]_[0-9A-Za-z]{20,}|xox[abprs]-|AIza[0-9A-Za-z_-]{30,}|eyJ[0-9A-Za-z_-]{10,}|sk-[0-9A-Za-z]{16,}|-----BEGIN )"
SECRET_WORDS = "(?i)(?:" + _WORD.replace("{}", r"\w*") + r")_?\d{0,4}\W*$"
OTHER_WORDS = r"(?i)(?:commit|sha-?\d*|md5|hash|digest|checksum|uuid|guid|\bid|isbn|card|order|invoice|version|build|serial|rev)\W*$"
NAMES = ("length", "changes", "distinct", "digits", "vowels", "parts", "dictionary", "path", "secret_word", "other_word", "assigned", "hex", "uuid", "known")


def dictionary(docs: DataFrame, text_col: str = "text", bound: int = DICTIONARY) -> list[str]:
    """The ``bound`` words of three to twenty letters that the most texts of ``docs`` hold, ties by the word, lower case.

    Counted over all texts, combined before the shuffle; a word of fewer than
    ``LEAST_TEXTS`` texts, or of less than one text in ``RARE``, is none.
    """
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(F.col(text_col), F.lit(""))), F.lit(r"(?<![\p{L}\p{N}_])\p{L}{3,20}+(?![\p{L}\p{N}_])"), F.lit(0)))
    least = max(LEAST_TEXTS, -(-docs.count() // RARE))
    seen = docs.select(F.explode(words).alias("word")).groupBy("word").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    return sorted(r["word"] for r in seen.orderBy(F.desc("n"), "word").limit(bound).collect())


def describe(match: Column, before: Column, words: list[str]) -> Column:
    """The features of a candidate, in the order of ``NAMES``; ``words`` is the dictionary."""
    known = F.array(*(F.lit(w) for w in words)).cast("array<string>")
    pieces = F.regexp_extract_all(F.regexp_replace(match, r"(?<=\p{Ll})(?=\p{Lu})", " "), F.lit(r"\p{L}{3,}+"), F.lit(0))
    covered = F.aggregate(F.filter(pieces, lambda w: F.array_contains(known, F.lower(w))), F.lit(0), lambda s, w: s + F.length(w))
    n = F.length(match).cast("double")
    count = lambda pattern: F.regexp_count(match, F.lit(pattern)).cast("double")
    is_ = lambda x: F.when(x, 1.0).otherwise(0.0)
    return F.array(
        F.log2(n),
        count("(?<=[a-z])[^a-z]|(?<=[A-Z])[^A-Z]|(?<=[0-9])[^0-9]|(?<=[+/_=-])[A-Za-z0-9]") / n,
        F.size(F.array_distinct(F.split(match, ""))) / F.least(n, F.lit(64.0)),
        count("[0-9]") / n,
        count("(?i)[aeiou]") / n,
        1 - F.length(F.regexp_replace(F.lower(match), COMMON, "")) / n,
        covered / n,
        is_(before.rlike(r"(?:[/\\.]|://\S{0,28})$") | match.rlike(r"^[A-Za-z0-9_-]+(?:/[A-Za-z0-9_-]+){2,}$")),
        is_(before.rlike(SECRET_WORDS)),
        is_(before.rlike(OTHER_WORDS)),
        is_(before.rlike(r"[:=]\s*[\"']?$")),
        is_(match.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")),
        is_(match.rlike("(?i)^[0-9a-f]{8}-(?:[0-9a-f]{4}-){3}[0-9a-f]{12}$")),
        is_(match.rlike(KNOWN)),
    )


@dataclass
class Forest:
    """Full binary trees in heap order: feature and threshold of inner nodes, share of secrets of leaves."""

    feature: np.ndarray
    threshold: np.ndarray
    leaf: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x))
        for f, t, v in zip(self.feature, self.threshold, self.leaf):
            node = np.ones(len(x), int)
            for _ in range(DEPTH):
                node = 2 * node + (x[np.arange(len(x)), f[node - 1]] > t[node - 1])
            out += v[node - (1 << DEPTH)]
        return out / len(self.leaf)


def grow(x: np.ndarray, y: np.ndarray, trees: int = TREES, seed: int = 3) -> Forest:
    """Each tree from a bootstrap sample, each split the best of a few random features by Gini impurity."""
    r = np.random.default_rng(seed)
    inner, leaves = (1 << DEPTH) - 1, 1 << DEPTH
    forest = Forest(np.zeros((trees, inner), int), np.full((trees, inner), np.inf), np.zeros((trees, leaves)))
    for t in range(trees):
        rows = {1: r.integers(0, len(x), len(x))}
        for node in range(1, 2 * leaves):
            own = rows.pop(node, np.zeros(0, int))
            share = y[own].mean() if len(own) else None
            if node >= leaves:
                forest.leaf[t, node - leaves] = share if share is not None else forest.leaf[t, max(0, node - leaves - 1)]
                continue
            best = (0.0, 0, np.inf)
            if share not in (None, 0.0, 1.0):
                for f in r.choice(x.shape[1], FEATURES_A_SPLIT, replace=False):
                    order = own[np.argsort(x[own, f], kind="stable")]
                    v, ones = x[order, f], np.cumsum(y[order])
                    cut = np.flatnonzero(v[1:] > v[:-1])
                    if len(cut):
                        left, n = cut + 1.0, len(own)
                        a, b = ones[cut] / left, (ones[-1] - ones[cut]) / (n - left)
                        gain = share * (1 - share) - (left * a * (1 - a) + (n - left) * b * (1 - b)) / n
                        k = gain.argmax()
                        if gain[k] > best[0] + 1e-12:
                            best = (gain[k], f, (v[cut[k]] + v[cut[k] + 1]) / 2)
            forest.feature[t, node - 1], forest.threshold[t, node - 1] = best[1], best[2]
            right = x[own, best[1]] > best[2] if len(own) else np.zeros(0, bool)
            rows[2 * node], rows[2 * node + 1] = own[~right], own[right]
    return forest


def proposed(findings: DataFrame) -> DataFrame:
    """Findings as the scanner splits their text: a candidate in a finding's match has its label, one before it none."""
    quote = F.regexp_extract("before", "[\"']$", 0)
    behind = F.when(F.col("before").rlike("://[^/]*:$"), "@host").otherwise(quote)
    found = F.explode(matches(F.concat("before", "match", behind), CANDIDATE, joined=True))
    rows = findings.select("label", F.length("before").alias("from"), found.alias("m"))
    return rows.select("m.before", "m.match", F.when(F.col("m.end") > F.col("from"), F.col("label")).otherwise(0).alias("label"))


@dataclass
class Scanner:
    """A forest and the dictionary that its features were made with."""

    forest: Forest
    words: list[str]

    def describe(self, match: Column, before: Column) -> Column:
        return describe(match, before, self.words)

    def score(self, match: Column, before: Column) -> Column:
        """Share of the trees' votes for a secret."""
        table_of = lambda a, kind: F.array(*(F.array(*(F.lit(kind(v)) for v in row)) for row in a))
        feature, threshold, leaf = table_of(self.forest.feature, int), table_of(self.forest.threshold, float), table_of(self.forest.leaf, float)

        def votes(x):
            def tree(t):
                step = lambda node, _: 2 * node + F.when(F.get(x, F.get(F.get(feature, t), node - 1)) > F.get(F.get(threshold, t), node - 1), 1).otherwise(0)
                return F.get(F.get(leaf, t), F.aggregate(F.sequence(F.lit(1), F.lit(DEPTH)), F.lit(1), step) - (1 << DEPTH))

            return F.aggregate(F.sequence(F.lit(0), F.lit(len(self.forest.leaf) - 1)), F.lit(0.0), lambda s, t: s + tree(t)) / len(self.forest.leaf)

        return let(self.describe(match, before), votes)


def train(findings: DataFrame, words: list[str] = (), bound: int = FINDINGS) -> Scanner:
    """A scanner from labelled findings (``before``, ``match``, ``label``), ``bound`` of them at most, and a dictionary."""
    rows = proposed(findings).select(describe(F.col("match"), F.col("before"), list(words)).alias("x"), F.col("label").cast("double").alias("y"), F.xxhash64("match", "before").alias("h"))
    got = rows.orderBy("h", "y", "x").limit(bound).collect()
    return Scanner(grow(np.array([r["x"] for r in got]), np.array([r["y"] for r in got])), list(words))


def trained(docs: DataFrame, text_col: str = "text") -> Scanner:
    """A scanner from the made findings and the words of ``docs``."""
    return train(labelled_findings(docs.sparkSession), dictionary(docs, text_col))


def scan(docs: DataFrame, scanner: Scanner, text_col: str = "text", sure: float = SURE) -> DataFrame:
    """``docs`` with ``n_candidates`` and ``secrets``: array of ``start``, ``end``, ``score`` in order.

    Null and empty texts have none; repeated rows give the same findings; an
    empty table gives an empty result; columns of these names are replaced.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    described = F.transform(matches(text, CANDIDATE, joined=True), lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), scanner.score(m["match"], m["before"]).alias("score")))
    return docs.withColumn("secrets", described).withColumn("n_candidates", F.size("secrets").cast("long")).withColumn("secrets", F.filter("secrets", lambda s: s["score"] >= sure))


def redact(docs: DataFrame, scanner: Scanner, text_col: str = "text", sure: float = SURE, mark: str = MARK) -> DataFrame:
    """``docs`` with every secret in the text replaced by ``mark``; null texts stay null."""
    put = lambda m: F.when(scanner.score(m["match"], m["before"]) >= sure, F.lit(mark)).otherwise(m["match"])
    return docs.withColumn(text_col, rewrite(F.col(text_col), CANDIDATE, put, joined=True))


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = scan(docs, trained(docs))
    return found.select(
        "doc_id", "n_candidates", F.size("secrets").cast("long").alias("n_secrets"),
        F.array_join(F.transform("secrets", lambda s: F.concat_ws(":", s["start"], s["end"])), ",").alias("spans"),
        F.coalesce(F.array_max(F.transform("secrets", lambda s: s["score"])), F.lit(0.0)).alias("top_score"),
    )
