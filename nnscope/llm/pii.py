"""Personal data by weak supervision, inside Catalyst.

Candidates of each kind come from a strict and, for some kinds, a looser
pattern. Four labelers vote on each candidate (yes, no, abstain): the format's
own rule, a gazetteer, the words before it, and its borders. Expectation
maximisation estimates how reliable each labeler is from the counts of vote
patterns alone, and its posteriors train a logistic span classifier over
votes and shape. Valid matches of the strict patterns are always spans; other
candidates become spans where the classifier is sure. Only counts of vote
patterns and shapes, at most a few thousand rows, reach the driver.
"""

from __future__ import annotations

from math import exp, log

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import let, materialise, table, text_or_empty
from nnscope.llm.spans import matches

KINDS = ("email", "ip", "card", "phone")
_LOCAL = "[A-Za-z0-9._%+-]"
#: The strict patterns, so written that no start is tried twice and none recurses.
#: \G lets a match begin right behind the last one; elsewhere it begins where its run of characters does.
STRICT = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){12,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
LOOSE = {
    "email": rf"(?<!{_LOCAL}){_LOCAL}++ ?(?:\[at\]|\(at\)) ?[A-Za-z0-9-]++(?: ?(?:\[dot\]|\(dot\)) ?[A-Za-z0-9-]++|\.[A-Za-z0-9-]++)++",
    "phone": r"(?<![0-9+(])(?<![0-9][ ().-])(?<![0-9][ ().-]{2})(?:\([0-9]{3}\) ?|[0-9]{3}[. -])[0-9]{3}[. -][0-9]{4}(?![ .-]?[0-9])",
}
_PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
#: Gazetteers and context words.
GAZETTEER = {
    "email": r"(?i)(?:\.|[\[(]dot[\])] ?)(?:com|org|net|edu|gov|info|io|de|fr|es|uk|eu|co|us|ch|at|it|nl)$",
    "ip": r"^(?!0\.|127\.|255\.)",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[47]|6(?:011|5))",
    "phone": r"^\+?\(?[1-9]",
}
FOR_IT = {
    "email": r"(?i)(?:e-?mail|contact|write|courriel|correo|kontakt)\W*$",
    "ip": r"(?i)(?:\bip|host|addr\w*|server|from)\W*$",
    "card": r"(?i)(?:card|visa|credit|karte|carte|tarjeta|payment)\W*$",
    "phone": r"(?i)(?:tel\w*|phone|call|mobile|fax|whatsapp)\W*$",
}
AGAINST = r"(?i)(?:version|isbn|order|invoice|serial|sku|part|ref|hash|commit|build|v)\W*$"
SURE = 0.9
LABELERS = ("rule", "gazetteer", "context", "border")


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _luhn(match: Column) -> Column:
    def total(d):
        twice = lambda v: F.when(v > 4, 2 * v - 9).otherwise(2 * v)
        digit = lambda i: F.substring(d, F.length(d) - i, F.lit(1)).cast("int")
        return F.aggregate(F.sequence(F.lit(0), F.length(d) - 1), F.lit(0), lambda s, i: s + let(digit(i), lambda v: F.when(i % 2 == 1, twice(v)).otherwise(v)))

    return let(_digits(match), total) % 10 == 0


def _valid(kind: str, match: Column) -> Column:
    if kind == "ip":
        return match.rlike(rf"^{_PART}(?:\.{_PART}){{3}}$")
    if kind == "card":
        return _luhn(match)
    if kind == "phone":
        return F.length(_digits(match)).between(9, 15)
    return F.lit(True)


def candidates(text: Column) -> Column:
    """Array of ``kind`` (number), ``start``, ``end``, ``base`` and the votes and shape of every candidate."""
    out = []
    for k, kind in enumerate(KINDS):
        for pattern, strict in ((STRICT[kind], True), (LOOSE.get(kind), False)):
            if pattern is not None:
                out.append(F.transform(matches(text, pattern), _described(k, strict)))
    return F.concat(*out)


def _described(k: int, strict: bool):
    kind = KINDS[k]

    def vote(yes: Column, no: Column | None = None) -> Column:
        return F.when(yes, 1).when(F.lit(True) if no is None else no, -1).otherwise(0)

    def one(m: Column) -> Column:
        before, after = m["before"], m["after"]
        ok = _valid(kind, m["match"]) if strict else F.lit(False)
        return F.struct(
            F.lit(k).alias("kind"), m["start"].alias("start"), m["end"].alias("end"), ok.alias("base"),
            (vote(ok) if strict else F.lit(0)).alias("rule"),
            vote(m["match"].rlike(GAZETTEER[kind])).alias("gazetteer"),
            vote(before.rlike(FOR_IT[kind]), before.rlike(AGAINST)).alias("context"),
            vote(~before.rlike(r"[\p{L}\p{N}_]$") & ~after.rlike(r"^[\p{L}\p{N}_]")).alias("border"),
            F.least(F.lit(7), F.floor(F.length(_digits(m["match"])) / 3)).cast("int").alias("size"),
        )

    return one


def reliabilities(counts: dict[tuple[int, ...], float], rounds: int = 50) -> tuple[float, list[dict[int, tuple[float, float]]], dict[tuple[int, ...], float]]:
    """Share of true candidates, each labeler's chance of each vote if (false, true), and each pattern's posterior."""
    total = sum(counts.values())
    post = {v: min(0.95, max(0.05, 0.5 + 0.2 * sum(v))) for v in counts}
    for _ in range(rounds):
        yes = sum(n * post[v] for v, n in counts.items())
        share = min(0.99, max(0.01, yes / total))
        table = []
        for i in range(len(LABELERS)):
            t = {}
            for vote in (-1, 0, 1):
                a = sum(n * (1 - post[v]) for v, n in counts.items() if v[i] == vote)
                b = sum(n * post[v] for v, n in counts.items() if v[i] == vote)
                t[vote] = ((a + 1) / (total - yes + 3), (b + 1) / (yes + 3))
            table.append(t)
        post = {}
        for v in counts:
            z = log(share / (1 - share)) + sum(log(table[i][x][1] / table[i][x][0]) for i, x in enumerate(v))
            post[v] = 1 / (1 + exp(-max(-50.0, min(50.0, z))))
    return share, table, post


def _features(votes: tuple[int, ...], size: int) -> list[int]:
    """Numbers of the features that are on: one per labeler and vote, one per size."""
    return [3 * i + v + 1 for i, v in enumerate(votes)] + [3 * len(votes) + size]


def classifier(cells: dict[tuple[tuple[int, ...], int], float], post: dict[tuple[int, ...], float], rounds: int = 300, rate: float = 0.5) -> list[float]:
    """Weights of a logistic model (the last one is its constant) fitted to the posteriors by gradient steps."""
    n = 3 * len(LABELERS) + 8
    w, total = [0.0] * (n + 1), sum(cells.values())
    for _ in range(rounds):
        g = [1e-3 * x for x in w]
        for (votes, size), count in cells.items():
            on = [*_features(votes, size), n]
            p = 1 / (1 + exp(-max(-50.0, min(50.0, sum(w[i] for i in on)))))
            for i in on:
                g[i] += count / total * (p - post[votes])
        w = [x - rate * y for x, y in zip(w, g)]
    return w


#: Column of the candidates between finding and judging them.
CANDIDATES = "pii_candidates"


def described(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the candidates of every whole text; a null text has none."""
    return docs.withColumn(CANDIDATES, candidates(F.coalesce(F.col(text_col), F.lit(""))))


def fit(found: DataFrame) -> dict[str, list[float]]:
    """Weights of the span classifier of each kind that has candidates, from rows that ``described`` gave."""
    rows = found.select(F.explode(CANDIDATES).alias("c"))
    cells = rows.groupBy("c.kind", *(f"c.{x}" for x in LABELERS), "c.size").count().collect()
    out = {}
    for k, kind in enumerate(KINDS):
        own = {(tuple(r[x] for x in LABELERS), r["size"]): float(r["count"]) for r in sorted(cells) if r["kind"] == k}
        if own:
            votes: dict[tuple[int, ...], float] = {}
            for (v, _), n in own.items():
                votes[v] = votes.get(v, 0.0) + n
            out[kind] = classifier(own, reliabilities(votes)[2])
    return out


def _log_odds(c: Column, weights: list[float]) -> Column:
    w = F.array(*(F.lit(float(x)) for x in weights))
    z = F.lit(float(weights[-1])) + F.get(w, F.lit(3 * len(LABELERS)) + c["size"])
    for i, x in enumerate(LABELERS):
        z = z + F.get(w, F.lit(3 * i + 1) + c[x])
    return z


def judged(found: DataFrame, weights: dict[str, list[float]], sure: float = SURE) -> DataFrame:
    """Rows of ``described`` with ``pii`` in place of the candidates: ``kind``, ``start``, ``end``, ``base`` in the order of kinds and starts."""
    least = log(sure / (1 - sure))

    def accepted(c):
        added = F.lit(False)
        for k, kind in enumerate(KINDS):
            if kind in weights:
                added = added | ((c["kind"] == k) & (_log_odds(c, weights[kind]) >= least) & ((c["rule"] == 0) | (c["context"] == 1)))
        return c["base"] | added

    names = F.array(*(F.lit(k) for k in KINDS))
    spans = F.array_sort(F.transform(F.filter(CANDIDATES, accepted), lambda c: F.struct(c["kind"].alias("k"), c["start"].alias("start"), c["end"].alias("end"), c["base"].alias("base"))))
    named = F.transform(spans, lambda c: F.struct(F.get(names, c["k"]).alias("kind"), c["start"].alias("start"), c["end"].alias("end"), c["base"].alias("base")))
    return found.withColumn("pii", named).drop(CANDIDATES)


def personal_data(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the personal data of every whole text in ``pii``.

    The candidates are found once and written beside the rows; the classifier
    is fitted on them and judges them. Null and empty texts have none. Spans of
    one kind that begin together sort by their end; rows that repeat give the
    same spans each; an empty table gives an empty result. Columns named
    ``pii`` and ``pii_candidates`` are replaced.
    """
    found = materialise(described(docs.drop("pii", CANDIDATES), text_col))
    return judged(found, fit(found))


def _base_of(kind: str):
    return lambda s: s["base"] & (s["kind"] == kind)


def op4_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", text_or_empty().alias("text"))
    found = materialise(described(docs).drop("text"))
    found = judged(found, fit(found))
    shown = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    return found.select(
        "doc_id",
        *(F.size(F.filter("pii", _base_of(k))).cast("long").alias(f"n_{k}") for k in KINDS),
        F.sha2(shown(F.filter("pii", lambda s: s["base"])), 256).alias("base_sha256"),
        shown(F.col("pii")).alias("spans"),
    )
