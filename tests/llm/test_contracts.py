"""Every opN query on a small table with nulls, repeats, long texts and clashing columns: all contract columns against brute force."""

import base64
import hashlib
import random
import zlib

import numpy as np
from nnscope import _tokenizer_assets as tokenizers
import pytest
from pyspark.sql import functions as F

from nnscope.llm import registry
from test_operators import ODD, WORD, base_spans, components, shingles, texts

DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long"
CLASHING = ["id", "tx_id", "tx_label", "mix_size", "mix_range", "pii", "pii_candidates", "letters", "lang_pred", "row", "own", "print", "nx_range", "cls", "secrets", "toxic", "score"]


def write(spark, folder, rows, labels, vectors):
    extra = [F.lit("x").alias(c) for c in CLASHING]
    spark.createDataFrame(rows, DOCUMENTS).select("*", *extra).repartition(3).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").select("*", F.lit("x").alias("text"), F.lit("x").alias("tx_id")).write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>").select("*", *(F.lit("x").alias(c) for c in ("id", "block", "cell", "copies", "links"))).write.parquet(f"{folder}/embeddings.parquet")


@pytest.fixture(scope="module")
def made():
    r = random.Random(2)
    plain = texts(40, seed=4)
    lines = [plain[i] + (" idiot moron" * 3 if i % 4 == 0 else "") + (f" write a.b{i}@c.de or call +1 (202) 555-01{i:02d}" if i % 5 == 0 else "") for i in range(len(plain))]
    rows = [(i, t, ["en", None, "de"][i % 3], [None, "s1", "s2", "s1"][i % 4], len(t or "")) for i, t in enumerate(lines + ODD)]
    rows += [rows[3], (None, "no id here at all", "en", "s1", 17), (7, "another text of an id", "de", "s2", 21)]
    labels = [(i, i % 2, int(i % 4 == 0)) for i in range(len(lines))] + [(3, 1, None), (None, 1, 1)]
    g = np.random.default_rng(1)
    x = g.normal(size=(60, 12))
    x[40:] = x[:20] + 0.05 * g.normal(size=(20, 12))
    vectors = [(i, [float(v) for v in row]) for i, row in enumerate(x.astype(np.float32))] + [(100, None), (101, [0.0] * 12), (102, [float("nan")] * 12)]
    return rows, labels, vectors, r


@pytest.fixture(scope="module")
def folder(spark, made, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables") / "full")
    write(spark, path, *made[:3])
    return path


def run(spark, folder, number):
    (name,) = [n for n in registry.queries() if n.startswith(f"op{number}_")]
    return registry.queries()[name](spark, folder)


def by_row(got, *columns):
    """Result rows as sorted tuples, the id first."""
    assert set(("doc_id", *columns)) <= set(got.columns)
    return sorted((tuple(r[c] for c in ("doc_id", *columns)) for r in got.collect()), key=str)


def want(made, f):
    return sorted(((d, *f(d, t or "")) for d, t, *_ in made[0]), key=str)


def fold(i, n):
    return zlib.crc32((str(i) if i is not None else "").encode()) % n


def test_op1(spark, made, folder):
    got = run(spark, folder, 1)
    assert [f.dataType.simpleString() for f in got.select("size", "source_size", "target", "taken").schema] == ["bigint", "bigint", "double", "bigint"]
    sums, rows = {}, {}
    for d, t, _, s, _ in made[0]:
        sums[s] = sums.get(s, 0) + len(WORD.findall(t or ""))
        rows.setdefault(d, []).append((s, len(WORD.findall(t or ""))))
    taken = {}
    for r in got.collect():
        assert r["taken"] <= 2 * r["size"] and any(n == r["size"] and sums[s] == r["source_size"] for s, n in rows[r["doc_id"]])
        taken.setdefault((r["source_size"], r["target"]), []).append(r["taken"])
    assert all(abs(sum(v) - target) <= 0.5 for (_, target), v in taken.items()) and got.count() == len(made[0])


def test_op2(spark, made, folder):
    got = run(spark, folder, 2)
    assert got.count() == len(made[0]) and all(r["n_secrets"] <= r["n_candidates"] and 0 <= r["top_score"] <= 1 for r in got.collect())


def test_op3(spark, made, folder):
    got = by_row(run(spark, folder, 3), "held_out", "score", "predicted")
    assert sorted(str((d, h)) for d, h, _, _ in got) == sorted(str((d, fold(d, 3) == 1)) for d, *_ in made[0])
    assert all(0 <= s <= 1 and p == int(s >= 0.7) for _, _, s, p in got)
    toxic = {d: t for d, _, t in made[1] if d is not None}
    held = [(p, toxic[d]) for d, h, _, p in got if h and d in toxic and d != 3 and d != 7]
    assert sum(p == t for p, t in held) >= 0.9 * len(held)


def test_op4(spark, made, folder):
    kinds = ("email", "ip", "card", "phone")

    def of(d, t):
        base = base_spans(t)
        shown = ",".join(f"{k}:{a}:{b}" for k in kinds for kk, a, b in sorted(base, key=lambda x: x[1]) if kk == k)
        return tuple(sum(k == kk for kk, _, _ in base) for k in kinds) + (hashlib.sha256(shown.encode()).hexdigest(),)

    out = run(spark, folder, 4)
    got = by_row(out, *(f"n_{k}" for k in kinds), "base_sha256")
    assert got == want(made, of)
    for r in out.collect():
        assert len([x for x in r["spans"].split(",") if x]) >= sum(r[f"n_{k}"] for k in kinds)


def test_op5(spark, made, folder):
    got = run(spark, folder, 5).collect()
    assert sorted(str((r["doc_id"], r["held_out"])) for r in got) == sorted(str((d, fold(d, 4) == 2)) for d, *_ in made[0])
    letters = {d: any(c.isalpha() for c in t or "") for d, t, *_ in made[0]}
    assert all((r["lang_pred"] == "und") == (not letters[r["doc_id"]]) and r["lang_pred"] in ("und", "en", "de") and 0 <= r["score"] <= 1 for r in got)


def test_op6(spark, made, folder):
    got = {r["vec_id"]: r for r in run(spark, folder, 6).collect()}
    x = np.array([v for _, v in made[2][:60]], np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    near = x @ x.T >= 0.95
    np.fill_diagonal(near, False)
    parts = components(60, lambda i, j: near[i, j]) + [100, 101, 102]
    links = near.sum(axis=1).tolist() + [0, 0, 0]
    assert [(got[v]["n_links"], got[v]["component_id"], got[v]["kept"]) for v, _ in made[2]] == [(n, c, c == v) for n, c, (v, _) in zip(links, parts, made[2])]


def test_op7(spark, made, folder):
    got = run(spark, folder, 7).collect()
    rows = sorted((r for r in made[0] if r[0] is not None), key=lambda r: r[0])
    s = [shingles(t) for _, t, *_ in rows]
    ids = [r[0] for r in rows]
    parts = components(len(s), lambda i, j: ids[i] == ids[j] or bool(s[i] and s[j]) and 100 * len(s[i] & s[j]) >= 85 * len(s[i] | s[j]))
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in got if r["doc_id"] is not None) == sorted((i, len(x), ids[p], ids[p] == i) for i, x, p in zip(ids, s, parts))
    assert [(r["n_shingles"], r["component_id"], r["kept"]) for r in got if r["doc_id"] is None] == [(1, None, True)]


def test_op8(spark, made, folder):
    got = run(spark, folder, 8).collect()
    assert sorted(str((r["doc_id"], r["n_chars"])) for r in got) == sorted(str((d, len(t or ""))) for d, t, *_ in made[0])
    t = {d: x or "" for d, x, *_ in made[0] if [r[0] for r in made[0]].count(d) == 1 and d is not None}
    for r in got:
        d = r["doc_id"]
        assert 0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1 and set(r["fingerprint"]) <= set("0123456789ABCDEF")
        if d in t and d + 1 in t:
            cut = len(t[d]) // 4
            assert r["edited_sha256"] == hashlib.sha256((t[d][: len(t[d]) - cut] + t[d + 1][:cut]).encode()).hexdigest()


def test_op9(spark, made, folder):
    import tiktoken

    with open(tokenizers.path("byte_bpe_50k.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    library = tiktoken.Encoding("own", pat_str=tokenizers.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def of(d, t):
        ids = np.array(library.encode_ordinary(t), "<u4")
        return len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()

    assert by_row(run(spark, folder, 9), "n_tokens", "ids_sha256", "decoded_sha256") == want(made, of)


def test_op10(spark, made, folder):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=tokenizers.path("piece_bpe_32k.model"))
    n = lambda t: len(library.encode(t))
    assert by_row(run(spark, folder, 10), "n_bytes", "n_tokens", "over_limit") == want(made, lambda d, t: (len(t.encode()), n(t), n(t) > 4096))


def test_empty_tables(spark, tmp_path):
    write(spark, str(tmp_path / "none"), [], [], [])
    for number in range(1, 11):
        assert run(spark, str(tmp_path / "none"), number).count() == 0, number
