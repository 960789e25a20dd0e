"""Queries with SQL against it, on the given tables and on vectors with planted links."""

import duckdb
import numpy as np
import pytest

from nnscope.llm import registry


def equal(spark, folder, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings"):
        con.execute(f"create view {t} as select * from read_parquet('{folder}/{t}.parquet{'' if folder.startswith('/root/testdata') else '/*.parquet'}')")
    got, want = registry.queries()[name](spark, folder).toPandas(), con.sql(registry.oracle_sql()[name]).df()
    k = sorted(want.columns)
    assert k == sorted(got.columns)
    rows = lambda d: sorted(map(str, d[k].astype(object).where(d[k].notna(), None).itertuples(index=False, name=None)))
    assert rows(got) == rows(want)
    return want


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, sf, name):
    equal(spark, sf, name)


def test_planted_links(spark, sf, tmp_path):
    g = np.random.default_rng(5)
    x = g.normal(size=(400, 64)).astype(np.float32)
    for i in range(0, 300, 6):  # chains: each near the one before, the ends less so
        for j in range(1, 5):
            x[i + j] = x[i + j - 1] + 0.28 * g.normal(size=64)
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)] + [(400, None), (401, [0.0] * 64), (402, [float("nan")] * 64), (403, [float(c) for c in x[5]]), (404, [])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    spark.read.parquet(f"{sf}/documents.parquet").write.parquet(f"{tmp_path}/documents.parquet")
    want = equal(spark, str(tmp_path), "op6_embedding_near_duplicates")
    assert (want["n_links"] > 0).sum() > 100
