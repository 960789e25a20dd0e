import numpy as np
import pytest

from nnscope.functions import kernels
from nnscope.operators import cellgrid, cells, knn, pruning, tilecount, tilewise
from nnscope.plans import base, registry
from nnscope.sources import fixtures as fx
from nnscope.sources.schema import DOMAIN, UOBJ
from nnscope.sources.store import materialise
from pyspark.sql import functions as F
from test_queries import rows


@pytest.mark.parametrize("k", [1, 12])
def test_neighbours_by_tiles(spark, monkeypatch, k):
    """Small tiles of a cluster and of scattered objects, some at one place, leave objects open; all equal the joins."""
    monkeypatch.setattr(tilewise, "TILE", 20)
    g = np.random.default_rng(8)
    at = np.vstack((5000 + 60 * g.normal(size=(150, 2)), g.uniform(0, 10000, size=(40, 2)), [[1, 1], [9999, 9999], [9999, 9999]]))
    o = spark.createDataFrame([(i, float(x), float(y), float(i % 4) * 10) for i, (x, y) in enumerate(at)], UOBJ)
    open_ = {r["oid"] for r in tilewise.neighbours(o, k).where("cand IS NULL").collect()}
    assert len(open_) < len(at) and (k == 1 or open_)
    want = knn.self_knn(o, k)
    assert rows(knn.self_knn_by_tiles(o, k).select(want.columns)) == rows(want)


def test_neighbours_of_one_object_and_none(spark, sf):
    one = fx.objects(spark, sf, "customer_u").where("oid = 1")
    assert knn.self_knn_by_tiles(one, 3).count() == 0
    assert knn.self_knn_by_tiles(one.where("oid = 2"), 3).count() == 0


@pytest.mark.parametrize("mode", ["all_k", "sector_disjoint", "random"])
def test_counts_equal_lists(spark, sf, monkeypatch, mode):
    """Sizes of the lists of the joins, by cells on small tiles and by direct tests."""
    o = fx.objects(spark, sf, "customer_u").unionByName(fx.objects(spark, sf, "toy7").withColumn("oid", -1 - F.col("oid")))
    regions = pruning.initial_region(o, pruning.anchors(o, knn.self_knn(o, 8), mode))
    want = rows(regions.select("oid", F.round("d", 6)))
    monkeypatch.setattr(tilewise, "TILE", 30)
    regions = materialise(pruning.first_regions(o, 8, anchor_mode=mode))
    assert rows(regions.select("oid", F.round("d", 6))) == want
    monkeypatch.setattr(tilecount, "PARTS", 3)
    for points, direct, tight in ((40, 0, False), (40, 2000, True), (10**6, 0, True)):
        monkeypatch.setattr(tilecount, "POINTS", points)
        monkeypatch.setattr(tilecount, "DIRECT", direct)
        pairs = pruning.halo(regions, o, tight)
        for hull in (False, True):
            got = pruning.candidate_counts(regions, o, hull, tight)
            assert got.count() == regions.count()
            assert rows(got.where("n > 0")) == rows((pruning.in_hull(pairs) if hull else pairs).groupBy("oid").agg(F.count("*").alias("n")))


def test_counts_on_borders():
    """Radii of all kinds, points at one place and areas beyond the points: as testing every point."""
    g = np.random.default_rng(1)
    x, y, r = g.uniform(0, 2000, 3000), g.uniform(0, 2000, 3000).round(-1), g.choice([0.0, 5.0, 40.0], 3000)
    p = tilecount.Points(np.arange(3000), x, y, r)
    for i in g.integers(0, 3000, 60):
        d = float(g.choice([1.0, 30.0, 300.0, 5000.0]))
        turn = g.uniform(0, 2 * np.pi, 5)
        for verts in (None, np.column_stack((x[i] + d * np.cos(turn), y[i] + d * np.sin(turn) / 2))):
            for tight in (False, True):
                kept = p._kept(np.arange(3000), (x[i], y[i], r[i]), d, verts, tight)
                assert p.count(i, (x[i], y[i], r[i]), d, verts, tight) == kept[p.oid != i].sum()


def test_measures_by_tiles(spark, sf, monkeypatch):
    """Cells measured in their tiles, and those of open objects, equal cells of written candidates."""
    o = fx.objects(spark, sf, "customer_u").where("cx < 3000 AND cy < 5000").unionByName(spark.createDataFrame([(-1, 9990.0, 9990.0, 20.0)], UOBJ))
    tell = lambda df: rows(df.select("oid", F.round("area", 2).alias("area"), F.round("reach", 4).alias("reach"), "arcs_n"))
    want = tell(cells.measure(cells.envelope(pruning.candidate_shapers(o, k=2))))
    assert tell(cells.measured(o, k=2)) == want
    monkeypatch.setattr(tilewise, "TILE", 5)
    assert {r[0] for r in tilewise.measures(o, 2).select("lacks").distinct().collect()} > {tilewise.DONE}
    assert tell(cells.measured(o, k=2)) == want


@pytest.mark.parametrize("at_once", [50, 200_000])
def test_nodes_met_are_those_that_no_candidate_rules_out(monkeypatch, at_once):
    monkeypatch.setattr(kernels, "AT_ONCE", at_once)
    g = np.random.default_rng(3)
    o = np.column_stack((g.uniform(3000, 5000, (60, 2)), g.choice([0.0, 20.0, 150.0], 60)))
    o[1] = o[0]
    lists = [g.permutation(np.delete(np.arange(60), i))[: g.integers(0, 60)] for i in range(60)]
    begin = np.concatenate(([0], np.cumsum([len(c) for c in lists])))
    got = kernels.nodes_met(o, begin, o[np.concatenate(lists)], np.arange(60), np.ones(60, np.int64), 0, 6)
    want, open_ = [], [(i, 1, 0, 0, 0) for i in range(60)]
    while open_:
        i, node, level, ix, iy = open_.pop()
        side = DOMAIN.side / 2**level
        square = [[ix * side + a * side, iy * side + b * side] for a, b in ((0, 0), (1, 0), (1, 1), (0, 1))]
        if any(kernels.poly_in_zone(o[i], o[j], square) for j in lists[i]):
            continue
        want += [(i, node, level)] * (level > 0)
        open_ += [(i, 4 * node + k, level + 1, 2 * ix + (k & 1), 2 * iy + (k >> 1)) for k in range(4)] * (level < 6)
    assert sorted(zip(*(v.tolist() for v in got))) == sorted(want)
    deeper = kernels.nodes_met(o, begin, o[np.concatenate(lists)], got[0][got[2] == 3], got[1][got[2] == 3], 3, 3)
    assert sorted(zip(*(v.tolist() for v in deeper))) == sorted(w for w in want if w[2] > 3)


def test_grid_by_tiles_equals_grid_of_candidates(spark, sf, monkeypatch):
    """Objects dealt in their tiles, those a tile leaves open, and levels below the first: leaves and entries are the same."""
    monkeypatch.setattr(tilewise, "TILE", 5)
    o = fx.objects(spark, sf, "customer_u").where("cx < 3000 AND cy < 5000").unionByName(spark.createDataFrame([(-1, 9990.0, 9990.0, 20.0)], UOBJ))
    assert not tilewise.nodes(o, 2, 1).where("node IS NULL").isEmpty()
    lists = pruning.candidate_shapers(o, k=2)
    kw = {"page": 4, "max_nonleaf": 60, "max_level": 5}
    want, got = cellgrid.build(lists, **kw), cellgrid.build_by_tiles(o, k=2, **kw)
    assert got.nonleaf == want.nonleaf and rows(got.entries) == rows(want.entries)
    assert got.leaves.agg(F.max("level")).first()[0] == 5


def test_grid_of_customers_writes_no_candidates(spark, sf, monkeypatch):
    """Within its first levels a grid needs no lists, which are most of its cost on large tables."""

    def none(*args, **kw):
        raise AssertionError("candidates were written")

    monkeypatch.setattr(base, "candidates", none)
    g = base.grid(spark, sf, max_level=2)
    assert g.nonleaf == 5 and g.entries.select("oid").distinct().count() == fx.objects(spark, sf, "customer_u").count()


def test_own_pdfs_are_not_broadcast(spark, sf):
    """A few MB of keys become hundreds of MB of distributions in the driver."""
    plan = registry.queries()["pnn_prob_own_pdf"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin [oid#" in plan


def test_many_envelopes_equal_clipping():
    """Cells found together, of lists of all lengths, copies and places outside among them, equal those clipped one edge at a time."""
    g = np.random.default_rng(5)
    o = np.column_stack((g.uniform(0, 10000, (40, 2)), g.choice([0.0, 20.0, 90.0], 40)))
    lists = [np.column_stack((p[:2] + g.normal(0, 300, (n, 2)), g.choice([0.0, 20.0], n))) for p, n in zip(o, g.integers(0, 40, 40))]
    lists = [np.vstack((v, v[:3])) for v in lists]
    arcs = kernels.envelopes(o, np.concatenate(([0], np.cumsum([len(v) for v in lists]))), np.vstack(lists))
    for p, v, a, reach in zip(o, lists, arcs.areas(), arcs.reach(o)):
        want = kernels.clipped_cell(p, v)
        far = kernels.corners(p[:2], want)
        assert np.isclose(a, kernels.area(want)) and np.isclose(reach, np.hypot(*(far - p[:2]).T).max())


def test_cells_in_crowds_take_little_memory():
    """Many edges close together were compared pair by pair in every direction where two cross: gigabytes."""
    import tracemalloc

    g = np.random.default_rng(2)
    p = {"oid": np.arange(2500), "cx": g.uniform(4750, 5250, 2500), "cy": g.uniform(4750, 5250, 2500), "r": np.full(2500, 20.0)}
    p["own"] = np.hypot(p["cx"] - 5000, p["cy"] - 5000) < 8
    tracemalloc.start()
    got = tilewise.tile(p, 64, 230.0, 10**6, DOMAIN, True, measure=True)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert got["place"] and set(got["lacks"]) == {tilewise.DONE} and peak < 120e6


def test_refined_grid_and_areas_by_tiles(spark, sf, monkeypatch):
    """Exact shapers, and areas of exact cells, found in the tiles: grids and areas are those of written candidates."""
    monkeypatch.setattr(tilewise, "TILE", 5)
    o = materialise(fx.objects(spark, sf, "customer_u").where("cx < 3000 AND cy < 5000").unionByName(spark.createDataFrame([(-1, 9990.0, 9990.0, 20.0)], UOBJ)))
    lists, kw = pruning.candidate_shapers(o, k=2), {"page": 4, "max_nonleaf": 60, "max_level": 4}
    got, areas = cellgrid.build_with_areas(o, k=2, lists=lambda: lists, **kw)
    assert rows(got.entries) == rows(cellgrid.build(lists, **kw).entries)
    tell = lambda df: rows(df.select("oid", F.round("area", 2).alias("area")))
    assert tell(areas) == tell(cells.measure(cells.envelope(lists)))
    refined = cellgrid.build_by_tiles(o, k=2, lists=lambda: lists, refine=True, **kw)
    assert rows(refined.entries) == rows(cellgrid.build(cellgrid.exact_shapers(lists), **kw).entries)


@pytest.mark.parametrize("make", [lambda s, sf: base.grid(s, sf, method="refine", max_level=2), lambda s, sf: base.grid_with_areas(s, sf)[1]])
def test_shapers_and_areas_of_customers_write_no_candidates(spark, sf, monkeypatch, make):
    def none(*args, **kw):
        raise AssertionError("candidates were written")

    monkeypatch.setattr(base, "candidates", none)
    monkeypatch.setattr(base, "SMALL", base.SMALL | {"max_level": 2})
    monkeypatch.setattr(base, "_KEPT", {})
    assert make(spark, sf)


def test_circles_of_keys_in_batches(spark, monkeypatch):
    """Keys over many batches, of one sample, on a line and with many samples: circles as of all samples at once; no sample is copied once a direction."""
    from nnscope.operators import enclosing

    g = np.random.default_rng(4)
    data = [(1, 5.0, 5.0)] * 3 + [(2, float(i), 2.0 * i) for i in range(9)] + [(k, *map(float, g.uniform(0, 9, 2).round(1))) for k in range(3, 40) for _ in range(k)]
    monkeypatch.setattr(enclosing, "MANY", 6)
    df = spark.createDataFrame([data[i] for i in g.permutation(len(data))], "oid long, x double, y double")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    try:
        out = enclosing.mbc(df)
        got = {r["oid"]: (r["cx"], r["cy"], r["r"]) for r in out.collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert "Generate explode" not in out._jdf.queryExecution().executedPlan().toString()
    assert set(got) == set(range(1, 40))
    for k in got:
        assert np.allclose(got[k], kernels.enclosing_circle(np.array([d[1:] for d in data if d[0] == k])), atol=1e-9)


def test_ties_among_the_nearest():
    """Of places equally far the first ones; whole rows are not sorted for them."""
    dmin = np.array([[0.0, 3.0, 0.0, 0.0, 1.0], [2.0, 1.0, 1.0, 1.0, 0.0]])
    assert [sorted(r) for r in tilewise._nearest(dmin, 2).tolist()] == [[0, 2], [1, 4]]
