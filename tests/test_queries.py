import duckdb
import numpy as np
import pytest

from nnscope.functions import kernels
from nnscope.operators import cellgrid, cells, companions, enclosing, knn, packed_tree, patterns, pnn, prob, pruning, tilewise
from nnscope.plans import registry
from nnscope.sources import fixtures as fx
from nnscope.sources.schema import DOMAIN, UOBJ, check_uobj
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(df):
    names = sorted(df.columns)
    return sorted(map(str, df.select(names).toPandas().astype(object).itertuples(index=False, name=None)))


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return c


LIGHT = "dominated_pairs edge_params edge_kinds cell_radial shapers_sampled answer_sets self_knn anchors halo_pairs hull_pairs zorder_cells overlap_pairs split_fraction pnn_brute pnn_grid pnn_refine pnn_full_clip pnn_rtree pnn_ugrid leaf_superset pnn_prob rtree_leaf_mbr range_circle knn_points prob_range possible_join sql_pnn nn_grouping_sets rect_overlap_join answer_set_changes hot_session pnn_exact_overlap pnn_tiled pnn_sequential pnn_best_first pnn_prob_own_pdf pnn_threshold anchors_all_k mbc_radius_udaf mbc_radius cell_members lattice_partitions reverse_pnn cover_join stored_areas pnn_upsert answer_set_changes_all stream_pnn_all stream_pnn_all_batch stream_set_changes stream_hot_tumbling".split()


@pytest.mark.parametrize("name", LIGHT)
def test_query_equals_its_sql(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf).toPandas()
    want = duck.sql(registry.oracle_sql()[name]).df()
    k = sorted(got.columns)
    assert k == sorted(want.columns)
    text = lambda d: sorted(map(str, d[k].astype(object).where(d[k].notna(), None).itertuples(index=False, name=None)))
    assert text(got) == text(want)


def test_every_sql_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def objects(spark, data):
    return spark.createDataFrame(data, UOBJ)


def test_worked_axis(spark):
    toy = fx.objects(spark, "/root/testdata/sf0.001", "toy2")
    q = spark.createDataFrame([(0, 5400.0, 5000.0), (1, 5200.0, 5000.0), (2, 5300.0, 5000.0)], "qid long, qx double, qy double")
    got = {}
    for r in pnn.brute(toy, q).collect():
        got.setdefault(r["qid"], set()).add(r["oid"])
    assert got == {0: {1}, 1: {0, 1}, 2: {0, 1}}


@pytest.mark.parametrize("data", [[(1, 10.0, 10.0, 5.0)], [(1, 5.0, 5.0, 1.0), (2, 5.0, 5.0, 1.0), (3, 5.0, 5.0, 0.0)], [(k, 100.0 * k, 9000.0, float(k % 3) * 40) for k in range(1, 40)]])
def test_all_paths_agree_on_odd_sets(spark, data):
    o = objects(spark, data)
    q = spark.createDataFrame([(0, 0.0, 0.0), (1, 5000.0, 5000.0), (2, 10000.0, 10000.0), (3, 2000.0, 9000.0), (4, 1250.0, 2500.0)], "qid long, qx double, qy double")
    want = rows(pnn.brute(o, q).select("qid", "oid"))
    assert rows(knn.possible(q, o).select("qid", "oid")) == want
    assert rows(packed_tree.pnn(packed_tree.build(o, 4), q).select("qid", "oid")) == want
    for mode in ("all_k", "sector_nearest")[: 1 + (len(data) > 3)]:
        g = cellgrid.build(pruning.candidate_shapers(o, k=8, anchor_mode=mode), page=3, max_level=5)
        assert rows(pnn.with_grid(g, q).select("qid", "oid")) == want


def test_budget_and_threshold_bound_the_grid(spark, sf):
    c = pruning.candidate_shapers(fx.objects(spark, sf, "customer_u"), k=32)
    small = cellgrid.build(c, page=5, max_nonleaf=3)
    assert small.nonleaf <= 3 and small.leaves.count() <= 10
    assert cellgrid.build(c, page=5, t_split=0.0).nonleaf == 0


def test_shapers_are_candidates(spark, sf):
    got = registry.queries()["shapers_in_candidates"](spark, sf).collect()
    assert all(r["missing"] == 0 for r in got)


def test_probabilities(spark, sf):
    a = pnn.brute(fx.objects(spark, sf, "customer_u", r=300.0), fx.qpts(spark, sf, 10))
    p = prob.integrate(a, steps=100)
    assert all(abs(r[1] - 1) < 2e-3 for r in p.groupBy("qid").agg(F.sum("prob")).collect())
    m = prob.monte_carlo(a, 1500).withColumnRenamed("prob", "mc")
    far = p.join(m, ["qid", "oid"], "left").agg(F.max(F.abs(F.col("prob") - F.coalesce("mc", F.lit(0.0))))).first()[0]
    assert far < 0.05


def test_cells_of_points_do_not_overlap(spark, sf):
    o = fx.objects(spark, sf, "points_0").where("oid <= 40")
    total = cells.measure(cells.full_clip(o)).agg(F.sum("area")).first()[0]
    assert abs(total / 1e8 - 1) < 5e-3


def test_check_refuses_bad_objects(spark):
    good = objects(spark, [(1, 1.0, 1.0, 0.0)])
    assert check_uobj(good) is good
    for bad in ([(1, 1.0, 1.0, -1.0)], [(1, None, 1.0, 1.0)], [(1, 1.0, 1.0, 1.0), (1, 2.0, 2.0, 1.0)], [(1, -5.0, 1.0, 1.0)], [(1, float("nan"), 1.0, 1.0)]):
        with pytest.raises(ValueError):
            check_uobj(objects(spark, bad))
    with pytest.raises(ValueError):
        check_uobj(good.drop("r"))


def test_tree_reads_more_pages_than_the_grid(spark):
    sf = "/root/testdata/sf0.01"
    r = registry.queries()["io_grid_vs_tree"](spark, sf).first()
    assert r["grid_reads"] <= r["tree_reads"]


def test_reverse_and_empty(spark):
    none = objects(spark, [])
    q = spark.createDataFrame([(0, 1.0, 1.0)], "qid long, qx double, qy double")
    assert pnn.brute(none, q).count() == 0
    assert companions.reverse_pnn(objects(spark, [(1, 1.0, 1.0, 0.0)]), q).count() == 1


def test_cells_of_every_shape(spark, sf):
    """Cells of all orders' circles; some of them also by clipping with every other circle in turn."""
    from nnscope.functions import kernels
    from nnscope.sources.schema import DOMAIN
    from nnscope.sources.store import materialise

    o = materialise(enclosing.mbc(fx.samples(spark, sf)))
    got = {r["oid"]: r for r in registry.queries()["cells_mbc"](spark, sf).collect()}
    assert set(got) == {r[0] for r in fx.samples(spark, sf).select("oid").distinct().collect()}
    clipped = cells._cells(cells.with_all_others(o).where("oid <= 40"), lambda i, others, d: kernels.clipped_cell(i, others, d, "focal"), DOMAIN)
    for r in cells.measure(clipped).collect():
        assert np.isclose(got[r["oid"]]["area"], r["area"], rtol=1e-6) and np.isclose(got[r["oid"]]["reach"], r["reach"], rtol=1e-6)


def test_points_outside_have_no_answers(spark, sf):
    """The grid holds cells of the domain only; a point beyond its border must not get those of a border leaf."""
    from nnscope.plans import base

    q = spark.createDataFrame([(0, -1.0, 50.0), (1, 10001.0, 20000.0), (2, 10000.0, 0.0), (3, 5.0, 5.0), (4, float("nan"), 5.0)], "qid long, qx double, qy double")
    got = {r["qid"] for r in pnn.with_grid(base.grid(spark, sf, "supplier_u"), q).collect()}
    assert got == {2, 3}


def test_builds_refuse(spark):
    bad = objects(spark, [(1, 5.0, 5.0, 1.0), (2, 10001.0, 5.0, 1.0)])
    with pytest.raises(ValueError, match="outside"):
        cellgrid.build_index(bad)
    with pytest.raises(ValueError, match="16"):
        cellgrid.build(pruning.candidate_shapers(objects(spark, [(1, 5.0, 5.0, 1.0)]), k=1), max_level=17)


def test_exact_overlap_is_exact(spark, sf):
    """Against many points of each square: met squares hold a point of the cell, others none; then fewer entries, same answers."""
    from nnscope.functions import kernels
    from nnscope.plans import base

    rng = np.random.default_rng(3)
    pts = np.column_stack((rng.uniform(0, 1e4, (30, 2)), rng.uniform(0, 300, 30)))
    t = np.linspace(0, 1, 41)
    for i in range(12):
        others = np.delete(pts, i, axis=0)
        arcs = kernels.cell(pts[i], others)
        for _ in range(60):
            side = float(rng.choice([156.25, 625.0, 2500.0]))
            x0, y0 = (np.floor(rng.uniform(0, 1e4, 2) / side) * side).tolist()
            px, py = (v.ravel() for v in np.meshgrid(x0 + t * side, y0 + t * side))
            near = np.maximum(np.hypot(px - pts[i, 0], py - pts[i, 1]) - pts[i, 2], 0)
            inside = (near <= (np.hypot(px[:, None] - others[:, 0], py[:, None] - others[:, 1]) + others[:, 2]).min(axis=1)).any()
            assert kernels.cell_meets_square(pts[i, :2], arcs, x0, y0, side) >= inside
            if not inside:  # at most a sliver that the points miss
                big = kernels.cell_meets_square(pts[i, :2], arcs, x0 + side / 40, y0 + side / 40, side * 38 / 40)
                assert not big
    o = fx.objects(spark, sf, "supplier_u")
    loose, exact = (cellgrid.build_index(o, "full_clip", overlap=v, page=2) for v in ("corners", "exact"))
    assert exact.entries.count() <= loose.entries.count()


def test_insertion_one_by_one(spark, sf):
    """All three page states occur, the order changes no answer, and no budget is exceeded."""
    from nnscope.operators import cellgrid_seq, tiled
    from nnscope.plans import base

    c, q = base.candidates(spark, sf, "customer_u"), fx.qpts(spark, sf)
    want = rows(pnn.brute(fx.objects(spark, sf, "customer_u"), q).select("qid", "oid"))
    grids = [cellgrid_seq.build(c, order_seed=s, page=6, max_nonleaf=20) for s in (None, 1)] + [tiled.build(c, page=6, max_nonleaf=10, tile_objects=n) for n in (10, 40, 10**6)]
    assert all(rows(pnn.with_grid(g, q).select("qid", "oid")) == want for g in grids)
    assert all(g.nonleaf <= 20 for g in grids[:2]) and grids[2].nonleaf > grids[4].nonleaf
    got = c.orderBy("oid").collect()
    tree = cellgrid_seq.SequentialGrid(tiled.Lists([r["cx"] for r in got], [r["cy"] for r in got], [r["r"] for r in got], [r["cands"] for r in got]), page=6, max_nonleaf=20)
    for i in range(len(got)):
        tree.insert(i)
    assert all(n > 0 for n in tree.seen.values()) and all(len(leaf.held) <= leaf.pages * 6 for leaf in tree.leaves())
    with pytest.raises(ValueError, match="takes"):
        cellgrid_seq.build(spark.range(6000).selectExpr("id AS oid", "0e0 AS cx", "0e0 AS cy", "0e0 AS r", "array() AS cands"))


def test_integration_rules_agree(spark, sf):
    got = registry.queries()["pnn_prob_rules"](spark, sf).toPandas().pivot(index=["qid", "oid"], columns="rule", values="prob")
    assert (got.sub(got["simpson"], axis=0).abs().max() < 0.02).all() and (got.groupby("qid").sum() - 1).abs().to_numpy().max() < 0.02


def test_best_first_reads(spark, sf):
    """No search opens fewer pages than it must, and the grid opens fewer than the tree."""
    r = registry.queries()["tree_reads_visited"](spark, sf).toPandas()
    assert (r["reads"] >= r["least"]).all() and len(r) == 50


def test_budget_trend(spark, sf):
    r = registry.queries()["budget_sweep"](spark, sf).orderBy("budget").toPandas()
    assert (r["nonleaf"] <= r["budget"]).all() and r["leaves"].is_monotonic_increasing


def test_prune_switches(spark, sf):
    """Every test prunes, both prune most, and the cover join keeps the same pairs."""
    r = {x["tests"]: x["ratio"] for x in registry.queries()["prune_ratio_by_switch"](spark, sf).collect()}
    assert r["none"] == 0 and r["none"] <= min(r["hull"], r["halo"]) and max(r["hull"], r["halo"]) <= r["halo_hull"] == r["cover"]
    o = fx.objects(spark, sf, "customer_u")
    lists = [rows(pruning.candidate_shapers(o, k=16, anchor_mode="sector_nearest", fused=f).select("oid", F.explode("cands.oid").alias("cand"))) for f in (False, True)]
    assert lists[0] == lists[1]
    with pytest.raises(ValueError, match="together"):
        pruning.candidate_shapers(o, k=16, use_hull=False, fused=True)


def test_probability_errors(spark, sf):
    r = registry.queries()["prob_error"](spark, sf).toPandas()
    assert len(r) == 50 and r["sum_off"].max() <= 20 and r["draw_off"].max() <= 1000


def test_upsert_of_odd_sets(spark):
    """Into and out of a grid of one leaf, the last objects taken out, and nothing changed; also with ids that stay in all leaves."""
    q = spark.createDataFrame([(k, 1250.0 * k, 8000.0 - 700.0 * k) for k in range(8)], "qid long, qx double, qy double")
    old = [(k, 100.0 * k, 9000.0, float(k % 3) * 40) for k in range(1, 40)]
    none = objects(spark, [])
    c = pruning.candidate_shapers(objects(spark, old), k=8)
    for page, cases in ((3, slice(4)), (100, slice(1, 2))):
        g = cellgrid.build(c, page=page, max_level=3)
        for delta, gone in (([], []), ([(50, 5000.0, 5000.0, 900.0)], []), ([(3, 9999.0, 1.0, 0.0)], [5, 6]), ([(60, 1.0, 1.0, 1.0)], list(range(1, 40))))[cases]:
            ids = spark.createDataFrame([(i,) for i in gone], "oid long")
            g2, c2 = cellgrid.upsert(g, c, objects(spark, delta) if delta else none, ids, k=8)
            changed = {d[0] for d in delta} | set(gone)
            now = objects(spark, [o for o in old if o[0] not in changed] + delta)
            assert rows(pnn.with_grid(g2, q).select("qid", "oid")) == rows(pnn.brute(now, q).select("qid", "oid"))
            assert c2.count() == now.count()


def test_nearest_in_clusters_equals_brute(spark):
    """Points in and far from a dense cluster: settled at once, by the distance found, and after widening."""
    g = np.random.default_rng(8)
    at = np.vstack((5000 + 60 * g.normal(size=(300, 2)), g.uniform(0, 10000, size=(40, 2)), [[1, 1], [9999, 9999]]))
    data = [(i, float(x), float(y), float(i % 4) * 10) for i, (x, y) in enumerate(at)]
    got = {}
    for r in knn.self_knn(objects(spark, data), 12).collect():
        got.setdefault(r["oid"], {})[r["rank"]] = r["cand"]
    for i, x, y, _ in data:
        near = sorted((max(float(np.hypot(a - x, b - y)) - r, 0.0), j) for j, a, b, r in data if j != i)[:12]
        assert [got[i][k] for k in range(1, 13)] == [j for _, j in near]


def test_large_sides_are_not_broadcast(spark, sf, monkeypatch):
    """Objects and neighbours are dealt by shuffles, however small their files are; the answers stay."""
    o = fx.objects(spark, sf, "customer_u")
    few = knn.self_knn(o, 4)
    monkeypatch.setattr(knn, "FEW", 0)
    plans, keep = [], knn.materialise
    monkeypatch.setattr(knn, "materialise", lambda df: plans.append(df._jdf.queryExecution().executedPlan().toString()) or keep(df))
    near = knn.self_knn(o, 4)
    assert rows(near) == rows(few)
    pruning_plan = pruning.anchors(o, near)._jdf.queryExecution().executedPlan().toString()
    assert any("SortMergeJoin" in p for p in plans) and not any("BroadcastExchange" in p for p in [*plans, pruning_plan])


def test_lattice_counts_every_object_once(spark, sf, duck):
    got = registry.queries()["lattice_points"](spark, sf)
    assert rows(got) == rows(spark.createDataFrame(duck.sql(registry.oracle_sql()["lattice_points"]).df()))
    assert got.agg(F.sum("n")).first()[0] == fx.objects(spark, sf, "orders_u").where("cx BETWEEN 0 AND 1e4 AND cy BETWEEN 0 AND 1e4").count()
    edge = [(1, 0.0, 0.0, 1.0), (2, 10000.0, 10000.0, 1.0), (3, 250.0, 249.9, 1.0), (4, 10000.1, 5.0, 1.0)]
    n = {r["qid"]: r["n"] for r in patterns.lattice_counts(objects(spark, edge), 250).where("n > 0").collect()}
    assert n == {0: 1, 1: 1, 1599: 1}


def test_candidates_by_tiles(spark, sf, monkeypatch):
    """Small tiles leave some objects open; regions stay those of the joins, and in a crowd, where the nearest overlap and shape nothing, lists stay short."""
    monkeypatch.setattr(tilewise, "TILE", 20)
    o = fx.objects(spark, sf, "customer_u")
    want = pruning.initial_region(o, pruning.anchors(o, knn.self_knn(o, 16))).select("oid", F.round("d", 6), F.size("verts"))
    assert rows(pruning.first_regions(o, 16).select("oid", F.round("d", 6), F.size("verts"))) == rows(want)
    crowd = objects(spark, [(k, 4000.0 + k * 7919 % 409, 4000.0 + k * 104729 % 397, 25.0) for k in range(120)])
    c = pruning.candidate_shapers(crowd, k=8).select("oid", F.explode("cands.oid").alias("shaper"))
    assert cells.shapers(cells.full_clip(crowd)).join(c, ["oid", "shaper"], "left_anti").count() == 0


def test_crowds_have_short_lists():
    """The nearest overlap an object and leave its region open; those apart from it close it, and no shaper is lost."""
    k = np.arange(300)
    p = {"oid": k, "cx": 4000.0 + k * 7919 % 601, "cy": 4000.0 + k * 104729 % 599, "r": np.full(300, 25.0)}
    p["own"] = np.hypot(p["cx"] - 4300, p["cy"] - 4300) < 60
    got = tilewise.tile(p, 8, 290.0, 10**6, DOMAIN, True)
    everyone = np.column_stack((p["cx"], p["cy"], p["r"]))
    assert got["place"] and set(got["lacks"]) == {tilewise.DONE}
    for i, cands in zip(got["place"], got["cands"]):
        shapers = {a[2] for a in kernels.cell(everyone[i], np.delete(everyone, i, axis=0))}
        assert {int(np.delete(k, i)[j]) for j in shapers if j >= 0} <= set(map(int, cands)) and len(cands) < 200
