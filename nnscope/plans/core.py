"""Queries of the methods themselves."""

from __future__ import annotations

import functools
from math import cos, pi, sin

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnscope.functions import exprs, zorder
from nnscope.operators import cellgrid, cellgrid_seq, cells, companions, enclosing, knn, metrics, packed_tree, patterns, pnn, prob, pruning, tiled
from nnscope.operators.spatial import dealt, distance_join, near_width
from nnscope.plans.base import GAP, K, SMALL, candidates, grid, ids_sql, m, micro, pnn_ctes, query, tree
from nnscope.sources import fixtures as fx
from nnscope.sources.store import materialise, new_path


def _pairs(o, other=None):
    """All ordered pairs of a small table: columns i*, j*."""
    i = o.select(*(F.col(c).alias(f"i{c}") for c in o.columns))
    j = (other or o).select(*(F.col(c).alias(f"j{c}") for c in o.columns))
    return i.join(F.broadcast(j), F.col("ioid") != F.col("joid"))


def _i():
    return exprs.of("i")


def _j():
    return exprs.of("j")


PAIRS = "SELECT a.oid AS ioid, a.cx AS icx, a.cy AS icy, a.r AS ir, b.oid AS joid, b.cx AS jcx, b.cy AS jcy, b.r AS jr FROM o a JOIN o b ON a.oid <> b.oid"
LEN = "sqrt((icx - jcx) * (icx - jcx) + (icy - jcy) * (icy - jcy))"


@query("dist_min_max", pnn_ctes() + f" SELECT qid, oid, {m('dmin')} AS dmin_u, {m('dmax')} AS dmax_u FROM d WHERE qid < 5")
def _(spark, sf):
    at = tuple(map(F.col, ("cx", "cy", "r", "qx", "qy")))
    rows = fx.objects(spark, sf, "customer_u").join(F.broadcast(fx.qpts(spark, sf).where("qid < 5")), how="cross")
    return rows.select("qid", "oid", micro(exprs.dist_min(*at)).alias("dmin_u"), micro(exprs.dist_max(*at)).alias("dmax_u"))


@query("dominated_pairs", pnn_ctes("supplier_u", 10) + " SELECT i.qid, count(*) AS n FROM d i JOIN d j ON i.qid = j.qid AND i.oid <> j.oid AND i.dmin > j.dmax GROUP BY i.qid")
def _(spark, sf):
    rows = _pairs(fx.objects(spark, sf, "supplier_u")).join(F.broadcast(fx.qpts(spark, sf, 10)), how="cross")
    return rows.where(exprs.dominated(_i(), _j(), F.col("qx"), F.col("qy"))).groupBy("qid").agg(F.count("*").alias("n"))


@query("overlapping_pairs", f"WITH o AS ({fx.objects_sql('part_l')}), p AS ({PAIRS}) SELECT ioid, joid FROM p WHERE ioid < joid AND {LEN} <= ir + jr")
def _(spark, sf):
    o = fx.objects(spark, sf, "part_l")
    a, b = (o.select(*(F.col(c).alias(f"{p}{c}") for c in o.columns)) for p in "ij")
    top = o.agg(F.max("r")).first()[0] or 0.0
    pairs = distance_join(a, b, F.col("ir") + top, "icx", "icy", "jcx", "jcy", max(near_width(o, "cx", "cy", 2), 1.0))
    return pairs.where((F.col("ioid") < F.col("joid")) & exprs.zone_empty(_i(), _j())).select("ioid", "joid")


_EDGE = {"a": "(ir + jr) / 2e0", "b": f"sqrt({LEN} / 2e0 * ({LEN} / 2e0) - (ir + jr) / 2e0 * ((ir + jr) / 2e0))", "c": f"{LEN} / 2e0", "mx": "(icx + jcx) / 2e0", "my": "(icy + jcy) / 2e0", "ux": f"(jcx - icx) / {LEN}", "uy": f"(jcy - icy) / {LEN}"}


@query("edge_params", f"WITH o AS ({fx.objects_sql('toy7')}), p AS ({PAIRS}) SELECT ioid, joid, {', '.join(f'{m(v)} AS {k}_u' for k, v in _EDGE.items())} FROM p WHERE {LEN} > ir + jr")
def _(spark, sf):
    rows = _pairs(fx.objects(spark, sf, "toy7")).withColumn("e", exprs.edge_params(_i(), _j())).where("e is not null")
    return rows.select("ioid", "joid", *(micro(F.col(f"e.{k}")).alias(f"{k}_u") for k in _EDGE))


@query("edge_kinds", f"WITH o AS ({fx.objects_sql('nation25')}), p AS ({PAIRS}) SELECT CASE WHEN {LEN} <= ir + jr THEN 'none' WHEN ir + jr = 0 THEN 'bisector' ELSE 'hyperbola' END AS kind, count(*) AS n FROM p GROUP BY 1")
def _(spark, sf):
    return _pairs(fx.objects(spark, sf, "nation25")).groupBy(exprs.edge_kind(_i(), _j()).alias("kind")).agg(F.count("*").alias("n"))


def _corner(x: str, y: str) -> str:
    g = lambda p: f"sqrt(({x} - {p}cx) * ({x} - {p}cx) + ({y} - {p}cy) * ({y} - {p}cy))"
    return f"greatest({g('i')} - ir, 0e0) > {g('j')} + jr"


def zone_sql(x0: str, y0: str, side: str) -> str:
    return " AND ".join(_corner(x, y) for x, y in ((x0, y0), (f"({x0} + {side})", y0), (x0, f"({y0} + {side})"), (f"({x0} + {side})", f"({y0} + {side})")))


def squares_sql(level: int) -> str:
    n = 1 << level
    return f"SELECT CAST(k % {n} AS DOUBLE) * {1e4 / n!r}::DOUBLE AS x0, CAST(k // {n} AS DOUBLE) * {1e4 / n!r}::DOUBLE AS y0, {1e4 / n!r}::DOUBLE AS side, k % {n} AS ix, k // {n} AS iy FROM range({n * n}) t(k)"


def node_sql(ix: str, iy: str, level: int) -> str:
    bits = " + ".join(f"((({ix}) >> {b}) & 1) * {4**b} + ((({iy}) >> {b}) & 1) * {2 * 4**b}" for b in range(level))
    return f"CAST({4**level} + {bits} AS BIGINT)"


@query("square_zone", f"WITH o AS ({fx.objects_sql('nation25')}), p AS ({PAIRS}), s AS ({squares_sql(3)}) SELECT ioid, joid, count(*) AS n FROM p CROSS JOIN s WHERE {zone_sql('x0', 'y0', 'side')} GROUP BY ioid, joid")
def _(spark, sf):
    s = spark.range(64).select(((F.col("id") % 8) * 1250e0).alias("x0"), (F.floor(F.col("id") / 8) * 1250e0).alias("y0"))
    rows = _pairs(fx.objects(spark, sf, "nation25")).join(F.broadcast(s), how="cross")
    return rows.where(exprs.square_in_zone(_i(), _j(), F.col("x0"), F.col("y0"), F.lit(1250e0))).groupBy("ioid", "joid").agg(F.count("*").alias("n"))


_BBOX = f"s AS ({fx.samples_sql()}), c AS (SELECT oid, (min(x) + max(x)) / 2e0 AS cx, (min(y) + max(y)) / 2e0 AS cy, sqrt((max(x) - min(x)) * (max(x) - min(x)) + (max(y) - min(y)) * (max(y) - min(y))) / 2e0 AS r FROM s GROUP BY oid)"


@query("bbox_circle_orders", f"WITH {_BBOX} SELECT oid, {m('cx')} AS cx_u, {m('cy')} AS cy_u, {m('r')} AS r_u FROM c")
def _(spark, sf):
    return enclosing.bbox_circle(fx.samples(spark, sf)).select("oid", micro("cx").alias("cx_u"), micro("cy").alias("cy_u"), micro("r").alias("r_u"))


@query("mbc_superset", f"""WITH {_BBOX}, q AS ({fx.qpts_sql(20)}),
t AS (SELECT qid, oid, min(sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy))) AS lo, max(sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy))) AS hi FROM s CROSS JOIN q GROUP BY qid, oid),
ta AS (SELECT qid, oid FROM (SELECT *, min(hi) OVER (PARTITION BY qid) AS bound FROM t) WHERE lo <= bound),
u AS (SELECT qid, oid FROM (SELECT qid, oid, greatest({GAP} - r, 0e0) AS dmin, min({GAP} + r) OVER (PARTITION BY qid) AS bound FROM c CROSS JOIN q) WHERE dmin <= bound)
SELECT ta.qid, count(*) AS answers, count(u.oid) AS kept FROM ta LEFT JOIN u ON ta.qid = u.qid AND ta.oid = u.oid GROUP BY ta.qid""")
def _(spark, sf):
    s, q = fx.samples(spark, sf), fx.qpts(spark, sf, 20)
    true = enclosing.sample_answers(s, q)
    circles = pnn.brute(enclosing.bbox_circle(s), q).select("qid", "oid", F.lit(1).alias("in"))
    return true.join(circles, ["qid", "oid"], "left").groupBy("qid").agg(F.count("*").alias("answers"), F.count("in").alias("kept"))


def directions(n: int) -> list[tuple[float, float]]:
    return [(round(cos(2 * pi * (k + 0.5) / n), 12), round(sin(2 * pi * (k + 0.5) / n), 12)) for k in range(n)]


def _radial_sql(n: int) -> str:
    dirs = ", ".join(f"({k}, {c!r}::DOUBLE, {s!r}::DOUBLE)" for k, (c, s) in enumerate(directions(n)))
    q = "((jcx - icx) * (jcx - icx) + (jcy - icy) * (jcy - icy) - (ir + jr) * (ir + jr))"
    return f"""WITH o AS ({fx.objects_sql('supplier_u')}), p AS ({PAIRS}), dirs(dir, c, s) AS (VALUES {dirs}),
e AS (SELECT ioid AS oid, joid AS owner, 2e0 * (jcx - icx) / {q} AS a, 2e0 * (jcy - icy) / {q} AS b, 2e0 * (ir + jr) / {q} AS k FROM p WHERE {LEN} > ir + jr
  UNION ALL SELECT oid, -1, 1e0 / (1e4 - cx), 0e0, 0e0 FROM o UNION ALL SELECT oid, -2, -1e0 / (cx - 0e0), 0e0, 0e0 FROM o
  UNION ALL SELECT oid, -3, 0e0, 1e0 / (1e4 - cy), 0e0 FROM o UNION ALL SELECT oid, -4, 0e0, -1e0 / (cy - 0e0), 0e0 FROM o),
h AS (SELECT oid, dir, owner, a * c + b * s - k AS h FROM e CROSS JOIN dirs),
best AS (SELECT oid, dir, owner, h AS inv FROM (SELECT *, row_number() OVER (PARTITION BY oid, dir ORDER BY h DESC, owner DESC) AS n FROM h) WHERE n = 1)"""


def _radial(spark, sf, n: int):
    p = _pairs(fx.objects(spark, sf, "supplier_u"))
    names = {"ioid": "oid", "icx": "cx", "icy": "cy", "ir": "r", "joid": "cand", "jcx": "ccx", "jcy": "ccy", "jr": "cr"}
    return cells.radial_samples(p.select(*(F.col(a).alias(b) for a, b in names.items())), directions(n))


@query("cell_radial", _radial_sql(16) + f" SELECT oid, CAST(dir AS INT) AS dir, {m('inv', '1e12')} AS inv_u, CAST(owner AS BIGINT) AS owner FROM best")
def _(spark, sf):
    return _radial(spark, sf, 16).select("oid", "dir", micro("inv", 1e12).alias("inv_u"), "owner")


@query("cell_area_sampled", _radial_sql(64) + f" SELECT oid, {m(f'sum(1e0 / (inv * inv)) * {pi / 64!r}::DOUBLE', '1e0')} AS area FROM best GROUP BY oid")
def _(spark, sf):
    return _radial(spark, sf, 64).groupBy("oid").agg(micro(F.sum(1e0 / (F.col("inv") * F.col("inv"))) * F.lit(pi / 64), 1e0).alias("area"))


@query("shapers_sampled", _radial_sql(64) + " SELECT oid, CAST(owner AS BIGINT) AS shaper, count(*) AS seen FROM best WHERE owner >= 0 GROUP BY oid, owner")
def _(spark, sf):
    return cells.best_owner(_radial(spark, sf, 64))


@query("voronoi_nn_points", pnn_ctes("points_0") + " SELECT qid, oid FROM (SELECT qid, oid, row_number() OVER (PARTITION BY qid ORDER BY dmin, oid) AS n FROM d) WHERE n = 1")
def _(spark, sf):
    return knn.nearest(fx.qpts(spark, sf), fx.objects(spark, sf, "points_0"), 1).select("qid", "oid")


_MEMBERS = pnn_ctes("supplier_u") + ", mem AS (SELECT i.qid, i.oid FROM d i WHERE NOT EXISTS (SELECT 1 FROM d j WHERE j.qid = i.qid AND j.oid <> i.oid AND i.dmin > j.dmax))"


@query("cell_members", _MEMBERS + " SELECT qid, oid FROM mem")
def _(spark, sf):
    return cells.members(fx.objects(spark, sf, "supplier_u"), fx.qpts(spark, sf))


@query("coverage_check", _MEMBERS + " SELECT count(*) AS points, count(*) FILTER (WHERE n = 0) AS uncovered FROM (SELECT q.qid, count(mem.oid) AS n FROM q LEFT JOIN mem ON q.qid = mem.qid GROUP BY q.qid)")
def _(spark, sf):
    q = fx.qpts(spark, sf)
    none = cells.coverage(cells.members(fx.objects(spark, sf, "supplier_u"), q), q).agg(F.count("*").alias("uncovered"))
    return q.agg(F.count("*").alias("points")).join(F.broadcast(none), how="cross")


_SETS = "SELECT qid, string_agg(CAST(oid AS VARCHAR), ',' ORDER BY oid) AS ids, count(*) AS n FROM a GROUP BY qid"


@query("answer_sets", pnn_ctes() + f" {_SETS}")
def _(spark, sf):
    return patterns.answer_sets(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf))


def lattice_sql(step: int) -> str:
    n = 10_000 // step
    return f"SELECT k AS qid, 0e0 + CAST(k % {n} AS DOUBLE) * {float(step)}::DOUBLE + {step}::DOUBLE / 2e0 AS qx, 0e0 + CAST(k // {n} AS DOUBLE) * {float(step)}::DOUBLE + {step}::DOUBLE / 2e0 AS qy FROM range({n * n}) t(k)"


_LATTICE = pnn_ctes("supplier_u", q=lattice_sql(500)) + f", s AS ({_SETS})"


@query("lattice_points", f"""WITH o AS ({fx.objects_sql('orders_u')}),
c AS (SELECT CAST(least(39, floor(cy / 250e0)) * 40 + least(39, floor(cx / 250e0)) AS BIGINT) AS qid, count(*) AS n FROM o WHERE cx BETWEEN 0 AND 1e4 AND cy BETWEEN 0 AND 1e4 GROUP BY 1)
SELECT l.qid, {m('qx')} AS qx_u, {m('qy')} AS qy_u, coalesce(n, 0) AS n FROM ({lattice_sql(250)}) l LEFT JOIN c ON l.qid = c.qid""")
def _(spark, sf):
    """The lattice over the orders: each point with the objects of its square."""
    return patterns.lattice_counts(fx.objects(spark, sf, "orders_u"), 250).select("qid", micro("qx").alias("qx_u"), micro("qy").alias("qy_u"), "n")


@query("lattice_partitions", _LATTICE + " SELECT ids, n, count(*) AS points, count(*) * 250000e0 AS area FROM s GROUP BY ids, n")
def _(spark, sf):
    return patterns.lattice_partitions(fx.objects(spark, sf, "supplier_u"), 500)


@query("lattice_density", _LATTICE + f" SELECT ids, n, {m('n / (count(*) * 250000e0)', '1e12')} AS density_u FROM s GROUP BY ids, n")
def _(spark, sf):
    return patterns.lattice_density(fx.objects(spark, sf, "supplier_u"), 500).select("ids", "n", micro("density", 1e12).alias("density_u"))


def _knn_sql(k: int, name: str = "customer_u") -> str:
    d = f"greatest({LEN} - jr, 0e0)"
    return f"WITH o AS ({fx.objects_sql(name)}), p AS ({PAIRS}), n AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY ioid ORDER BY {d}, joid) AS rank FROM p) WHERE rank <= {k})"


@query("self_knn", _knn_sql(4) + " SELECT ioid AS oid, joid AS cand, CAST(rank AS INT) AS rank FROM n")
def _(spark, sf):
    return knn.self_knn(fx.objects(spark, sf, "customer_u"), 4).select("oid", "cand", "rank")


_DX, _DY = "(jcx - icx)", "(jcy - icy)"
_WEDGE = f"CAST(CASE WHEN {_DX} > 0 AND {_DY} >= 0 THEN CASE WHEN abs({_DY}) > abs({_DX}) THEN 1 ELSE 0 END WHEN {_DX} <= 0 AND {_DY} > 0 THEN CASE WHEN abs({_DY}) > abs({_DX}) THEN 2 ELSE 3 END WHEN {_DX} < 0 AND {_DY} <= 0 THEN CASE WHEN abs({_DY}) > abs({_DX}) THEN 5 ELSE 4 END ELSE CASE WHEN abs({_DY}) > abs({_DX}) THEN 6 ELSE 7 END END AS INT)"


def _near(spark, sf, k):
    o = fx.objects(spark, sf, "customer_u")
    return o, knn.self_knn_by_tiles(o, k)


@query("sector_hist", _knn_sql(8) + f" SELECT {_WEDGE} AS wedge, count(*) AS n FROM n GROUP BY 1")
def _(spark, sf):
    o, near = _near(spark, sf, 8)
    own = o.select("oid", F.col("cx").alias("ox"), F.col("cy").alias("oy"))
    rows = near.join(own, "oid").withColumn("wedge", exprs.sector(F.col("cx") - F.col("ox"), F.col("cy") - F.col("oy")))
    return rows.groupBy("wedge").agg(F.count("*").alias("n"))


_ANCHORS = _knn_sql(16) + f", w AS (SELECT *, {_WEDGE} AS wedge FROM n), c AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY ioid, wedge ORDER BY rank) AS first FROM w) WHERE first = 1)"


@query("anchors", _ANCHORS + " SELECT ioid AS oid, wedge, joid AS cand FROM c")
def _(spark, sf):
    return pruning.anchors(*_near(spark, sf, 16), "sector_nearest").select("oid", "wedge", "cand")


@query("anchor_fill", _ANCHORS + " SELECT filled, count(*) AS n FROM (SELECT ioid, count(*) AS filled FROM c GROUP BY ioid) GROUP BY filled")
def _(spark, sf):
    a = pruning.anchors(*_near(spark, sf, 16), "sector_nearest")
    return a.groupBy("oid").agg(F.count("*").alias("filled")).groupBy("filled").agg(F.count("*").alias("n"))


_HALO = f"WITH o AS ({fx.objects_sql('customer_u')}), p AS ({PAIRS}), h AS (SELECT * FROM p WHERE (icx - jcx) * (icx - jcx) + (icy - jcy) * (icy - jcy) <= (2e0 * 300e0 - ir) * (2e0 * 300e0 - ir))"


def _region(spark, sf):
    v = F.array(*(F.struct((F.col("cx") + a * 200e0).alias("x"), (F.col("cy") + b * 200e0).alias("y")) for a in (-1, 1) for b in (-1, 1)))
    o = fx.objects(spark, sf, "customer_u")
    return o, o.withColumn("d", F.lit(300e0)).withColumn("verts", v)


@query("halo_pairs", _HALO + " SELECT ioid AS oid, count(*) AS n FROM h GROUP BY ioid")
def _(spark, sf):
    o, regions = _region(spark, sf)
    return pruning.halo(regions, o, width=300.0).groupBy("oid").agg(F.count("*").alias("n"))


_HULL = " OR ".join(f"(icx + {a * 200}e0 - jcx) * (icx + {a * 200}e0 - jcx) + (icy + {b * 200}e0 - jcy) * (icy + {b * 200}e0 - jcy) <= 1.000000001e0 * ((icx + {a * 200}e0 - icx) * (icx + {a * 200}e0 - icx) + (icy + {b * 200}e0 - icy) * (icy + {b * 200}e0 - icy))" for a in (-1, 1) for b in (-1, 1))


@query("hull_pairs", _HALO + f" SELECT ioid AS oid, count(*) AS n FROM h WHERE {_HULL} GROUP BY ioid")
def _(spark, sf):
    o, regions = _region(spark, sf)
    return pruning.in_hull(pruning.halo(regions, o, width=300.0)).groupBy("oid").agg(F.count("*").alias("n"))


@query("cover_join", _HALO + f" SELECT ioid AS oid, count(*) AS n FROM h WHERE {_HULL} GROUP BY ioid")
def _(spark, sf):
    """Halo and hull test at once, counted by cells: whole ones are added up, objects of those on a border tested."""
    o, regions = _region(spark, sf)
    return pruning.candidate_counts(regions, o).where("n > 0")


def _cell_index(c: str, level: int) -> str:
    return f"CAST(greatest(0, least({(1 << level) - 1}, floor({c} * {1 << level} / 1e4))) AS BIGINT)"


@query("zorder_cells", f"WITH o AS ({fx.objects_sql('customer_u')}) SELECT {node_sql(_cell_index('cx', 5), _cell_index('cy', 5), 5)} AS node, count(*) AS n FROM o GROUP BY 1")
def _(spark, sf):
    return fx.objects(spark, sf, "customer_u").groupBy(zorder.node_of(F.col("cx"), F.col("cy"), 5).alias("node")).agg(F.count("*").alias("n"))


def _fixed_sql(level: int) -> str:
    return f"""WITH o AS ({fx.objects_sql('supplier_u')}), s AS ({squares_sql(level)}), p AS ({PAIRS}),
f AS (SELECT {node_sql('ix', 'iy', level)} AS node, x0, y0, side, oid FROM s CROSS JOIN o
      WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.ioid = o.oid AND {zone_sql('s.x0', 's.y0', 's.side')}))"""


@query("overlap_pairs", _fixed_sql(3) + " SELECT node, oid FROM f")
def _(spark, sf):
    return patterns.fixed_overlaps(fx.objects(spark, sf, "supplier_u"), 3).select("node", "oid")


@query("split_fraction", _fixed_sql(1) + " SELECT node AS child, count(*) AS n, (SELECT count(*) FROM o) AS parent FROM f GROUP BY node")
def _(spark, sf):
    rows = cells.with_all_others(fx.objects(spark, sf, "supplier_u")).withColumn("node", F.lit(1).cast("long")).withColumn("level", F.lit(0))
    dealt = cellgrid.split_counts(rows).groupBy("child").agg(F.count("*").alias("n"))
    return dealt.join(F.broadcast(rows.agg(F.count("*").alias("parent"))), how="cross")


@query("cell_area_grid_fixed", _fixed_sql(4) + f" SELECT oid, {m('sum(side * side)', '1e0')} AS area FROM f GROUP BY oid")
def _(spark, sf):
    return patterns.fixed_overlaps(fx.objects(spark, sf, "supplier_u"), 4).groupBy("oid").agg(micro(F.sum(F.col("side") * F.col("side")), 1e0).alias("area"))


@query("stored_areas", _fixed_sql(4) + f" SELECT oid, {m('sum(side * side)', '1e0')} AS area FROM f GROUP BY oid")
def _(spark, sf):
    """Areas written once and looked up by id."""
    o, path = fx.objects(spark, sf, "supplier_u"), new_path(spark)
    f = materialise(patterns.fixed_overlaps(o, 4))
    patterns.save_stats(cellgrid.Grid(f.select("node", "x0", "y0", "side").distinct(), f, fx_domain(), 0, 1), path)
    return patterns.stored_stats(spark, path, o).select("oid", micro("area", 1e0).alias("area"))


@query("density_region_fixed", _fixed_sql(4) + f", c AS (SELECT node, x0, y0, side, count(*) AS n FROM f GROUP BY node, x0, y0, side), q AS ({fx.qrects_sql(1000)}) SELECT rid, node, n, {m('n / (side * side)', '1e12')} AS density_u FROM c JOIN q ON c.x0 < q.x1 AND c.x0 + c.side > q.x0 AND c.y0 < q.y1 AND c.y0 + c.side > q.y0")
def _(spark, sf):
    f = patterns.fixed_overlaps(fx.objects(spark, sf, "supplier_u"), 4).groupBy("node", "x0", "y0", "side").agg(F.count("*").alias("n"))
    g = cellgrid.Grid(f, f, fx_domain(), 0, 1)
    return patterns.density(g, fx.qrects(spark, sf, 1000)).select("rid", "node", "n", micro("density", 1e12).alias("density_u"))


def fx_domain():
    from nnscope.sources.schema import DOMAIN

    return DOMAIN


@query("locate_leaf_fixed", f"SELECT qid, {node_sql(_cell_index('qx', 6), _cell_index('qy', 6), 6)} AS node FROM ({fx.qpts_sql(None)})")
def _(spark, sf):
    return fx.qpts(spark, sf, None).select("qid", zorder.node_of(F.col("qx"), F.col("qy"), 6).alias("node"))


@query("pnn_brute", pnn_ctes() + f" SELECT qid, oid, {m('dmin')} AS dmin_u, {m('dmax')} AS dmax_u FROM a")
def _(spark, sf):
    rows = pnn.brute(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf))
    return rows.select("qid", "oid", micro("dmin").alias("dmin_u"), micro("dmax").alias("dmax_u"))


@query("pnn_ids", ids_sql("orders_u"))
def _(spark, sf):
    return pnn.brute(fx.objects(spark, sf, "orders_u"), fx.qpts(spark, sf)).select("qid", "oid")


@query("pnn_verify", ids_sql())
def _(spark, sf):
    return pnn.verify(fx.objects(spark, sf, "customer_u").join(F.broadcast(fx.qpts(spark, sf)), how="cross")).select("qid", "oid")


@query("pnn_grid", ids_sql())
def _(spark, sf):
    return pnn.with_grid(grid(spark, sf), fx.qpts(spark, sf)).select("qid", "oid")


query("pnn_prune_only", ids_sql())(lambda spark, sf: pnn.with_grid(grid(spark, sf), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_refine", ids_sql())(lambda spark, sf: pnn.with_grid(grid(spark, sf, method="refine"), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_full_clip", ids_sql("supplier_u"))(lambda spark, sf: pnn.with_grid(grid(spark, sf, "supplier_u", "full_clip", page=10), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_exact_overlap", ids_sql("supplier_u"))(lambda spark, sf: pnn.with_grid(cellgrid.build_index(fx.objects(spark, sf, "supplier_u"), "full_clip", overlap="exact", page=10), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_tiled", ids_sql())(lambda spark, sf: pnn.with_grid(tiled.build(candidates(spark, sf), page=20, tile_objects=200), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_sequential", ids_sql("supplier_u"))(lambda spark, sf: pnn.with_grid(cellgrid_seq.build(candidates(spark, sf, "supplier_u"), page=8, max_nonleaf=200), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_best_first", ids_sql())(lambda spark, sf: packed_tree.best_first(tree(spark, sf), fx.qpts(spark, sf)).select("qid", F.explode("oids").alias("oid")))
query("pnn_rtree", ids_sql())(lambda spark, sf: packed_tree.pnn(tree(spark, sf), fx.qpts(spark, sf)).select("qid", "oid"))
query("pnn_ugrid", ids_sql())(lambda spark, sf: knn.possible(fx.qpts(spark, sf), fx.objects(spark, sf, "customer_u")).select("qid", "oid"))


@query("leaf_superset", pnn_ctes() + " SELECT count(*) AS answers, CAST(0 AS BIGINT) AS missing FROM a")
def _(spark, sf):
    q = fx.qpts(spark, sf)
    true = pnn.brute(fx.objects(spark, sf, "customer_u"), q).select("qid", "oid")
    listed = cellgrid.leaf_lists(grid(spark, sf), q).select("qid", "oid", F.lit(1).alias("in"))
    return true.join(listed, ["qid", "oid"], "left").agg(F.count("*").alias("answers"), (F.count("*") - F.count("in")).alias("missing"))


def _cdf_sql(t: str, own: bool = False) -> str:
    """The chance to lie within ``t``; with ``own`` objects of an odd id are uniform and others Gaussian."""
    ring = lambda k: f"(r * {(k + 0.5) / 20!r}::DOUBLE)"
    mass = lambda x, u: f"CASE WHEN oid % 2 = 0 THEN {x!r}::DOUBLE ELSE {u!r}::DOUBLE END" if own else f"{x!r}::DOUBLE"
    return "(" + " + ".join(f"{mass(x, u)} * acos(greatest(-1e0, least(1e0, ({ring(k)} * {ring(k)} + len * len - ({t}) * ({t})) / (2e0 * {ring(k)} * len)))) / {pi!r}::DOUBLE" for k, (x, u) in enumerate(zip(prob.gaussian_bars(), prob.uniform_bars()))) + ")"


STEPS = 40


def _prob_sql(own: bool = False) -> str:
    cdf = lambda t: _cdf_sql(t, own)
    return pnn_ctes() + f""", e AS (SELECT *, {GAP} AS len, min(dmin) OVER (PARTITION BY qid) AS lo FROM a),
s AS (SELECT *, (bound - lo) / {STEPS} AS step FROM e), x AS (SELECT s.*, t.m FROM s CROSS JOIN range({STEPS}) t(m)),
f AS (SELECT qid, oid, m, {cdf('lo + (m + 1e0) * step')} - CASE WHEN m > 0 THEN {cdf('lo + (m + 0e0) * step')} ELSE 0e0 END AS within, 1e0 - {cdf('lo + (m + 0.5e0) * step')} AS beyond FROM x),
g AS (SELECT *, CASE WHEN beyond <= 1e-15 THEN 1 ELSE 0 END AS lost, CASE WHEN beyond > 1e-15 THEN ln(beyond) ELSE 0e0 END AS l FROM f),
h AS (SELECT qid, oid, CASE WHEN count(*) OVER w = 1 THEN CASE WHEN m = 0 THEN 1e0 ELSE 0e0 END WHEN sum(lost) OVER w - lost > 0 THEN 0e0 ELSE within * exp(sum(l) OVER w - l) END AS part FROM g WINDOW w AS (PARTITION BY qid, m)),
pr AS (SELECT qid, oid, sum(part) AS prob FROM h GROUP BY qid, oid)"""


_PROB = _prob_sql()


def _prob(spark, sf):
    return prob.integrate(pnn.brute(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf)), steps=STEPS)


@query("pnn_prob", _PROB + f" SELECT qid, oid, {m('prob', '1e4')} AS prob_u FROM pr")
def _(spark, sf):
    return _prob(spark, sf).select("qid", "oid", micro("prob", 1e4).alias("prob_u"))


@query("pnn_prob_own_pdf", _prob_sql(own=True) + f" SELECT qid, oid, {m('prob', '1e4')} AS prob_u FROM pr")
def _(spark, sf):
    """Each object's own distribution, fetched by id for the answers only."""
    o, q = fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf)
    store = o.select("oid", F.when(F.col("oid") % 2 == 0, F.lit(prob.gaussian_bars())).otherwise(F.lit(prob.uniform_bars())).alias("bars"))
    answers = pnn.with_grid(grid(spark, sf), q).join(dealt(store), "oid")
    return prob.integrate(answers, "bars", steps=STEPS).select("qid", "oid", micro("prob", 1e4).alias("prob_u"))


query("pnn_threshold", _PROB + " SELECT qid, oid FROM pr WHERE prob >= 0.25e0")(lambda spark, sf: pnn.threshold(_prob(spark, sf), 0.25).select("qid", "oid"))
query("pnn_prob_rules")(lambda spark, sf: functools.reduce(DataFrame.unionByName, (
    prob.integrate(pnn.brute(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf)), steps=STEPS, rule=r).withColumn("rule", F.lit(r)) for r in prob.RULES)))


@query("pnn_topk", _PROB + f" SELECT qid, oid, CAST(rank AS INT) AS rank, {m('prob', '1e4')} AS prob_u FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY {m('prob', '1e9')} DESC, oid) AS rank FROM pr) WHERE rank <= 2")
def _(spark, sf):
    near = _prob(spark, sf).withColumn("exact", F.col("prob")).withColumn("prob", micro("prob", 1e9))
    return pnn.topk(near, 2).select("qid", "oid", "rank", micro("exact", 1e4).alias("prob_u"))


@query("pnn_prob_discrete", f"""WITH {_BBOX}, q AS ({fx.qpts_sql(20)}),
t AS (SELECT qid, oid, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) AS d, w FROM s CROSS JOIN q),
ans AS (SELECT qid, oid FROM (SELECT qid, oid, min(d) AS lo, min(max(d)) OVER (PARTITION BY qid) AS bound FROM t GROUP BY qid, oid) WHERE lo <= bound),
v AS (SELECT t.qid, t.oid, d, sum(w) AS w FROM (SELECT t.qid, t.oid, d, w / sum(w) OVER (PARTITION BY t.qid, t.oid) AS w FROM t JOIN ans ON t.qid = ans.qid AND t.oid = ans.oid) t GROUP BY t.qid, t.oid, d),
sh AS (SELECT a.qid, a.oid, a.d, a.w, b.oid AS ob, sum(CASE WHEN b.d > a.d THEN b.w WHEN b.d = a.d THEN b.w / 2e0 ELSE 0e0 END) AS share FROM v a JOIN v b ON a.qid = b.qid AND a.oid <> b.oid GROUP BY a.qid, a.oid, a.d, a.w, b.oid),
al AS (SELECT qid, oid, d, w, sum(CASE WHEN share > 1e-15 THEN ln(share) ELSE 0e0 END) AS l, sum(CASE WHEN share <= 1e-15 THEN 1 ELSE 0 END) AS lost FROM sh GROUP BY qid, oid, d, w),
won AS (SELECT qid, oid, sum(CASE WHEN lost > 0 THEN 0e0 ELSE w * exp(l) END) AS prob FROM al GROUP BY qid, oid
  UNION ALL SELECT qid, min(oid), 1e0 FROM ans GROUP BY qid HAVING count(*) = 1)
SELECT qid, oid, {m('prob', '1e4')} AS prob_u FROM won""")
def _(spark, sf):
    s, q = fx.samples(spark, sf), fx.qpts(spark, sf, 20)
    return prob.discrete(s, q, enclosing.sample_answers(s, q)).select("qid", "oid", micro("prob", 1e4).alias("prob_u"))


def _slab_sql(fanout: int = 100) -> str:
    return f"""WITH o AS ({fx.objects_sql('customer_u')}), c AS (SELECT CAST(ceil(sqrt(ceil(count(*) / {fanout}e0))) AS BIGINT) AS side FROM o),
x AS (SELECT o.*, c.side, (row_number() OVER (ORDER BY cx, oid) - 1) // (c.side * {fanout}) AS slab FROM o CROSS JOIN c),
g AS (SELECT *, slab * side + (row_number() OVER (PARTITION BY slab ORDER BY cy, oid) - 1) // {fanout} AS page FROM x)"""


@query("rtree_leaf_mbr", _slab_sql() + f" SELECT CAST(page AS BIGINT) AS page, {m('min(cx - r)')} AS x0_u, {m('min(cy - r)')} AS y0_u, {m('max(cx + r)')} AS x1_u, {m('max(cy + r)')} AS y1_u FROM g GROUP BY page")
def _(spark, sf):
    return tree(spark, sf).levels[0].select("page", *(micro(c).alias(f"{c}_u") for c in ("x0", "y0", "x1", "y1")))


@query("range_circle", pnn_ctes() + " SELECT qid, oid, dmax <= 400e0 AS certain FROM d WHERE dmin <= 400e0")
def _(spark, sf):
    at = tuple(map(F.col, ("cx", "cy", "r", "qx", "qy")))
    return packed_tree.within(tree(spark, sf), fx.qpts(spark, sf), 400.0).select("qid", "oid", (exprs.dist_max(*at) <= 400e0).alias("certain"))


@query("knn_points", pnn_ctes() + " SELECT qid, oid, CAST(n AS INT) AS rank FROM (SELECT qid, oid, row_number() OVER (PARTITION BY qid ORDER BY dmin, oid) AS n FROM d) WHERE n <= 5")
def _(spark, sf):
    return packed_tree.knn(tree(spark, sf), fx.qpts(spark, sf), 5).select("qid", "oid", "rank")


@query("answer_size_hist", pnn_ctes("orders_u") + " SELECT n AS answers, count(*) AS points FROM (SELECT qid, count(*) AS n FROM a GROUP BY qid) GROUP BY n")
def _(spark, sf):
    n = pnn.brute(fx.objects(spark, sf, "orders_u"), fx.qpts(spark, sf)).groupBy("qid").agg(F.count("*").alias("answers"))
    return n.groupBy("answers").agg(F.count("*").alias("points"))


_MASS = "(" + _cdf_sql("250e0") + ")"


@query("prob_range", pnn_ctes() + f", e AS (SELECT qid, oid, r, {GAP} AS len FROM d) SELECT qid, oid, {m(_MASS, '1e4')} AS mass_u FROM e WHERE len <= 250e0 + 20e0 AND {_MASS} >= 0.5e0")
def _(spark, sf):
    return companions.prob_range(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf), 250.0, 0.5).select("qid", "oid", micro("mass", 1e4).alias("mass_u"))


@query("possible_join", f"WITH a AS ({fx.objects_sql('customer_u')}), b AS ({fx.objects_sql('supplier_u')}), p AS (SELECT a.oid AS oid_a, b.oid AS oid_b, sqrt((a.cx - b.cx) * (a.cx - b.cx) + (a.cy - b.cy) * (a.cy - b.cy)) AS d, a.r AS ar, b.r AS br FROM a CROSS JOIN b) SELECT oid_a, oid_b, d + ar + br <= 100e0 AS certain FROM p WHERE d - ar - br <= 100e0")
def _(spark, sf):
    return companions.possible_join(fx.objects(spark, sf, "customer_u"), fx.objects(spark, sf, "supplier_u"), 100.0)


@query("reverse_pnn", pnn_ctes("supplier_u", 10) + " SELECT i.qid, i.oid FROM d i WHERE NOT EXISTS (SELECT 1 FROM o j WHERE j.oid <> i.oid AND sqrt((i.cx - j.cx) * (i.cx - j.cx) + (i.cy - j.cy) * (i.cy - j.cy)) + j.r + i.r < i.dmin)")
def _(spark, sf):
    return companions.reverse_pnn(fx.objects(spark, sf, "supplier_u"), fx.qpts(spark, sf, 10))


@query("pnn_nd", """WITH v AS (SELECT vec_id AS oid, embedding AS v FROM embeddings), q AS (SELECT vec_id AS qid, embedding AS q FROM embeddings WHERE vec_id < 10),
x AS (SELECT oid, qid, unnest(v) AS a, unnest(q) AS b FROM v CROSS JOIN q),
d AS (SELECT qid, oid, sqrt(sum((CAST(a AS DOUBLE) - CAST(b AS DOUBLE)) * (CAST(a AS DOUBLE) - CAST(b AS DOUBLE)))) AS d FROM x GROUP BY qid, oid)
SELECT qid, oid FROM (SELECT *, min(d + 0.3e0) OVER (PARTITION BY qid) AS bound FROM d) WHERE greatest(d - 0.3e0, 0e0) <= bound""")
def _(spark, sf):
    e = fx.read(spark, sf, "embeddings")
    v = e.select(F.col("vec_id").alias("oid"), F.col("embedding").alias("v"), F.lit(0.3).alias("r"))
    return companions.pnn_nd(v, e.where("vec_id < 10").select(F.col("vec_id").alias("qid"), F.col("embedding").alias("q"))).select("qid", "oid")


# Checked by invariants in tests, as SQL has no like of them.


@query("edge_crossings")
def _(spark, sf):
    """Crossings of neighbouring edges of toy7 cells by both solvers: count and largest difference."""
    from nnscope.plans import kernel_queries

    return kernel_queries.edge_crossings(fx.objects(spark, sf, "toy7"))


query("mbc_orders")(lambda spark, sf: enclosing.mbc(fx.samples(spark, sf)))
query("cells_full_clip")(lambda spark, sf: cells.measure(cells.full_clip(fx.objects(spark, sf, "supplier_u"))))
query("cells_envelope")(lambda spark, sf: cells.measure(cells.envelope(candidates(spark, sf))))
query("shapers")(lambda spark, sf: cells.shapers(cells.envelope(candidates(spark, sf))))
query("cell_arc_count")(lambda spark, sf: cells.measured(fx.objects(spark, sf, "customer_u"), k=K).groupBy("arcs_n").count())
query("cells_mbc")(lambda spark, sf: cells.measured(materialise(enclosing.mbc(fx.samples(spark, sf))), k=K))
query("candidate_shapers")(lambda spark, sf: candidates(spark, sf).select("oid", "d", F.size("cands").alias("n")))
query("anchors_all_k", _knn_sql(16) + " SELECT ioid AS oid, joid AS cand FROM n")(lambda spark, sf: pruning.anchors(*_near(spark, sf, 16), "all_k").select("oid", "cand"))
query("initial_region")(lambda spark, sf: pruning.first_regions(fx.objects(spark, sf, "customer_u"), K).select("oid", "d", F.size("verts").alias("corners")))
#: The smallest circle round points is the largest of those round three of them at most.
_MBC = f"""WITH s AS ({fx.samples_sql()}), p AS (SELECT DISTINCT oid, x, y FROM s),
t AS (SELECT a.oid, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS ab, (a.x - c.x) * (a.x - c.x) + (a.y - c.y) * (a.y - c.y) AS ac, (b.x - c.x) * (b.x - c.x) + (b.y - c.y) * (b.y - c.y) AS bc,
  abs((b.x - a.x) * (c.y - a.y) - (c.x - a.x) * (b.y - a.y)) AS twice
  FROM p a JOIN p b ON a.oid = b.oid AND (a.x, a.y) <= (b.x, b.y) JOIN p c ON a.oid = c.oid AND (b.x, b.y) <= (c.x, c.y)),
m AS (SELECT oid, CASE WHEN greatest(ab, ac, bc) >= ab + ac + bc - greatest(ab, ac, bc) OR twice = 0e0 THEN sqrt(greatest(ab, ac, bc)) / 2e0 ELSE sqrt(ab) * sqrt(ac) * sqrt(bc) / (2e0 * twice) END AS r FROM t)
SELECT oid, {m('max(r) + 0.00314e0', '1e2')} AS r_u FROM m GROUP BY oid"""  # the samples lie on a lattice: the shift keeps radii off the borders of rounding
query("mbc_radius_udaf", _MBC)(lambda spark, sf: fx.samples(spark, sf).groupBy("oid").agg(micro(enclosing.mbc_radius("x", "y") + 0.00314, 1e2).alias("r_u")))
query("mbc_radius", _MBC)(lambda spark, sf: enclosing.mbc(fx.samples(spark, sf)).select("oid", micro(F.col("r") + 0.00314, 1e2).alias("r_u")))


@query("shapers_in_candidates")
def _(spark, sf):
    """Shapers of full cells that are no candidates, by mode; all counts are 0."""
    o = fx.objects(spark, sf, "supplier_u")
    true = cells.shapers(cells.full_clip(o))
    out = None
    for mode in ("all_k", "sector_nearest"):
        c = pruning.candidate_shapers(o, k=20, anchor_mode=mode).select("oid", F.explode("cands.oid").alias("shaper"))
        one = true.join(c, ["oid", "shaper"], "left_anti").agg(F.lit(mode).alias("mode"), F.count("*").alias("missing"))
        out = one if out is None else out.unionByName(one)
    return out


@query("pnn_monte_carlo")
def _(spark, sf):
    return prob.monte_carlo(pnn.brute(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf, 20)), 500)


@query("prob_error")
def _(spark, sf):
    """How far probabilities sum from 1 and lie from drawn ones; shares of ten thousand."""
    e = metrics.prob_error(pnn.brute(fx.objects(spark, sf, "customer_u"), fx.qpts(spark, sf)))
    return e.select("qid", micro("sum_off", 1e4).alias("sum_off"), micro("draw_off", 1e4).alias("draw_off"))


@query("pnn_upsert", ids_sql())
def _(spark, sf):
    """A grid of other objects, changed into that of the customers: some put in, some moved, some taken out."""
    o = fx.objects(spark, sf, "customer_u")
    moved, new = F.col("oid") % 5 == 0, F.col("oid") % 7 == 0
    before = o.where(~new).withColumn("cx", F.when(moved, 1e4 - F.col("cx")).otherwise(F.col("cx")))
    extra = fx.objects(spark, sf, "supplier_u").withColumn("oid", -1 - F.col("oid"))
    c = pruning.candidate_shapers(before.unionByName(extra), k=K)
    g, _ = cellgrid.upsert(cellgrid.build(c, **SMALL), c, o.where(moved | new), extra.select("oid"), k=K)
    return pnn.with_grid(g, fx.qpts(spark, sf)).select("qid", "oid")


@query("leaf_verify_arrays", ids_sql())
def _(spark, sf):
    q = cellgrid.leaf_lists(grid(spark, sf), fx.qpts(spark, sf)).groupBy("qid", "qx", "qy").agg(F.collect_list(F.struct("oid", "cx", "cy", "r")).alias("objs"))
    return q.select("qid", F.explode(pnn.verify_list(F.col("objs"), F.col("qx"), F.col("qy"))).alias("o")).select("qid", "o.oid")
