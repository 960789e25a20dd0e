"""Queries of the operators round the methods: sources, joins, windows, aggregates, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from nnscope.operators import pnn
from nnscope.plans.base import GAP, grid, ids_sql, m, micro, pnn_ctes, query
from nnscope.sources import fixtures as fx


def _answers(spark, sf, name="customer_u", n=50):
    return pnn.brute(fx.objects(spark, sf, name), fx.qpts(spark, sf, n))


def _register_uobj(name: str, key: str):
    @query(f"uobj_from_{key}", f"SELECT oid, {m('cx')} AS cx_u, {m('cy')} AS cy_u, {m('r')} AS r_u FROM ({fx.objects_sql(name)})")
    def _(spark, sf):
        return fx.objects(spark, sf, name).select("oid", micro("cx").alias("cx_u"), micro("cy").alias("cy_u"), micro("r").alias("r_u"))


for _name, _key in (("customer_u", "customer"), ("supplier_u", "supplier"), ("orders_v", "orders"), ("part_l", "part"), ("events_s", "events"), ("embed_c", "embeddings"), ("docs_s", "documents"), ("nation25", "nation"), ("orders_g1500", "orders_gaussian")):
    _register_uobj(_name, _key)


@query("scan_uobj", f"SELECT count(*) AS n, {m('min(cx)')} AS x0_u, {m('max(cx)')} AS x1_u, {m('min(cy)')} AS y0_u, {m('max(cy)')} AS y1_u FROM ({fx.objects_sql('orders_u')})")
def _(spark, sf):
    return fx.objects(spark, sf, "orders_u").agg(F.count("*").alias("n"), micro(F.min("cx")).alias("x0_u"), micro(F.max("cx")).alias("x1_u"), micro(F.min("cy")).alias("y0_u"), micro(F.max("cy")).alias("y1_u"))


@query("sql_pnn", ids_sql())
def _(spark, sf):
    from nnscope.plans import sql

    sql.register(spark)
    fx.objects(spark, sf, "customer_u").createOrReplaceTempView("nn_objects")
    fx.qpts(spark, sf).createOrReplaceTempView("nn_points")
    return spark.sql(sql.PNN)


@query("filter_rect", f"SELECT rid, count(*) AS n FROM ({fx.objects_sql('orders_u')}) o JOIN ({fx.qrects_sql(1000)}) q ON cx BETWEEN x0 AND x1 AND cy BETWEEN y0 AND y1 GROUP BY rid")
def _(spark, sf):
    q = F.broadcast(fx.qrects(spark, sf, 1000))
    return fx.objects(spark, sf, "orders_u").join(q, F.col("cx").between(F.col("x0"), F.col("x1")) & F.col("cy").between(F.col("y0"), F.col("y1"))).groupBy("rid").agg(F.count("*").alias("n"))


@query("answers_with_attrs", pnn_ctes() + " SELECT a.qid, a.oid, c_name, c_mktsegment, n_name FROM a JOIN customer ON oid = c_custkey JOIN nation ON c_nationkey = n_nationkey")
def _(spark, sf):
    c, n = fx.read(spark, sf, "customer"), fx.read(spark, sf, "nation")
    a = _answers(spark, sf).select("qid", "oid")
    return a.join(c, a["oid"] == c["c_custkey"]).join(n, F.col("c_nationkey") == F.col("n_nationkey")).select("qid", "oid", "c_name", "c_mktsegment", "n_name")


@query("rect_overlap_join", f"SELECT rid, oid FROM ({fx.objects_sql('customer_u')}) JOIN ({fx.qrects_sql(500)}) ON cx - r <= x1 AND cx + r >= x0 AND cy - r <= y1 AND cy + r >= y0")
def _(spark, sf):
    """Boxes of objects against regions: both cover buckets of one width; a pair counts in its first shared bucket."""
    w = 500.0
    b = lambda c: F.floor(c / w).cast("int")
    o = fx.objects(spark, sf, "customer_u").withColumn("ox0", F.col("cx") - F.col("r")).withColumn("ox1", F.col("cx") + F.col("r")).withColumn("oy0", F.col("cy") - F.col("r")).withColumn("oy1", F.col("cy") + F.col("r"))
    o = o.withColumn("bx", F.explode(F.sequence(b(F.col("ox0")), b(F.col("ox1"))))).withColumn("by", F.explode(F.sequence(b(F.col("oy0")), b(F.col("oy1")))))
    q = fx.qrects(spark, sf, 500).withColumn("bx", F.explode(F.sequence(b(F.col("x0")), b(F.col("x1"))))).withColumn("by", F.explode(F.sequence(b(F.col("y0")), b(F.col("y1")))))
    hit = (F.col("ox0") <= F.col("x1")) & (F.col("ox1") >= F.col("x0")) & (F.col("oy0") <= F.col("y1")) & (F.col("oy1") >= F.col("y0"))
    first = (F.col("bx") == F.greatest(b(F.col("ox0")), b(F.col("x0")))) & (F.col("by") == F.greatest(b(F.col("oy0")), b(F.col("y0"))))
    return o.join(q, ["bx", "by"]).where(hit & first).select("rid", "oid")


@query("asof_position", """WITH e AS (SELECT user_id, event_id, ts, value FROM events), q AS (SELECT DISTINCT user_id, TIMESTAMP '2024-01-15 00:00:00' AS at FROM events)
SELECT q.user_id, max(e.ts) IS NOT NULL AS seen, coalesce(CAST(floor(epoch(max(e.ts))) AS BIGINT), -1) AS last_s FROM q LEFT JOIN e ON e.user_id = q.user_id AND e.ts <= q.at GROUP BY q.user_id""")
def _(spark, sf):
    """Last event of each user before a time: a union ordered by time, and the last value carried along."""
    e = fx.read(spark, sf, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), F.unix_timestamp(F.col("ts").cast("timestamp")).alias("s"), F.lit(0).alias("ask"))
    q = e.select("user_id").distinct().select("user_id", F.to_timestamp(F.lit("2024-01-15 00:00:00")).alias("ts"), F.lit(None).cast("long").alias("s"), F.lit(1).alias("ask"))
    w = Window.partitionBy("user_id").orderBy("ts", "ask").rowsBetween(Window.unboundedPreceding, 0)
    rows = e.unionByName(q).withColumn("last_s", F.last("s", ignorenulls=True).over(w)).where("ask = 1")
    return rows.select("user_id", F.col("last_s").isNotNull().alias("seen"), F.coalesce("last_s", F.lit(-1).cast("long")).alias("last_s"))


@query("non_answers", pnn_ctes() + " SELECT count(*) AS n FROM o WHERE oid NOT IN (SELECT oid FROM a)")
def _(spark, sf):
    return fx.objects(spark, sf, "customer_u").join(_answers(spark, sf), "oid", "left_anti").agg(F.count("*").alias("n"))


@query("dminmax", pnn_ctes() + f" SELECT qid, {m('min(dmax)')} AS bound_u FROM d GROUP BY qid")
def _(spark, sf):
    from nnscope.functions.exprs import dist_max

    at = tuple(map(F.col, ("cx", "cy", "r", "qx", "qy")))
    rows = fx.objects(spark, sf, "customer_u").join(F.broadcast(fx.qpts(spark, sf)), how="cross")
    return rows.groupBy("qid").agg(micro(F.min(dist_max(*at))).alias("bound_u"))


@query("nn_distinct", pnn_ctes() + " SELECT count(DISTINCT oid) AS objects, count(DISTINCT qid) AS points FROM a")
def _(spark, sf):
    return _answers(spark, sf).agg(F.count_distinct("oid").alias("objects"), F.count_distinct("qid").alias("points"))


_ATTR = pnn_ctes() + ", t AS (SELECT c_mktsegment AS segment, c_nationkey AS nation, a.oid FROM a JOIN customer ON oid = c_custkey)"


def _attrs(spark, sf):
    c = fx.read(spark, sf, "customer").select(F.col("c_custkey").alias("oid"), F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation"))
    return _answers(spark, sf).select("oid").join(c, "oid")


def _named(df):
    """Totals are named, so that no count of a null key is meant."""
    return df.select(F.coalesce("segment", F.lit("all")).alias("segment"), F.coalesce("nation", F.lit(-1)).alias("nation"), "n")


query("nn_rollup", _ATTR + " SELECT coalesce(segment, 'all') AS segment, coalesce(nation, -1) AS nation, count(*) AS n FROM t GROUP BY ROLLUP (segment, nation)")(lambda spark, sf: _named(_attrs(spark, sf).rollup("segment", "nation").agg(F.count("*").alias("n"))))
query("nn_cube", _ATTR + " SELECT coalesce(segment, 'all') AS segment, coalesce(nation, -1) AS nation, count(*) AS n FROM t GROUP BY CUBE (segment, nation)")(lambda spark, sf: _named(_attrs(spark, sf).cube("segment", "nation").agg(F.count("*").alias("n"))))


@query("nn_grouping_sets", _ATTR + " SELECT coalesce(segment, 'all') AS segment, coalesce(nation, -1) AS nation, count(*) AS n FROM t GROUP BY GROUPING SETS ((segment), (nation), ())")
def _(spark, sf):
    _attrs(spark, sf).createOrReplaceTempView("nn_attrs")
    return _named(spark.sql("SELECT segment, nation, count(*) AS n FROM nn_attrs GROUP BY GROUPING SETS ((segment), (nation), ())"))


@query("rank_by_distance", pnn_ctes("orders_u", 10) + """, n AS (SELECT qid, oid, floor(dmin / 50e0) AS band FROM a)
SELECT qid, oid, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER (PARTITION BY qid ORDER BY band) AS INT) AS rk, CAST(dense_rank() OVER (PARTITION BY qid ORDER BY band) AS INT) AS dr, CAST(ntile(3) OVER w AS INT) AS third FROM n WINDOW w AS (PARTITION BY qid ORDER BY band, oid)""")
def _(spark, sf):
    n = _answers(spark, sf, "orders_u", 10).withColumn("band", F.floor(F.col("dmin") / 50e0))
    w, b = Window.partitionBy("qid").orderBy("band", "oid"), Window.partitionBy("qid").orderBy("band")
    return n.select("qid", "oid", F.row_number().over(w).alias("rn"), F.rank().over(b).alias("rk"), F.dense_rank().over(b).alias("dr"), F.ntile(3).over(w).alias("third"))


_MOVES = f"SELECT event_id, user_id, ts, {fx.place('event_id', 6151, 811)} AS qx, {fx.place('event_id', 3571, 97)} AS qy FROM events"


@query("query_path_steps", f"WITH e AS ({_MOVES}), s AS (SELECT *, lag(qx) OVER w AS px, lag(qy) OVER w AS py FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT user_id, count(px) AS steps, {m('coalesce(sum(sqrt((qx - px) * (qx - px) + (qy - py) * (qy - py))), 0e0)', '1e0')} AS length FROM s GROUP BY user_id")
def _(spark, sf):
    e = fx.read(spark, sf, "events").selectExpr("event_id", "user_id", "ts", f"{fx.place('event_id', 6151, 811)} AS qx", f"{fx.place('event_id', 3571, 97)} AS qy")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = e.withColumn("px", F.lag("qx").over(w)).withColumn("py", F.lag("qy").over(w))
    dx, dy = F.col("qx") - F.col("px"), F.col("qy") - F.col("py")
    return e.groupBy("user_id").agg(F.count("px").alias("steps"), micro(F.coalesce(F.sum(F.sqrt(dx * dx + dy * dy)), F.lit(0e0)), 1e0).alias("length"))


@query("running_answers", pnn_ctes() + ", n AS (SELECT qid, count(*) AS n FROM a GROUP BY qid) SELECT qid, CAST(sum(n) OVER (ORDER BY qid ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS BIGINT) AS last5, CAST(sum(n) OVER (ORDER BY qid RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS BIGINT) AS near FROM n")
def _(spark, sf):
    n = _answers(spark, sf).groupBy("qid").agg(F.count("*").alias("n"))
    w = Window.orderBy("qid")  # a row a stated point
    return n.select("qid", F.sum("n").over(w.rowsBetween(-4, 0)).alias("last5"), F.sum("n").over(w.rangeBetween(-2, 2)).alias("near"))


@query("nearest_topk", pnn_ctes() + f" SELECT qid, oid, {m('dmin')} AS dmin_u FROM d ORDER BY dmin, qid, oid LIMIT 25")
def _(spark, sf):
    from nnscope.functions.exprs import dist_min

    at = tuple(map(F.col, ("cx", "cy", "r", "qx", "qy")))
    rows = fx.objects(spark, sf, "customer_u").join(F.broadcast(fx.qpts(spark, sf)), how="cross").withColumn("dmin", dist_min(*at))
    return rows.orderBy("dmin", "qid", "oid").limit(25).select("qid", "oid", micro("dmin").alias("dmin_u"))


_TWO = pnn_ctes() + f", e AS (SELECT qid, oid, {GAP} AS g FROM d), k AS (SELECT qid, oid FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY g, oid) AS n FROM e) WHERE n <= 2), s AS (SELECT qid, oid FROM a)"


def _two(spark, sf):
    from nnscope.operators import knn

    a = _answers(spark, sf).select("qid", "oid")
    k = knn.nearest(fx.qpts(spark, sf), fx.objects(spark, sf, "points_0"), 2).select("qid", "oid")
    return a, k


query("answers_union", _TWO + " SELECT qid, oid FROM s UNION SELECT qid, oid FROM k")(lambda spark, sf: (lambda a, k: a.unionByName(k).distinct())(*_two(spark, sf)))
query("answers_intersect", _TWO + " SELECT qid, oid FROM s INTERSECT SELECT qid, oid FROM k")(lambda spark, sf: (lambda a, k: a.intersect(k))(*_two(spark, sf)))
query("answers_except", _TWO + " SELECT qid, oid FROM k EXCEPT SELECT qid, oid FROM s")(lambda spark, sf: (lambda a, k: k.subtract(a))(*_two(spark, sf)))


@query("metrics_pivot", f"""WITH c AS (SELECT * FROM ({ids_sql()})), p AS (SELECT * FROM ({ids_sql('points_0')})),
u AS (SELECT qid % 5 AS part, 'regions' AS kind FROM c UNION ALL SELECT qid % 5, 'points' FROM p)
SELECT part, count(*) FILTER (WHERE kind = 'regions') AS regions, count(*) FILTER (WHERE kind = 'points') AS points FROM u GROUP BY part""")
def _(spark, sf):
    u = _answers(spark, sf).select((F.col("qid") % 5).alias("part"), F.lit("regions").alias("kind")).unionByName(_answers(spark, sf, "points_0").select((F.col("qid") % 5).alias("part"), F.lit("points").alias("kind")))
    return u.groupBy("part").pivot("kind", ["regions", "points"]).agg(F.count(F.lit(1))).fillna(0)


@query("metrics_unpivot", pnn_ctes() + ", s AS (SELECT qid, count(*) AS n, min(oid) AS least FROM a GROUP BY qid) SELECT qid, 'n' AS name, n AS value FROM s UNION ALL SELECT qid, 'least', least FROM s")
def _(spark, sf):
    s = _answers(spark, sf).groupBy("qid").agg(F.count("*").alias("n"), F.min("oid").alias("least"))
    return s.unpivot(["qid"], ["n", "least"], "name", "value")


@query("math_scalars", f"SELECT c_custkey, {m('sqrt(abs(c_acctbal))')} AS root, {m('exp(c_acctbal / 1e4)')} AS e, {m('ln(1e0 + abs(c_acctbal))')} AS l, {m('cos(c_acctbal) + sin(c_acctbal)')} AS wave, c_custkey % 7 AS rest, CAST(floor(c_acctbal / 100e0) AS BIGINT) AS band FROM customer")
def _(spark, sf):
    c = F.col("c_acctbal")
    return fx.read(spark, sf, "customer").select(
        "c_custkey", micro(F.sqrt(F.abs(c))).alias("root"), micro(F.exp(c / 1e4)).alias("e"), micro(F.log1p(F.abs(c))).alias("l"),
        micro(F.cos(c) + F.sin(c)).alias("wave"), (F.col("c_custkey") % 7).alias("rest"), F.floor(c / 100e0).cast("long").alias("band"),
    )


@query("string_scalars", "SELECT page_id, length(html) AS n, upper(substr(url, 1, 8)) AS head, split_part(split_part(url, '://', 2), '/', 1) AS host, lpad(CAST(page_id AS VARCHAR), 8, '0') AS padded FROM pages")
def _(spark, sf):
    return fx.read(spark, sf, "pages").select(
        "page_id", F.length("html").cast("long").alias("n"), F.upper(F.substring("url", 1, 8)).alias("head"),
        F.split_part(F.split_part("url", F.lit("://"), F.lit(2)), F.lit("/"), F.lit(1)).alias("host"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"),
    )


@query("events_by_hour", "SELECT CAST(hour(ts) AS INT) AS hour, CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) % 7 AS INT) AS day, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, sf):
    e = fx.read(spark, sf, "events")
    return e.groupBy(F.hour("ts").alias("hour"), (F.datediff(F.to_date("ts"), F.to_date(F.lit("2024-01-01"))) % 7).alias("day")).agg(F.count("*").alias("n"))


@query("leaf_hof", pnn_ctes("orders_u") + f", l AS (SELECT qid, qx, qy, oid, r, dmin, dmax FROM d WHERE dmin <= 300e0) SELECT qid, count(*) AS listed, count(*) FILTER (WHERE dmax <= 200e0) AS certain, {m('min(dmax)')} AS bound_u, bool_or(dmin = 0) AS inside, bool_and(r > 0) AS round FROM l GROUP BY qid")
def _(spark, sf):
    from nnscope.functions.exprs import dist_max, dist_min

    at = tuple(map(F.col, ("cx", "cy", "r", "qx", "qy")))
    near = fx.objects(spark, sf, "orders_u").join(F.broadcast(fx.qpts(spark, sf)), how="cross").where(dist_min(*at) <= 300e0)
    lists = near.groupBy("qid", "qx", "qy").agg(F.collect_list(F.struct("oid", "cx", "cy", "r")).alias("objs"))
    far = F.transform("objs", lambda o: dist_max(o["cx"], o["cy"], o["r"], F.col("qx"), F.col("qy")))
    lo = F.transform("objs", lambda o: dist_min(o["cx"], o["cy"], o["r"], F.col("qx"), F.col("qy")))
    return lists.select("qid", F.size("objs").cast("long").alias("listed"), F.size(F.filter(far, lambda x: x <= 200e0)).cast("long").alias("certain"), micro(F.array_min(far)).alias("bound_u"), F.exists(lo, lambda x: x == 0).alias("inside"), F.forall("objs", lambda o: o["r"] > 0).alias("round"))


@query("events_props_k", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return fx.read(spark, sf, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))


def _hot(spark, sf):
    e = fx.read(spark, sf, "events").select("event_id", "event_type", "user_id", F.col("ts").cast("timestamp").alias("ts"))
    return e


@query("hot_tumbling", "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, sf):
    return _hot(spark, sf).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("window.start").alias("start_s"), "event_type", "n")


@query("hot_sliding", "WITH s AS (SELECT CAST(floor(epoch(ts)) AS BIGINT) AS t, event_type FROM events), w AS (SELECT (t // 900) * 900 - k * 900 AS start_s, event_type FROM s CROSS JOIN range(4) r(k)) SELECT start_s, event_type, count(*) AS n FROM w GROUP BY 1, 2")
def _(spark, sf):
    return _hot(spark, sf).groupBy(F.window("ts", "1 hour", "15 minutes"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("window.start").alias("start_s"), "event_type", "n")


@query("hot_session", """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, count(*) AS n FROM s GROUP BY user_id, k""")
def _(spark, sf):
    s = _hot(spark, sf).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.unix_timestamp("session_window.start").alias("start_s"), "n")


def _changes_sql(events: str, key: str = "event_id") -> str:
    """Answer sets that differ from the user's one before, at the events of ``events``."""
    return pnn_ctes("supplier_u", q=events) + """, s AS (SELECT qid, string_agg(CAST(oid AS VARCHAR), ',' ORDER BY oid) AS ids FROM a GROUP BY qid),
e AS (SELECT user_id, event_id, ids, lag(ids) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM s JOIN events ON qid = event_id)
SELECT user_id, event_id""" + f" AS {key}, ids FROM e WHERE before IS NULL OR before <> ids"


_CHANGES = _changes_sql(f"SELECT event_id AS qid, qx, qy FROM ({_MOVES}) WHERE event_id < 2000")
#: The whole table: what the streams over it give as well.
ALL_CHANGES = _changes_sql(fx.qpts_sql(None))
STREAM_CHANGES = _changes_sql(fx.qpts_sql(None), "qid")
ALL_ANSWERS = pnn_ctes("supplier_u", None) + " SELECT qid, count(*) AS n FROM a GROUP BY qid"
ALL_HOT = pnn_ctes("supplier_u", None) + " SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, oid, count(*) AS n FROM a JOIN events ON qid = event_id GROUP BY 1, 2"


@query("answer_set_changes", _CHANGES)
def _(spark, sf):
    from nnscope.operators.patterns import answer_sets

    q = fx.qpts(spark, sf, 2000)
    s = answer_sets(fx.objects(spark, sf, "supplier_u"), q).select(F.col("qid").alias("event_id"), "ids")
    e = s.join(fx.read(spark, sf, "events").select("event_id", "user_id", "ts"), "event_id")
    before = F.lag("ids").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.withColumn("before", before).where("before is null or before <> ids").select("user_id", "event_id", "ids")


def _all_answers(spark, sf):
    """Answers at every event, through the grid."""
    return pnn.with_grid(grid(spark, sf, "supplier_u"), fx.qpts(spark, sf, None)).select("qid", "oid")


# ``answer_set_changes`` and ``stream_pnn_batch`` keep their SQL's prefix of events; these take the whole table.
@query("answer_set_changes_all", ALL_CHANGES)
def _(spark, sf):
    ids = F.transform(F.sort_array(F.collect_list("oid")), lambda i: i.cast("string"))
    s = _all_answers(spark, sf).groupBy(F.col("qid").alias("event_id")).agg(F.concat_ws(",", ids).alias("ids"))
    e = s.join(fx.read(spark, sf, "events").select("event_id", "user_id", "ts"), "event_id")
    before = F.lag("ids").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.withColumn("before", before).where("before is null or before <> ids").select("user_id", "event_id", "ids")


@query("stream_pnn_all_batch", ALL_ANSWERS)
def _(spark, sf):
    return _all_answers(spark, sf).groupBy("qid").agg(F.count("*").alias("n"))


FIRST_ANSWERS = pnn_ctes("supplier_u", q=f"SELECT event_id AS qid, qx, qy FROM ({_MOVES}) WHERE event_id < 500") + " SELECT qid, count(*) AS n FROM a GROUP BY qid"


@query("stream_pnn_batch", FIRST_ANSWERS)
def _(spark, sf):
    return _answers(spark, sf, "supplier_u", 500).groupBy("qid").agg(F.count("*").alias("n"))
