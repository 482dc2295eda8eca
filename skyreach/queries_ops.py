"""Queries of the surrounding operators, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skyreach import sqlapi
from skyreach import workloads as wl
from skyreach.functions.geometry import arr_dominates, side
from skyreach.functions.scratch import written
from skyreach.operators import relational as rel
from skyreach.operators import reverse as rv
from skyreach.operators import skyline as sk
from skyreach.plans import layout
from skyreach.sources.space import PointSpace, ordinal, scaled
from skyreach.sqlapi import skyline_size
from skyreach.streaming import windows as st

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
T = wl._t
P2 = wl.SQL["part2"]
U4 = wl.SQL["user4"]
Q2 = wl.MEDIAN["part2"]


def add(name, run, sql=None):
    QUERIES[f"op_{name}"] = run
    if sql is not None:
        ORACLE[f"op_{name}"] = sql


def part2(s, sf):
    return wl.SETS["part2"](s, sf)


add("point_scan", lambda s, sf: part2(s, sf).points(), f"SELECT id, x1, x2 FROM ({P2})")
add("scaling", lambda s, sf: T(s, sf, "orders").select("o_orderkey", scaled("o_totalprice", 100).alias("cents")), "SELECT o_orderkey, round(o_totalprice * 100)::BIGINT AS cents FROM orders")
_SEG = {"AUTOMOBILE": 1, "BUILDING": 2, "FURNITURE": 3}
add("ordinal", lambda s, sf: PointSpace.build(T(s, sf, "customer"), [ordinal("c_mktsegment", _SEG), scaled("c_acctbal", 100)], id="c_custkey").df,
    "SELECT c_custkey AS id, CASE c_mktsegment WHEN 'AUTOMOBILE' THEN 1 WHEN 'BUILDING' THEN 2 ELSE 3 END::BIGINT AS x1, round(c_acctbal * 100)::BIGINT AS x2 FROM customer WHERE c_mktsegment IN ('AUTOMOBILE', 'BUILDING', 'FURNITURE')")
add("equi_join", lambda s, sf: wl.SETS["cust3"](s, sf).df.select("id", "x1", "x2", "x3"), f"SELECT id, x1, x2, x3 FROM ({wl.SQL['cust3']})")
_CELL_Q = "(x1 - 1) // 10 * 1000 + (x2 - 90000) // 1000"
add("catalogue", lambda s, sf: layout.catalogue(part2(s, sf).df.withColumn("cell", (F.floor((F.col("x1") - 1) / 10) * 1000 + F.floor((F.col("x2") - 90000) / 1000)).cast("long")), 2),
    f"SELECT {_CELL_Q} AS cell, min(x1) AS lo1, min(x2) AS lo2, max(x1) AS hi1, max(x2) AS hi2, count(*) AS n FROM ({P2}) GROUP BY 1")


def _box(s, sf):
    p = part2(s, sf)
    boxes = T(s, sf, "supplier").select(F.col("s_suppkey").alias("box"), (F.col("s_nationkey") + 1).cast("long").alias("lo1"), (F.col("s_nationkey") + 4).cast("long").alias("hi1"), (F.lit(90000) + F.col("s_suppkey") * 10).cast("long").alias("lo2"), (F.lit(90500) + F.col("s_suppkey") * 60).cast("long").alias("hi2"))
    return rel.box_join(boxes, p.points(), p.dims, [2, 500], ["lo1", "lo2"], ["hi1", "hi2"], most_cells=32).select("box", "id")


add("box_join", _box, f"SELECT s_suppkey AS box, id FROM supplier JOIN ({P2}) p ON x1 BETWEEN s_nationkey + 1 AND s_nationkey + 4 AND x2 BETWEEN 90000 + s_suppkey * 10 AND 90500 + s_suppkey * 60")
_HIT = wl.preferred_sql(2, "b", ["q.q1", "q.q2"], ["p.x1", "p.x2"])
_BL = f"WITH p AS MATERIALIZED ({P2}), hit AS (SELECT DISTINCT p.id FROM p CROSS JOIN {wl.queries_sql([Q2])} JOIN p b ON b.id <> p.id AND {_HIT}) "


def _hits(s, sf):
    """Rows with a blocker: all but the candidates have one between the query and themselves, so only candidates are tested."""
    p = part2(s, sf)
    q = wl.median_query(s, "part2").drop("exclude_id")
    found = rv.candidates_of(p, q)
    rest = p.points().select("id").join(found.select("id"), "id", "left_anti")
    return p, rest.unionByName(rv.blockers(p, q, found).select("id").distinct())


def _semi(s, sf):
    p, h = _hits(s, sf)
    return p.points().join(h, "id", "left_semi")


def _anti(s, sf):
    p, h = _hits(s, sf)
    return p.points().join(h, "id", "left_anti")


add("semi_join", _semi, _BL + "SELECT id, x1, x2 FROM p WHERE id IN (SELECT id FROM hit)")
add("anti_join", _anti, _BL + "SELECT id, x1, x2 FROM p WHERE id NOT IN (SELECT id FROM hit)")


def _asof(s, sf):
    e = T(s, sf, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), scaled("value", 100).alias("cents"), "event_type")
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("us").alias("at"), F.col("event_id").alias("buy_id"), F.col("cents").alias("last_cents"))
    views = e.where("event_type = 'view'").select("event_id", "user_id", "us")
    return rel.asof_join(views, buys, "user_id", "us", "at", ["buy_id", "last_cents"], "buy_id").na.fill(-1, ["buy_id", "last_cents"])


add("asof_join", _asof, "SELECT v.event_id, v.user_id, epoch_us(v.ts) AS us, coalesce(b.event_id, -1) AS buy_id, coalesce(round(b.value * 100)::BIGINT, -1) AS last_cents FROM (SELECT * FROM events WHERE event_type = 'view') v ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON v.user_id = b.user_id AND v.ts >= b.ts")
add("hash_aggregate", lambda s, sf: T(s, sf, "events").groupBy("user_id").agg(F.count("*").alias("n"), F.sum(scaled("value", 100)).alias("cents")), "SELECT user_id, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS cents FROM events GROUP BY user_id")
add("distinct", lambda s, sf: T(s, sf, "lineitem").select(*[c.alias(f"x{i}") for i, c in enumerate(wl._lineitem_dims(2), 1)]).distinct().agg(F.count("*").alias("n"), F.countDistinct("x1").alias("n1")), f"SELECT count(*) AS n, count(DISTINCT x1) AS n1 FROM ({wl.SQL['lineitem2']})")
add("cube", lambda s, sf: T(s, sf, "part").cube("p_brand", "p_size").agg(F.count("*").alias("n"), F.max(scaled("p_retailprice", 100)).alias("top")).na.fill(-1, ["p_size"]).na.fill("all", ["p_brand"]), "SELECT coalesce(p_brand, 'all') AS p_brand, coalesce(p_size, -1) AS p_size, count(*) AS n, max(round(p_retailprice * 100)::BIGINT) AS top FROM part GROUP BY CUBE (p_brand, p_size)")
add("min_by", lambda s, sf: rel.nearest_by_side(part2(s, sf).df.crossJoin(F.broadcast(wl.median_query(s, "part2"))), side([F.col("x1"), F.col("x2")], [F.col("q1"), F.col("q2")]), F.abs(F.col("x1") - F.col("q1")) + F.abs(F.col("x2") - F.col("q2"))),
    f"SELECT qid, (sign(x1 - q1) + 1 + 3 * (sign(x2 - q2) + 1))::BIGINT AS side, min(abs(x1 - q1) + abs(x2 - q2)) AS distance, arg_min(id, (abs(x1 - q1) + abs(x2 - q2)) * 1000000 + id) AS id FROM ({P2}) p, {wl.queries_sql([Q2])} GROUP BY 1, 2")
add("bool_or", lambda s, sf: T(s, sf, "events").groupBy("user_id").agg(F.bool_or(F.col("value") > 300).alias("any_big"), F.bool_and(F.col("value") > 1).alias("all_above"), F.count_if(F.col("event_type") == "purchase").alias("n_buys")), "SELECT user_id, bool_or(value > 300) AS any_big, bool_and(value > 1) AS all_above, count_if(event_type = 'purchase')::BIGINT AS n_buys FROM events GROUP BY user_id")
add("running_min", lambda s, sf: sk.skyline_2d(part2(s, sf).df, ["p_brand"], "x1", "x2").select("p_brand", "id", "x1", "x2"), f"WITH p AS ({P2}) SELECT p_brand, id, x1, x2 FROM p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.p_brand = p.p_brand AND b.x1 <= p.x1 AND b.x2 <= p.x2 AND (b.x1 < p.x1 OR b.x2 < p.x2))")


def _ranking(s, sf):
    down, up = W.partitionBy("p_brand").orderBy(F.desc("x2"), "id"), W.partitionBy("p_brand").orderBy("x1")
    return part2(s, sf).df.select("id", F.row_number().over(down).alias("rn"), F.rank().over(up).alias("rk"), F.dense_rank().over(up).alias("dr"), F.ntile(4).over(down).alias("nt"))


add("ranking", _ranking,
    f"SELECT id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt FROM ({P2}) WINDOW w AS (PARTITION BY p_brand ORDER BY x2 DESC, id), v AS (PARTITION BY p_brand ORDER BY x1)")
add("staircase", lambda s, sf: rel.staircase(sk.skyline_2d(part2(s, sf).df, ["p_brand"], "x1", "x2").select("p_brand", "x1", "x2").distinct(), ["p_brand"], "x1", "x2").na.fill(-1),
    f"WITH p AS ({P2}), d AS (SELECT DISTINCT p_brand, x1, x2 FROM p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.p_brand = p.p_brand AND b.x1 <= p.x1 AND b.x2 <= p.x2 AND (b.x1 < p.x1 OR b.x2 < p.x2))), s AS (SELECT *, lag(x2) OVER w AS prev_b, lead(x1) OVER w AS next_a FROM d WINDOW w AS (PARTITION BY p_brand ORDER BY x1)) SELECT p_brand, x1, x2, coalesce(prev_b, -1) AS prev_b, coalesce(next_a, -1) AS next_a, coalesce((next_a - x1) * (prev_b - x2), -1) AS step_loss FROM s")
add("range_frame", lambda s, sf: part2(s, sf).df.select("id", F.count("*").over(W.partitionBy("p_brand").orderBy("x2").rangeBetween(-500, 500)).alias("n_near")), f"SELECT id, count(*) OVER (PARTITION BY p_brand ORDER BY x2 RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS n_near FROM ({P2})")
add("top_k", lambda s, sf: part2(s, sf).df.select("id", (F.abs(F.col("x1") - Q2[0]) + F.abs(F.col("x2") - Q2[1])).alias("dist")).orderBy("dist", "id").offset(5).limit(20), f"SELECT id, abs(x1 - {Q2[0]}) + abs(x2 - {Q2[1]}) AS dist FROM ({P2}) ORDER BY dist, id LIMIT 20 OFFSET 5")


def _setops(s, sf):
    strict = sk.global_skyline(part2(s, sf), wl.median_query(s, "part2")).select("id")
    closed = sk.global_skyline(part2(s, sf), wl.median_query(s, "part2"), closed=True).select("id")
    tag = lambda df, t: df.select("id", F.lit(t).alias("which"))
    return tag(strict.intersect(closed), "both").unionByName(tag(strict.exceptAll(closed), "strict")).unionByName(tag(closed.exceptAll(strict), "closed"))


_G, _C = wl.gsl_sql("part2", False), wl.gsl_sql("part2", True)
add("set_ops", _setops, f"SELECT id, 'both' AS which FROM (SELECT id FROM ({_G}) INTERSECT SELECT id FROM ({_C})) UNION ALL SELECT id, 'strict' FROM (SELECT id FROM ({_G}) EXCEPT ALL SELECT id FROM ({_C})) UNION ALL SELECT id, 'closed' FROM (SELECT id FROM ({_C}) EXCEPT ALL SELECT id FROM ({_G}))")
add("dates", lambda s, sf: T(s, sf, "orders").select("o_orderkey", wl.days_since("o_orderdate").alias("day"), F.month("o_orderdate").cast("long").alias("month"), F.dayofweek("o_orderdate").cast("long").alias("dow"), F.datediff(F.date_trunc("month", "o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("month_start")),
    "SELECT o_orderkey, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::BIGINT AS day, month(o_orderdate)::BIGINT AS month, (dayofweek(o_orderdate) + 1)::BIGINT AS dow, date_diff('day', DATE '1995-01-01', date_trunc('month', o_orderdate)::DATE)::BIGINT AS month_start FROM orders")
add("strings", lambda s, sf: T(s, sf, "part").select("p_partkey", F.regexp_extract("p_brand", "([0-9]+)", 1).cast("long").alias("brand"), F.size(F.split("p_name", " ")).cast("long").alias("n_words"), F.length("p_type").cast("long").alias("n"), F.lower("p_type").alias("t")),
    "SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1)::BIGINT AS brand, len(string_split(p_name, ' ')) AS n_words, length(p_type) AS n, lower(p_type) AS t FROM part")
add("math", lambda s, sf: part2(s, sf).df.select("id", F.signum((F.col("x1") - 26).cast("double")).cast("long").alias("sg"), F.pow(F.col("x1"), F.lit(2)).cast("long").alias("sq"), F.floor(F.log(2.0, F.col("x2").cast("double"))).cast("long").alias("lg"), F.abs(F.col("x2") - 94995).alias("ab")),
    f"SELECT id, sign(x1 - 26)::BIGINT AS sg, (x1 * x1)::BIGINT AS sq, floor(log2(x2))::BIGINT AS lg, abs(x2 - 94995) AS ab FROM ({P2})")
add("array_dominance", lambda s, sf: wl.SETS["user4"](s, sf).df.select("id", arr_dominates(F.array("x1", "x2", "x3", "x4"), F.array(*[F.lit(v).cast("long") for v in wl.MEDIAN["user4"]])).alias("beats")),
    f"SELECT id, (x1 <= 66 AND x2 <= 328304 AND x3 <= 22251 AND x4 <= 13) AND (x1 < 66 OR x2 < 328304 OR x3 < 22251 OR x4 < 13) AS beats FROM ({U4})")
add("map_explain", lambda s, sf: part2(s, sf).df.select("id", F.map_from_arrays(F.array(F.lit("size"), F.lit("price")), F.array(F.abs(F.col("x1") - Q2[0]), F.abs(F.col("x2") - Q2[1]))).alias("m")).select("id", F.to_json(F.map_filter("m", lambda k, v: v > 10)).alias("far")),
    f"SELECT id, '{{' || array_to_string(list_filter([CASE WHEN abs(x1 - {Q2[0]}) > 10 THEN '\"size\":' || abs(x1 - {Q2[0]}) END, CASE WHEN abs(x2 - {Q2[1]}) > 10 THEN '\"price\":' || abs(x2 - {Q2[1]}) END], lambda x: x IS NOT NULL), ',') || '}}' AS far FROM ({P2})")
add("hash_slice", lambda s, sf: rel.hash_slice(part2(s, sf).points(), 10, 2), f"SELECT id, x1, x2 FROM ({P2}) WHERE (((id % 1000003 + 1) * 7919777) % 1000003) % 10 < 2")
add("aggregate_udf", lambda s, sf: part2(s, sf).df.groupBy("p_brand").agg(skyline_size(F.array("x1", "x2")).alias("n")), f"WITH p AS ({P2}) SELECT p_brand, count(*) AS n FROM p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.p_brand = p.p_brand AND b.x1 <= p.x1 AND b.x2 <= p.x2 AND (b.x1 < p.x1 OR b.x2 < p.x2)) GROUP BY p_brand")
add("tie_ratio", lambda s, sf: rel.tie_ratio(part2(s, sf).df, ["x1", "x2"]))


def _side_cells(s, sf):
    """Sides and mirrored boxes about every row of part."""
    sqlapi.register(s)
    statement = "SELECT p.id, side, signs[0] AS s1, signs[1] AS s2, m.lo[0] AS lo1, m.hi[1] AS hi2 FROM {p} p, LATERAL side_cells(array(p.x1, p.x2)) t, LATERAL mirrors(t.center, array(1L, 2L), array(3L, 5L)) m"
    points = part2(s, sf).points()  # one small file would be one task
    return s.sql(statement, p=points.repartition(s.sparkContext.defaultParallelism * 2, "id"))


add("table_functions", _side_cells, f"SELECT p.id, side, CASE WHEN side % 2 = 1 THEN 1 ELSE -1 END::INTEGER AS s1, CASE WHEN side >= 2 THEN 1 ELSE -1 END::INTEGER AS s2, CASE WHEN a = 1 THEN x1 + 1 ELSE x1 - 3 END::BIGINT AS lo1, CASE WHEN b = 1 THEN x2 + 5 ELSE x2 - 2 END::BIGINT AS hi2 FROM ({P2}) p, range(4) t(side), (VALUES (1), (-1)) x(a), (VALUES (1), (-1)) y(b)")
add("explain", lambda s, sf: rv.explain_reverse(part2(s, sf), wl.median_query(s, "part2"))[0],
    f"WITH p AS MATERIALIZED ({P2}), g AS (" + wl.gsl_sql("part2", True).replace(f"WITH p AS MATERIALIZED ({P2}) ", "") + f") SELECT g.qid, g.id, CASE WHEN count(b.id) = 0 THEN 'member' ELSE 'blocked' END AS verdict, count(b.id) AS n_blockers FROM g JOIN p ON p.id = g.id CROSS JOIN {wl.queries_sql([Q2])} LEFT JOIN p b ON b.id <> p.id AND {_HIT} GROUP BY g.qid, g.id")
add("json_dim", lambda s, sf: PointSpace.build(T(s, sf, "events"), [F.get_json_object("props", "$.k").cast("long"), scaled("value", 100)], id="event_id").df, "SELECT event_id AS id, (props::JSON ->> '$.k')::BIGINT AS x1, round(value * 100)::BIGINT AS x2 FROM events WHERE (props::JSON ->> '$.k') IS NOT NULL")
add("vectors", lambda s, sf: wl.SETS["emb4"](s, sf).df, f"SELECT * FROM ({wl.SQL['emb4']})")
add("pivot", lambda s, sf: T(s, sf, "events").groupBy("user_id").pivot("event_type", ["click", "error", "purchase", "signup", "view"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY user_id")
add("unpivot", lambda s, sf: rel.profile(wl.SETS["user4"](s, sf).df, ["x1", "x2", "x3", "x4"]), f"SELECT id, dim, value FROM (UNPIVOT ({U4}) ON x1, x2, x3, x4 INTO NAME dim VALUE value)")
_EV = "SELECT event_id AS id, epoch_us(ts) AS us, round(value * 100)::BIGINT AS x1, -length(props)::BIGINT AS x2 FROM events"


def _window_sql(size: int, step: int) -> str:
    """Skyline of (value down, length of props up) in each window of `size` days starting every `step` days."""
    spread = f"SELECT e.*, ((us // {step * 86400000000}) - k) * {step} AS w FROM ({_EV}) e, range({size // step}) AS t(k)"
    return f"WITH e AS MATERIALIZED ({spread}) SELECT w AS day, id, x1, x2 FROM e WHERE NOT EXISTS (SELECT 1 FROM e b WHERE b.w = e.w AND b.x1 <= e.x1 AND b.x2 <= e.x2 AND (b.x1 < e.x1 OR b.x2 < e.x2))"


add("tumbling_window", lambda s, sf: st.window_skylines(st.event_points(T(s, sf, "events")), "1 day"), _window_sql(1, 1))
add("sliding_window", lambda s, sf: st.window_skylines(st.event_points(T(s, sf, "events")), "7 days", "1 day"), _window_sql(7, 1))
add("session_window", lambda s, sf: st.session_points(T(s, sf, "events"), "6 hours"), "WITH e AS (SELECT user_id, ts, round(value * 100)::BIGINT AS c, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOURS THEN 1 ELSE 0 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), g AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS x1, sum(c)::BIGINT AS x2 FROM g GROUP BY user_id, k")
QUERIES["stream_events_window_skyline"] = lambda s, sf: st.stream_skylines(s, sf, "1 day")
ORACLE["stream_events_window_skyline"] = _window_sql(1, 1)
