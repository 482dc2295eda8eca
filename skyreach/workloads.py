"""Point sets and queries of the experiments on the given tables, with the SQL that makes the same sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.sources.space import PointSpace, days_since, queries_from, scaled

DAY0 = "1995-01-01"


def _t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def _count(cond) -> F.Column:
    return F.sum(F.when(cond, 1).otherwise(0)).cast("long")


def part2(spark, sf):
    return PointSpace.build(_t(spark, sf, "part"), [scaled("p_size"), scaled("p_retailprice", 100)], id="p_partkey", payload=["p_brand"])


def orders2(spark, sf):
    return PointSpace.build(_t(spark, sf, "orders"), [scaled("o_totalprice", 100), days_since("o_orderdate")], id="o_orderkey")


def _lineitem_dims(d):
    return [scaled("l_quantity"), scaled("l_extendedprice", 100), days_since("l_shipdate"), scaled("l_discount", 100)][:d]


def lineitem(d, sliced=False):
    def make(spark, sf):
        where = (F.col("l_returnflag") == "R") & F.col("l_shipdate").between(F.lit("1996-01-01").cast("timestamp"), F.lit("1996-12-31 23:59:59").cast("timestamp")) if sliced else None
        return PointSpace.build(_t(spark, sf, "lineitem"), _lineitem_dims(d), mode="set", where=where)

    return make


def cust3(spark, sf):
    o = _t(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum(scaled("o_totalprice", 100)).alias("t"))
    c = _t(spark, sf, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left")
    return PointSpace.build(c, [scaled("c_acctbal", 100), F.coalesce("n", F.lit(0)).cast("long"), F.coalesce("t", F.lit(0)).cast("long")], id="c_custkey", payload=["c_nationkey", "c_mktsegment"])


def supp4(spark, sf):
    li = _t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum(scaled("l_quantity")).alias("q"), F.sum(scaled("l_extendedprice", 100)).alias("t"))
    s = _t(spark, sf, "supplier").join(li, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    return PointSpace.build(s, [scaled("s_acctbal", 100), *[F.coalesce(c, F.lit(0)).cast("long") for c in "nqt"]], id="s_suppkey")


def user4(spark, sf):
    v = scaled("value", 100)
    u = _t(spark, sf, "events").groupBy("user_id").agg(F.count("*").alias("n"), F.sum(v).alias("s"), F.max(v).alias("m"), _count(F.col("event_type") == "purchase").alias("b"))
    return PointSpace.build(u, ["n", "s", "m", "b"], id="user_id")


def events2(spark, sf):
    return PointSpace.build(_t(spark, sf, "events"), [scaled("value", 100), F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1000000).cast("long")], id="event_id")


def emb(d):
    def make(spark, sf):
        return PointSpace.build(_t(spark, sf, "embeddings"), [F.round(F.element_at("embedding", i + 1).cast("double") * 10000).cast("long") for i in range(d)], id="vec_id")

    return make


def even(d, months):
    """Evenly spread points: returned lines shipped in so many months from 1996 on, by quantity, price, day and discount."""

    def make(spark, sf):
        start = F.lit("1996-01-01").cast("timestamp")
        where = (F.col("l_returnflag") == "R") & (F.col("l_shipdate") >= start) & (F.col("l_shipdate") < F.add_months(start, months).cast("timestamp"))
        return PointSpace.build(_t(spark, sf, "lineitem"), _lineitem_dims(d), mode="set", where=where)

    return make


#: Kinds of events in the order in which sets take them in.
KINDS = ["purchase", "view", "click", "signup", "error"]


def crowded(d, kinds):
    """Points that crowd at low values: events of so many kinds by value, second, their number k and the second of the day."""

    def make(spark, sf):
        second = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1000000).cast("long")
        dims = [scaled("value", 100), second, F.get_json_object("props", "$.k").cast("long"), F.pmod(second, F.lit(86400))][:d]
        return PointSpace.build(_t(spark, sf, "events"), dims, mode="set", where=F.col("event_type").isin(KINDS[:kinds]))

    return make


SETS = {
    "part2": part2, "orders2": orders2, "lineitem2s": lineitem(2, True), "lineitem3s": lineitem(3, True), "lineitem4s": lineitem(4, True),
    "lineitem2": lineitem(2), "lineitem3": lineitem(3), "lineitem4": lineitem(4), "cust3": cust3, "supp4": supp4, "user4": user4,
    "events2": events2, "emb2": emb(2), "emb3": emb(3), "emb4": emb(4),
}

#: Query literals: near the medians at sf0.01.
MEDIAN = {
    "part2": [26, 94995], "orders2": [25148548, 1210], "lineitem2s": [25, 5000000], "lineitem3s": [25, 5000000, 550], "lineitem4s": [25, 5000000, 550, 5],
    "lineitem2": [25, 5000000], "lineitem3": [25, 5000000, 1200], "lineitem4": [25, 5000000, 1200, 5], "cust3": [429696, 10, 246502760],
    "supp4": [428569, 598, 15228, 3187477130], "user4": [66, 328304, 22251, 13], "events2": [3459, 1705367014], "emb2": [17, -110], "emb3": [17, -110, 23], "emb4": [17, -110, 23, -43],
}


def median_query(spark: SparkSession, name: str) -> DataFrame:
    return queries_from(spark, [MEDIAN[name]])


_LI = ["l_quantity::BIGINT", "round(l_extendedprice * 100)::BIGINT", f"date_diff('day', DATE '{DAY0}', l_shipdate::DATE)::BIGINT", "round(l_discount * 100)::BIGINT"]


def _li_sql(d: int, sliced: bool) -> str:
    dims = ", ".join(f"{c} AS x{i}" for i, c in enumerate(_LI[:d], 1))
    where = " WHERE l_returnflag = 'R' AND year(l_shipdate) = 1996" if sliced else ""
    names = ", ".join(f"x{i}" for i in range(1, d + 1))
    return f"SELECT row_number() OVER () AS id, {names} FROM (SELECT DISTINCT {dims} FROM lineitem{where})"


def even_sql(d: int, months: int) -> str:
    """x1.. of `even`, without ids."""
    return f"SELECT DISTINCT {', '.join(f'{c} AS x{i}' for i, c in enumerate(_LI[:d], 1))} FROM lineitem WHERE l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' + INTERVAL {months} MONTH"


def crowded_sql(d: int, kinds: int) -> str:
    """x1.. of `crowded`, without ids."""
    second = "(epoch_us(ts) // 1000000)::BIGINT"
    dims = ["round(value * 100)::BIGINT", second, "(props ->> '$.k')::BIGINT", f"{second} % 86400"][:d]
    return f"SELECT DISTINCT {', '.join(f'{c} AS x{i}' for i, c in enumerate(dims, 1))} FROM events WHERE event_type IN ({', '.join(repr(k) for k in KINDS[:kinds])})"


def _emb_sql(d: int) -> str:
    return "SELECT vec_id AS id, " + ", ".join(f"round(embedding[{i}]::DOUBLE * 10000)::BIGINT AS x{i}" for i in range(1, d + 1)) + " FROM embeddings"


#: SELECT id, x1.., payload
SQL = {
    "part2": "SELECT p_partkey AS id, p_size::BIGINT AS x1, round(p_retailprice * 100)::BIGINT AS x2, p_brand FROM part",
    "orders2": f"SELECT o_orderkey AS id, round(o_totalprice * 100)::BIGINT AS x1, date_diff('day', DATE '{DAY0}', o_orderdate::DATE)::BIGINT AS x2 FROM orders",
    **{f"lineitem{d}{'s' * s}": _li_sql(d, s) for d in (2, 3, 4) for s in (False, True)},
    "cust3": "SELECT c_custkey AS id, round(c_acctbal * 100)::BIGINT AS x1, count(o_orderkey)::BIGINT AS x2, coalesce(sum(round(o_totalprice * 100)::BIGINT), 0)::BIGINT AS x3, any_value(c_nationkey) AS c_nationkey, any_value(c_mktsegment) AS c_mktsegment FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey, c_acctbal",
    "supp4": "SELECT s_suppkey AS id, round(s_acctbal * 100)::BIGINT AS x1, count(l_orderkey)::BIGINT AS x2, coalesce(sum(l_quantity::BIGINT), 0)::BIGINT AS x3, coalesce(sum(round(l_extendedprice * 100)::BIGINT), 0)::BIGINT AS x4 FROM supplier LEFT JOIN lineitem ON s_suppkey = l_suppkey GROUP BY s_suppkey, s_acctbal",
    "user4": "SELECT user_id AS id, count(*)::BIGINT AS x1, sum(round(value * 100)::BIGINT)::BIGINT AS x2, max(round(value * 100)::BIGINT)::BIGINT AS x3, count(*) FILTER (event_type = 'purchase')::BIGINT AS x4 FROM events GROUP BY user_id",
    "events2": "SELECT event_id AS id, round(value * 100)::BIGINT AS x1, (epoch_us(ts) // 1000000)::BIGINT AS x2 FROM events",
    "emb2": _emb_sql(2), "emb3": _emb_sql(3), "emb4": _emb_sql(4),
}


def dims_of(name: str) -> int:
    return len(MEDIAN[name])


def _off(a: str, i: int, centre: str, spec: tuple[list[int], list[int]] | None) -> str:
    if not spec:
        return f"abs({a} - {centre})"
    return f"(CASE WHEN {a} < {centre} THEN {spec[0][i]} * ({centre} - {a}) ELSE {spec[1][i]} * ({a} - {centre}) END)"


def preferred_sql(d: int, a: str, b: list[str], c: list[str], spec=None) -> str:
    """SQL: a.x is preferred to the expressions b as seen from the expressions c."""
    pairs = [(_off(f"{a}.x{i + 1}", i, c[i], spec), _off(b[i], i, c[i], spec)) for i in range(d)]
    return "(" + " AND ".join(f"{x} <= {y}" for x, y in pairs) + " AND (" + " OR ".join(f"{x} < {y}" for x, y in pairs) + "))"


def queries_sql(rows: list[list[int]]) -> str:
    names = ", ".join(["qid", *[f"q{i}" for i in range(1, len(rows[0]) + 1)]])
    return f"(VALUES {', '.join('(' + ', '.join([f'{i}::BIGINT', *[f'{v}::BIGINT' for v in r]]) + ')' for i, r in enumerate(rows))}) AS q({names})"


def rsl_sql(name: str, rows: list[list[int]] | None = None, spec=None, columns: str | None = None, set_sql: str | None = None) -> str:
    """Reverse skyline by definition, for DuckDB."""
    rows = rows or [MEDIAN[name]]
    d = len(rows[0])
    out = columns or ", ".join(["qid", *([] if name.startswith("lineitem") else ["p.id"]), *[f"p.x{i}" for i in range(1, d + 1)]])
    test = preferred_sql(d, "b", [f"q.q{i}" for i in range(1, d + 1)], [f"p.x{i}" for i in range(1, d + 1)], spec)
    return f"WITH p AS MATERIALIZED ({set_sql or SQL[name]}) SELECT {out} FROM p, {queries_sql(rows)} WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.id <> p.id AND {test})"


def dsl_sql(name: str, rows: list[list[int]] | None = None, spec=None) -> str:
    rows = rows or [MEDIAN[name]]
    d = len(rows[0])
    out = ", ".join(["qid", *([] if name.startswith("lineitem") else ["p.id"]), *[f"p.x{i}" for i in range(1, d + 1)]])
    test = preferred_sql(d, "b", [f"p.x{i}" for i in range(1, d + 1)], [f"q.q{i}" for i in range(1, d + 1)], spec)
    return f"WITH p AS MATERIALIZED ({SQL[name]}) SELECT {out} FROM p, {queries_sql(rows)} WHERE NOT EXISTS (SELECT 1 FROM p b WHERE {test})"


def skyline_sql(name: str) -> str:
    d = dims_of(name)
    out = ", ".join([*([] if name.startswith("lineitem") else ["p.id"]), *[f"p.x{i}" for i in range(1, d + 1)]])
    le = " AND ".join(f"b.x{i} <= p.x{i}" for i in range(1, d + 1))
    lt = " OR ".join(f"b.x{i} < p.x{i}" for i in range(1, d + 1))
    return f"WITH p AS MATERIALIZED ({SQL[name]}) SELECT {out} FROM p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE {le} AND ({lt}))"


def thinned_sql(name: str, kind: str) -> str:
    """SQL of a whole large set: 'skyline' or 'reverse'. Rows that some of the nearest ones rule out go first; what is left is
    held against all rows, by the definition."""
    d = dims_of(name)
    xs = [f"x{i}" for i in range(1, d + 1)]
    q = MEDIAN[name]
    far = " + ".join(xs if kind == "skyline" else [f"abs({x} - {v})" for x, v in zip(xs, q)])
    if kind == "skyline":
        near = test = " AND ".join(f"b.{x} <= p.{x}" for x in xs) + " AND (" + " OR ".join(f"b.{x} < p.{x}" for x in xs) + ")"
    else:
        near = " AND ".join(f"b.{x} BETWEEN least({v}, p.{x}) AND greatest({v}, p.{x})" for x, v in zip(xs, q))
        near += " AND (" + " OR ".join(f"b.{x} <> {v}" for x, v in zip(xs, q)) + ") AND (" + " OR ".join(f"b.{x} <> p.{x}" for x in xs) + ")"
        test = "b.id <> p.id AND " + preferred_sql(d, "b", [str(v) for v in q], [f"p.{x}" for x in xs])
    shown = ", ".join([*(["0::BIGINT AS qid"] if kind == "reverse" else []), *[f"p.{x}" for x in xs]])
    return (
        f"WITH whole AS MATERIALIZED ({SQL[name]}), n AS MATERIALIZED (SELECT * FROM whole ORDER BY {far}, id LIMIT 1000), c AS MATERIALIZED (SELECT * FROM whole p WHERE NOT EXISTS (SELECT 1 FROM n b WHERE {near})) "
        f"SELECT {shown} FROM c p WHERE NOT EXISTS (SELECT 1 FROM whole b WHERE {test})"
    )


def gsl_sql(name: str, closed: bool, rows: list[list[int]] | None = None) -> str:
    rows = rows or [MEDIAN[name]]
    d = len(rows[0])
    out = ", ".join(["qid", *([] if name.startswith("lineitem") else ["p.id"]), *[f"p.x{i}" for i in range(1, d + 1)]])
    if closed:
        test = " AND ".join(f"b.x{i} BETWEEN least(q{i}, p.x{i}) AND greatest(q{i}, p.x{i})" for i in range(1, d + 1))
        test += " AND (" + " OR ".join(f"b.x{i} <> q{i}" for i in range(1, d + 1)) + ") AND (" + " OR ".join(f"b.x{i} <> p.x{i}" for i in range(1, d + 1)) + ")"
    else:
        test = " AND ".join(f"(b.x{i} - q{i}) * (p.x{i} - q{i}) > 0" for i in range(1, d + 1)) + " AND " + preferred_sql(d, "b", [f"p.x{i}" for i in range(1, d + 1)], [f"q{i}" for i in range(1, d + 1)])
    return f"WITH p AS MATERIALIZED ({SQL[name]}) SELECT {out} FROM p, {queries_sql(rows)} WHERE NOT EXISTS (SELECT 1 FROM p b WHERE {test})"
