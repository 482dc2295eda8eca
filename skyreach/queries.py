"""Registered queries of the engine and the SQL they are held against."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach import workloads as wl
from skyreach.functions.geometry import Offset
from skyreach.functions.scratch import new_path, written
from skyreach.operators import maintain, sketch
from skyreach.operators import reverse as rv
from skyreach.operators import skyline as sk
from skyreach.plans import layout
from skyreach.sources.space import PointSpace, queries_from

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLE[name] = sql


def shown(df: DataFrame, name: str, with_q: bool = True) -> DataFrame:
    """Output columns: set-mode points are shown by their coordinates."""
    dims = [f"x{i}" for i in range(1, wl.dims_of(name) + 1)]
    return df.select(*(["qid"] if with_q else []), *([] if name.startswith("lineitem") else ["id"]), *dims)


#: Sets too large for SQL that compares all pairs: their SQL first drops what the nearest rows rule out.
WHOLE_SETS = ["lineitem2", "lineitem3", "lineitem4"]
RSL_SETS = ["part2", "orders2", "lineitem2s", "lineitem3s", "lineitem4s", "user4", "supp4", "cust3", "emb2", "emb3", "emb4", "events2"]
WEIGHTS = ([1, 2], [3, 1])

for _n in ("part2", "orders2", "lineitem3"):
    add(f"skyline_{_n}", lambda s, sf, n=_n: shown(sk.skyline(wl.SETS[n](s, sf)), n, False), wl.skyline_sql(_n) if _n != "lineitem3" else wl.thinned_sql(_n, "skyline"))
add("skyline_lineitem3s", lambda s, sf: shown(sk.skyline(wl.SETS["lineitem3s"](s, sf)), "lineitem3s", False), wl.skyline_sql("lineitem3s"))
add("skyline_antijoin_part2", lambda s, sf: shown(sk.skyline_antijoin(wl.SETS["part2"](s, sf)), "part2", False), wl.skyline_sql("part2"))
add("skyline_merge_part2", lambda s, sf: shown(sk.skyline(wl.SETS["part2"](s, sf), form="merge"), "part2", False), wl.skyline_sql("part2"))
for _n in ("part2", "orders2", "user4", "emb4"):
    add(f"dynamic_skyline_{_n}", lambda s, sf, n=_n: shown(sk.dynamic_skyline(wl.SETS[n](s, sf), wl.median_query(s, n)), n), wl.dsl_sql(_n))
add("dynamic_skyline_weighted_part2", lambda s, sf: shown(sk.dynamic_skyline(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), Offset(*WEIGHTS)), "part2"), wl.dsl_sql("part2", spec=WEIGHTS))
for _n in ("part2", "orders2", "emb3"):
    for _c in (False, True):
        add(f"global_skyline_{'closed' if _c else 'strict'}_{_n}", lambda s, sf, n=_n, c=_c: shown(sk.global_skyline(wl.SETS[n](s, sf), wl.median_query(s, n), c), n), wl.gsl_sql(_n, _c))
_many = [[26, 94995], [10, 91000], [40, 99000]]
add("dynamic_skylines_part2", lambda s, sf: shown(sk.dynamic_skyline(wl.SETS["part2"](s, sf), queries_from(s, _many)), "part2"), wl.dsl_sql("part2", _many))
add("dynamic_skylines_merge_part2", lambda s, sf: shown(sk.dynamic_skyline(wl.SETS["part2"](s, sf), queries_from(s, _many), form="merge"), "part2"), wl.dsl_sql("part2", _many))
#: General maps: two distances, and one of a sum.
MAPS = [lambda x: F.abs(x[0] - 26), lambda x: F.abs(x[1] - 94995), lambda x: F.abs(100 * x[0] + x[1] - 97595)]
_mapped = f"SELECT id, x1 AS y1, x2 AS y2, abs(x1 - 26) AS x1, abs(x2 - 94995) AS x2, abs(100 * x1 + x2 - 97595) AS x3 FROM ({wl.SQL['part2']})"
add("dynamic_skyline_maps_part2", lambda s, sf: shown(sk.dynamic_skyline(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), maps=MAPS), "part2"),
    f"WITH p AS MATERIALIZED ({_mapped}) SELECT 0::BIGINT AS qid, id, y1 AS x1, y2 AS x2 FROM p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.x1 <= p.x1 AND b.x2 <= p.x2 AND b.x3 <= p.x3 AND (b.x1 < p.x1 OR b.x2 < p.x2 OR b.x3 < p.x3))")
add("rsl_exact_part2", lambda s, sf: shown(rv.reverse_skyline_exact(wl.SETS["part2"](s, sf), wl.median_query(s, "part2")), "part2"), wl.rsl_sql("part2"))
add("rsl_naive_part2", lambda s, sf: shown(rv.reverse_skyline_naive(wl.SETS["part2"](s, sf), wl.median_query(s, "part2")), "part2"), wl.rsl_sql("part2"))
add("rsl_naive_early_part2", lambda s, sf: shown(rv.reverse_skyline_naive(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), early_stop=True), "part2"), wl.rsl_sql("part2"))
for _n in RSL_SETS + WHOLE_SETS:
    add(f"rsl_two_phase_{_n}", lambda s, sf, n=_n: shown(rv.reverse_skyline_two_phase(wl.SETS[n](s, sf), wl.median_query(s, n)), n), wl.rsl_sql(_n) if _n in RSL_SETS else wl.thinned_sql(_n, "reverse"))
add("rsl_weighted_part2", lambda s, sf: shown(rv.reverse_skyline_two_phase(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), offset=Offset(*WEIGHTS)), "part2"), wl.rsl_sql("part2", spec=WEIGHTS))


# Cells and sketches


def _pruned(name: str, **more):
    def run(s, sf):
        p = wl.SETS[name](s, sf)
        ix = layout.build_cells(p, per_dim=max(2, round(64 ** (1 / p.d))))
        return shown(layout.pruned_reverse_skyline(ix, wl.MEDIAN[name], **more), name)

    return run


for _n in RSL_SETS + WHOLE_SETS:
    add(f"rsl_pruned_{_n}", _pruned(_n), wl.rsl_sql(_n) if _n in RSL_SETS else wl.thinned_sql(_n, "reverse"))
add("rsl_pruned_weighted_part2", _pruned("part2", offset=Offset(*WEIGHTS)), wl.rsl_sql("part2", spec=WEIGHTS))
add("rsl_pruned_rows_part2", lambda s, sf: shown(layout.pruned_reverse_skyline(layout.build_cells(wl.SETS["part2"](s, sf), target_rows=50), wl.MEDIAN["part2"]), "part2"), wl.rsl_sql("part2"))
STORED = 7


def _excluded(s, sf):
    """The query is a stored row, which is left out."""
    p = wl.SETS["part2"](s, sf)
    r = p.df.where(F.col("id") == STORED).first()
    return shown(layout.pruned_reverse_skyline(layout.build_cells(p, 8), [r.x1, r.x2], exclude=STORED), "part2")


_P = f"WITH p AS MATERIALIZED (SELECT * FROM ({wl.SQL['part2']}) WHERE id <> {STORED}), q AS (SELECT 0::BIGINT AS qid, x1 AS q1, x2 AS q2 FROM ({wl.SQL['part2']}) WHERE id = {STORED}) "
add("rsl_pruned_excluded_part2", _excluded, _P + "SELECT qid, p.id, p.x1, p.x2 FROM p, q WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.id <> p.id AND " + wl.preferred_sql(2, "b", ["q.q1", "q.q2"], ["p.x1", "p.x2"]) + ")")
add("rsl_pruned_norecheck_part2", _pruned("part2", recheck=False), wl.rsl_sql("part2"))
add("rsl_pruned_count_part2", _pruned("part2", mode="count"), wl.rsl_sql("part2"))
add("rsl_pruned_onewave_part2", _pruned("part2", wave=1 << 30), wl.rsl_sql("part2"))


def _sketched(name: str, method: str, k: int | None, mode: str = "two_step"):
    def run(s, sf):
        p = wl.SETS[name](s, sf).settled()
        q = wl.median_query(s, name)
        sketches = sketch.build_sketches(p, k, method)
        return shown(sketch.sketched_reverse_skyline(p, sketches, q, mode), name)

    return run


for _m in ("random", "stride", "optimal", "greedy", "first_k"):
    for _n in ("part2", "user4", "emb3"):
        if _m != "optimal" or _n == "part2":
            add(f"rsl_sketched_{_m}_{_n}", _sketched(_n, _m, 3 if _n == "part2" else 8), wl.rsl_sql(_n))
add("rsl_sketched_full_user4", _sketched("user4", "greedy", 8, "full"), wl.rsl_sql("user4"))
add("rsl_sketched_residual_user4", _sketched("user4", "greedy", 8, "residual"), wl.rsl_sql("user4"))


def _on_cells(name: str, k: int, method: str = "greedy", offset: Offset = Offset(), mode: str = "two_step"):
    """Sketches of the candidates in a store clustered by id; candidates of other queries have none and are refined."""

    def run(s, sf):
        p = wl.SETS[name](s, sf).settled()
        q = wl.median_query(s, name)
        path = new_path(s)
        sketch.write_sketches(sketch.build_sketches(p, k, method, centers=rv.candidates_of(p, q).select(*p.df.columns), offset=offset), path)
        ix = layout.build_cells(p, target_rows=100)
        return shown(layout.sketched_reverse_skyline(ix, sketch.read_sketches(s, path), wl.MEDIAN[name], offset=offset, mode=mode), name)

    return run


for _n, _k in (("part2", 3), ("orders2", 3), ("user4", 8), ("emb3", 8), ("lineitem3", 10)):
    add(f"rsl_cells_sketched_{_n}", _on_cells(_n, _k, "greedy" if _n != "lineitem3" else "probed"), wl.rsl_sql(_n) if _n in RSL_SETS else wl.thinned_sql(_n, "reverse"))
add("rsl_cells_sketched_full_emb3", _on_cells("emb3", 8, mode="full"), wl.rsl_sql("emb3"))
add("rsl_cells_sketched_weighted_part2", _on_cells("part2", 3, offset=Offset(*WEIGHTS)), wl.rsl_sql("part2", spec=WEIGHTS))
add("rsl_sketched_weighted_part2", lambda s, sf: shown(sketch.sketched_reverse_skyline(p := wl.SETS["part2"](s, sf).settled(), sketch.build_sketches(p, 3, offset=Offset(*WEIGHTS)), wl.median_query(s, "part2"), offset=Offset(*WEIGHTS)), "part2"), wl.rsl_sql("part2", spec=WEIGHTS))


def _stored(s, sf):
    p = wl.SETS["part2"](s, sf)
    return shown(sketch.stored_skyline_search(p, sketch.build_sketches(p, None), wl.median_query(s, "part2")), "part2")


add("rsl_stored_part2", _stored, wl.rsl_sql("part2"))


def _verdicts(s, sf):
    p = wl.SETS["user4"](s, sf)
    found = sketch.filter_verdict(rv.candidates_of(p, wl.median_query(s, "user4")), sketch.build_sketches(p, None), p.d)
    return found.select("qid", "id", "verdict")


_blocked = "EXISTS (SELECT 1 FROM p b WHERE b.id <> c.id AND " + wl.preferred_sql(4, "b", [f"{v}" for v in wl.MEDIAN["user4"]], [f"c.x{i}" for i in range(1, 5)]) + ")"
add("filter_verdicts_user4", _verdicts, wl.gsl_sql("user4", True).replace("SELECT qid, p.id, p.x1, p.x2, p.x3, p.x4 FROM p,", ", c AS (SELECT qid, p.id, p.x1, p.x2, p.x3, p.x4 FROM p,") + f") SELECT qid, id, CASE WHEN {_blocked} THEN 'drop' ELSE 'accept' END AS verdict FROM c")


def _members_sql(points: str, k: int | None = None) -> str:
    """(id, member) of every point's dynamic skyline in two dimensions; with k every (m/k)-th by the first one."""
    base = f"""WITH p AS MATERIALIZED ({points}), o AS (SELECT c.id, b.id AS member, abs(b.x1 - c.x1) AS o1, abs(b.x2 - c.x2) AS o2 FROM p c JOIN p b ON b.id <> c.id),
    w AS (SELECT *, min(o2) OVER (PARTITION BY id ORDER BY o1 RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS less, min(o2) OVER (PARTITION BY id, o1) AS own FROM o),
    d AS (SELECT id, member, o1, row_number() OVER (PARTITION BY id ORDER BY o1, member) - 1 AS r, count(*) OVER (PARTITION BY id) AS m FROM w WHERE o2 = own AND (less IS NULL OR o2 < less)) """
    keep = f" WHERE m <= {k} OR r IN (SELECT (j * m) // {k} FROM range({k}) AS t(j))" if k else ""
    return base + f"SELECT id, member FROM d{keep}"


add("sketch_stride_part2", lambda s, sf: sketch.members(sketch.build_sketches(wl.SETS["part2"](s, sf), 3, "stride")).select("id", "member"), _members_sql("SELECT id, x1, x2 FROM (" + wl.SQL["part2"] + ")", 3))
add("sketch_complete_part2", lambda s, sf: sketch.members(sketch.build_sketches(wl.SETS["part2"](s, sf), None)).select("id", "member"), _members_sql("SELECT id, x1, x2 FROM (" + wl.SQL["part2"] + ")"))
for _m in ("optimal", "greedy", "random"):
    add(f"sketch_{_m}_part2", lambda s, sf, m=_m: sketch.members(sketch.build_sketches(wl.SETS["part2"](s, sf), 3, m)).select("id", "member"))

NEW = [(-1, 26, 94990), (-2, 30, 95010), (-3, 10, 91000)]


def _new(s):
    return s.createDataFrame(NEW, "id long, x1 long, x2 long")


def _points(p):
    return PointSpace(p.points(), p.d, p.mode)


def _inserted(s, sf):
    p = _points(wl.SETS["part2"](s, sf))
    return sketch.members(maintain.apply_insert(p, sketch.build_sketches(p, None), _new(s), None)).select("id", "member")


def _deleted(s, sf):
    p = _points(wl.SETS["part2"](s, sf))
    after = PointSpace(p.points().unionByName(_new(s)), 2)
    return sketch.members(maintain.apply_delete(after, sketch.build_sketches(after, None), _new(s), None)).select("id", "member")


def _cheap(s, sf):
    p = _points(wl.SETS["part2"](s, sf))
    kept = written(maintain.apply_insert(p, sketch.build_sketches(p, 3), _new(s), 3, mode="cheap"))
    after = PointSpace(p.points().unionByName(_new(s)), 2)
    return sketch.sketched_reverse_skyline(after, kept, wl.median_query(s, "part2")).select("qid", "id", "x1", "x2")


def _cheap_both(s, sf):
    p = _points(wl.SETS["part2"](s, sf))
    kept = written(maintain.apply_insert(p, sketch.build_sketches(p, 3), _new(s), 3, mode="cheap"))
    after = PointSpace(p.points().unionByName(_new(s)), 2)
    kept = written(maintain.apply_delete(after, kept, _new(s), 3, mode="cheap"))
    return sketch.sketched_reverse_skyline(p, kept, wl.median_query(s, "part2")).select("qid", "id", "x1", "x2")


_with_new = "SELECT id, x1, x2 FROM (" + wl.SQL["part2"] + ") UNION ALL VALUES " + ", ".join(f"({a}::BIGINT, {b}::BIGINT, {c}::BIGINT)" for a, b, c in NEW)
add("sketch_insert_exact", _inserted, _members_sql(_with_new))
add("sketch_delete_exact", _deleted, _members_sql("SELECT id, x1, x2 FROM (" + wl.SQL["part2"] + ")"))
add("rsl_after_cheap_insert", _cheap, wl.rsl_sql("part2", set_sql=_with_new))
add("rsl_after_cheap_insert_delete", _cheap_both, wl.rsl_sql("part2"))


# Analyses

BATCH = [[26, 94995], [10, 91000], [40, 99000], [5, 98000], [49, 90100], [26, 90000], [1, 94995], [33, 96543]]
GRID = [[b, n, t] for b in (0, 429696, 800000) for n in (5, 10, 15) for t in (100000000, 246502760, 400000000)]
PRICES = list(range(90000, 100000, 1000))


def _batch(s):
    return queries_from(s, BATCH)


add("rsl_batch_part2", lambda s, sf: shown(rv.reverse_skyline_two_phase(wl.SETS["part2"](s, sf), _batch(s)), "part2"), wl.rsl_sql("part2", BATCH))
add("influence_part2", lambda s, sf: rv.influence(wl.SETS["part2"](s, sf), _batch(s)), "SELECT q.qid, count(r.id) AS n_members FROM " + wl.queries_sql(BATCH) + " LEFT JOIN (" + wl.rsl_sql("part2", BATCH) + ") r ON r.qid = q.qid GROUP BY q.qid")
add("best_location_cust3", lambda s, sf: rv.best_location(wl.SETS["cust3"](s, sf), queries_from(s, GRID), 5), "SELECT q.qid, count(r.id) AS n_members FROM " + wl.queries_sql(GRID) + " LEFT JOIN (" + wl.rsl_sql("cust3", GRID) + ") r ON r.qid = q.qid GROUP BY q.qid ORDER BY n_members DESC, q.qid LIMIT 5")
_sweep_rows = [[26, v] for v in PRICES]
add("sweep_part2_price", lambda s, sf: rv.sweep(wl.SETS["part2"](s, sf), [26, 94995], 1, PRICES, 6)[0], "SELECT q.q2 AS value, count(r.id) AS n_members FROM " + wl.queries_sql(_sweep_rows) + " LEFT JOIN (" + wl.rsl_sql("part2", _sweep_rows) + ") r ON r.qid = q.qid GROUP BY q.q2")
_hit = wl.preferred_sql(2, "b", ["q.q1", "q.q2"], ["p.x1", "p.x2"])
add("rsl_skyband_part2", lambda s, sf: rv.reverse_skyband(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), 3).select("qid", "id", "n_blockers"),
    f"WITH p AS MATERIALIZED ({wl.SQL['part2']}) SELECT qid, p.id, count(b.id) AS n_blockers FROM p CROSS JOIN {wl.queries_sql([wl.MEDIAN['part2']])} LEFT JOIN p b ON b.id <> p.id AND {_hit} GROUP BY qid, p.id HAVING count(b.id) < 3")
add("blockers_part2", lambda s, sf: rv.blockers(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), rv.candidates_of(wl.SETS["part2"](s, sf), wl.median_query(s, "part2"), closed=True)),
    "WITH p AS MATERIALIZED (" + wl.SQL["part2"] + "), g AS (" + wl.gsl_sql("part2", True).replace("WITH p AS MATERIALIZED (" + wl.SQL["part2"] + ") ", "") + f") SELECT g.qid, p.id, b.id AS b_id FROM g JOIN p ON p.id = g.id CROSS JOIN {wl.queries_sql([wl.MEDIAN['part2']])} JOIN p b ON b.id <> p.id AND {_hit}")

_CUST2 = "SELECT c_custkey AS id, round(c_acctbal * 100)::BIGINT AS x1, count(o_orderkey)::BIGINT AS x2 FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey, c_acctbal"
_SUPP2 = "SELECT s_suppkey AS id, round(s_acctbal * 100)::BIGINT AS x1, (s_nationkey)::BIGINT AS x2 FROM supplier"


def _bichromatic(s, sf):
    c3 = wl.SETS["cust3"](s, sf)
    c = PointSpace(c3.df.select("id", "x1", "x2"), 2)
    sup = PointSpace.build(wl._t(s, sf, "supplier"), [wl.scaled("s_acctbal", 100), wl.scaled("s_nationkey")], id="s_suppkey")
    return rv.bichromatic_reverse_skyline(c, sup, queries_from(s, [[429696, 10]])).select("qid", "id", "x1", "x2")


add("rsl_bichromatic_cust_supp", _bichromatic, f"WITH c AS ({_CUST2}), p AS ({_SUPP2}) SELECT qid, c.id, c.x1, c.x2 FROM c, {wl.queries_sql([[429696, 10]])} WHERE NOT EXISTS (SELECT 1 FROM p b WHERE " + wl.preferred_sql(2, "b", ["q.q1", "q.q2"], ["c.x1", "c.x2"]) + ")")


def _rollup(s, sf):
    p = wl.SETS["cust3"](s, sf)
    found = rv.reverse_skyline_two_phase(p, queries_from(s, GRID))
    n = found.join(F.broadcast(wl._t(s, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(wl._t(s, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return n.rollup("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


add("influence_rollup_cust3", _rollup, "SELECT r_name, c_mktsegment, count(*) AS n, grouping_id(r_name, c_mktsegment)::BIGINT AS level FROM (" + wl.rsl_sql("cust3", GRID, columns="qid, p.c_nationkey, p.c_mktsegment") + ") JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, c_mktsegment)")


def _where(s, sf):
    p = PointSpace.build(wl._t(s, sf, "part"), [wl.scaled("p_size"), wl.scaled("p_retailprice", 100)], id="p_partkey", where=F.col("p_brand").startswith("Brand#1"))
    return rv.reverse_skyline_two_phase(p, wl.median_query(s, "part2")).select("qid", "id", "x1", "x2")


add("rsl_where_part2", _where, wl.rsl_sql("part2", set_sql=f"SELECT * FROM ({wl.SQL['part2']}) WHERE p_brand LIKE 'Brand#1%'"))
add("rsl_keep_part2", lambda s, sf: shown(rv.reverse_skyline_two_phase(wl.SETS["part2"](s, sf), _batch(s), keep=F.col("p_brand").startswith("Brand#1")), "part2"), wl.rsl_sql("part2", BATCH) + " AND p.p_brand LIKE 'Brand#1%'")


from skyreach import queries_measures, queries_ops  # noqa: E402

QUERIES |= queries_ops.QUERIES | queries_measures.QUERIES
ORACLE |= queries_ops.ORACLE | queries_measures.ORACLE
