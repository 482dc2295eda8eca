"""Queries of the measures and experiments; the SQL is given where a measure is a count that SQL can make."""

from __future__ import annotations

from pyspark.sql import functions as F

from skyreach import experiments as ex
from skyreach import measures as ms
from skyreach import workloads as wl
from skyreach.functions.scratch import written
from skyreach.operators import sketch
from skyreach.plans import layout
from skyreach.sources.space import PointSpace, clustered_points, queries_from, sample_queries, uniform_points

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
BATCH = [[26, 94995], [10, 91000], [40, 99000], [5, 98000], [49, 90100]]


def add(name, run, sql=None):
    QUERIES[f"measure_{name}"] = run
    if sql is not None:
        ORACLE[f"measure_{name}"] = sql


def _sizes_sql(name: str, rows) -> str:
    n = lambda sql, c: f"(SELECT qid, count(*) AS {c} FROM ({sql}) GROUP BY qid)"
    return (
        f"SELECT q.qid, coalesce(n_strict, 0) AS n_strict, coalesce(n_closed, 0) AS n_closed, coalesce(n_reverse, 0) AS n_reverse FROM {wl.queries_sql(rows)} "
        f"LEFT JOIN {n(wl.gsl_sql(name, False, rows), 'n_strict')} a ON a.qid = q.qid LEFT JOIN {n(wl.gsl_sql(name, True, rows), 'n_closed')} b ON b.qid = q.qid LEFT JOIN {n(wl.rsl_sql(name, rows), 'n_reverse')} c ON c.qid = q.qid"
    )


add("candidates_part2", lambda s, sf: ms.candidate_sizes(wl.SETS["part2"](s, sf), queries_from(s, BATCH)), _sizes_sql("part2", BATCH))
for _n in ("lineitem2s", "lineitem3s", "lineitem4s", "user4", "emb3"):
    add(f"candidates_{_n}", lambda s, sf, n=_n: ms.candidate_sizes(wl.SETS[n](s, sf), wl.median_query(s, n)), _sizes_sql(_n, [wl.MEDIAN[_n]]))
for _n in ("lineitem2", "lineitem3", "lineitem4"):  # whole tables; SQL that counts all strict candidates would be too slow
    add(f"candidates_{_n}", lambda s, sf, n=_n: ms.candidate_sizes(wl.SETS[n](s, sf), wl.median_query(s, n)))
add("candidates_uniform3", lambda s, sf: ms.candidate_sizes(u := uniform_points(s, 20_000, 3), sample_queries(u, 5)))
add("candidates_clustered3", lambda s, sf: ms.candidate_sizes(c := clustered_points(s, 20_000, 3), sample_queries(c, 5)))
add("verdicts_clustered3", lambda s, sf: ms.verdict_counts(c := clustered_points(s, 20_000, 3), sample_queries(c, 2), [0, 10, 30]))
add("verdicts_emb3", lambda s, sf: ms.verdict_counts(p := wl.SETS["emb3"](s, sf), sample_queries(p, 10), [0, 5, 10, 20, 50]))
add("windows_emb3", lambda s, sf: ms.window_sizes(p := wl.SETS["emb3"](s, sf), sample_queries(p, 10), 10).agg(F.avg("whole").alias("whole"), F.avg("residual_box").alias("residual_box")))
add("windows_clustered3", lambda s, sf: ms.window_sizes(c := clustered_points(s, 20_000, 3), sample_queries(c, 3), 10).agg(F.avg("whole").alias("whole"), F.avg("residual_box").alias("residual_box")))
add("selection_orders2", lambda s, sf: ms.selection_quality(wl.SETS["orders2"](s, sf), [1, 3, 5, 10], ["optimal", "greedy", "random", "stride", "first_k"], 60))
add("iterations_orders2", lambda s, sf: ms.selection_quality(wl.SETS["orders2"](s, sf), [2, 3], ["optimal", "greedy", "exhaustive"], 60))
from skyreach.queries import _members_sql  # noqa: E402

add("storage_part2", lambda s, sf: ms.storage(sketch.build_sketches(wl.SETS["part2"](s, sf), 3), 2),
    "SELECT count(*) AS rows, sum(least(m, 3))::BIGINT AS members, sum((least(m, 3) * 3 + 3) * 8)::BIGINT AS bytes, sum(m)::BIGINT AS members_full FROM (SELECT id, count(*) AS m FROM (" + _members_sql("SELECT id, x1, x2 FROM (" + wl.SQL["part2"] + ")") + ") GROUP BY id)")
add("pages_part2", lambda s, sf: ms.page_costs(wl.SETS["part2"](s, sf), 3, [10]))
add("pages_emb4", lambda s, sf: ms.page_costs(wl.SETS["emb4"](s, sf), 2, [10]))
add("pages_user4", lambda s, sf: ms.page_costs(wl.SETS["user4"](s, sf), 2, [10]))
add("pages_k_clustered3", lambda s, sf: ms.page_costs(clustered_points(s, 20_000, 3), 2, [10, 30]))
add("pages_uniform2", lambda s, sf: ms.page_costs(uniform_points(s, 20_000, 2), 2, [10]))
add("pages_uniform3", lambda s, sf: ms.page_costs(uniform_points(s, 20_000, 3), 2, [10]))
add("wrong_answers_part2", lambda s, sf: ms.wrong_answers(p := wl.SETS["part2"](s, sf), q := queries_from(s, BATCH), sketch.sketched_reverse_skyline(p, sketch.build_sketches(p, 3), q)), "SELECT '' AS kind, 0::BIGINT AS qid, 0::BIGINT AS id WHERE false")


# Updates: the last events of the stream come in as inserts.

N_CHANGES = 4


def _events(s, sf):
    p = wl.SETS["events2"](s, sf).settled()
    last = p.df.orderBy(F.desc("x2"), F.desc("id")).limit(N_CHANGES)
    changes = written(last.select("id", *p.dims))
    return PointSpace(p.points().join(F.broadcast(changes.select("id")), "id", "left_anti"), p.d), changes


_E = f"e AS MATERIALIZED ({wl.SQL['events2']}), q AS MATERIALIZED (SELECT id AS qid, x1 AS q1, x2 AS q2 FROM e ORDER BY x2 DESC, id DESC LIMIT {N_CHANGES}), p AS MATERIALIZED (SELECT * FROM e WHERE id NOT IN (SELECT qid FROM q))"
_side = " AND ".join(f"(b.x{i} - q{i}) * (p.x{i} - q{i}) > 0" for i in (1, 2)) + " AND " + wl.preferred_sql(2, "b", ["p.x1", "p.x2"], ["q1", "q2"])
_close = " AND ".join(f"b.x{i} BETWEEN least(q{i}, p.x{i}) AND greatest(q{i}, p.x{i})" for i in (1, 2)) + " AND (b.x1 <> q1 OR b.x2 <> q2) AND (b.x1 <> p.x1 OR b.x2 <> p.x2)"
_window = "b.id <> p.id AND " + wl.preferred_sql(2, "b", ["q1", "q2"], ["p.x1", "p.x2"])
_count = lambda test: f"(SELECT qid, count(*) AS n FROM q, p WHERE NOT EXISTS (SELECT 1 FROM p b WHERE {test}) GROUP BY qid)"
add("update_costs_events2", lambda s, sf: ms.update_costs(*_events(s, sf)),
    f"WITH {_E} SELECT q.qid AS id, coalesce(s.n, 0) AS n_checked, coalesce(c.n, 0) AS n_checked_closed, coalesce(r.n, 0) AS n_rebuilt FROM q LEFT JOIN {_count(_side)} s ON s.qid = q.qid LEFT JOIN {_count(_close)} c ON c.qid = q.qid LEFT JOIN {_count(_window)} r ON r.qid = q.qid")
add("update_drift_events2", lambda s, sf: ms.update_drift(*(e := _events(s, sf)), written(sample_queries(e[0], 10)), 3))


# Page accesses over a tree of 4 KB pages, one query per experiment of the reference. `queries` is the size of the workload
# (the reference's is 100): the functions take any; here it is what keeps a query short.

REAL = {"part2": (100, [5, 10, 15]), "orders2": (100, [5, 10, 15]), "user4": (100, [10, 30]), "emb4": (100, [10, 30])}
for _n, (_queries, _ks) in REAL.items():
    add(f"pages_real_{_n}", lambda s, sf, n=_n, m=_queries, ks=_ks: ex.experiment(wl.SETS[n](s, sf), ks, m))
add("pages_optimal_orders2", lambda s, sf: ex.experiment(wl.SETS["orders2"](s, sf), [5, 10, 15], 100, "optimal"))
#: Sets of the given tables, whole or by a plain filter, and their sizes at sf0.1: returned lines of so many months (2,380 a
#: month) are spread evenly, events of so many kinds (20,000 each) crowd at low values.
FAMILIES = {"uniform": (wl.even, {20: 8, 40: 17, 50: 21, 60: 25, 80: 34}), "clustered": (wl.crowded, {20: 1, 40: 2, 50: 3, 60: 3, 80: 4})}
SETS_OF: dict = {}


def _sized(name, points, ks, n_queries):
    SETS_OF[name] = points
    add(f"pages_{name}", lambda s, sf: ex.experiment(points(s, sf), ks, n_queries))


for _n, (_make, _sizes) in FAMILIES.items():
    _sized(f"by_k_{_n}3", _make(3, _sizes[20]), [10, 20, 30, 40, 50], 8)
    for _d, _queries in ((2, 100), (3, 4), (4, 1)):
        _sized(f"by_d_{_n}{_d}", _make(_d, _sizes[50]), [30], _queries)
    for _size in (20, 40, 60, 80):
        _sized(f"by_n_{_n}3_{_size}k", _make(3, _sizes[_size]), [10 if _size == 20 else 30], 4)


def _visits(s, sf):
    p = wl.SETS["emb3"](s, sf)
    return s.createDataFrame(sorted(ms.visit_checks(layout.build_cells(p, 6), wl.MEDIAN["emb3"]).items()), "check string, holds boolean")


add("visits_emb3", _visits, "SELECT * FROM (VALUES ('once', true), ('recheck_saves', true), ('same', true)) AS t(\"check\", holds)")


def _expected(s, sf):
    rows = [(d, float(ms.expected_skyline_size(20_000, d)), ms.candidate_sizes(u := uniform_points(s, 20_000, d), queries_from(s, [[0] * d])).first()["n_closed"]) for d in (2, 3, 4)]
    return s.createDataFrame(rows, "d int, expected double, found long")


add("expected_skyline", _expected)
