"""Plans, SQL surface, streams, sources and the driver's contract."""

import os

import duckdb
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from skyreach import measures, queries, sqlapi
from skyreach import workloads as wl
from skyreach.operators import relational as rel
from skyreach.operators import reverse as rv
from skyreach.operators import skyline as sk
from skyreach.sources.space import PointSpace, queries_from
from skyreach.streaming import windows as st

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().toString()


def test_registered_queries_match_sql(spark):
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    names = ["skyline_part2", "dynamic_skyline_user4", "global_skyline_strict_part2", "global_skyline_closed_part2", "rsl_two_phase_lineitem4s", "rsl_pruned_emb3", "rsl_sketched_greedy_user4", "filter_verdicts_user4", "sketch_stride_part2", "influence_part2", "rsl_skyband_part2", "op_box_join", "op_asof_join", "op_session_window", "stream_events_window_skyline", "measure_candidates_part2"]
    for n in names:
        got = queries.QUERIES[n](spark, SF)
        want = con.execute(queries.ORACLE[n])
        cols = [c[0] for c in want.description]
        assert sorted(map(str, map(tuple, got.select(*cols).collect()))) == sorted(str(tuple(r)) for r in want.fetchall()), n
    assert set(queries.ORACLE) <= set(queries.QUERIES)


@pytest.mark.parametrize("d", [2, 3, 4])
def test_whole_lineitem_sets_match_brute_force(spark, tmp_path, d):
    rows = pq.read_table(f"{SF}/lineitem.parquet")
    pq.write_table(rows.take(list(range(0, len(rows), len(rows) // 150))), f"{tmp_path}/lineitem.parquet")
    n = f"lineitem{d}"
    xs = [f"x{i}" for i in range(1, d + 1)]
    pts = {tuple(r[x] for x in xs) for r in wl.SETS[n](spark, str(tmp_path)).df.collect()}
    assert len(pts) > len({tuple(r[x] for x in xs) for r in wl.SETS[n + "s"](spark, str(tmp_path)).df.collect()})
    q = tuple(wl.MEDIAN[n])

    def blocks(b, p):
        near = [(abs(v - c), abs(w - c)) for v, w, c in zip(b, q, p)]
        return all(v <= w for v, w in near) and any(v < w for v, w in near)

    def closer(b, p):
        return b not in (p, q) and all(min(c, v) <= w <= max(c, v) for c, v, w in zip(q, p, b))

    want = {p for p in pts if not any(b != p and blocks(b, p) for b in pts)}
    for kind in ("two_phase", "pruned"):
        got = [tuple(r[x] for x in xs) for r in queries.QUERIES[f"rsl_{kind}_{n}"](spark, str(tmp_path)).collect()]
        assert sorted(got) == sorted(want), (kind, n)
    sizes = queries.QUERIES[f"measure_candidates_{n}"](spark, str(tmp_path)).first()
    assert (sizes.n_closed, sizes.n_reverse) == (sum(not any(closer(b, p) for b in pts) for p in pts), len(want))


def test_entry_works_without_the_corpus_operators(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(queries.QUERIES) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_plans(spark):
    p = wl.SETS["part2"](spark, SF)
    q = queries_from(spark, [[26, 94995]])
    text = plan(sk.skyline(p))
    assert "MapInPandas" not in text and "CartesianProduct" not in text
    scan = wl.SETS["lineitem2s"](spark, SF).df
    assert "PushedFilters: [IsNotNull(l_returnflag)" in plan(scan) and "l_tax" not in plan(scan).split("Physical Plan")[1]
    two = plan(rv.reverse_skyline_two_phase(p, q))
    assert "CartesianProduct" not in two and "Python" not in two and "MapInPandas" not in two


def test_no_wrong_answers_and_trends(spark):
    p = wl.SETS["emb3"](spark, SF)
    q = queries_from(spark, [[17, -110, 23], [1000, -900, 500]])
    assert measures.wrong_answers(p, q, rv.reverse_skyline_two_phase(p, q)).count() == 0
    left = [r.n_refine for r in measures.verdict_counts(p, q, [0, 5, 20]).orderBy("k").collect()]
    assert left == sorted(left, reverse=True) and left[0] > left[-1]
    kept = {(r.method, r.k): r.kept for r in measures.selection_quality(wl.SETS["orders2"](spark, SF), [1, 3], ["optimal", "greedy", "random"], 20).collect()}
    assert kept["optimal", 3] >= kept["greedy", 3] >= 0.9 and kept["optimal", 3] > kept["optimal", 1] - 1e-9
    cost = {r.k: r for r in measures.page_costs(p, 2, [20], per_dim=4).collect()}
    assert cost[0].results == cost[20].results


def test_sql_surface(spark):
    sqlapi.register(spark)
    p = wl.SETS["part2"](spark, SF)
    want = rv.reverse_skyline_exact(p, queries_from(spark, [[26, 94995]])).where("x1 > 3").count()
    assert sqlapi.sql(spark, "SELECT count(*) AS n FROM {reverse_part} WHERE x1 > :low", {"part": p}, [26, 94995], low=3).first().n == want
    r = spark.sql("SELECT dominates(array(1L, 2L), array(1L, 3L)) AS a, dominates(array(1L, 2L), array(1L, 2L)) AS b, offset_of(array(1L, 9L), array(4L, 4L)) AS o").first()
    assert r.a and not r.b and r.o == [3, 5]
    assert spark.sql("SELECT * FROM mirrors(array(10L, 10L), array(1L, 0L), array(2L, 3L))").count() == 4
    assert spark.sql("SELECT zone_volume(array(array(1L, 1L)), array(3L, 4L)) AS v").first().v == 6.0


def test_ties_slices_and_explanations(spark):
    df = spark.createDataFrame([(i, i % 5, i) for i in range(500)], "id long, x1 long, x2 long")
    ties = {r.dim: r.ties for r in rel.tie_ratio(df, ["x1", "x2"]).collect()}
    assert ties["x1"] > 0.95 and abs(ties["x2"]) < 0.1
    one, two = (sorted(r.id for r in rel.hash_slice(d, 10, 3).collect()) for d in (df, df.repartition(7)))
    assert one == two and 100 < len(one) < 200
    p = wl.SETS["part2"](spark, SF)
    rows, seen = rv.explain_reverse(p, queries_from(spark, [[26, 94995]]))
    told = rows.collect()
    assert seen.get == {"candidates": len(told), "members": sum(r.verdict == "member" for r in told), "blockers": sum(r.n_blockers for r in told)}


def test_update_drift(spark):
    p = PointSpace(wl.SETS["part2"](spark, SF).points(), 2)
    new = spark.createDataFrame([(-1, 26, 94990), (-2, 30, 95010)], "id long, x1 long, x2 long")
    got = {r.upkeep: r for r in measures.update_drift(p, new, queries_from(spark, [[26, 94995], [10, 91000]]), 2).collect()}
    q = queries_from(spark, [[26, 94995], [10, 91000]])
    after = PointSpace(p.points().unionByName(new), 2)
    cands, members = rv.candidates_of(after, q).count(), rv.reverse_skyline_two_phase(after, q).count()
    for r in got.values():  # whatever the upkeep, verdicts are sound
        assert r.n_drop + r.n_accept + r.n_refine == cands and r.n_accept <= members and r.n_drop <= cands - members


def test_scratch_needs_a_shared_folder_on_clusters(spark, monkeypatch):
    from skyreach.functions import scratch

    class Elsewhere:
        conf = type("C", (), {"get": staticmethod(lambda name, default=None: None)})
        sparkContext = type("S", (), {"master": "spark://host:7077"})

    with pytest.raises(ValueError):
        scratch.root(Elsewhere)


def test_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, 2, 3), (2, 4, 1)], "k long, a long, b long")
    df.write.csv(str(tmp_path / "c"), header=True)
    df.write.json(str(tmp_path / "j"))
    (tmp_path / "bad.csv").write_text("k,a,b\n3,x,5\n4,7,8\n")
    for p in (PointSpace.from_csv(spark, str(tmp_path / "c"), "k long, a long, b long", ["a", "b"], id="k"), PointSpace.from_json(spark, str(tmp_path / "j"), "k long, a long, b long", ["a", "b"], id="k")):
        assert sorted(map(tuple, p.df.collect())) == [(1, 2, 3), (2, 4, 1)]
    assert PointSpace.from_csv(spark, str(tmp_path / "bad.csv"), "k long, a long, b long", ["a", "b"], id="k").df.count() == 1


def test_stream_state_late_rows_and_repeats(spark, tmp_path):
    day = 86400
    rows = lambda xs: spark.createDataFrame(xs, "ts long, id long, x1 long, x2 long").withColumn("ts", F.timestamp_seconds("ts"))
    src = str(tmp_path / "in")
    batches = [[(10, 1, 5, 5), (20, 2, 3, 9)], [(30, 3, 4, 4), (20, 2, 3, 9), (day * 9, 4, 1, 1)], [(day * 9 + 5, 5, 1, 2)], [(40, 6, 0, 0), (day * 9 + 6, 7, 0, 5)]]
    for i, b in enumerate(batches):
        rows(b).coalesce(1).write.mode("append").parquet(src)
        out = st.running_skylines(spark.readStream.schema("ts timestamp, id long, x1 long, x2 long").parquet(src), "1 day", "2 days")
        query = st.write_updates(out, str(tmp_path / "out"), str(tmp_path / "state"))
        query.awaitTermination()
    got = sorted(map(tuple, st.latest(spark, str(tmp_path / "out")).select("day", "id").collect()))
    assert got == [(0, 2), (0, 3), (9, 4), (9, 7)]  # the row of id 6 is too late
    assert sum(o.numRowsDroppedByWatermark for p in query.recentProgress for o in p.stateOperators) >= 1


def test_queries_as_a_stream(spark, tmp_path):
    p = wl.SETS["part2"](spark, SF)
    q = queries_from(spark, [[26, 94995], [10, 91000]])
    q.write.parquet(str(tmp_path / "q"))
    stream = spark.readStream.schema(q.schema).parquet(str(tmp_path / "q"))
    st.continuous_reverse_skyline(stream, p, rv.reverse_skyline_two_phase, str(tmp_path / "a"), str(tmp_path / "c")).awaitTermination()
    key = lambda df: sorted((r.qid, r.id) for r in df.collect())
    assert key(spark.read.parquet(str(tmp_path / "a"))) == key(rv.reverse_skyline_two_phase(p, q))


def test_expected_size():
    assert measures.expected_skyline_size(20_000, 2) == pytest.approx(9.903, abs=1e-3)


def test_table_functions_read_a_given_table(spark):
    from skyreach.queries_ops import QUERIES

    rows = QUERIES["op_table_functions"](spark, "/root/testdata/sf0.001")
    assert any("part.parquet" in f for f in rows.inputFiles())
    assert rows.count() == 16 * spark.read.parquet("/root/testdata/sf0.001/part.parquet").count()
