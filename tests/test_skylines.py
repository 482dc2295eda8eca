"""Worked example, definitions, errata and invariances, against brute force."""

from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from skyreach import experiments as ex
from skyreach import queries_measures
from skyreach import workloads as wl
from skyreach.functions import arrays as ar
from skyreach.functions.geometry import PLAIN, Offset
from skyreach.functions.scratch import written
from skyreach.operators import maintain, sketch
from skyreach.operators import reverse as rv
from skyreach.operators import skyline as sk
from skyreach.plans import layout, planner
from skyreach.sources.space import PointSpace, clustered_points, queries_from, sample_queries, uniform_points

GOLDEN = [(1, 8, 2), (2, 11, 27), (3, 1, 9), (4, 24, 7), (5, 19, 1), (6, 18, 19), (7, 21, 8), (8, 10, 22)]
Q, Q2 = [23, 29], [9, 3]


@pytest.fixture(scope="module")
def golden(spark):
    return PointSpace(spark.createDataFrame(GOLDEN, "id long, x1 long, x2 long"), 2)


def ids(df):
    return sorted(r.id for r in df.select("id").collect())


def off(a, c, w=None):
    lw, rw = w or ([1] * len(a), [1] * len(a))
    return tuple(lw[i] * (y - x) if x < y else rw[i] * (x - y) for i, (x, y) in enumerate(zip(a, c)))


def dom(a, b):
    return all(x <= y for x, y in zip(a, b)) and any(x < y for x, y in zip(a, b))


def brute_rsl(rows, q, w=None, band=1):
    return sorted(p[0] for p in rows if sum(dom(off(b[1:], p[1:], w), off(q, p[1:], w)) for b in rows if b[0] != p[0]) < band)


def frame(spark, rows):
    d = len(rows[0]) - 1
    return PointSpace(spark.createDataFrame(rows, "id long, " + ", ".join(f"x{i} long" for i in range(1, d + 1))), d)


def random_rows(seed, n=40, d=2, top=12):
    rng = np.random.default_rng(seed)
    return [(i, *map(int, rng.integers(0, top, d))) for i in range(n)]


def test_worked_example(spark, golden):
    q = queries_from(spark, [Q])
    assert ids(sk.skyline(golden)) == [1, 3, 5]
    assert ids(sk.dynamic_skyline(golden, q)) == [2, 4, 6, 7]
    assert ids(sk.global_skyline(golden, q)) == ids(sk.global_skyline(golden, q, closed=True)) == [2, 4, 6, 7]
    for find in (rv.reverse_skyline_exact, rv.reverse_skyline_naive, rv.reverse_skyline_two_phase):
        assert ids(find(golden, q)) == [2, 4, 6]
    assert ids(rv.reverse_skyline_naive(golden, q, early_stop=True)) == [2, 4, 6]
    assert [(r.id, r.b_id) for r in rv.blockers(golden, q, rv.candidates_of(golden, q)).collect()] == [(7, 5)]
    second = queries_from(spark, [Q2])
    assert ids(rv.reverse_skyline_two_phase(golden, second)) == [1, 3, 5]
    assert ids(sk.global_skyline(golden, second)) == [1, 3, 4, 5, 6, 7, 8]
    assert ids(sk.dynamic_skyline(golden, second)) == [1]


def test_worked_sketches(spark, golden):
    full = {r.id: r for r in sketch.build_sketches(golden, None).collect()}
    assert sorted((m.id, *m.o) for m in full[5].sketch) == [(1, 11, 1), (4, 5, 6), (6, 1, 18), (7, 2, 7)]
    assert sorted((m.id, *m.o) for m in full[1].sketch) == [(3, 7, 7), (5, 11, 1), (8, 2, 20)]
    found = sketch.filter_verdict(rv.candidates_of(golden, queries_from(spark, [Q2])), sketch.build_sketches(golden, None).withColumn("complete", F.lit(False)), 2)
    assert {r.id: r.verdict for r in found.collect()}[1] == "accept"  # the query is preferred to a member
    cheap = maintain.apply_insert(golden, sketch.build_sketches(golden, None), spark.createDataFrame([(9, 9, 3)], "id long, x1 long, x2 long"), None, mode="cheap")
    one = {r.id: r for r in cheap.collect()}[1]
    assert [(m.id, *m.o) for m in one.sketch] == [(9, 1, 1)] and not one.complete


@pytest.mark.parametrize("d,seed", [(2, 1), (3, 2), (4, 3)])
def test_all_searches_agree_with_the_definition(spark, d, seed):
    rows = random_rows(seed, 60, d)
    p = frame(spark, rows)
    queries = [list(r[1:]) for r in random_rows(seed + 50, 3, d)] + [list(rows[0][1:]), [40] * d]
    q = queries_from(spark, queries)
    want = sorted((i, x) for i, at in enumerate(queries) for x in brute_rsl(rows, at))
    got = lambda df: sorted((r.qid, r.id) for r in df.collect())
    assert got(rv.reverse_skyline_two_phase(p, q)) == want
    assert got(rv.reverse_skyline_two_phase(p, q, closed=False)) == want
    assert got(planner.reverse_skyline(p, q)) == want
    methods = ["random", "greedy"] + (["optimal"] if d == 2 else ["stride"])
    for m, k, mode in zip(methods, (0, 2, 3), ("full", "residual", "two_step")):
        assert got(sketch.sketched_reverse_skyline(p, sketch.build_sketches(p, k, m), q, mode)) == want
    ix = layout.build_cells(p, 3)
    for i, at in enumerate(queries[:3]):
        assert [(i, x) for x in ids(layout.pruned_reverse_skyline(ix, at, wave=2))] == [w for w in want if w[0] == i]


def test_candidates_contain_members(spark):
    for seed in range(3):
        rows = random_rows(seed, 80, 2, 6)
        p, q = frame(spark, rows), queries_from(spark, [[3, 3]])
        strict, closed = set(ids(sk.global_skyline(p, q))), set(ids(sk.global_skyline(p, q, closed=True)))
        assert set(brute_rsl(rows, [3, 3])) <= closed <= strict


def test_excluded_row_and_weights(spark):
    rows = random_rows(9, 50, 2)
    p = frame(spark, rows)
    x = rows[7]
    rest = [r for r in rows if r[0] != x[0]]
    q = queries_from(spark, [list(x[1:])], [x[0]])
    assert ids(rv.reverse_skyline_two_phase(p, q)) == ids(rv.reverse_skyline_exact(p, q)) == brute_rsl(rest, x[1:])
    assert ids(layout.pruned_reverse_skyline(layout.build_cells(p, 3), list(x[1:]), exclude=x[0])) == brute_rsl(rest, x[1:])
    w = ([1, 3], [2, 1])
    assert ids(rv.reverse_skyline_two_phase(p, queries_from(spark, [[5, 6]]), offset=Offset(*w))) == brute_rsl(rows, [5, 6], w)
    with pytest.raises(ValueError):
        Offset([0, 1])


def test_skyband_and_two_tables(spark):
    rows = random_rows(4, 60, 2, 20)
    p, q = frame(spark, rows), queries_from(spark, [[10, 10]])
    for b in (1, 2, 3):
        assert ids(rv.reverse_skyband(p, q, b)) == brute_rsl(rows, [10, 10], band=b)
    customers = random_rows(5, 60, 2, 20)
    want = sorted(c[0] for c in customers if not any(dom(off(b[1:], c[1:]), off([10, 10], c[1:])) for b in rows))
    assert ids(rv.bichromatic_reverse_skyline(frame(spark, customers), p, q)) == want


def test_degenerate_sets(spark):
    q = queries_from(spark, [[1, 1]])
    empty = PointSpace(spark.createDataFrame([], "id long, x1 long, x2 long"), 2)
    assert ids(rv.reverse_skyline_two_phase(empty, q)) == []
    one = frame(spark, [(1, 5, 5)])
    assert ids(rv.reverse_skyline_two_phase(one, q)) == [1]
    twins = frame(spark, [(1, 5, 5), (2, 5, 5)])
    assert ids(rv.reverse_skyline_two_phase(twins, q)) == []  # each twin is nearer to the other than the query
    assert ids(rv.reverse_skyline_two_phase(twins, queries_from(spark, [[5, 5]]))) == [1, 2]
    df = spark.createDataFrame([(1, 1.0, 2), (2, float("nan"), 3), (3, None, 4), (4, 5.0, 6)], "k long, a double, b long")
    assert PointSpace.build(df, ["a", "b"], id="k").df.count() == 2
    assert PointSpace.build(df.union(df), [F.col("b")], mode="set").df.count() == 4
    for bad in (dict(dims=[], id="k"), dict(dims=["a"]), dict(dims=["a"], id="k", mode="other")):
        with pytest.raises(ValueError):
            PointSpace.build(df, **bad)
    with pytest.raises(TypeError):
        PointSpace.build(df.withColumn("s", F.lit("x")), ["s"], id="k")


def test_invariances(spark):
    rows = random_rows(11, 60, 2, 30)
    want = brute_rsl(rows, [14, 15])
    moved = [(i, 3 * a + 7, 5 * b - 2) for i, a, b in rows]
    turned = [(i, b, -a) for i, a, b in rows]
    assert ids(rv.reverse_skyline_two_phase(frame(spark, moved), queries_from(spark, [[49, 73]]))) == want
    assert ids(rv.reverse_skyline_two_phase(frame(spark, turned), queries_from(spark, [[15, -14]]))) == want
    p = frame(spark, rows)
    for n in (1, 7):
        assert ids(rv.reverse_skyline_two_phase(PointSpace(p.df.repartition(n), 2), queries_from(spark, [[14, 15]]))) == want


def test_selection_kernels():
    rng = np.random.default_rng(1)
    for _ in range(60):
        m = int(rng.integers(2, 9))
        x = np.sort(rng.choice(np.arange(1, 50), m, replace=False))
        y = np.sort(rng.choice(np.arange(1, 50), m, replace=False))[::-1]
        o, bound, k = np.column_stack([x, y])[rng.permutation(m)], np.array([60, 55]), int(rng.integers(1, m + 1))
        for what in ("dominated", "empty", "both"):
            pick, loss = ar.choose_optimal_2d(o, k, bound, what)
            best = ar.kept_volume(o[ar.choose_exhaustive(o, k, bound, what)], bound, what)
            assert abs(ar.kept_volume(o[pick], bound, what) - best) < 1e-6
            assert abs(ar.kept_volume(o, bound, what) - best - loss) < 1e-6
            greedy = ar.kept_volume(o[ar.choose_greedy(o, k, bound, what)], bound, what)
            assert 0.63 * best - 1e-6 <= greedy <= best + 1e-6
    for d in (1, 2, 3, 4):
        x = rng.integers(0, 9, (300, d))
        assert (ar.skyline_mask(x) == [not any(dom(b, a) for b in x.tolist()) for a in x.tolist()]).all()
    grid = np.array([[1, 2, 0], [0, 1, 2], [2, 0, 1]])
    cells = sum(any(all(p[i] <= c[i] for i in range(3)) for p in grid) for c in np.ndindex(4, 4, 4))
    assert ar.dominated_volume(grid, np.array([4, 4, 4])) == cells


@pytest.mark.parametrize("mode", ["exact", "cheap"])
def test_upkeep(spark, mode):
    rows = random_rows(21, 40, 2, 30)
    new = [(100, 12, 13), (101, 3, 28)]
    p = frame(spark, rows)
    fresh = spark.createDataFrame(new, "id long, x1 long, x2 long")
    after = frame(spark, rows + new)
    q = queries_from(spark, [[14, 15], [2, 27]])
    kept = maintain.apply_insert(p, sketch.build_sketches(p, 2), fresh, 2, mode=mode)
    answer = lambda df: sorted((r.qid, r.id) for r in df.collect())
    want = lambda rs: sorted((i, x) for i, at in enumerate([[14, 15], [2, 27]]) for x in brute_rsl(rs, at))
    assert answer(sketch.sketched_reverse_skyline(after, kept, q)) == want(rows + new)
    gone = maintain.apply_delete(after, kept, fresh, 2, mode=mode)
    assert answer(sketch.sketched_reverse_skyline(p, gone, q)) == want(rows)
    truth = {r.id: {m.id for m in r.sketch} for r in sketch.build_sketches(p, None).collect()}
    for r in gone.collect():
        assert {m.id for m in r.sketch} <= truth[r.id]
        assert not r.complete or {m.id for m in r.sketch} == truth[r.id]


def test_sketch_store_versions(spark, golden, tmp_path):
    a = sketch.build_sketches(golden, 1)
    sketch.write_sketches(a, str(tmp_path / "s"), 0)
    sketch.write_sketches(sketch.build_sketches(golden, 2).where("id = 5"), str(tmp_path / "s"), 1)
    size = lambda df: {r.id: len(r.sketch) for r in df.collect()}
    assert size(sketch.read_sketches(spark, str(tmp_path / "s")))[5] == 2
    assert size(sketch.read_sketches(spark, str(tmp_path / "s"), as_of=0))[5] == 1


def test_distributed_sketches_equal_held_ones(spark, golden, monkeypatch):
    monkeypatch.setattr(sketch, "points_in_memory", lambda p: None)
    far = sketch.build_sketches(golden, 2).orderBy("id").collect()
    monkeypatch.undo()
    assert far == sketch.build_sketches(golden, 2).orderBy("id").collect()


def test_survivors_are_kept_per_partition_and_merged_in_a_tree(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = [(i, *map(int, r)) for i, r in enumerate(rng.integers(0, 1000, (30_000, 3)))]
    df = spark.createDataFrame(rows, "id long, x1 long, x2 long, x3 long").coalesce(1)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
    try:
        left = df.mapInPandas(sk._survivors([], ["x1", "x2", "x3"]), df.schema).count()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    x = np.array(rows)[:, 1:]
    assert left == int(ar.skyline_mask(x).sum())  # one partition of 30 batches leaves its skyline, not that of each batch
    # Rows that hardly dominate one another: through the tree, and through pairs of blocks.
    flat = [(i % 2, i, a, 400 - a + int(rng.integers(0, 3))) for i, a in enumerate(map(int, rng.integers(0, 400, 300)))]
    want = sorted((k, i) for k, i, a, b in flat if not any(k == k2 and dom((a2, b2), (a, b)) for k2, _, a2, b2 in flat))
    points = spark.createDataFrame(flat, "k long, id long, x1 long, x2 long")
    for most in (7, 40):
        monkeypatch.setattr(sk, "MERGE_ROWS", most)
        assert sorted((r.k, r.id) for r in sk.skyline_by(points, ["k"], ["x1", "x2"]).collect()) == want
        assert sorted((r.k, r.id) for r in sk.skyline_2d(points, ["k"], "x1", "x2").collect()) == want


def test_windows_join_by_cells(spark):
    rows = random_rows(31, 120, 3, 40)
    p = frame(spark, rows)
    q = queries_from(spark, [[20, 20, 20], [5, 30, 10]])
    found = rv.candidates_of(p, q)
    hits = rv.blockers(p, q, found)
    assert "NestedLoop" not in hits._jdf.queryExecution().toString() and "CartesianProduct" not in hits._jdf.queryExecution().toString()
    by_id = {r[0]: r[1:] for r in rows}
    at = {0: (20, 20, 20), 1: (5, 30, 10)}
    want = sorted((r.qid, r.id, b) for r in found.collect() for b in by_id if b != r.id and dom(off(by_id[b], by_id[r.id]), off(at[r.qid], by_id[r.id])))
    assert sorted((r.qid, r.id, r.b_id) for r in hits.collect()) == want
    boxes = found.select("qid", "id", *[F.col(x).alias(f"lo_{x}") for x in p.dims], *[(F.col(x) + 5).alias(f"hi_{x}") for x in p.dims])
    inside = lambda most: sorted(map(tuple, rv.window_join(rv._blocker_side(p), boxes, [f"b_{x}" for x in p.dims], [f"lo_{x}" for x in p.dims], [f"hi_{x}" for x in p.dims], F.lit(True), most).select("qid", "id", "b_id").collect()))
    assert inside(150_000) == inside(30) == inside(0)  # fine cells, coarse cells, shuffled cells


def test_general_maps(spark):
    rows = random_rows(17, 60, 2, 20)
    maps = [lambda x: F.abs(x[0] - 7), lambda x: F.abs(x[0] + x[1] - 20)]
    value = {r[0]: (abs(r[1] - 7), abs(r[1] + r[2] - 20)) for r in rows}
    got = ids(sk.dynamic_skyline(frame(spark, rows), queries_from(spark, [[0, 0]]), maps=maps))
    assert got == sorted(i for i in value if not any(dom(value[b], value[i]) for b in value))


@pytest.mark.parametrize("d,w", [(2, ([1, 3], [2, 1])), (3, None)])
def test_cells_with_sketches_weights_and_an_excluded_row(spark, monkeypatch, d, w):
    monkeypatch.setattr(layout, "CATALOGUE_CELLS", 12)  # cells do not fit: blocks are opened
    rows = random_rows(41, 70, d, 25)
    p, offset = frame(spark, rows), Offset(*w) if w else Offset()
    ix = layout.build_cells(p, per_dim=6 if d == 2 else 4)
    assert ix.cells is None
    monkeypatch.setattr(layout, "CATALOGUE_CELLS", 200_000)
    sketches = sketch.build_sketches(p, 2, "greedy" if d == 2 else "probed", centers=p.df.where("id < 50"), offset=offset).persist()
    q = [12] * d
    want = brute_rsl(rows, q, w)
    log = layout.Log()
    assert ids(layout.pruned_reverse_skyline(ix, q, offset=offset)) == want
    assert ids(layout.sketched_reverse_skyline(ix, sketches, q, offset=offset, log=log)) == want
    assert ids(layout.sketched_reverse_skyline(ix, sketches, q, offset=offset, mode="full")) == want
    assert log.counts["n_drop"] + log.counts["n_accept"] + log.counts["n_refine"] == log.counts["candidates"]
    x = rows[9]
    rest = brute_rsl([r for r in rows if r[0] != x[0]], x[1:], w)
    assert ids(layout.sketched_reverse_skyline(ix, sketches, list(x[1:]), offset=offset, exclude=x[0])) == rest
    assert ids(layout.pruned_reverse_skyline(ix, list(x[1:]), offset=offset, exclude=x[0])) == rest


def test_tree_of_pages(spark):
    rng = np.random.default_rng(8)
    for d, method in ((2, "optimal"), (2, "greedy"), (3, "probed")):
        x = rng.integers(0, 300, (900, d))
        rows = [(i, *map(int, r)) for i, r in enumerate(x)]
        tree = ex.Tree(x, page=256)
        assert sorted(np.concatenate(tree.children[0]).tolist()) == list(range(900)) and len(tree.lo) > 2 and len(tree.lo[-1]) == 1
        p, q = frame(spark, rows), queries_from(spark, [[150] * d, [10] * d])
        runs = ex.run_queries(p, q, [1, 4, 1000], method).collect()
        truth = {i: len(brute_rsl(rows, at)) for i, at in enumerate(([150] * d, [10] * d))}
        assert len(runs) == 8 and all(r.n_reverse == truth[r.qid] for r in runs)  # sketches never change the answer
        assert all(r.n_drop + r.n_accept + r.n_refine == r.n_closed for r in runs)
        by = {(r.qid, r.k): r for r in runs}
        for i in truth:
            assert by[i, 0].window_pages >= by[i, 1].window_pages >= by[i, 4].window_pages >= by[i, 1000].window_pages == 0
            assert by[i, 4].sketch_pages == by[i, 4].n_closed  # one page more for each candidate, as published
    assert ex.run_queries(PointSpace(spark.createDataFrame([], "id long, x1 long"), 1), queries_from(spark, [[1]]), [1]).count() == 0


def test_tree_of_pages_counts_every_copy(spark, monkeypatch):
    rng = np.random.default_rng(18)
    x = np.unique(rng.integers(0, 40, (150, 2)), axis=0)
    n = rng.choice([1, 1, 2, 3, 9], len(x))
    tree, rows = ex.Tree(x, page=96, n=n), np.repeat(np.arange(len(x)), n)
    total = np.zeros(len(x), np.int64)
    for places, own in zip(tree.children[0], tree.held):
        assert own.sum() <= 4
        np.add.at(total, places, own)
    assert (total == n).all()
    plain = ex.Tree(x[rows], page=96)  # every row for itself, in the same order: the same leaves
    assert [sorted(rows[c]) for c in plain.children[0]] == [sorted(np.repeat(c, h)) for c, h in zip(tree.children[0], tree.held)]
    for q in ([20, 20], [0, 39], x[n > 1][0].tolist()):
        for own in range(len(x)):
            qo = np.abs(x[own] - q)
            each = [plain.window_tests(int(r), qo) for r in np.flatnonzero(rows == own)]
            # a copy at a place of its own is a row like any other, so each row alone has one outcome
            want = sorted(Counter((pages, hit) for [(_, pages, hit)] in each).items())
            got = Counter()
            for c, pages, hit in tree.window_tests(own, qo):
                got[pages, hit] += c
            assert sorted(got.items()) == want
    data = [(i, *map(int, x[r])) for i, r in enumerate(rows)]
    monkeypatch.setattr(rv, "IN_MEMORY_VALUES", 3 * len(x))  # more rows than the bound, no more distinct ones
    assert len(rows) > len(x)
    for r in ex.run_queries(frame(spark, data), queries_from(spark, [[20, 20], x[n > 1][0].tolist()]), [1, 3]).collect():
        at = [[20, 20], x[n > 1][0].tolist()][r.qid]
        assert r.n_reverse == len(brute_rsl(data, at)) and r.n_drop + r.n_accept + r.n_refine == r.n_closed


@pytest.mark.parametrize("d", [1, 2, 3, 4])
def test_skylines_through_leaves(d):
    """The same places as by comparing all with all, also of a tree that was laid out as arrays."""
    rng = np.random.default_rng(d)
    x = np.unique(rng.integers(0, 12, (600, d)), axis=0)
    tree = ex.Tree.of_parts(ex.Tree(x, page=128, n=rng.integers(1, 4, len(x))).parts())
    for c in [*rng.integers(-1, 13, (6, d)), x[0]]:
        assert tree.skyline(c).tolist() == np.flatnonzero(ar.skyline_mask(np.abs(x - c))).tolist()
        for s in range(2**d):
            side = np.array([(s >> i) & 1 for i in range(d)], bool)
            up, on = x >= c, x == c
            closed = np.flatnonzero(((up == side) | on).all(axis=1) & ~on.all(axis=1))
            strict = np.flatnonzero((up == side).all(axis=1) & ~on.any(axis=1))
            assert tree.skyline(c, side).tolist() == closed[ar.skyline_mask(np.abs(x[closed] - c))].tolist()
            assert tree.skyline(c, side, strict=True).tolist() == strict[ar.skyline_mask(np.abs(x[strict] - c))].tolist()
    others = np.arange(1, len(x))
    assert tree.skyline(x[0], but=0).tolist() == others[ar.skyline_mask(np.abs(x[others] - x[0]))].tolist()


def test_experiment_without_a_bound_on_points(spark, monkeypatch):
    data = np.random.default_rng(3).integers(0, 1000, (300, 2)).tolist()
    q = queries_from(spark, [[500, 500], [100, 900]])
    found = lambda: sorted(map(tuple, ex.run_queries(frame(spark, data), q, [1, 3]).collect()))
    whole = found()
    monkeypatch.setattr(rv, "IN_MEMORY_VALUES", 1)
    assert found() == whole and len(whole) == 6


def test_experiment_sets_are_those_of_the_tables(spark):
    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    for t in ("lineitem", "events"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for d in (2, 3, 4):
        for p, sql in ((wl.even(d, 17)(spark, sf), wl.even_sql(d, 17)), (wl.crowded(d, 3)(spark, sf), wl.crowded_sql(d, 3))):
            assert sorted(map(tuple, p.df.select(*p.dims).collect())) == sorted(con.sql(sql).fetchall())
    for name in ("by_d_uniform4", "by_d_clustered4", "by_k_uniform3", "by_n_uniform3_80k", "by_n_clustered3_20k"):
        plan = queries_measures.SETS_OF[name](spark, sf).df._jdf.queryExecution().toString()
        assert "FileScan parquet" in plan and "Range (" not in plan


def test_probed_choice_is_near_greedy():
    rng = np.random.default_rng(6)
    for _ in range(10):
        o = rng.integers(1, 100, (60, 3))
        o = o[ar.skyline_mask(o)]
        bound = np.array([120, 120, 120])
        for k in (1, 3, 6):
            a, b = (ar.kept_volume(o[c(o, k, bound)], bound, "both") for c in (ar.choose_greedy, ar.choose_probed))
            assert b >= 0.95 * a
    count = [0]
    ar.choose_optimal_2d(np.array([[i, 9 - i] for i in range(10)]), 3, np.array([20, 20]), counter=count)
    assert 0 < count[0] <= 10 * 10 * 3


def test_cells(spark, tmp_path):
    p = uniform_points(spark, 3000, 2)
    layout.write_cells(p, str(tmp_path / "c"), 6)
    ix = layout.open_cells(spark, str(tmp_path / "c"), 2)
    q = [5000, 5000]
    log = layout.Log()
    got = ids(layout.pruned_reverse_skyline(ix, q, log=log))
    assert got == ids(rv.reverse_skyline_two_phase(p, queries_from(spark, [q])))
    assert len(log.visits) == len(set(log.visits)) and log.cells_read < len(ix.cells.key)


def test_cells_of_many_cuts(spark):
    p = uniform_points(spark, 900, 2)
    rows = layout.with_cells(p, per_dim=80).toPandas()  # more cuts than are written out one by one
    for i, digit in ((1, rows.cell // 80), (2, rows.cell % 80)):
        by = rows.assign(digit=digit).groupby("digit")[f"x{i}"].agg(["min", "max"]).sort_index()
        assert len(by) > 70 and (by["max"].to_numpy()[:-1] < by["min"].to_numpy()[1:]).all()
    assert ids(layout.pruned_reverse_skyline(layout.build_cells(p, 80), [5000, 5000])) == ids(rv.reverse_skyline_two_phase(p, queries_from(spark, [[5000, 5000]])))


def test_face_held_by_the_candidate_alone_proves_nothing(spark):
    rows = [(1, 10, 10), (2, 30, 10), (3, 30, 30)]
    p = frame(spark, rows)
    ix = layout.build_cells(p, 1)
    assert ids(layout.pruned_reverse_skyline(ix, [0, 10])) == brute_rsl(rows, [0, 10])


def test_generators_and_queries_do_not_depend_on_partitions(spark):
    a, b = clustered_points(spark, 500, 3), PointSpace(clustered_points(spark, 500, 3).df.repartition(5), 3)
    assert sorted(map(tuple, a.df.collect())) == sorted(map(tuple, b.df.collect()))
    assert sample_queries(a, 5).collect() == sample_queries(b, 5).collect()
    r = a.df.agg(*[F.min(c) for c in a.dims], *[F.max(c) for c in a.dims]).first()
    assert min(r) >= 0 and max(r) <= 10_000


@pytest.mark.parametrize("bound", [8_000_000, 1])
def test_copies_are_the_whole_skyline(spark, monkeypatch, bound):
    """Rows that share their coordinates are settled by each other, in memory and beyond its bound."""
    rows = [(i, *GOLDEN[i % 8][1:]) if i < 12 else (i, *[(7, 9), (30, 4)][i % 2]) for i in range(13)]
    p = PointSpace(spark.createDataFrame(rows, "id long, x1 long, x2 long"), 2)
    assert brute_rsl(rows, Q) == ids(rv.reverse_skyline_exact(p, queries_from(spark, [Q])))
    for early in (False, True):
        assert brute_rsl(rows, Q) == ids(rv.reverse_skyline_naive(p, queries_from(spark, [Q]), early))
    monkeypatch.setattr(rv, "IN_MEMORY_VALUES", bound)
    for k in (None, 1, 3):
        for r in sketch.build_sketches(p, k).collect():
            o = {b[0]: off(b[1:], r.center) for b in rows if b[0] != r.id}
            want = {i for i in o if not any(dom(x, o[i]) for x in o.values())}
            got = {m.id: tuple(m.o) for m in r.sketch}
            assert (r.m, r.complete, len(got)) == (len(want), len(got) == len(want), min(len(want), k or 99))
            assert set(got) <= want and all(o[i] == got[i] for i in got)


def test_copies_need_no_look_at_other_spots():
    x = np.repeat(np.array([[1, 2], [3, 4], [5, 5]]), [3, 2, 1], axis=0)
    spots = ar.Spots(np.arange(6), x)
    copies, others = spots.around(1, x[1])
    assert copies.tolist() == [0, 2] and not len(others)
    copies, others = spots.around(3, x[3], gone=4)
    assert not len(copies) and spots.x[others].tolist() == [[1, 2], [5, 5]]
    copies, others = spots.around(9, np.array([5, 5]))
    assert copies.tolist() == [5]
    assert len(sketch.choose(np.arange(5), np.zeros((5, 2)), 3, "optimal", np.ones(2), 9)) == 3


@pytest.mark.parametrize("method", ["random", "stride", "optimal", "greedy", "first_k"])
def test_centers_with_copies_hold_no_other_points(spark, monkeypatch, method):
    """Where every center has copies no point travels to the workers, and the choice is the one that choose makes."""

    def never(p):
        raise AssertionError("points were collected")

    monkeypatch.setattr(sketch, "points_in_memory", never)
    rows = [(i * 5 - 20, *[(7, 9), (30, 4), (8, 8)][i % 3]) for i in range(17)]
    p = PointSpace(spark.createDataFrame(rows, "id long, x1 long, x2 long"), 2)
    for k in (None, 0, 2, 4):
        got = sketch.build_sketches(p, k, method).collect()
        assert sorted(r.id for r in got) == sorted(r[0] for r in rows)
        for r in got:
            mine = np.array(sorted(b[0] for b in rows if list(b[1:]) == r.center and b[0] != r.id))
            pick = sketch.choose(mine, np.zeros((len(mine), 2), np.int64), k, method, np.ones(2), r.id)
            assert [m.id for m in r.sketch] == mine[pick].tolist() and all(m.o == [0, 0] for m in r.sketch)
            assert (r.m, r.complete) == (len(mine), len(pick) == len(mine))
    new = spark.createDataFrame([(99, 7, 9)], "id long, x1 long, x2 long")  # a center that is not a point itself
    assert sketch.build_sketches(p, None, method, centers=new).first().m == 6


def test_many_copies_of_a_point_are_split_into_batches():
    import pyarrow as pa

    at = pa.RecordBatch.from_pydict({"x1": [1, 2], "x2": [3, 4], "_own": [list(range(50)), [9]], "_ids": [list(range(50)), None]})
    out = list(sketch._of_copies(2, 3, "stride", 1, most=40)([at]))
    assert len(out) > 2 and sorted(i for b in out for i in b.column("id").to_pylist()) == list(range(50))
    assert {r["id"]: [m["id"] for m in r["sketch"]] for b in out for r in b.to_pylist()}[20] == [0, 16, 33]


def test_baseline_holds_only_rows_alone_on_their_spot(spark, monkeypatch):
    monkeypatch.setattr(rv, "IN_MEMORY_VALUES", 1)
    rows = [(i, *[(7, 9), (30, 4), (23, 29)][i % 3]) for i in range(9)]
    p = PointSpace(spark.createDataFrame(rows, "id long, x1 long, x2 long"), 2)
    for early in (False, True):
        assert ids(rv.reverse_skyline_naive(p, queries_from(spark, [Q]), early)) == brute_rsl(rows, Q) == [2, 5, 8]
    with pytest.raises(ValueError, match="too many"):
        rv.reverse_skyline_naive(PointSpace(p.df.where("id < 4"), 2), queries_from(spark, [Q]))
    monkeypatch.undo()
    pair = [(0, 7, 9), (1, 7, 9), (2, 30, 4)]  # without row 1, row 0 is alone
    p = PointSpace(spark.createDataFrame(pair, "id long, x1 long, x2 long"), 2)
    assert ids(rv.reverse_skyline_naive(p, queries_from(spark, [[8, 9]], [1]))) == brute_rsl([r for r in pair if r[0] != 1], [8, 9])


def test_candidates_by_spot_are_the_candidates(spark, monkeypatch):
    """Copies do not compete: as many rows as there are distinct coordinates reach the skyline, and the rows are the same."""
    rows = [(i, *map(int, x)) for i, x in enumerate(np.random.default_rng(2).integers(0, 9, (300, 2)))]
    p = PointSpace(spark.createDataFrame(rows, "id long, x1 long, x2 long"), 2)
    seen = []
    whole = rv.global_skyline
    monkeypatch.setattr(rv, "global_skyline", lambda s, *a: seen.append(s.df.count()) or whole(s, *a))
    got = {}
    for ex in (None, 7):
        q = queries_from(spark, [[4, 4], [0, 8]], [None, ex])
        for find in (rv.candidates_of, rv.candidates_by_spot):
            df = find(p, q)
            got[find] = sorted(tuple(r[c] if r[c] is not None else -1 for c in ("qid", "q1", "q2", "id", "x1", "x2", "exclude_id")) for r in df.collect())
        assert got[rv.candidates_of] == got[rv.candidates_by_spot] and len(got[rv.candidates_of]) > 10
    assert seen == [300, len({r[1:] for r in rows}), 300, 300]


@pytest.mark.parametrize("d", [3, 4])
def test_kernel_keeps_what_no_row_dominates(d):
    """The first pass, which drops rows behind a few strong ones, keeps ties and copies."""
    rng = np.random.default_rng(d)
    for top in (2, 5, 40):
        x = rng.integers(0, top, (200, d))
        assert ar.skyline_mask(x).tolist() == [not any(dom(b, a) for b in x.tolist()) for a in x.tolist()]
        assert ar.skyline_mask(x.astype(float)).tolist() == ar.skyline_mask(x).tolist()


@pytest.mark.parametrize("weights", [None, ([1, 2], [3, 1])])
def test_sketched_search_lets_copies_compete_once(spark, monkeypatch, weights):
    """Distinct coordinates reach the skyline, by the exact window alone; where sketches settle all, no window is tested."""
    rows = [(i, *[(7, 9), (30, 4), (23, 29)][i % 3]) for i in range(9)]
    p = PointSpace(spark.createDataFrame(rows, "id long, x1 long, x2 long"), 2)
    offset = Offset(*weights) if weights else PLAIN
    sketches = written(sketch.build_sketches(p, 3, "greedy" if weights else "stride", offset=offset))
    whole, seen = rv.global_skyline, []
    monkeypatch.setattr(rv, "global_skyline", lambda s, q, *a: seen.append((s.df.count(), a[-1])) or whole(s, q, *a))
    monkeypatch.setattr(sketch, "refine", lambda *a: pytest.fail("windows were tested"))
    for closed in (True, False):
        got = ids(sketch.sketched_reverse_skyline(p, sketches, queries_from(spark, [Q]), closed=closed, offset=offset))
        assert got == brute_rsl(rows, Q, weights) == [2, 5, 8]
    assert seen == [(3, "few")] * 2


def test_few_rows_go_to_the_exact_window(spark, monkeypatch):
    monkeypatch.setattr(sk, "_thinned", lambda *a: pytest.fail("few rows were sliced"))
    rows = [(i, i % 2, *map(int, x)) for i, x in enumerate(np.random.default_rng(4).integers(0, 30, (200, 2)))]
    df = spark.createDataFrame(rows, "id long, key long, x1 long, x2 long")
    got = sorted(r.id for r in sk.skyline_of(df, ["key"], ["x1", "x2"], "few").collect())
    assert got == [r[0] for r in rows if not any(b[1] == r[1] and dom(b[2:], r[2:]) for b in rows)]
