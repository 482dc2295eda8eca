"""Sketches: sampled dynamic-skyline members of each row, and the search that filters by them.

sketch rows: id, center array<bigint>, m (members in all), complete (all of them are kept), sketch array<struct<id, o>>.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import comb

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.functions.arrays import Spots, choose_exhaustive, choose_greedy, choose_optimal_2d, choose_probed, mix64, skyline_mask
from skyreach.functions.geometry import PLAIN, Offset, cols, in_dominated, in_empty, in_residual, window
from skyreach.functions.scratch import small, written
from skyreach.operators.relational import window_join
from skyreach.operators.reverse import _blocker_side, _bx, _result, candidates_by_spot, candidates_of, in_windows, points_in_memory
from skyreach.operators.skyline import skyline_by
from skyreach.sources.space import PointSpace

SCHEMA = "id long, center array<bigint>, m int, complete boolean, sketch array<struct<id:bigint,o:array<bigint>>>"
METHODS = ("random", "stride", "optimal", "greedy", "probed", "exhaustive", "first_k")


def choose(ids: np.ndarray, o: np.ndarray, k: int | None, method: str, bound: np.ndarray, own: int, seed: int = 1, dim: int = 0, objective: str = "both", counter: list[int] | None = None) -> np.ndarray:
    """Positions of the members to keep; ids break ties, so the choice does not depend on row order. counter[0] grows with
    the iterations of the choice."""
    m = len(ids)
    if k is None or m <= k:
        return np.argsort(ids, kind="stable")
    if k == 0:
        return np.empty(0, np.int64)
    order = np.argsort(ids, kind="stable")
    ids, o = ids[order], o[order]
    if counter is None and method not in ("random", "stride") and (o == o[0]).all():
        pick = np.arange(k)  # copies of one place: the first keeps all volume, and ties go to the first ids
    elif method == "random":
        pick = np.argsort(mix64(ids, own, seed), kind="stable")[:k]
    elif method == "stride":
        ranks = np.lexsort((ids, o[:, dim]))
        pick = ranks[(np.arange(k) * m) // k]
    elif method == "optimal":
        if o.shape[1] != 2:
            raise ValueError("the optimal choice is for two dimensions")
        pick = choose_optimal_2d(o, k, bound, objective, counter)[0]
    elif method == "greedy":
        pick = choose_greedy(o, k, bound, objective, counter)
    elif method == "probed":
        pick = choose_probed(o, k, bound, objective)
    elif method == "exhaustive":
        if counter is not None:
            counter[0] += comb(m, k)
        pick = choose_exhaustive(o, k, bound, objective)
    elif method == "first_k":
        pick = np.lexsort((ids, o.sum(axis=1)))[:k]
    else:
        raise ValueError(f"method is one of {METHODS}")
    return order[np.sort(pick)]


def _bounds(p: PointSpace) -> tuple[np.ndarray, np.ndarray]:
    r = p.df.agg(*[F.min(x).alias(f"lo_{x}") for x in p.dims], *[F.max(x).alias(f"hi_{x}") for x in p.dims]).first()
    return np.array([r[f"lo_{x}"] or 0 for x in p.dims]), np.array([r[f"hi_{x}"] or 0 for x in p.dims])


def build_sketches(p: PointSpace, k: int | None, method: str = "greedy", centers: DataFrame | None = None, seed: int = 1, dim: int = 0, objective: str | None = None, offset: Offset = PLAIN) -> DataFrame:
    """Sketches of the centers (default: all points). k=None keeps whole skylines.

    A center's copies, if it has any, are its whole skyline: such centers are settled spot by spot, and hold no other points.
    Only centers alone on their spot are held against all distinct coordinates: points within a memory bound travel to the
    workers once for that; beyond it members are found by a keyed distributed skyline.
    A zone's bound is the largest offset from the center to either end of the domain.
    """
    objective = objective or ("dominated" if method == "optimal" else "both")
    base = (centers if centers is not None else p.df).select("id", *p.dims)
    d, dims = p.d, p.dims
    at = written(_at_spots(p, centers))
    with_copies = at.mapInArrow(_of_copies(d, k, method, seed), SCHEMA)
    few = F.when(F.col("_ids").isNull(), 0).otherwise(F.size("_ids"))
    alone = at.where(few <= 1).select(F.explode("_own").alias("id"), *dims, "_ids").where((few == 0) | (F.get("_ids", F.lit(0)) == F.col("id")))
    alone = alone.select(*[F.col(c).cast(t) for c, t in base.dtypes])
    if not alone.limit(1).count():
        return with_copies
    return with_copies.unionByName(_of_others(p, alone, k, method, seed, dim, objective, offset))


def _at_spots(p: PointSpace, centers: DataFrame | None) -> DataFrame:
    """Distinct coordinates of the centers: those, _own (ids of the centers there) and _ids (ids of p there in order, or null)."""
    n = p.df.sparkSession.sparkContext.defaultParallelism * 2
    if centers is None:
        rows = p.points().repartition(n, *p.dims).groupBy(*p.dims).agg(F.collect_list("id").alias("_own"))
        return rows.withColumn("_ids", F.sort_array(F.array_distinct("_own")))
    here = F.sort_array(F.collect_set("id")).alias("_ids")
    own = written(centers.select("id", *p.dims).groupBy(*p.dims).agg(F.collect_list("id").alias("_own")))
    spots = p.points().join(small(own.select(*p.dims)), p.dims, "left_semi").groupBy(*p.dims).agg(here)
    return own.join(spots, p.dims, "left").repartition(n, *p.dims)


def _of_copies(d: int, k: int | None, method: str, seed: int, most: int = 500_000) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Sketches of centers that have copies, which are their whole skyline: the choice is one of ids, as choose makes it for
    offsets that are all 0. Members are handled at most about `most` at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            xs = np.column_stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(d)])
            own, ids = batch.column(d), batch.column(d + 1)
            spot = np.repeat(np.arange(len(xs)), own.value_lengths().to_numpy(zero_copy_only=False))
            size = ids.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            own, ids = own.flatten().to_numpy(), ids.flatten().to_numpy()
            start = np.cumsum(size) - size
            # The place of each center's own id among the ids of its spot, which are in order.
            known, rank = np.unique(np.r_[ids, own], return_inverse=True)
            held = np.repeat(np.arange(len(xs)), size) * len(known) + rank[: len(ids)]
            mine = spot * len(known) + rank[len(ids) :]
            place = np.searchsorted(held, mine)
            there = held[np.minimum(place, max(len(held) - 1, 0))] == mine if len(held) else np.zeros(len(own), bool)
            m = size[spot] - there
            skip = np.where(there, place - start[spot], size[spot])
            rows = np.flatnonzero(m > 0)
            looked = m if k is None or method == "random" else np.minimum(m, k)
            ends = np.cumsum(looked[rows] + 1)
            for part in np.split(rows, np.searchsorted(ends, np.arange(most, ends[-1] if len(ends) else 0, most))):
                if len(part):
                    which, t = _picked(ids, start[spot[part]], m[part], skip[part], own[part], k, method, seed)
                    member = ids[start[spot[part]][which] + t + (t >= skip[part][which])]
                    yield _flat(own[part], xs[spot[part]], m[part], np.bincount(which, minlength=len(part)), member, np.zeros((len(member), d), np.int64))

    return run


def _picked(ids: np.ndarray, start: np.ndarray, m: np.ndarray, skip: np.ndarray, own: np.ndarray, k: int | None, method: str, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(center, place among its m copies) of the copies to keep, in order."""
    n = m if k is None or method == "random" else np.minimum(m, k)
    which = np.repeat(np.arange(len(m)), n)
    t = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
    if k is None:
        return which, t
    if method == "stride":
        t = np.where(m[which] > k, t * m[which] // max(k, 1), t)
    if method == "random":
        h = mix64(ids[start[which] + t + (t >= skip[which])], own[which], seed)
        order = np.lexsort((t, h, which))
        keep = np.sort(order[np.where(m[which] > k, t, 0) < k])
        return which[keep], t[keep]
    return which, t


def _of_others(p: PointSpace, base: DataFrame, k: int | None, method: str, seed: int, dim: int, objective: str, offset: Offset) -> DataFrame:
    """Sketches of centers that are alone on their spot, held against all distinct coordinates."""
    d, dims = p.d, p.dims
    lo, hi = _bounds(p)
    held = points_in_memory(p)
    lw, rw = np.array([offset.weights(i)[0] for i in range(d)]), np.array([offset.weights(i)[1] for i in range(d)])

    def sketch(own: int, x: np.ndarray, ids: np.ndarray, o: np.ndarray) -> tuple:
        bound = np.maximum(lw * (x - lo), rw * (hi - x)) + 1
        pick = choose(ids, o, k, method, bound, own, seed, dim, objective)
        return own, x, len(ids), ids[pick], o[pick]

    if held is not None:
        spots = Spots(*held)

        def found(own: int, x: np.ndarray) -> tuple:
            _, others = spots.around(own, x)
            at = spots.x[others]
            o = np.where(at < x, lw * (x - at), rw * (at - x))
            best = np.flatnonzero(skyline_mask(o))
            ids, which = spots.rows(others[best], own)
            return sketch(own, x, ids, o[best][which])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                xs = np.column_stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(1, d + 1)])
                done = [found(int(own), x) for own, x in zip(batch.column(0).to_numpy(), xs)]
                for a in range(0, len(done), 1000):
                    yield _packed(done[a : a + 1000], d)

        return base.repartition(base.sparkSession.sparkContext.defaultParallelism * 2, "id").mapInArrow(run, SCHEMA)

    c = base.withColumnsRenamed({"id": "c_id", **{x: f"c_{x}" for x in dims}})
    rows = p.points().crossJoin(small(written(c))).where(F.col("id") != F.col("c_id"))
    rows = rows.withColumns({f"_o{i}": o for i, o in enumerate(offset(p.x, [F.col(f"c_{x}") for x in dims]), 1)})
    members = skyline_by(rows, ["c_id"], [f"_o{i}" for i in range(1, d + 1)])

    def gather(pdf: pd.DataFrame) -> pd.DataFrame:
        first = pdf.iloc[0]
        x = np.array([first[f"c_{n}"] for n in dims])
        one = sketch(int(first["c_id"]), x, pdf["id"].to_numpy(), pdf[[f"_o{i}" for i in range(1, d + 1)]].to_numpy())
        return pd.DataFrame([(one[0], x.tolist(), one[2], len(one[3]) == one[2], [{"id": int(i), "o": o.tolist()} for i, o in zip(*one[3:])])], columns=["id", "center", "m", "complete", "sketch"])

    return members.groupBy("c_id").applyInPandas(gather, SCHEMA)


def _packed(rows: list[tuple], d: int) -> pa.RecordBatch:
    """Rows of SCHEMA from (id, center, m, ids of members, their offsets)."""
    n = np.array([len(r[3]) for r in rows], np.int64)
    return _flat(np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows]), np.array([r[2] for r in rows]), n, np.concatenate([r[3] for r in rows]), np.concatenate([r[4] for r in rows]))


def _flat(own: np.ndarray, x: np.ndarray, m: np.ndarray, n: np.ndarray, ids: np.ndarray, o: np.ndarray) -> pa.RecordBatch:
    """Rows of SCHEMA: each has m members in all, and keeps its next n of ids and their offsets o."""
    whole = lambda x: pa.array(x.astype(np.int64))
    starts = lambda n: pa.array(np.r_[0, np.cumsum(n)].astype(np.int32))
    d = x.shape[1]
    offsets = pa.ListArray.from_arrays(starts(np.full(len(ids), d)), whole(o.ravel()))
    members = pa.StructArray.from_arrays([whole(ids), offsets], names=["id", "o"])
    center = pa.ListArray.from_arrays(starts(np.full(len(own), d)), whole(x.ravel()))
    return pa.RecordBatch.from_arrays([whole(own), center, pa.array(m.astype(np.int32)), pa.array(m == n), pa.ListArray.from_arrays(starts(n), members)], names=["id", "center", "m", "complete", "sketch"])


def write_sketches(sketches: DataFrame, path: str, version: int = 0, partitions: int = 8) -> None:
    """A version of a sketch store, clustered by id; earlier versions stay readable."""
    sketches.withColumn("version", F.lit(version)).repartition(partitions, "id").sortWithinPartitions("id").write.mode("append").parquet(path)


def read_sketches(spark: SparkSession, path: str, as_of: int | None = None) -> DataFrame:
    """The latest version of each row, up to as_of."""
    rows = spark.read.parquet(path)
    rows = rows if as_of is None else rows.where(F.col("version") <= as_of)
    best = rows.groupBy("id").agg(F.max_by(F.struct("center", "m", "complete", "sketch"), "version").alias("s"))
    return best.select("id", "s.*").where(F.col("m") >= 0)


def look_up(sketches: DataFrame, ids: DataFrame) -> DataFrame:
    """Sketches of the ids (settled, distinct): a narrow table is broadcast, and the store is read, never shuffled. Ids
    within one range skip files and row groups of a store that is clustered by id."""
    ends = ids.agg(F.min("id").alias("a"), F.max("id").alias("b")).first()
    few = small(ids.withColumnRenamed("id", "s_id"))
    return sketches.where(F.col("id").between(ends.a, ends.b)).join(few, F.col("id") == F.col("s_id"), "left_semi") if ends.a is not None else sketches.limit(0)


def filter_verdict(cands: DataFrame, sketches: DataFrame, d: int, offset: Offset = PLAIN) -> DataFrame:
    """cands (settled; qid, q1.., id, x1..) with m, complete, sketch and verdict: drop, accept or refine.

    Drop: a member is preferred to q. Accept: q is preferred to a member, or all members are known and none is preferred.
    A row without a sketch is undecided.
    """
    s = look_up(sketches, cands.select("id").distinct()).select(F.col("id").alias("s_id"), "m", "complete", "sketch")
    both = cands.join(s, F.col("id") == F.col("s_id"), "left").drop("s_id")
    both = both.withColumn("qo", F.array(*offset(cols("q", d), cols("x", d))))
    known = F.coalesce("sketch", F.array().cast("array<struct<id:bigint,o:array<bigint>>>"))
    both = both.withColumn("sketch", known)
    verdict = F.when(in_dominated(F.col("sketch"), F.col("qo")), "drop").when(in_empty(F.col("sketch"), F.col("qo")) | F.coalesce("complete", F.lit(False)), "accept").otherwise("refine")
    return both.withColumn("verdict", verdict)


def refine(p: PointSpace, undecided: DataFrame, mode: str = "two_step", offset: Offset = PLAIN) -> DataFrame:
    """(qid, id) of undecided rows (settled) that are blocked. mode: 'full' tests the whole window, 'residual' only what the
    sketch leaves of it, 'two_step' first finds rows whose window's box holds any point at all, and tests only these on what
    the sketch leaves; the answers are the same."""
    if mode not in ("full", "residual", "two_step"):
        raise ValueError("mode is 'full', 'residual' or 'two_step'")
    keep = ["qid", "id", *p.dims, *[f"q{i}" for i in range(1, p.d + 1)], *(["exclude_id"] if "exclude_id" in undecided.columns else []), "qo", "sketch"]
    c = undecided.select(*keep)
    if mode == "two_step":
        c = written(c.join(_occupied(p, c, offset), ["qid", "id"], "left_semi"))
    left = None if mode == "full" else in_residual(F.col("sketch"), F.array(*offset(_bx(p), p.x)))
    return in_windows(p, c, offset, left).select("qid", "id").distinct()


def _occupied(p: PointSpace, c: DataFrame, offset: Offset) -> DataFrame:
    """(qid, id) of rows whose window's box holds another point; coordinates alone, no sketch, travel with the boxes."""
    lo, hi = window(p.x, cols("q", p.d), offset)
    names = [f"w_lo{i}" for i in range(1, p.d + 1)], [f"w_hi{i}" for i in range(1, p.d + 1)]
    boxes = c.select("qid", "id", *[x.alias(n) for n, x in zip([*names[0], *names[1]], [*lo, *hi])])
    return window_join(_blocker_side(p), boxes, [f"b_{x}" for x in p.dims], *names, F.col("b_id") != F.col("id")).select("qid", "id").distinct()


def sketched_reverse_skyline(p: PointSpace, sketches: DataFrame, q: DataFrame, mode: str = "two_step", closed: bool = True, offset: Offset = PLAIN) -> DataFrame:
    """Filter by sketches, refine what is left: (qid, point columns)."""
    found = filter_verdict(candidates_by_spot(p, q, closed, offset), sketches, p.d, offset)
    if "exclude_id" in q.columns:  # a sketch may rest on the row left out, so such queries are refined
        found = found.withColumn("verdict", F.when(F.col("exclude_id").isNotNull(), "refine").otherwise(F.col("verdict")))
        found = found.withColumn("sketch", F.when(F.col("exclude_id").isNotNull(), F.array().cast("array<struct<id:bigint,o:array<bigint>>>")).otherwise(F.col("sketch")))
    found = written(found)
    left = found.where("verdict = 'refine'")
    sure = _result(found.where("verdict = 'accept'"), p)
    if not left.limit(1).count():
        return sure
    blocked = refine(p, left, mode, offset)
    return sure.unionByName(_result(left.join(blocked, ["qid", "id"], "left_anti"), p))


def stored_skyline_search(p: PointSpace, store: DataFrame, q: DataFrame) -> DataFrame:
    """Whole skylines kept: every candidate is settled without reading points."""
    found = filter_verdict(candidates_of(p, q), store, p.d)
    return _result(found.where("verdict = 'accept'"), p)


def members(sketches: DataFrame) -> DataFrame:
    """(id, member, o) rows of a sketch table."""
    return sketches.select("id", F.explode("sketch").alias("s")).select("id", F.col("s.id").alias("member"), F.col("s.o").alias("o"))

