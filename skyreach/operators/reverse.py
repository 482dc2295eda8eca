"""Reverse skylines: the definition, the baselines, and candidates with windows; weighted, batched and two-table forms."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from skyreach.functions.arrays import Spots, skyline_mask
from skyreach.functions.geometry import PLAIN, Offset, closed_dominates, cols, in_window, window
from skyreach.functions.scratch import small, written
from skyreach.operators.relational import window_join
from skyreach.operators.skyline import MERGE_ROWS, global_skyline, with_queries
from skyreach.sources.space import PointSpace

#: Points held in a worker's memory by the per-centre forms: a checked bound, in values.
IN_MEMORY_VALUES = 8_000_000


def _blocker_side(p: PointSpace) -> DataFrame:
    return p.points().withColumnsRenamed({"id": "b_id", **{x: f"b_{x}" for x in p.dims}})


def _bx(p: PointSpace) -> list[Column]:
    return [F.col(f"b_{x}") for x in p.dims]


def _allowed(q: DataFrame) -> Column:
    return (F.col("exclude_id").isNull() | (F.col("b_id") != F.col("exclude_id"))) if "exclude_id" in q.columns else F.lit(True)


def _result(df: DataFrame, p: PointSpace) -> DataFrame:
    return df.select("qid", *p.df.columns)


def reverse_skyline_exact(p: PointSpace, q: DataFrame, offset: Offset = PLAIN) -> DataFrame:
    """By definition: rows about which no other row is preferred to the query. Quadratic in the distinct coordinates; in
    the rows, where a query leaves a row out."""
    if "exclude_id" not in q.columns or not q.where(F.col("exclude_id").isNotNull()).limit(1).count():
        spots = written(p.points().groupBy(*p.dims).agg(F.count("*").alias("n_here")))
        others = spots.select(*[F.col(x).alias(f"b_{x}") for x in p.dims])
        same = F.lit(True)
        for b, x in zip(_bx(p), p.x):
            same = same & (b == x)
        at = cols("q", p.d)
        left = spots.crossJoin(small(q)).where((F.col("n_here") == 1) | ~in_window(p.x, p.x, at, offset))  # else a copy is preferred
        left = left.repartition(p.df.sparkSession.sparkContext.defaultParallelism * 2, *p.dims)
        free = written(left.join(others, ~same & in_window(_bx(p), p.x, at, offset), "left_anti").select("qid", *p.dims))
        return _result(p.df.join(small(free), p.dims), p)
    rows = p.df.crossJoin(small(q))
    if "exclude_id" in q.columns:
        rows = rows.where(F.col("exclude_id").isNull() | (F.col("id") != F.col("exclude_id")))
    hit = (F.col("b_id") != F.col("id")) & _allowed(q) & in_window(_bx(p), p.x, cols("q", p.d), offset)
    return _result(rows.join(_blocker_side(p), hit, "left_anti"), p)


def in_windows(p: PointSpace, cands: DataFrame, offset: Offset = PLAIN, extra: Column | None = None) -> DataFrame:
    """Rows b_id, b_x.. of p beside the candidates (settled: qid, q1.., id, x1..) in whose window they lie."""
    c = cands if "exclude_id" in cands.columns else cands.withColumn("exclude_id", F.lit(None).cast("long"))
    lo, hi = window(p.x, cols("q", p.d), offset)
    names = [f"w_lo{i}" for i in range(1, p.d + 1)], [f"w_hi{i}" for i in range(1, p.d + 1)]
    c = c.withColumns(dict(zip(names[0], lo)) | dict(zip(names[1], hi)))
    hit = (F.col("b_id") != F.col("id")) & (F.col("exclude_id").isNull() | (F.col("b_id") != F.col("exclude_id"))) & in_window(_bx(p), p.x, cols("q", p.d), offset)
    return window_join(_blocker_side(p), c, [f"b_{x}" for x in p.dims], *names, hit if extra is None else hit & extra)


def blockers(p: PointSpace, q: DataFrame, candidates: DataFrame, offset: Offset = PLAIN) -> DataFrame:
    """(qid, id, b_id): which rows keep each candidate out. candidates: qid, q1.., id, x1.., settled.

    The box around a candidate that the window cannot leave is tested first, by cells and plain ranges.
    """
    return in_windows(p, candidates, offset).select("qid", "id", "b_id")


def candidates_of(p: PointSpace, q: DataFrame, closed: bool = True, offset: Offset = PLAIN, keep: Column | None = None, form: str = "auto") -> DataFrame:
    """Global skyline rows beside their query (exclude_id included), written once."""
    out = global_skyline(p, q, closed, offset, form)
    if keep is not None:
        out = out.where(keep)
    if "exclude_id" in q.columns:
        out = out.join(small(q.select("qid", "exclude_id")), "qid")
    return written(out)


def candidates_by_spot(p: PointSpace, q: DataFrame, closed: bool = True, offset: Offset = PLAIN) -> DataFrame:
    """candidates_of for sets with many copies: distinct coordinates compete, and all rows of those that stay are candidates.
    Queries that leave a row out compare rows."""
    if "exclude_id" in q.columns and q.where(F.col("exclude_id").isNotNull()).limit(1).count():
        return candidates_of(p, q, closed, offset)
    spots = PointSpace(written(p.df.groupBy(*p.dims).agg(F.min("id").alias("id"))), p.d, p.mode)
    form = "few" if spots.df.count() * q.count() <= MERGE_ROWS else "auto"
    found = candidates_of(spots, q, closed, offset, form=form)
    return written(p.df.join(small(found.drop("id")), p.dims).select(*[c for c in found.columns if c in q.columns and c != "exclude_id"], *p.df.columns, *(["exclude_id"] if "exclude_id" in q.columns else [])))


def reverse_skyline_two_phase(p: PointSpace, q: DataFrame, closed: bool = True, offset: Offset = PLAIN, keep: Column | None = None) -> DataFrame:
    """Candidates first, then one window test for all of them: one scan for candidates, one for windows, any number of queries.

    keep restricts the answer, never the blockers.
    """
    found = candidates_of(p, q, closed, offset, keep)
    hits = blockers(p, q, found, offset).select("qid", "id").distinct()
    return _result(found.join(hits, ["qid", "id"], "left_anti"), p)


def points_in_memory(p: PointSpace) -> tuple[np.ndarray, np.ndarray] | None:
    """Ids and coordinates, if their count is within the bound; else None."""
    limit = IN_MEMORY_VALUES // (p.d + 1)
    if p.points().limit(limit + 1).count() > limit:
        return None
    t = p.points().toArrow()
    return t.column("id").to_numpy(), np.column_stack([t.column(x).to_numpy() for x in p.dims])


def spots_in_memory(p: PointSpace) -> tuple[np.ndarray, np.ndarray] | None:
    """Distinct coordinates in their order, and the number of rows at each, if the coordinates are within the bound; else
    None. Copies of a point take no more room than it does."""
    limit = IN_MEMORY_VALUES // (p.d + 1)
    spots = written(p.df.groupBy(*p.dims).agg(F.count("*").alias("n")))
    if spots.limit(limit + 1).count() > limit:
        return None
    t = spots.toArrow()
    x, n = np.column_stack([t.column(c).to_numpy() for c in p.dims]), t.column("n").to_numpy()
    order = np.lexsort(x.T[::-1])
    return x[order], n[order]


def reverse_skyline_naive(p: PointSpace, q: DataFrame, early_stop: bool = False, block: int = 512) -> DataFrame:
    """Baseline: the dynamic skyline of every row over all others and q; the row counts if q is in it.

    early_stop leaves a row's skyline as soon as q is settled: rows are visited block by block from the nearest to q.
    A row's copies, if it has any, are its whole skyline, which q is in only if it is one too. Rows alone on their spot are
    held against all others in memory, behind a check; larger sets of such rows belong to the other methods.
    """
    rows = with_queries(p, q.withColumn("_ex", F.col("exclude_id")) if "exclude_id" in q.columns else q.withColumn("_ex", F.lit(None).cast("long")))
    whole = rows.columns
    spots = written(p.points().groupBy(*p.dims).agg(F.count_distinct("id").alias("_here")))
    gone = F.lit(0)
    rows = rows.join(small(spots), p.dims)
    if "exclude_id" in q.columns and q.where(F.col("exclude_id").isNotNull()).limit(1).count():
        left_out = p.points().join(small(q.select("qid", "exclude_id")), F.col("id") == F.col("exclude_id")).select("qid", *p.dims).distinct()
        rows = rows.join(small(left_out.withColumn("_gone", F.lit(1))), ["qid", *p.dims], "left")
        gone = F.coalesce("_gone", F.lit(0))
    copies = F.col("_here") - 1 - gone
    on_q = F.lit(True)
    for x, z in zip(p.x, cols("q", p.d)):
        on_q = on_q & (x == z)
    with_copies = _result(rows.where((copies > 0) & on_q), p)
    rows = written(rows.where(copies <= 0).select(*whole))
    if not rows.limit(1).count():
        return with_copies
    held = points_in_memory(p)
    if held is None:
        raise ValueError("too many points for the per-row baseline")
    held_spots = Spots(*held)
    d, names = p.d, p.dims

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            centre, at = pdf[names].to_numpy(), pdf[[f"q{i}" for i in range(1, d + 1)]].to_numpy()
            own, ex = pdf["id"].to_numpy(), pdf["_ex"].to_numpy(dtype=object)
            keep = np.zeros(len(pdf), bool)
            for r in range(len(pdf)):
                qo = np.abs(at[r] - centre[r])
                _, other = held_spots.around(int(own[r]), centre[r], int(ex[r]) if ex[r] is not None and ex[r] == ex[r] else None)
                o = np.abs(held_spots.x[other] - centre[r])
                if early_stop:
                    near = np.argsort(o.sum(axis=1), kind="stable")
                    keep[r] = not any(((part <= qo).all(axis=1) & (part < qo).any(axis=1)).any() for part in (o[near[a : a + block]] for a in range(0, len(near), block)) if part[0].sum() <= qo.sum())
                else:
                    keep[r] = bool(skyline_mask(np.vstack([o, qo]))[-1])
            yield pdf[keep]

    spread = rows.repartition(rows.sparkSession.sparkContext.defaultParallelism * 2, "id")
    return with_copies.unionByName(_result(spread.mapInPandas(run, rows.schema), p))


def reverse_skyband(p: PointSpace, q: DataFrame, b: int) -> DataFrame:
    """Rows with fewer than b blockers: (qid, id, x.., n_blockers). Candidates have fewer than b closed-side dominators."""
    d, qs = p.d, cols("q", p.d)
    if b == 1:
        found = candidates_of(p, q)
    else:
        strip = written(_pre_band(with_queries(p, q), p, b))
        names = [f"w_lo{i}" for i in range(1, d + 1)], [f"w_hi{i}" for i in range(1, d + 1)]
        boxes = strip.withColumns({n: F.least(x, z) for n, x, z in zip(names[0], p.x, qs)} | {n: F.greatest(x, z) for n, x, z in zip(names[1], p.x, qs)})
        over = window_join(_blocker_side(p), boxes, [f"b_{x}" for x in p.dims], *names, closed_dominates(_bx(p), p.x, qs))
        many = over.groupBy("qid", "id").agg(F.count("*").alias("_n")).where(F.col("_n") >= b).select("qid", "id")
        found = written(strip.join(many, ["qid", "id"], "left_anti"))
    hits = blockers(p, q, found).groupBy("qid", "id").agg(F.count("*").alias("n"))
    return found.join(hits, ["qid", "id"], "left").select("qid", *p.df.columns, F.coalesce("n", F.lit(0)).cast("long").alias("n_blockers")).where(F.col("n_blockers") < b)


def _pre_band(rows: DataFrame, p: PointSpace, b: int) -> DataFrame:
    """Per partition: drop rows that at least b others of the partition dominate on their closed side. What a batch leaves
    is compared with the next ones."""
    names, at = p.dims, [f"q{i}" for i in range(1, p.d + 1)]

    def thin(pdf: pd.DataFrame) -> pd.DataFrame:
        keep = np.ones(len(pdf), bool)
        for idx in pdf.groupby("qid").indices.values():
            o = pdf[names].to_numpy()[idx] - pdf[at].to_numpy()[idx]
            for a in range(0, len(idx), 256):
                c = o[a : a + 256]
                inside = ((o[None] * c[:, None] >= 0) & (np.abs(o[None]) <= np.abs(c[:, None]))).all(axis=2)
                real = (o != 0).any(axis=1)[None, :] & (o[None] != c[:, None]).any(axis=2)
                keep[idx[a : a + 256]] = (inside & real).sum(axis=1) < b
        return pdf[keep]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for pdf in batches:
            held = thin(pdf if held is None else pd.concat([held, pdf], ignore_index=True))
            if len(held) > 20_000:  # too many to carry on
                yield held
                held = None
        if held is not None:
            yield held

    return rows.mapInPandas(run, rows.schema)


def bichromatic_reverse_skyline(c: PointSpace, p: PointSpace, q: DataFrame) -> DataFrame:
    """Rows of c (customers) about which no row of p (products) is preferred to the query; ids of c and p are unrelated.

    A product in the closed box between query and customer, the customer's spot included, is preferred; the products next
    to the query on each side settle most customers, the others get a window test against all products.
    """
    qs = cols("q", p.d)
    near = written(global_skyline(p, q, closed=True).select("qid", *p.dims)).withColumnsRenamed({"qid": "n_qid", **{x: f"n_{x}" for x in p.dims}})
    nx = [F.col(f"n_{x}") for x in p.dims]
    between = F.col("qid") == F.col("n_qid")
    for n, x, z in zip(nx, c.x, qs):
        between = between & n.between(F.least(x, z), F.greatest(x, z))
    off = nx[0] != qs[0]
    for n, z in zip(nx[1:], qs[1:]):
        off = off | (n != z)
    rows = c.df.crossJoin(small(q.drop("exclude_id")))
    found = written(rows.join(small(near), between & off, "left_anti"))
    lo, hi = window(c.x, qs)
    names = [f"w_lo{i}" for i in range(1, p.d + 1)], [f"w_hi{i}" for i in range(1, p.d + 1)]
    boxes = found.select("qid", "id", *c.dims, *[f"q{i}" for i in range(1, p.d + 1)]).withColumns(dict(zip(names[0], lo)) | dict(zip(names[1], hi)))
    gone = window_join(_blocker_side(p), boxes, [f"b_{x}" for x in p.dims], *names, in_window(_bx(p), c.x, qs)).select("qid", "id").distinct()
    return found.join(gone, ["qid", "id"], "left_anti").select("qid", *c.df.columns)


def explain_reverse(p: PointSpace, q: DataFrame, offset: Offset = PLAIN) -> tuple[DataFrame, Observation]:
    """(qid, id, verdict, n_blockers) of every candidate, and an observation that, once the rows are read, has how many
    candidates, members and blockers there were; retried tasks are not counted twice."""
    found = candidates_of(p, q, offset=offset)
    n = blockers(p, q, found, offset).groupBy("qid", "id").agg(F.count("*").alias("n"))
    rows = found.join(n, ["qid", "id"], "left").select("qid", "id", F.when(F.col("n").isNull(), "member").otherwise("blocked").alias("verdict"), F.coalesce("n", F.lit(0)).alias("n_blockers"))
    seen = Observation()
    return rows.observe(seen, F.count(F.lit(1)).alias("candidates"), F.count_if(F.col("verdict") == "member").alias("members"), F.sum("n_blockers").alias("blockers")), seen


def influence(p: PointSpace, q: DataFrame, rsl: DataFrame | None = None) -> DataFrame:
    """(qid, n_members) for every query, those without members included."""
    found = rsl if rsl is not None else reverse_skyline_two_phase(p, q)
    n = found.groupBy("qid").agg(F.count("*").alias("n"))
    return q.select("qid").join(n, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n_members"))


def best_location(p: PointSpace, q: DataFrame, top: int = 1) -> DataFrame:
    """The most influential queries; ties by qid."""
    return influence(p, q).orderBy(F.desc("n_members"), "qid").limit(top)


def sweep(p: PointSpace, base: list[int], dim: int, values: list[int], target: int) -> tuple[DataFrame, DataFrame]:
    """What if one attribute moves: (value, n_members) for each value, and the first value that reaches the target."""
    from skyreach.sources.space import queries_from

    spark = p.df.sparkSession
    q = queries_from(spark, [[v if i == dim else b for i, b in enumerate(base)] for v in values])
    curve = influence(p, q).join(q.select("qid", F.col(f"q{dim + 1}").alias("value")), "qid").select("value", "n_members")
    return curve, curve.where(F.col("n_members") >= target).orderBy("value").limit(1)
