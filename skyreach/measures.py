"""Cost and accuracy measures, and the experiments that move one parameter."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.functions.arrays import dominated_volume, empty_volume, kept_volume, skyline_mask
from skyreach.functions.geometry import PLAIN, Offset, cols, residual_low, window
from skyreach.operators.reverse import candidates_by_spot, candidates_of, points_in_memory, reverse_skyline_exact
from skyreach.operators.skyline import global_skyline
from skyreach.operators.sketch import build_sketches, choose, filter_verdict
from skyreach.functions.scratch import written
from skyreach.plans.layout import CellIndex, Log, build_cells, pruned_reverse_skyline, sketched_reverse_skyline
from skyreach.sources.space import PointSpace, queries_from, sample_queries


def expected_skyline_size(n: int, d: int) -> float:
    """(ln n)^(d-1) / (d-1)!: the growth law for independent dimensions."""
    return math.log(max(n, 1)) ** (d - 1) / math.factorial(d - 1)


def candidate_sizes(p: PointSpace, q: DataFrame) -> DataFrame:
    """Per query: strict and closed global skyline, and reverse skyline sizes."""
    from skyreach.operators.reverse import reverse_skyline_two_phase

    n = lambda df, name: df.groupBy("qid").agg(F.count("*").alias(name))
    out = q.select("qid")
    for df, name in ((global_skyline(p, q), "n_strict"), (global_skyline(p, q, closed=True), "n_closed"), (reverse_skyline_two_phase(p, q), "n_reverse")):
        out = out.join(n(df, name), "qid", "left")
    return out.na.fill(0)


def verdict_counts(p: PointSpace, q: DataFrame, ks: Sequence[int], method: str = "greedy") -> DataFrame:
    """Per k: candidates dropped, accepted and left to refine over all queries. Greedy samples for larger k contain those
    for smaller ones, so what is left can only shrink."""
    found = candidates_of(p, q)
    out = None
    for k in ks:
        v = filter_verdict(found, build_sketches(p, k, method, centers=found.select(*p.df.columns).distinct()), p.d)
        one = v.agg(*[F.count_if(F.col("verdict") == t).alias(f"n_{t}") for t in ("drop", "accept", "refine")]).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out.select("k", "n_drop", "n_accept", "n_refine")


def window_sizes(p: PointSpace, q: DataFrame, k: int, method: str = "greedy", offset: Offset = PLAIN) -> DataFrame:
    """(qid, id): volume of the whole window and of the bounding box of what the sketch leaves, over all mirror images."""
    found = candidates_of(p, q)
    v = filter_verdict(found, build_sketches(p, k, method, centers=found.select(*p.df.columns).distinct()), p.d)
    lo, hi = window(p.x, cols("q", p.d), offset)
    whole = F.lit(1.0)
    for a, b in zip(lo, hi):
        whole = whole * (b - a)
    left = F.lit(1.0)
    for i, low in enumerate(residual_low(F.col("sketch"), F.col("qo"), p.d), 1):
        left = left * (2 * (F.element_at("qo", i) - low))
    return v.select("qid", "id", whole.alias("whole"), left.alias("residual_box"))


def selection_quality(p: PointSpace, ks: Sequence[int], methods: Sequence[str], n_rows: int = 100, objective: str = "dominated") -> DataFrame:
    """Per method and k, over rows of smallest hash: mean share of zone volume that samples keep, and mean number of
    iterations of the choice (gains computed by greedy, pairs compared by the optimal choice, subsets by the exhaustive one)."""
    held = points_in_memory(p)
    if held is None:
        raise ValueError("too many points for this measure")
    ids, xs = held
    lo, hi = xs.min(axis=0), xs.max(axis=0)
    dims = p.dims

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for own, x in zip(pdf["id"].to_numpy(), pdf[dims].to_numpy()):
                keep = ids != own
                o = np.abs(xs[keep] - x)
                at = skyline_mask(o)
                mine, o = ids[keep][at], o[at]
                bound = np.maximum(x - lo, hi - x) + 1
                full = kept_volume(o, bound, objective)
                for m in methods:
                    for k in ks:
                        count = [0]
                        pick = choose(mine, o, k, m, bound, int(own), objective=objective, counter=count)
                        out.append((m, k, len(o), count[0], kept_volume(o[pick], bound, objective) / full if full else 1.0))
            yield pd.DataFrame(out, columns=["method", "k", "m", "iterations", "kept"])

    rows = p.points().orderBy(F.xxhash64("id"), "id").limit(n_rows).repartition(p.df.sparkSession.sparkContext.defaultParallelism, "id")
    each = rows.mapInPandas(run, "method string, k int, m long, iterations long, kept double")
    return each.groupBy("method", "k").agg(F.avg("kept").alias("kept"), F.avg("iterations").alias("iterations"), F.avg("m").alias("m"))


def storage(sketches: DataFrame, d: int) -> DataFrame:
    """Rows, sampled members and bytes of a sketch store (8 bytes a value, one page entry per row)."""
    n = F.size("sketch")
    return sketches.agg(F.count("*").alias("rows"), F.sum(n).alias("members"), F.sum((n * (d + 1) + d + 1) * 8).cast("long").alias("bytes"), F.sum(F.col("m")).cast("long").alias("members_full"))


def page_costs(p: PointSpace, n_queries: int, ks: Sequence[int], per_dim: int | None = None, method: str = "greedy", seed: int = 1) -> DataFrame:
    """Cost per query of the distributed searches over cells, for k = 0 (pruned) and sketched with each k: mean and total.

    accesses counts 4 KB pages as a search without batching would: cells read for candidates, cells of each window on its
    own, and one page for each sketch looked up. pages counts what our plan reads, which shares cells between windows.
    The costs over a tree of pages, query by query, are in experiments.py.
    """
    ix = build_cells(p, per_dim or max(2, round(256 ** (1 / p.d))))
    queries = [[r[f"q{i}"] for i in range(1, p.d + 1)] for r in sample_queries(p, n_queries, seed).collect()]
    spark = p.df.sparkSession
    found = candidates_of(p, queries_from(spark, queries))
    centers = found.select(*p.df.columns).distinct()
    rows = []
    for k in sorted({0, *ks}):
        sketches = build_sketches(p, k, method, centers=centers).persist() if k else None
        accesses, pages, cells, results = [], [], [], 0
        for q in queries:
            log = Log()
            got = pruned_reverse_skyline(ix, q, log=log).count() if not k else sketched_reverse_skyline(ix, sketches, q, log=log).count()
            looked_up = log.counts["candidates"] if k else 0
            accesses.append(ix.pages(log.visits) + ix.pages(log.window_visits) + looked_up)
            pages.append(ix.pages(set(log.visits) | log.window_cells) + looked_up)
            cells.append(log.cells_read)
            results += got
        if sketches is not None:
            sketches.unpersist()
        rows.append((k, float(np.mean(accesses)), int(np.sum(accesses)), float(np.mean(pages)), float(np.mean(cells)), len(ix.cells.key), results))
    return spark.createDataFrame(rows, "k int, mean_accesses double, total_accesses long, mean_pages double, mean_cells double, cells long, results long")


def update_costs(p: PointSpace, changes: DataFrame) -> DataFrame:
    """Per inserted or deleted row (id, x1..; not among p): rows whose sketch an update looks at (its global skyline), and
    rows whose sketch it must rebuild (its reverse skyline)."""
    q = changes.select(F.col("id").alias("qid"), *[F.col(x).alias(f"q{i}") for i, x in enumerate(p.dims, 1)], F.lit(None).cast("long").alias("exclude_id"))
    return candidate_sizes(p, q).select(F.col("qid").alias("id"), F.col("n_strict").alias("n_checked"), F.col("n_closed").alias("n_checked_closed"), F.col("n_reverse").alias("n_rebuilt"))


def update_drift(p: PointSpace, changes: DataFrame, q: DataFrame, k: int, method: str = "greedy") -> DataFrame:
    """Verdicts over the candidates of q after the changes (id, x1..) joined p: sketches kept up cheaply, and rebuilt ones."""
    from skyreach.operators.maintain import apply_insert

    after = PointSpace(p.points().unionByName(changes.select("id", *p.dims)), p.d, p.mode)
    found = candidates_by_spot(after, q)
    centers = written(found.select("id", *p.dims).distinct())
    old = written(build_sketches(p, k, method, centers=centers.join(changes.select("id"), "id", "left_anti")))
    out = None
    for how, s in (("cheap", apply_insert(p, old, changes, k, method, mode="cheap")), ("exact", build_sketches(after, k, method, centers=centers))):
        v = filter_verdict(found, s, p.d).agg(*[F.count_if(F.col("verdict") == t).alias(f"n_{t}") for t in ("drop", "accept", "refine")]).withColumn("upkeep", F.lit(how))
        out = v if out is None else out.unionByName(v)
    return out.select("upkeep", "n_drop", "n_accept", "n_refine")


def wrong_answers(p: PointSpace, q: DataFrame, found: DataFrame) -> DataFrame:
    """False hits and false dismissals of an answer against the definition."""
    truth, got = reverse_skyline_exact(p, q).select("qid", "id"), found.select("qid", "id")
    return got.exceptAll(truth).select(F.lit("false hit").alias("kind"), "qid", "id").unionByName(truth.exceptAll(got).select(F.lit("false dismissal").alias("kind"), "qid", "id"))


def zone_volumes(o: np.ndarray, bound: np.ndarray) -> tuple[float, float]:
    return dominated_volume(o, bound), empty_volume(o)


def visit_checks(ix: CellIndex, q: list[int]) -> dict[str, bool]:
    """No cell is read twice for candidates, and answers do not depend on wave size or the second test."""
    a, b, c = Log(), Log(), Log()
    one = {r["id"] for r in pruned_reverse_skyline(ix, q, wave=1, log=a).collect()}
    two = {r["id"] for r in pruned_reverse_skyline(ix, q, wave=64, log=b).collect()}
    three = {r["id"] for r in pruned_reverse_skyline(ix, q, recheck=False, log=c).collect()}
    return {"once": len(a.visits) == len(set(a.visits)), "same": one == two == three, "recheck_saves": len(a.visits) <= len(c.visits)}
