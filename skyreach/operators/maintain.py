"""Upkeep of sketches when rows come and go.

An inserted or deleted row x can only change the skylines of x's reverse-skyline rows, so those are the affected ones.
Exact mode rebuilds their sketches; cheap mode edits the samples: what x beats is replaced by x, what is deleted is taken
out. After a cheap edit samples are still members, but a sketch is no longer known to be complete.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skyreach.functions.geometry import arr_dominates
from skyreach.functions.scratch import fits, small
from skyreach.operators.reverse import reverse_skyline_two_phase
from skyreach.operators.sketch import build_sketches
from skyreach.sources.space import PointSpace


def affected_rows(p: PointSpace, changes: DataFrame) -> DataFrame:
    """Ids of rows whose skyline a change can touch. p: points without the changed rows; changes: id, x1..xd."""
    q = changes.select(F.col("id").alias("qid"), *[F.col(x).alias(f"q{i}") for i, x in enumerate(p.dims, 1)], F.col("id").alias("exclude_id"))
    return reverse_skyline_two_phase(p, q).select("qid", "id").distinct()


def _rebuilt(p: PointSpace, sketches: DataFrame, ids: DataFrame, k: int | None, method: str, **more) -> DataFrame:
    fresh = build_sketches(p, k, method, centers=p.df.join(ids, "id", "left_semi"), **more)
    return sketches.join(ids, "id", "left_anti").unionByName(fresh)


def apply_insert(p: PointSpace, sketches: DataFrame, new: DataFrame, k: int | None, method: str = "greedy", mode: str = "exact", **more) -> DataFrame:
    """Sketches after the rows of `new` (id, x1..) joined p. New rows get sketches of their own."""
    points = p.points().unionByName(new.select("id", *p.dims))
    after = PointSpace(points, p.d, p.mode)
    own = build_sketches(after, k, method, centers=new, **more)
    if mode == "exact":
        ids = affected_rows(p, new).select("id").distinct().join(new.select("id"), "id", "left_anti")
        return _rebuilt(after, sketches, ids, k, method, **more).unionByName(own)
    if mode != "cheap":
        raise ValueError("mode is 'exact' or 'cheap'")
    # All changes travel as one array, in the order of their ids; each sketch takes them one after the other.
    change = new.agg(F.array_sort(F.collect_list(F.struct("id", F.array(*p.dims).alias("x")))).alias("_new"))
    if not fits(new):
        raise ValueError("too many rows for the cheap upkeep: use the exact one")
    kind = "struct<sketch:array<struct<id:bigint,o:array<bigint>>>,complete:boolean>"
    start = F.struct("sketch", "complete").cast(kind)

    def take(a: Column, row: Column) -> Column:
        o = F.zip_with("center", row["x"], lambda c, x: F.abs(c - x))
        blocked = F.exists(a["sketch"], lambda s: arr_dominates(s["o"], o))
        beats = F.exists(a["sketch"], lambda s: arr_dominates(o, s["o"]))
        edited = F.array_append(F.filter(a["sketch"], lambda s: ~arr_dominates(o, s["o"])), F.struct(row["id"].cast("long").alias("id"), o.alias("o")))
        # In neither zone the row may be a member that the sample does not hold, so the sketch is not complete any more.
        return F.struct(F.when(beats, edited if k is None else F.slice(edited, 1, max(k, 1))).otherwise(a["sketch"]).alias("sketch"), (a["complete"] & blocked).alias("complete")).cast(kind)

    out = sketches.crossJoin(F.broadcast(change)).withColumn("_a", F.aggregate("_new", start, take))
    out = out.select("id", "center", "m", F.col("_a.complete").alias("complete"), F.col("_a.sketch").alias("sketch"))
    return out.unionByName(own)


def apply_delete(p: PointSpace, sketches: DataFrame, gone: DataFrame, k: int | None, method: str = "greedy", mode: str = "exact", **more) -> DataFrame:
    """Sketches after the rows of `gone` (id, x1..) left p."""
    ids = gone.select("id")
    after = PointSpace(p.points().join(ids, "id", "left_anti"), p.d, p.mode)
    rest = sketches.join(ids, "id", "left_anti")
    if mode == "exact":
        return _rebuilt(after, rest, affected_rows(after, gone).select("id").distinct(), k, method, **more)
    if mode != "cheap":
        raise ValueError("mode is 'exact' or 'cheap'")
    # A member that went is one row of a join, however many rows went.
    held = sketches.select("id", F.explode("sketch").alias("s")).join(small(ids.select(F.col("id").alias("gone"))), F.col("s.id") == F.col("gone"))
    held = held.groupBy("id").agg(F.collect_set("gone").alias("_gone"))
    both = rest.join(held, "id", "left")
    kept = F.filter("sketch", lambda s: ~F.array_contains(F.col("_gone"), s["id"]))
    return both.select("id", "center", "m", (F.col("complete") & F.col("_gone").isNull()).alias("complete"), F.when(F.col("_gone").isNull(), F.col("sketch")).otherwise(kept).alias("sketch"))
