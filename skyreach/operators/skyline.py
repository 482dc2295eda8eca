"""Static, dynamic and global skylines.

The general form prunes inside every partition with a NumPy kernel that keeps its survivors from batch to batch, then merges
survivors per key in a tree whose width follows their number; where even that leaves too many for one task, blocks of them
are compared pair by pair. All of it commutes, so partitioning and retries do not matter. Two dimensions need no Python: a
running minimum does.
"""

from __future__ import annotations

import functools
import operator
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skyreach.functions.arrays import skyline_mask
from skyreach.functions.geometry import PLAIN, Offset, cols, dominates, every, side
from skyreach.functions.scratch import fits, small, written
from skyreach.sources.space import PointSpace

#: Rows of a key that one task merges; more are merged in parts first.
MERGE_ROWS = 200_000
FAN_IN = 16
SLICES = 1024


def _pruned(pdf: pd.DataFrame, keys: Sequence[str], dims: Sequence[str]) -> pd.DataFrame:
    if not len(pdf):
        return pdf
    if not keys:
        return pdf[skyline_mask(pdf[list(dims)].to_numpy())]
    kept = [at[skyline_mask(pdf[list(dims)].to_numpy()[at])] for at in pdf.groupby(list(keys), sort=False, dropna=False).indices.values()]
    return pdf.iloc[np.sort(np.concatenate(kept))]


def _survivors(keys: list[str], dims: list[str]) -> Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]]:
    """Skyline of a whole partition by key; batches wait until they are as many as the survivors, so time stays linear in them."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        waiting = kept = 0
        for pdf in batches:
            held.append(pdf)
            waiting += len(pdf)
            if waiting >= max(kept, 10_000):
                held = [_pruned(pd.concat(held, ignore_index=True), keys, dims)]
                waiting, kept = 0, len(held[0])
                if kept > MERGE_ROWS:  # too many to hold: later stages go on with them
                    yield held.pop()
                    kept = 0
        if held:
            yield _pruned(pd.concat(held, ignore_index=True), keys, dims)

    return run


def skyline_by(df: DataFrame, keys: Sequence[str], dims: Sequence[str]) -> DataFrame:
    """Rows of df that no other row of their key dominates, all columns kept (smaller is better)."""
    keys, dims = list(keys), list(dims)
    merge = lambda pdf: _pruned(pdf, [], dims)
    rows = written(df.mapInPandas(_survivors(keys, dims), df.schema))
    most = _largest(rows, keys)
    parts = -(-most // MERGE_ROWS)
    while parts > 1:
        salted = rows.withColumn("_salt", F.pmod(F.xxhash64(*dims, *keys), F.lit(parts)))
        rows = written(salted.groupBy(*keys, "_salt").applyInPandas(merge, salted.schema).drop("_salt"))
        before, most = most, _largest(rows, keys)
        if most > MERGE_ROWS and most > before // 2:  # hardly anything dominates anything: merging does not pay
            return _by_blocks(rows, keys, dims, -(-most // MERGE_ROWS))
        parts = min(parts // FAN_IN, -(-most // MERGE_ROWS))
    return rows.groupBy(*keys).applyInPandas(merge, df.schema)


def _largest(rows: DataFrame, keys: list[str]) -> int:
    return (rows.groupBy(*keys).count().agg(F.max("count")).first()[0] if keys else rows.count()) or 0


def _by_blocks(rows: DataFrame, keys: list[str], dims: list[str], blocks: int) -> DataFrame:
    """Skyline of many survivors: every block is compared with every block, each pair in a task; the dominated ones go."""
    values = rows.select(*keys, *dims).distinct()
    own = F.pmod(F.xxhash64(*dims), F.lit(blocks)).cast("int")
    every_block = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = values.withColumn("_i", own).withColumn("_j", every_block).withColumn("_left", F.lit(True))
    right = values.withColumn("_j", own).withColumn("_i", every_block).withColumn("_left", F.lit(False))

    def beaten(pdf: pd.DataFrame) -> pd.DataFrame:
        mine, others = pdf[pdf["_left"]], pdf[~pdf["_left"]]
        both = np.vstack([mine[dims].to_numpy(), others[dims].to_numpy()])
        if (pdf["_i"].iloc[0] == pdf["_j"].iloc[0]) or not len(mine):
            both = mine[dims].to_numpy()
        return mine.loc[~skyline_mask(both)[: len(mine)], [*keys, *dims]]

    gone = left.unionByName(right).groupBy(*keys, "_i", "_j").applyInPandas(beaten, values.schema).distinct()
    names = {c: f"_gone_{c}" for c in [*keys, *dims]}
    return rows.join(gone.withColumnsRenamed(names), every([F.col(c).eqNullSafe(F.col(n)) for c, n in names.items()]), "left_anti")


def _thinned(df: DataFrame, keys: list[str], a: str, b: str, slice_name: str) -> DataFrame:
    """df, with a slice number within each key's range of a, without rows that the lowest row of their own slice or of an
    earlier one beats."""
    ends = written(df.groupBy(*keys).agg(F.min(a).alias("_lo"), F.max(a).alias("_hi")))
    placed = df.join(small(ends), keys)
    width = F.greatest((F.col("_hi") - F.col("_lo")) / SLICES, F.lit(1e-9))
    placed = placed.withColumn(slice_name, F.floor((F.col(a) - F.col("_lo")) / width).cast("int")).drop("_lo", "_hi")
    least = placed.groupBy(*keys, slice_name).agg(F.min(F.struct(F.col(b).alias("b"), F.col(a).alias("a"))).alias("_low"))
    before = W.partitionBy(*keys).orderBy(slice_name).rangeBetween(W.unboundedPreceding, -1)
    least = written(least.select(*keys, slice_name, F.min("_low.b").over(before).alias("_before"), F.col("_low.a").alias("_at")))
    few = placed.join(small(least), [*keys, slice_name]).where((F.col("_before").isNull() | (F.col(b) < F.col("_before"))) & (F.col(a) <= F.col("_at")))
    return few.drop("_before", "_at")


def skyline_2d(df: DataFrame, keys: Sequence[str], a: str, b: str, thin: bool = True) -> DataFrame:
    """skyline_by for two numeric dimensions, by running minima.

    A first pass over SLICES slices of each key drops what the lowest rows of slices beat, so that few rows reach the
    exact window; where many stay, as in skewed data, the slices are sliced again. Few rows need no such pass (thin).
    """
    keys = list(keys) or ["_all"]
    few = df.withColumn("_all", F.lit(0)) if keys == ["_all"] else df
    if thin:
        few = written(_thinned(few, keys, a, b, "_slice"))
        if not fits(few, MERGE_ROWS):
            few = _thinned(few, [*keys, "_slice"], a, b, "_finer")
    smaller = W.partitionBy(*keys).orderBy(a).rangeBetween(W.unboundedPreceding, -1)
    own = W.partitionBy(*keys, a)
    out = few.withColumn("_less", F.min(b).over(smaller)).withColumn("_own", F.min(b).over(own))
    return out.where((F.col("_less").isNull() | (F.col(b) < F.col("_less"))) & (F.col(b) == F.col("_own"))).select(*df.columns)


def skyline_of(df: DataFrame, keys: Sequence[str], dims: Sequence[str], form: str = "auto") -> DataFrame:
    """form: 'window' (two dimensions), 'merge', 'auto', which chooses, or 'few', which chooses for at most about MERGE_ROWS rows."""
    whole = all(dict(df.dtypes)[c] in ("bigint", "int") for c in dims)
    if form == "window" or form in ("auto", "few") and len(dims) == 2 and whole:
        return skyline_2d(df, keys, *dims, thin=form != "few")
    return skyline_by(df, keys, dims)


def skyline(p: PointSpace, directions: Sequence[str] | None = None, form: str = "auto") -> DataFrame:
    """Static skyline; a direction 'max' turns a dimension round."""
    turn = directions or ["min"] * p.d
    df = p.df.withColumns({f"_s{i}": F.col(x) if t == "min" else -F.col(x) for i, (x, t) in enumerate(zip(p.dims, turn), 1)})
    return skyline_of(df, [], [f"_s{i}" for i in range(1, p.d + 1)], form).select(*p.df.columns)


def skyline_antijoin(p: PointSpace) -> DataFrame:
    """The definition as an anti join; quadratic, for checks."""
    b = p.points().withColumnsRenamed({c: f"b_{c}" for c in ["id", *p.dims]})
    return p.df.join(b, dominates([F.col(f"b_{x}") for x in p.dims], p.x), "left_anti")


def with_queries(p: PointSpace, q: DataFrame) -> DataFrame:
    """Every point beside every query; a query's exclude_id is not a point for it. Queries are a bounded table."""
    both = p.df.crossJoin(small(q))
    return both.where(F.col("exclude_id").isNull() | (F.col("id") != F.col("exclude_id"))).drop("exclude_id") if "exclude_id" in q.columns else both


def dynamic_skyline(p: PointSpace, q: DataFrame, offset: Offset = PLAIN, maps: Sequence[Callable[[Sequence[Column]], Column]] | None = None, form: str = "auto") -> DataFrame:
    """Dynamic skyline of each query: (qid, point columns). maps gives the general form instead of offsets."""
    rows = with_queries(p, q)
    new = [f(p.x) for f in maps] if maps else offset(p.x, cols("q", p.d))
    rows = rows.withColumns({f"_o{i}": c for i, c in enumerate(new, 1)})
    return skyline_of(rows, ["qid"], [f"_o{i}" for i in range(1, len(new) + 1)], form).select("qid", *p.df.columns)


def global_skyline(p: PointSpace, q: DataFrame, closed: bool = False, offset: Offset = PLAIN, form: str = "auto", depth: int = 1) -> DataFrame:
    """Global skyline of each query: (qid, q1.., point columns).

    Strict: only points strictly on the same side compete; points level with q in a dimension stay. Closed: a point level
    with q belongs to both sides, and sides are closed; a smaller superset of the reverse skyline where values tie.
    Points on q itself stay and remove nothing.
    """
    d, qs = p.d, cols("q", p.d)
    rows = with_queries(p, q)
    out_cols = ["qid", *[f"q{i}" for i in range(1, d + 1)], *p.df.columns]
    rows = rows.withColumns({f"_o{i}": c for i, c in enumerate(offset(p.x, qs), 1)})
    names = [f"_o{i}" for i in range(1, d + 1)]
    level = [F.col(n) == 0 for n in names]
    if not closed:
        rows = rows.withColumn("_side", side(p.x, qs))
        off = ~every([~c for c in level])
        return skyline_of(rows.where(~off), ["qid", "_side"], names, form).select(*out_cols).unionByName(rows.where(off).select(*out_cols))
    on_q = every(level)
    sides = F.array(F.lit(0).cast("long"))
    for i, (x, y) in enumerate(zip(p.x, qs)):
        own = F.when(x > y, F.array(F.lit(1))).when(x < y, F.array(F.lit(0))).otherwise(F.array(F.lit(0), F.lit(1)))
        sides = F.flatten(F.transform(sides, _both_ways(own, 2**i)))
    one = sum((F.when(x > y, 2**i).otherwise(0) for i, (x, y) in enumerate(zip(p.x, qs))), F.lit(0)).cast("long")
    sides = F.when(functools.reduce(operator.or_, level), sides).otherwise(F.array(one))  # few rows are level with q
    spread = rows.where(~on_q).withColumn("_side", F.explode(sides))
    kept = skyline_of(spread, ["qid", "_side"], names, form).select(*out_cols)
    kept = kept.dropDuplicates(["qid", "id", *p.dims])
    return kept.unionByName(rows.where(on_q).select(*out_cols))


def _both_ways(own: Column, weight: int) -> Callable[[Column], Column]:
    return lambda s: F.transform(own, lambda b: (s + b * weight).cast("long"))
