"""Operators around the skyline methods: as-of and box joins, staircases, nearest candidates, tie ratios."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skyreach.functions.geometry import every
from skyreach.functions.scratch import small


def asof_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, values: Sequence[str], tie: str) -> DataFrame:
    """left with the latest right row of its key at or before its time (null values if there is none).

    One shuffle by key: both sides are one stream of rows, and the last value is carried forward. `tie` orders right rows
    of equal time; the greatest one counts.
    """
    names = left.columns
    l_side = left.select(F.col(key).alias("_k"), F.col(left_ts).alias("_t"), F.lit(1).alias("_is"), F.struct(*names).alias("_row"))
    packed = F.struct(*[F.col(v) for v in values])
    r_side = right.select(F.col(key).alias("_k"), F.col(right_ts).alias("_t"), F.lit(0).alias("_is"), F.col(tie).alias("_tie"), packed.alias("_v"))
    both = l_side.unionByName(r_side, allowMissingColumns=True)
    before = W.partitionBy("_k").orderBy("_t", "_is", "_tie").rowsBetween(W.unboundedPreceding, W.currentRow)
    out = both.withColumn("_last", F.last("_v", ignorenulls=True).over(before)).where("_is = 1")
    return out.select("_row.*", *[F.col(f"_last.{v}").alias(v) for v in values])


def box_join(boxes: DataFrame, points: DataFrame, dims: Sequence[str], widths: Sequence[int], lo: Sequence[str], hi: Sequence[str], most_cells: int = 64) -> DataFrame:
    """Pairs of a box (columns lo, hi, closed) and a point inside it.

    Points lie in a grid; a box is expanded to the cells it meets, joined on the cell and tested exactly. A box that meets
    more than most_cells cells is tested against all points instead, so nothing is lost.
    """
    first = [F.floor(F.col(a) / w).cast("long") for a, w in zip(lo, widths)]
    last = [F.floor(F.col(b) / w).cast("long") for b, w in zip(hi, widths)]
    n = F.lit(1).cast("double")
    for a, b in zip(first, last):
        n = n * (b - a + 1)
    inside = every([F.col(d).between(F.col(a), F.col(b)) for d, a, b in zip(dims, lo, hi)])
    spread = boxes.where(n <= most_cells)
    for i, (a, b) in enumerate(zip(first, last)):
        spread = spread.withColumn(f"_g{i}", F.explode(F.sequence(a, b)))
    placed = points.withColumns({f"_g{i}": F.floor(F.col(d) / w).cast("long") for i, (d, w) in enumerate(zip(dims, widths))})
    keys = [f"_g{i}" for i in range(len(dims))]
    near = spread.join(placed, keys).where(inside).drop(*keys)
    wide = points.join(small(boxes.where(~(n <= most_cells))), inside)
    return near.unionByName(wide.select(*near.columns))


def window_join(points: DataFrame, boxes: DataFrame, dims: Sequence[str], lo: Sequence[str], hi: Sequence[str], hit: Column, most_pairs: int = 150_000) -> DataFrame:
    """Rows of points beside the rows of boxes (settled, few beside the points) whose closed box holds them and that meet `hit`.

    A grid over the boxes' own extent parts the first two dimensions as finely as keeps the cells of all boxes together
    within most_pairs; cells are then broadcast and every point probes one of them. With more boxes than that the join is
    shuffled on the cells of a fine grid. Points beyond the extent are dropped by plain ranges, which reach the scan.
    """
    m = min(2, len(dims))
    ends = boxes.agg(*[F.min(a).alias(f"lo{i}") for i, a in enumerate(lo)], *[F.max(b).alias(f"hi{i}") for i, b in enumerate(hi)]).first()
    if ends["lo0"] is None:
        return points.limit(0).join(boxes.limit(0), F.lit(True))
    inside = points
    for i, d in enumerate(dims):
        inside = inside.where(F.col(d).between(F.lit(ends[f"lo{i}"]), F.lit(ends[f"hi{i}"])))
    width = lambda i, g: max(1, -(-int(ends[f"hi{i}"] - ends[f"lo{i}"] + 1) // g))
    place = lambda c, i, g: F.floor((F.col(c) - F.lit(ends[f"lo{i}"])) / width(i, g)).cast("int")

    def cells(g: int) -> Column:
        n = F.lit(1).cast("long")
        for i in range(m):
            n = n * (place(hi[i], i, g) - place(lo[i], i, g) + 1)
        return n

    grids = (64, 32, 16, 8, 4, 2, 1)
    sizes = boxes.agg(*[F.sum(cells(g)).alias(f"n{g}") for g in grids]).first()
    g = next((g for g in grids if sizes[f"n{g}"] <= most_pairs), None)
    shared, g = g is None, g or 64
    spread, at = boxes, inside
    for i in range(m):
        spread = spread.withColumn(f"_g{i}", F.explode(F.sequence(place(lo[i], i, g), place(hi[i], i, g))))
        at = at.withColumn(f"_g{i}", place(dims[i], i, g))
    keys = [f"_g{i}" for i in range(m)]
    near = at.join(spread if shared else F.broadcast(spread), keys).drop(*keys)
    return near.where(every([F.col(d).between(F.col(a), F.col(b)) for d, a, b in zip(dims, lo, hi)]) & hit)


def staircase(df: DataFrame, keys: Sequence[str], a: str, b: str) -> DataFrame:
    """Steps of two-dimensional members in order: previous height and the area lost when a step is left out."""
    w = W.partitionBy(*keys).orderBy(a)
    out = df.withColumns({"prev_b": F.lag(b).over(w), "next_a": F.lead(a).over(w)})
    return out.withColumn("step_loss", (F.col("next_a") - F.col(a)) * (F.col("prev_b") - F.col(b)))


def nearest_by_side(df: DataFrame, side: Column, distance: Column, id: str = "id") -> DataFrame:
    """The nearest row of each (qid, side); ties by id."""
    return df.withColumns({"side": side, "distance": distance}).groupBy("qid", "side").agg(F.min_by(F.struct("distance", id), F.struct("distance", id)).alias("m")).select("qid", "side", "m.*")


def tie_ratio(df: DataFrame, dims: Sequence[str], rsd: float = 0.02) -> DataFrame:
    """Per dimension: share of rows beyond the distinct values, approximately; many ties call for closed sides."""
    r = df.agg(F.count("*").alias("n"), *[F.approx_count_distinct(d, rsd).alias(d) for d in dims])
    return r.select(F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), (1 - F.col(d) / F.col("n")).alias("ties")) for d in dims])).alias("t")).select("t.*")


def hash_slice(df: DataFrame, parts: int, keep: int = 1, id: str = "id", seed: int = 1) -> DataFrame:
    """`keep` of `parts` slices of the rows, chosen by an integer mix of the id alone: the same rows on any cluster and in
    any order, unlike sample()."""
    mixed = F.pmod((F.pmod(F.col(id), F.lit(1_000_003)) + seed) * F.lit(7_919_777), F.lit(1_000_003))
    return df.where(F.pmod(mixed, F.lit(parts)) < keep)


def profile(df: DataFrame, dims: Sequence[str], id: str = "id") -> DataFrame:
    """Dimensions as rows: (id, dim, value)."""
    return df.unpivot([id], list(dims), "dim", "value")
