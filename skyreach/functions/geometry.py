"""Dominance, offsets, sides, windows and zones as Column expressions (code-generated, no Python)."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

Cols = Sequence[Column]


def cols(prefix: str, d: int) -> list[Column]:
    """Columns prefix1 .. prefixd."""
    return [F.col(f"{prefix}{i}") for i in range(1, d + 1)]


def every(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts)


def some(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a | b, parts)


def same(a: Cols, b: Cols) -> Column:
    return every([x == y for x, y in zip(a, b)])


def dominates(a: Cols, b: Cols) -> Column:
    """a is nowhere larger than b and somewhere smaller."""
    return every([x <= y for x, y in zip(a, b)]) & some([x < y for x, y in zip(a, b)])


class Offset:
    """Distance of a point about a centre, by dimension; each side of the centre may weigh differently (weights > 0)."""

    def __init__(self, left: Sequence[int] | None = None, right: Sequence[int] | None = None) -> None:
        if any(w <= 0 for w in [*(left or []), *(right or [])]):
            raise ValueError("weights must be positive")
        self.left, self.right = left, right

    def weights(self, i: int) -> tuple[int, int]:
        return (self.left[i] if self.left else 1), (self.right[i] if self.right else 1)

    def __call__(self, p: Cols, c: Cols) -> list[Column]:
        if not self.left and not self.right:
            return [F.abs(x - y) for x, y in zip(p, c)]
        out = []
        for i, (x, y) in enumerate(zip(p, c)):
            lw, rw = self.weights(i)
            out.append(F.when(x < y, lw * (y - x)).otherwise(rw * (x - y)))
        return out


PLAIN = Offset()


def transform(p: Cols, maps: Sequence[Callable[[Cols], Column]]) -> list[Column]:
    """The general mapping: one function of the whole point for each new dimension."""
    return [f(p) for f in maps]


def dyn_dominates(a: Cols, b: Cols, c: Cols, offset: Offset = PLAIN) -> Column:
    """a is preferred to b as seen from c."""
    return dominates(offset(a, c), offset(b, c))


def side(p: Cols, q: Cols) -> Column:
    """Code of the orthant about q; a point level with q in a dimension has a code of its own there."""
    return reduce(lambda a, b: a + b, [((F.signum((x - y).cast("double")) + 1) * 3**i).cast("long") for i, (x, y) in enumerate(zip(p, q))])


def globally_dominates(a: Cols, b: Cols, q: Cols, offset: Offset = PLAIN) -> Column:
    """Strictly on the same side of q in every dimension, and preferred as seen from q."""
    return every([(x - z) * (y - z) > 0 for x, y, z in zip(a, b, q)]) & dyn_dominates(a, b, q, offset)


def closed_dominates(a: Cols, b: Cols, q: Cols) -> Column:
    """a lies in the closed box between q and b, and is neither q nor, for use between distinct rows, b."""
    inside = every([x.between(F.least(y, z), F.greatest(y, z)) for x, y, z in zip(a, b, q)])
    return inside & ~same(a, q) & ~same(a, b)


def window(s: Cols, q: Cols, offset: Offset = PLAIN) -> tuple[list[Column], list[Column]]:
    """Closed box of what is as near to s as q is: q on one end, its mirror image on the other, rescaled by weights and
    then rounded outwards, so with weights the box is a first test only."""
    lo, hi = [], []
    for i, (x, y) in enumerate(zip(s, q)):
        lw, rw = offset.weights(i)
        reach = offset([y], [x])[0] if lw == rw == 1 else F.when(y < x, lw * (x - y)).otherwise(rw * (y - x))
        lo.append(x - (reach if lw == 1 else F.ceil(reach / lw)))
        hi.append(x + (reach if rw == 1 else F.ceil(reach / rw)))
    return lo, hi


def in_window(p: Cols, s: Cols, q: Cols, offset: Offset = PLAIN) -> Column:
    """p keeps q out of the dynamic skyline of s. Rows are assumed to differ from s itself."""
    return dyn_dominates(p, q, s, offset)


def mindist(lo: Cols, hi: Cols, q: Cols) -> Column:
    """L1 distance of q and a box; 0 inside."""
    return reduce(lambda a, b: a + b, [F.greatest(a - z, z - b, F.lit(0)) for a, b, z in zip(lo, hi, q)])


# Vectors as arrays: any number of dimensions, interpreted by element.


def arr_dominates(a: Column, b: Column) -> Column:
    le = F.forall(F.zip_with(a, b, lambda x, y: x <= y), lambda t: t)
    return le & F.exists(F.zip_with(a, b, lambda x, y: x < y), lambda t: t)


def arr_le(a: Column, b: Column) -> Column:
    return F.forall(F.zip_with(a, b, lambda x, y: x <= y), lambda t: t)


def in_dominated(sketch: Column, qo: Column) -> Column:
    """Some sampled member is preferred to q."""
    return F.exists(sketch, lambda s: arr_dominates(s["o"], qo))


def in_empty(sketch: Column, qo: Column) -> Column:
    """q is preferred to some sampled member, so nothing can be preferred to q."""
    return F.exists(sketch, lambda s: arr_dominates(qo, s["o"]))


def in_residual(sketch: Column, o: Column) -> Column:
    """An offset that no sampled member rules out: nothing lies below a member."""
    return ~F.exists(sketch, lambda s: arr_le(o, s["o"]) & (o != s["o"]))


def residual_low(sketch: Column, qo: Column, d: int) -> list[Column]:
    """Lower ends, in offsets, of the bounding box of what the sketch leaves of [0, qo].

    A member that reaches q in all dimensions but i empties the part below it in dimension i.
    """
    return [F.aggregate(F.filter(sketch, _reaches(i, d, qo)), F.lit(0).cast("long"), _highest(i)) for i in range(d)]


def _reaches(i: int, d: int, qo: Column) -> Callable[[Column], Column]:
    others = [j for j in range(d) if j != i]
    return lambda s: every([F.get(s["o"], F.lit(j)) >= F.get(qo, F.lit(j)) for j in others]) if others else F.lit(True)


def _highest(i: int) -> Callable[[Column, Column], Column]:
    return lambda a, s: F.greatest(a, F.get(s["o"], F.lit(i)))


def mirrors(lo: Cols, hi: Cols, s: Cols) -> Column:
    """The 2^d images of an offset box about s, as an array of (lo, hi) arrays, for explode()."""
    out: list[tuple[list[Column], list[Column]]] = [([], [])]
    for a, b, c in zip(lo, hi, s):
        out = [(x + [c + a], y + [c + b]) for x, y in out] + [(x + [c - b], y + [c - a]) for x, y in out]
    return F.array(*[F.struct(F.array(*x).alias("lo"), F.array(*y).alias("hi")) for x, y in out])
