"""Choice of a search by what is at hand: few points, cells, sketches, or none of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.operators.reverse import reverse_skyline_exact, reverse_skyline_two_phase
from skyreach.operators.sketch import sketched_reverse_skyline
from skyreach.plans import layout
from skyreach.plans.layout import CellIndex, pruned_reverse_skyline
from skyreach.sources.space import PointSpace

#: Up to so many points the definition itself is the fastest plan.
FEW = 2_000


def choose(p: PointSpace, index: CellIndex | None = None, sketches: DataFrame | None = None, n_queries: int = 1) -> str:
    """'exact', 'sketched', 'pruned' (one query over cells) or 'two_phase'."""
    if p.points().limit(FEW + 1).count() <= FEW:
        return "exact"
    if sketches is not None:
        return "sketched"
    return "pruned" if index is not None and n_queries == 1 else "two_phase"


def reverse_skyline(p: PointSpace, q: DataFrame, index: CellIndex | None = None, sketches: DataFrame | None = None) -> DataFrame:
    """(qid, point columns) by the chosen search; all of them give the same rows."""
    rows = q.limit(2).collect()
    how = choose(p, index, sketches, len(rows))
    if how == "exact":
        return reverse_skyline_exact(p, q)
    if index is not None and len(rows) == 1 and how in ("sketched", "pruned"):
        r = rows[0].asDict()
        at, left_out = [r[f"q{i}"] for i in range(1, p.d + 1)], r.get("exclude_id")
        found = pruned_reverse_skyline(index, at, exclude=left_out) if how == "pruned" else layout.sketched_reverse_skyline(index, sketches, at, exclude=left_out)
        return found.withColumn("qid", F.lit(r["qid"]).cast("long"))
    if how == "sketched":
        return sketched_reverse_skyline(p, sketches, q)
    return reverse_skyline_two_phase(p, q)
