"""Skylines from SQL: predicates as SQL functions, a table function for mirrored boxes, statements over registered sets."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from skyreach.functions.arrays import dominated_volume
from skyreach.plans.planner import reverse_skyline
from skyreach.sources.space import PointSpace, queries_from

SQL_FUNCTIONS = """
CREATE OR REPLACE TEMPORARY FUNCTION dominates(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN
  RETURN forall(zip_with(a, b, (x, y) -> x <= y), t -> t) AND exists(zip_with(a, b, (x, y) -> x < y), t -> t);
CREATE OR REPLACE TEMPORARY FUNCTION offset_of(p ARRAY<BIGINT>, c ARRAY<BIGINT>) RETURNS ARRAY<BIGINT>
  RETURN zip_with(p, c, (x, y) -> abs(x - y));
"""


@F.pandas_udf(LongType())
def skyline_size(points: pd.Series) -> int:
    """How many of a group's points (arrays) no other one dominates. A group meets one task whole: for small groups only."""
    import numpy as np

    from skyreach.functions.arrays import skyline_mask

    return int(skyline_mask(np.array([list(p) for p in points])).sum()) if len(points) else 0


def register(spark: SparkSession) -> None:
    """For spark.sql: dominates(a, b), offset_of(p, c), zone_volume(points, bound), the aggregate skyline_size(points), and
    the table functions mirrors(center, lo, hi) and side_cells(q)."""
    for statement in SQL_FUNCTIONS.split(";"):
        if statement.strip():
            spark.sql(statement)

    @F.udtf(returnType="lo array<bigint>, hi array<bigint>")
    class Mirrors:
        """The 2^d images of an offset box about a center."""

        def eval(self, center: list, lo: list, hi: list):
            boxes = [([], [])]
            for c, a, b in zip(center, lo, hi):
                boxes = [(x + [c + a], y + [c + b]) for x, y in boxes] + [(x + [c - b], y + [c - a]) for x, y in boxes]
            yield from boxes

    spark.udtf.register("mirrors", Mirrors)

    @F.udtf(returnType="side bigint, signs array<int>, center array<bigint>")
    class SideCells:
        """The 2^d sides of a query point: number, and in each dimension 1 at or above the point, -1 at or below it."""

        def eval(self, q: list):
            for s in range(2 ** len(q)):
                yield s, [1 if (s >> i) & 1 else -1 for i in range(len(q))], q

    spark.udtf.register("side_cells", SideCells)
    spark.udf.register("skyline_size", skyline_size)

    @F.pandas_udf("double")
    def zone_volume(points: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        import numpy as np

        for p, bound in points:
            yield pd.Series([dominated_volume(np.array([list(x) for x in a]).reshape(-1, len(b)), np.array(b)) for a, b in zip(p, bound)])

    spark.udf.register("zone_volume", zone_volume)


def sql(spark: SparkSession, statement: str, sets: dict[str, PointSpace], query: list[int], **args) -> DataFrame:
    """Run a statement in which {reverse_<set>} stands for the reverse skyline of `query` in that set.

    Other values are bound as named parameters, never pasted in.
    """
    views = {}
    for name, p in sets.items():
        if f"{{reverse_{name}}}" in statement:
            views[f"reverse_{name}"] = reverse_skyline(p, queries_from(spark, [query]))
    return spark.sql(statement, args=args, **views) if args else spark.sql(statement, **views)
