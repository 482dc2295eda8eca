"""Point sets, query points, generators and readers.

A point set is a DataFrame id, x1 .. xd of whole numbers (or doubles), with optional payload columns. Rows with a null or
NaN dimension are not points: they are left out, and counted on demand. In `set` mode equal coordinates are one point, whose
id is a hash of them; in `bag` mode every row is a point of its own.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from skyreach.functions.geometry import cols
from skyreach.functions.scratch import written

NUMERIC = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)


def scaled(value: Column | str, factor: int = 1) -> Column:
    """value * factor as a whole number; exact for values with as many decimals as the factor has zeros."""
    c = F.col(value) if isinstance(value, str) else value
    return F.round(c * factor).cast("long") if factor != 1 else c.cast("long")


def ordinal(value: Column | str, mapping: dict[str, int]) -> Column:
    """Number of a text attribute; a text not in the mapping gives null, so its row is not a point."""
    pairs = [F.lit(x) for kv in mapping.items() for x in kv]
    return F.create_map(*pairs)[F.col(value) if isinstance(value, str) else value].cast("long")


def days_since(value: Column | str, start: str = "1995-01-01") -> Column:
    return F.datediff(value, F.lit(start).cast("date")).cast("long")


@dataclass(frozen=True)
class PointSpace:
    df: DataFrame
    d: int
    mode: str = "bag"
    payload: tuple[str, ...] = field(default=())

    @property
    def dims(self) -> list[str]:
        return [f"x{i}" for i in range(1, self.d + 1)]

    @property
    def x(self) -> list[Column]:
        return cols("x", self.d)

    @classmethod
    def build(cls, df: DataFrame, dims: Sequence[Column | str], id: Column | str | None = None, mode: str = "bag", where: Column | str | None = None, payload: Sequence[str] = ()) -> PointSpace:
        """`where` restricts the set itself, so it changes who blocks whom; use `keep` of the searches to restrict answers."""
        if not dims:
            raise ValueError("a point needs at least one dimension")
        if mode not in ("bag", "set"):
            raise ValueError("mode is 'bag' or 'set'")
        if mode == "bag" and id is None:
            raise ValueError("bag mode needs an id")
        if where is not None:
            df = df.where(where)
        xs = [(F.col(c) if isinstance(c, str) else c).alias(f"x{i}") for i, c in enumerate(dims, 1)]
        out = df.select(*([] if id is None else [(F.col(id) if isinstance(id, str) else id).alias("id")]), *xs, *payload)
        for f in out.schema.fields:
            if f.name.startswith("x") and f.name[1:].isdigit() and not isinstance(f.dataType, NUMERIC):
                raise TypeError(f"dimension {f.name} is {f.dataType.simpleString()}, not a number")
        names = [f"x{i}" for i in range(1, len(xs) + 1)]
        ok = [F.col(n).isNotNull() & (~F.isnan(n) if isinstance(out.schema[n].dataType, (T.FloatType, T.DoubleType)) else F.lit(True)) for n in names]
        for c in ok:
            out = out.where(c)
        if mode == "set":
            out = out.select(*names).distinct().select(F.xxhash64(*names).alias("id"), *names)
            payload = ()
        return cls(out, len(xs), mode, tuple(payload))

    @classmethod
    def from_parquet(cls, spark: SparkSession, path: str, dims: Sequence[Column | str], **more) -> PointSpace:
        return cls.build(spark.read.parquet(path), dims, **more)

    @classmethod
    def from_csv(cls, spark: SparkSession, path: str, schema: str, dims: Sequence[Column | str], header: bool = True, **more) -> PointSpace:
        """Explicit schema; fields that do not parse become null, and so not points."""
        return cls.build(spark.read.schema(schema).csv(path, header=header, mode="PERMISSIVE"), dims, **more)

    @classmethod
    def from_json(cls, spark: SparkSession, path: str, schema: str, dims: Sequence[Column | str], **more) -> PointSpace:
        return cls.build(spark.read.schema(schema).json(path, mode="PERMISSIVE"), dims, **more)

    def points(self) -> DataFrame:
        return self.df.select("id", *self.dims)

    def settled(self) -> PointSpace:
        """The set written once, spread over all cores, for methods that read it several times."""
        n = self.df.sparkSession.sparkContext.defaultParallelism * 2
        return PointSpace(written(self.df.repartition(n, "id")), self.d, self.mode, self.payload)


def queries_from(spark: SparkSession, rows: Sequence[Sequence[int]], exclude: Sequence[int | None] | None = None) -> DataFrame:
    """qid, q1 .. qd (and exclude_id) of literal query points."""
    d = len(rows[0])
    data = [(i, *map(int, r), (exclude[i] if exclude else None)) for i, r in enumerate(rows)]
    return spark.createDataFrame(data, ", ".join(["qid long", *[f"q{k} long" for k in range(1, d + 1)], "exclude_id long"]))


def sample_queries(p: PointSpace, n: int, seed: int = 1, jitter: int = 3) -> DataFrame:
    """n queries distributed like the data: rows of smallest hash, each dimension moved by a small hashed amount."""
    key = F.xxhash64("id", F.lit(seed))
    picked = p.points().orderBy(key, "id").limit(n)
    moved = [(F.col(x) + F.pmod(F.xxhash64("id", F.lit(seed), F.lit(x)), F.lit(2 * jitter + 1)) - jitter).cast("long").alias(f"q{i}") for i, x in enumerate(p.dims, 1)]
    return picked.select(F.col("id").alias("qid"), *moved, F.lit(None).cast("long").alias("exclude_id"))


def _uniform(seed: int, dim: int) -> Column:
    return (F.pmod(F.xxhash64("id", F.lit(seed), F.lit(dim)), F.lit(1 << 52)) + 0.5) / float(1 << 52)


def uniform_points(spark: SparkSession, n: int, d: int, seed: int = 1, top: int = 10_000) -> PointSpace:
    """Independent uniform dimensions in 0 .. top; values depend on row number and seed only."""
    return PointSpace.build(spark.range(n), [F.round(_uniform(seed, i) * top).cast("long") for i in range(d)], id="id")


def clustered_points(spark: SparkSession, n: int, d: int, seed: int = 1, centres: int = 10, variance: float = 0.05, top: int = 10_000) -> PointSpace:
    """Equal Gaussian clusters in the unit cube, clipped, scaled to 0 .. top."""
    own = F.pmod(F.col("id"), F.lit(centres))
    dims = []
    for i in range(d):
        middle = (F.pmod(F.xxhash64(own, F.lit(seed), F.lit(100 + i)), F.lit(1 << 52)) + 0.5) / float(1 << 52)
        normal = F.sqrt(-2 * F.log(_uniform(seed, 200 + i))) * F.cos(2 * F.pi() * _uniform(seed, 300 + i))
        dims.append(F.round(F.least(F.greatest(middle + normal * variance**0.5, F.lit(0.0)), F.lit(1.0)) * top).cast("long"))
    return PointSpace.build(spark.range(n), dims, id="id")
