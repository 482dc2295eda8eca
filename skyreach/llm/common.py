"""Shared helpers of the corpus operators."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import math
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A table is broadcast only when its counted rows and bytes stay below these; else the join is shuffled.
BROADCAST_ROWS = 1_000_000
BROADCAST_BYTES = 64 << 20
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_owned: dict[str, SparkSession] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read lazily by Spark (any file system that Spark knows)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of the cluster (spark.checkpoint.dir). A private one only in local mode, where one machine is all."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("skyreach.scratch.dir", None)
    if not root:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="skyreach-")
        spark.conf.set("skyreach.scratch.dir", root)
    return root.rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _drop_scratch() -> None:
    for path, spark in _owned.items():
        with contextlib.suppress(Exception):  # the session may be gone already
            _delete(spark, path)


atexit.register(_drop_scratch)


def settle(df: DataFrame, **options: str) -> DataFrame:
    """Write df once to the shared scratch folder, with Parquet options if any, and read it back.

    This cuts the lineage and survives the loss of executors, since the files are not on them. The shuffle files of the
    write go as soon as it has ended, since nothing reads them again.
    """
    spark = df.sparkSession
    top = f"{scratch_root(spark)}/skyreach-{spark.sparkContext.applicationId}"
    _owned.setdefault(top, spark)
    path = f"{top}/{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.options(**options).parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(*settled: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more: whatever was derived from them must be settled itself."""
    for df in settled:
        _delete(df.sparkSession, df._scratch_path)


def _width(value: Column, kind: T.DataType) -> Column:
    """Bytes of a value, about."""
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.octet_length(value) + 8
    if isinstance(kind, T.ArrayType):
        if isinstance(kind.elementType, T.StringType):
            return F.octet_length(F.array_join(value, "")) + 16 * F.size(value)
        return 16 * F.size(value) if not isinstance(kind.elementType, (T.ArrayType, T.MapType, T.StructType)) else F.octet_length(F.to_json(value))
    if isinstance(kind, (T.MapType, T.StructType)):
        return F.octet_length(F.to_json(value))
    return F.lit(8)


def bounded(df: DataFrame, rows: int = BROADCAST_ROWS, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """df with a broadcast hint if its counted rows and bytes are within the bounds. Pass settled frames: it runs a count."""
    wide = sum((F.coalesce(_width(F.col(f"`{f.name}`"), f.dataType), F.lit(8)).cast("long") for f in df.schema.fields), F.lit(8).cast("long"))
    seen = df.limit(rows + 1).agg(F.count("*").alias("n"), F.coalesce(F.sum(wide), F.lit(0)).alias("size")).first()
    return F.broadcast(df) if seen.n <= rows and seen["size"] <= most_bytes else df


def at_most(df: DataFrame, rows: int) -> DataFrame:
    """df settled; of more rows than the bound those of the smallest row hash stay, whatever the partitions are."""
    whole = settle(df)
    return settle(whole.orderBy(F.xxhash64(*whole.columns)).limit(rows)) if whole.limit(rows + 1).count() > rows else whole


def quantile_higher(df: DataFrame, column: str, share: float, most: int = 10_000, bins: int = 4096) -> float | None:
    """The value at a share of all rows' values, by rank, the higher one between two ranks; exact. Pass settled frames: the
    range that holds the rank is counted in bins until few distinct values are left in it. None without rows."""
    x = F.col(column)
    ends = df.agg(F.count(x).alias("n"), F.min(x).alias("low"), F.max(x).alias("high")).first()
    if not ends.n:
        return None
    rank, low, high = math.ceil(round((ends.n - 1) * share, 9)), ends.low, ends.high
    while True:
        inside = df.where(x.between(low, high))
        few = sorted(inside.groupBy(x.alias("v")).agg(F.count("*").alias("n")).limit(most + 1).collect(), key=lambda r: r.v)
        step = (high - low) / bins
        if len(few) <= most or low + step <= low:
            if len(few) > most:
                few = inside.groupBy(x.alias("v")).agg(F.count("*").alias("n")).orderBy("v").collect()
            for r in few:
                if rank < r.n:
                    return r.v
                rank -= r.n
        place = F.least(F.floor((x - F.lit(low)) / F.lit(step)).cast("long"), F.lit(bins - 1))
        for r in inside.groupBy(place.alias("b")).agg(F.count("*").alias("n"), F.min(x).alias("low"), F.max(x).alias("high")).orderBy("b").collect():
            if rank < r.n:
                low, high = r.low, r.high
                break
            rank -= r.n


def row_key(*cols: Column | str) -> Column:
    """64-bit key of a row's id and text: repeated rows share it, other rows practically never."""
    return F.xxhash64(*cols)


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only; other letters keep their case."""
    up = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    plain = F.octet_length(text) == F.char_length(text)
    return F.when(plain, F.lower(text)).otherwise(F.translate(text, up, up.lower()))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is evaluated once, however often body uses it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running(values: Column, op: Callable[[Column, Column], Column], block: int = 64) -> Column:
    """op (associative, 0 its neutral element) over all values up to and with each one, for an array of longs.

    Values are put together by blocks, then the blocks' ends, so that long arrays take little more than linear time.
    """
    none, zero = F.array().cast("array<bigint>"), F.lit(0).cast("long")
    last = lambda a: F.coalesce(F.get(a, F.size(a) - 1), zero)

    def whole(v: Column) -> Column:
        parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / block).cast("int")), lambda k: F.slice(v, k * block + 1, F.lit(block)))
        inner = F.transform(parts, lambda b: F.aggregate(b, none, lambda a, x: F.concat(a, F.array(op(last(a), x).cast("long")))))
        return let(inner, lambda bs: F.flatten(F.zip_with(bs, before(bs), lambda b, t: F.transform(b, lambda x: op(t, x).cast("long")))))

    def before(bs: Column) -> Column:
        step = lambda a, b: F.struct(op(a["at"], last(b)).cast("long").alias("at"), F.concat(a["out"], F.array(a["at"])).alias("out"))
        return F.aggregate(bs, F.struct(zero.alias("at"), none.alias("out")), step, lambda a: a["out"])

    return let(values, lambda v: F.when(F.size(v) > 0, whole(v)).otherwise(none))


def spans_of(text: Column, pattern: str) -> Column:
    """array<struct<start,stop,value>> of the leftmost matches of a pattern, code points, stop exclusive."""

    def placed(v: Column, g: Column) -> Column:
        ends = running(F.zip_with(v, F.slice(g, F.lit(1), F.size(v)), lambda a, b: (F.length(a) + F.length(b)).cast("long")), lambda a, b: a + b)
        return F.zip_with(v, ends, lambda a, e: F.struct((e - F.length(a)).alias("start"), e.alias("stop"), a.alias("value")))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda v: let(F.split(text, pattern, -1), lambda g: placed(v, g)))


def cut(text: Column, ranges: Column, block: int = 1024) -> Column:
    """Substrings of a text at ranges array<struct<start,stop>>; the text is walked through once, not once for each range."""

    def one(c: Column, r: Column) -> Column:
        first, last = F.floor(r["start"] / block).cast("int"), F.floor((r["stop"] - 1) / block).cast("int")
        own = F.array_join(F.slice(c, first + 1, last - first + 1), "")
        return F.when(r["stop"] > r["start"], own.substr((r["start"] % block + 1).cast("int"), (r["stop"] - r["start"]).cast("int"))).otherwise("")

    return let(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{block}}}"), F.lit(0)), lambda c: F.transform(ranges, lambda r: one(c, r)))


def replaced(text: Column, spans: Column, label: Callable[[Column, Column], Column]) -> Column:
    """The text with label(span, stop of the spans before) for each of its spans, which may overlap; what spans cover goes."""
    at = lambda m, i: F.coalesce(F.get(m, i - 1), F.lit(0).cast("long"))

    def whole(s: Column, m: Column) -> Column:
        gaps = F.transform(s, lambda x, i: F.struct(at(m, i).alias("start"), F.greatest(at(m, i), x["start"]).alias("stop")))
        ranges = F.concat(gaps, F.array(F.struct(at(m, F.size(m)).alias("start"), F.length(text).cast("long").alias("stop"))))
        return let(cut(text, ranges), lambda t: F.concat(F.array_join(F.transform(s, lambda x, i: F.concat(F.get(t, i), label(x, at(m, i)))), ""), F.get(t, F.size(s))))

    done = let(F.array_sort(spans), lambda s: let(running(F.transform(s, lambda x: x["stop"]), lambda a, b: F.greatest(a, b)), lambda m: whole(s, m)))
    return F.when(F.size(spans) > 0, done).otherwise(text)


def compact_batches(df: DataFrame) -> DataFrame:
    """df, with Arrow batches of fewer rows from now on in its session where the default of 10,000 holds: texts are long."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if df.sparkSession.conf.get(name) == "10000":
        df.sparkSession.conf.set(name, "2000")
    return df


def slices(batches: Iterator[pa.RecordBatch], column: int, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Parts of the batches with about `most` bytes in a text column, a row at least; memory goes back after each batch."""
    for batch in batches:
        sizes = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
        at = 0
        while at < batch.num_rows:
            base = sizes[at - 1] if at else 0
            stop = max(at + 1, int(np.searchsorted(sizes, base + most, side="right")))
            yield batch.slice(at, stop - at)
            at = stop
        del batch, sizes
        release()


def release() -> None:
    """Give freed memory back to the system, so that a reused worker stays small."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)
