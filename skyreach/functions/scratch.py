"""Written intermediate tables in the shared folder of the cluster."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only if its counted rows stay within this bound.
BROADCAST_ROWS = 200_000

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_made: dict[str, SparkSession] = {}


def root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a private folder only in local mode, where one machine is all there is."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("skyreach.work.dir", None)
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="skyreach-work-")
        spark.conf.set("skyreach.work.dir", found)
    return found.rstrip("/")


def _clean() -> None:
    for path, spark in _made.items():
        try:
            p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # noqa: BLE001  the session may be gone
            pass


atexit.register(_clean)


def new_path(spark: SparkSession) -> str:
    top = f"{root(spark)}/skyreach-work-{spark.sparkContext.applicationId}"
    _made.setdefault(top, spark)
    return f"{top}/{uuid.uuid4().hex}"


def written(df: DataFrame) -> DataFrame:
    """df written once and read back: lineage ends here, and lost executors take nothing with them.

    The write's shuffle files go as soon as it has ended.
    """
    spark = df.sparkSession
    path = new_path(spark)
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete written tables that nothing reads any more."""
    for df in tables:
        p = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(df._scratch_path)
        p.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def fits(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether the rows, of a few numbers each, are within the bound of a broadcast."""
    return df.limit(rows + 1).count() <= rows


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast hint behind a count of narrow rows; beyond the bound the join is left to Spark."""
    return F.broadcast(df) if fits(df, rows) else df
