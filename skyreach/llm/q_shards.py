"""op5: all documents in shards 0 to 23 of nearly equal size."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.llm.common import table
from skyreach.llm.shards import shard


def op5_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shard(table(spark, sf_dir, "documents").select("doc_id", "text"), n_shards=24)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
