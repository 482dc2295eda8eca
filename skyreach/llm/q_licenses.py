"""op2: license notices in every document."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.llm.common import table
from skyreach.llm.licenses import scan_licenses


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scan_licenses(table(spark, sf_dir, "documents").select("doc_id", "text"))
    shown = F.transform("spans", lambda s: F.concat_ws(":", s["license"], s["start"].cast("string"), s["stop"].cast("string"), s["missing"].cast("string"), s["extra"].cast("string")))
    return out.select("doc_id", F.size("spans").cast("long").alias("n_notices"), F.array_join("licenses", ",").alias("licenses"), F.array_join(shown, ",").alias("spans"))
