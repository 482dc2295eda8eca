"""op9: quality classifier on every document."""

from pyspark.sql import DataFrame, SparkSession

from skyreach.llm.common import table
from skyreach.llm.weak import classify


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels")).drop("row_key")
