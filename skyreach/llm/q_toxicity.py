"""op8: toxicity of every document."""

from pyspark.sql import DataFrame, SparkSession

from skyreach.llm.common import table
from skyreach.llm.toxicity import score_toxicity


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels").select("doc_id", "toxic"))
