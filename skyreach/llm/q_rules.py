"""op6: quality rules on every document."""

from pyspark.sql import DataFrame, SparkSession

from skyreach.llm.common import table
from skyreach.llm.rules import apply_rules


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = apply_rules(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")
