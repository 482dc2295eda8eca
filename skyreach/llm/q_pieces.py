"""op10: sampled segmentations of every document, decoded again."""

from pyspark.sql import DataFrame, SparkSession

from skyreach.llm.common import table
from skyreach.llm.pieces import encode_sampled, load_vocabulary

MODEL = "/opt/tokenizers/piece_bpe_32k.model"


def op10_sentencepiece(spark: SparkSession, sf_dir: str, model: str = MODEL) -> DataFrame:
    return encode_sampled(table(spark, sf_dir, "documents").select("doc_id", "text"), load_vocabulary(model))
