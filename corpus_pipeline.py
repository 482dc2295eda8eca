"""A corpus pipeline: each stage works on all that its predecessor kept, written as Parquet and read again.

STAGES lists (name, function); a function takes (spark, docs, sf_dir) and returns the next documents. Rows are told apart
by a hash of id and text, so repeated ids with different texts get decisions of their own. Columns of documents, and any
others, pass through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.llm.common import bounded, row_key, settle, table
from skyreach.llm.jaccard import jaccard_classes
from skyreach.llm.pieces import encode_sampled, load_vocabulary
from skyreach.llm.pii import PATTERNS, find_pii, sanitised
from skyreach.llm.q_pieces import MODEL
from skyreach.llm.weak import classify
from skyreach.llm.winnow import decontaminate


def _without(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """docs without the rows whose key is among keys.row_key."""
    gone = settle(keys.select(F.col("row_key").alias("_gone")).distinct())
    return docs.join(bounded(gone), row_key("doc_id", "text") == F.col("_gone"), "left_anti")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go. Null and empty texts are judged like others; an empty table stays empty."""
    return _without(docs, classify(docs.select("doc_id", "text"), table(spark, sf_dir, "labels")).where(~F.col("accepted")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents one stays: the one of the smallest id, of equal ids the one of the smallest key.

    Documents without words are linked with nothing. Of repeated rows one stays. Groups without any id keep one row too.
    """
    members, _ = jaccard_classes(docs.select("doc_id", "text"), whole_links=False)
    linked = settle(members.where(F.col("root").isNotNull()).select("root", "row_key", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_key").alias("place")))
    first = linked.groupBy("root").agg(F.min("place").alias("first"), F.count("*").alias("n")).where("n > 1")
    first = settle(first.select(F.col("root").alias("of"), F.col("first.row_key").alias("stays")))
    kept = _without(docs, linked.join(bounded(first), F.col("root") == F.col("of")).where(F.col("row_key") != F.col("stays")))
    again = settle(docs.groupBy(row_key("doc_id", "text").alias("_again")).agg(F.count("*").alias("_n")).where("_n > 1").select("_again"))
    if not again.limit(1).count():
        return kept
    key = row_key("doc_id", "text")
    once = kept.join(bounded(again), key == F.col("_again"), "left_anti")
    return once.unionByName(kept.join(bounded(again), key == F.col("_again"), "left_semi").dropDuplicates(["doc_id", "text"]))


def benchmark_free(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go; null and empty texts hold none."""
    found = decontaminate(docs.select("doc_id", "text"), table(spark, sf_dir, "benchmark").select("item_id", "text"))
    return _without(docs, found.where("contaminated"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and the terms that disclose it are replaced; n_chars follows the text; null texts stay null."""
    found = find_pii(docs, keep=F.struct(*docs.columns))
    clean = sanitised(F.col("text"), {kind: F.col(f"s_{kind}") for kind in PATTERNS}, F.col("terms"))
    text = F.when(F.col("kept.text").isNotNull(), clean)
    out = found.select(text.alias("text"), "kept")
    shown = [F.col("text") if c == "text" else F.length("text").cast(dict(docs.dtypes)[c]).alias(c) if c == "n_chars" else F.col(f"kept.`{c}`").alias(c) for c in docs.columns]
    return out.select(*shown)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sampled segmentations of what is left; null and empty texts have no pieces. Columns named like the result's give way."""
    own = {"doc_id", "text", "pieces", "n_pieces", "lossless"}
    return encode_sampled(docs, load_vocabulary(MODEL), keep=[c for c in docs.columns if c not in own])


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("benchmark decontamination", benchmark_free),
    ("PII", personal_data),
    ("SentencePiece encoding and decoding", pieces),
]

#: SQL cannot express the classifier and the sampling; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
