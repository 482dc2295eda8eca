"""op3: personal data in every document."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.llm.common import table
from skyreach.llm.pii import PATTERNS, find_pii


def _listing(kind: str, spans: str):
    return F.transform(spans, lambda s: F.concat_ws(":", F.lit(kind), s["start"].cast("string"), s["stop"].cast("string")))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_pii(table(spark, sf_dir, "documents").select("doc_id", "text"))
    base = F.concat(*[_listing(kind, f"s_{kind}") for kind in PATTERNS])
    return found.select(
        "doc_id",
        *[F.size(f"s_{kind}").cast("long").alias(f"n_{kind}") for kind in PATTERNS],
        F.sha2(F.array_join(base, ","), 256).alias("base_sha256"),
        F.array_join(F.concat(base, _listing("term", "terms")), ",").alias("spans"),
        F.size("terms").cast("long").alias("n_terms"),
    )
