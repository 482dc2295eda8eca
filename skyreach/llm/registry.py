"""Queries of this subpackage, and their SQL where SQL can express them."""

import corpus_pipeline
from skyreach.llm import q_chat, q_jaccard, q_licenses, q_pieces, q_pii, q_rules, q_shards, q_toxicity, q_weak, q_winnow

QUERIES = {
    "op1_chat_format": q_chat.op1_chat_format,
    "op2_license_scan": q_licenses.op2_license_scan,
    "op3_pii": q_pii.op3_pii,
    "op4_decontaminate": q_winnow.op4_decontaminate,
    "op5_shard": q_shards.op5_shard,
    "op6_quality_rules": q_rules.op6_quality_rules,
    "op7_jaccard_join": q_jaccard.op7_jaccard_join,
    "op8_toxicity": q_toxicity.op8_toxicity,
    "op9_quality_classifier": q_weak.op9_quality_classifier,
    "op10_sentencepiece": q_pieces.op10_sentencepiece,
    "pipeline": corpus_pipeline.run,
}

ORACLE = {
    "op1_chat_format": q_chat.SQL,
    "op4_decontaminate": q_winnow.SQL,
    "op7_jaccard_join": q_jaccard.SQL,
}
