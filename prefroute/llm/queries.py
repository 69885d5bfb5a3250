"""The registered queries of the corpus operators: thin bindings to whole tables."""

from __future__ import annotations

import corpus_pipeline

from . import backoff, chat, contamination, mixing, perplexity, pii, rules, secrets, simhash, substrings
from .common import table

QUERIES = {
    "op1_pii_anchors": lambda spark, d: pii.digest(table(spark, d, "documents")),
    "op2_chat_rotation": lambda spark, d: chat.digest(table(spark, d, "conversations")),
    "op3_kneser_ney_quality": lambda spark, d: perplexity.digest(table(spark, d, "documents"), table(spark, d, "labels")),
    "op4_stupid_backoff": lambda spark, d: backoff.digest(table(spark, d, "documents")),
    "op5_simhash_segments": lambda spark, d: simhash.digest(table(spark, d, "documents")),
    "op6_super_kmers": lambda spark, d: substrings.digest(table(spark, d, "documents")),
    "op7_bm25_decontamination": lambda spark, d: contamination.digest(table(spark, d, "documents"), table(spark, d, "benchmark")),
    "op8_entropy_mixing": lambda spark, d: mixing.digest(table(spark, d, "documents")),
    "op9_secret_scan": lambda spark, d: secrets.digest(table(spark, d, "documents"), table(spark, d, "labels")),
    "op10_quality_trees": lambda spark, d: rules.digest(table(spark, d, "documents"), table(spark, d, "labels")),
    "pipeline": lambda spark, d: corpus_pipeline.run(spark, d),
}

ORACLES = {"op2_chat_rotation": chat.ORACLE, "op4_stupid_backoff": backoff.ORACLE, "op6_super_kmers": substrings.ORACLE}
