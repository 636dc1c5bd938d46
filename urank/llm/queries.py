"""Registered queries of the corpus operators, each over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from urank.llm import chat, decontaminate, html_extract, packing, quality_classifier, quality_rules, secret_scan, sharding, simhash, tokens
from urank.llm.common import load
from urank.llm.oracles import ORACLES  # noqa: F401

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_classifier": lambda s, d: quality_classifier.classify(load(s, d, "documents"), load(s, d, "labels")),
    "op2_html_extraction": lambda s, d: html_extract.extract(load(s, d, "pages")),
    "op3_decontamination": lambda s, d: decontaminate.contamination(load(s, d, "documents"), load(s, d, "benchmark")),
    "op4_quality_rules": lambda s, d: quality_rules.quality_rules(load(s, d, "documents")),
    "op5_secret_scan": lambda s, d: secret_scan.find_secrets(load(s, d, "documents")),
    "op6_chat_collapse": lambda s, d: chat.rendered(load(s, d, "conversations")),
    "op7_simhash": lambda s, d: simhash.near_duplicates(load(s, d, "documents")),
    "op8_token_counts": lambda s, d: tokens.token_counts(load(s, d, "documents")),
    "op9_packing": lambda s, d: packing.pack(load(s, d, "documents")),
    "op10_sharding": lambda s, d: sharding.shard(load(s, d, "documents")).drop("source_"),
}
