"""Registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from livejoin.llm import bpe, decontaminate, quality, revisits, sharding, simhash, suffix, tokencounts, topk, urls

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_url_language_model": urls.op1_url_language_model,
    "op2_bpe_chunk_reuse": bpe.op2_bpe_chunk_reuse,
    "op3_warc_revisits": revisits.op3_warc_revisits,
    "op4_minimax_sharding": sharding.op4_minimax_sharding,
    "op5_simhash_dedup": simhash.op5_simhash_dedup,
    "op6_suffix_array_dedup": suffix.op6_suffix_array_dedup,
    "op7_token_rollups": tokencounts.op7_token_rollups,
    "op8_benchmark_decontamination": decontaminate.op8_benchmark_decontamination,
    "op9_exact_topk": topk.op9_exact_topk,
    "op10_weak_label_quality": quality.op10_weak_label_quality,
    "pipeline": corpus_pipeline.run,
}

ORACLES: dict[str, str] = {
    "op1_url_language_model": urls.ORACLE,
    "op3_warc_revisits": revisits.ORACLE,
    "op8_benchmark_decontamination": decontaminate.ORACLE,
    "op9_exact_topk": topk.ORACLE,
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
