"""Queries of this subpackage and their DuckDB equivalents, where SQL can express one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from zoneroute.llm import bpe_prefix, chosen_path, decontam, iblt, lm_backoff, oracles, pii_info, quality_mil, suffix_dedup, token_counts, toxicity_nb

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op6_suffix_dedup": suffix_dedup.op6_suffix_dedup,
    "op7_lm_backoff": lm_backoff.op7_lm_backoff,
    "op9_pii_info": pii_info.op9_pii_info,
    "op1_decontam": decontam.op1_decontam,
    "op10_chosen_path": chosen_path.op10_chosen_path,
    "op8_iblt": iblt.op8_iblt,
    "op2_quality_mil": quality_mil.op2_quality_mil,
    "op3_toxicity_nb": toxicity_nb.op3_toxicity_nb,
    "op4_prefix_bpe": bpe_prefix.op4_prefix_bpe,
    "op5_token_counts": token_counts.op5_token_counts,
}

ORACLES: dict[str, str] = {
    "op6_suffix_dedup": oracles.SUFFIX_DEDUP,
    "op10_chosen_path": oracles.CHOSEN_PATH,
    "op7_lm_backoff": oracles.LM_BACKOFF,
}
