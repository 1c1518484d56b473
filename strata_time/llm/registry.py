"""Queries and oracles of the training-data operators."""

from __future__ import annotations

import corpus_pipeline
from strata_time.llm import ann, decontamination, language_id, near_dedup, quality, secret_scan, sentencepiece_codec, suffix_dedup, toxicity, url_filter


def queries() -> dict:
    return {
        "pipeline": corpus_pipeline.run,
        "op1_language_id": language_id.op1_language_id,
        "op2_ann": ann.op2_ann,
        "op3_toxicity": toxicity.op3_toxicity,
        "op4_secret_ownership": secret_scan.op4_secret_ownership,
        "op5_quality": quality.op5_quality,
        "op8_decontamination": decontamination.op8_decontamination,
        "op9_sentencepiece": sentencepiece_codec.op9_sentencepiece,
        "op10_near_dedup": near_dedup.op10_near_dedup,
        "op6_suffix_dedup": suffix_dedup.op6_suffix_dedup,
        "op7_url_reputation": url_filter.op7_url_reputation,
    }


def oracle_sql() -> dict:
    return {"op4_secret_ownership": secret_scan.oracle(), "op7_url_reputation": url_filter.oracle(), "op10_near_dedup": near_dedup.oracle()}
