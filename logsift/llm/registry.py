"""Queries of this folder and their SQL."""

from __future__ import annotations

from . import decontaminate, fingerprint, lm_score, mixing, near_duplicates, repeated_text, token_files, toxicity, url_filter, warc
from .scratch import small_batches

_QUERIES = {
    "op1_fingerprints": fingerprint.op1_fingerprints,
    "op2_decontamination": decontaminate.op2_decontamination,
    "op3_near_duplicates": near_duplicates.op3_near_duplicates,
    "op4_toxicity": toxicity.op4_toxicity,
    "op5_url_filters": url_filter.op5_url_filters,
    "op6_warc": warc.op6_warc,
    "op7_lm_score": lm_score.op7_lm_score,
    "op8_mixing": mixing.op8_mixing,
    "op9_repeated_text": repeated_text.op9_repeated_text,
    "op10_token_files": token_files.op10_token_files,
}


def bounded(query):
    def run(spark, sf_dir):
        small_batches(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict:
    return {name: bounded(f) for name, f in _QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {"op2_decontamination": decontaminate.ORACLE, "op3_near_duplicates": near_duplicates.ORACLE, "op5_url_filters": url_filter.ORACLE, "op6_warc": warc.ORACLE, "op8_mixing": mixing.ORACLE}
