"""Queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from . import exact_dedup, language_id, mixing, near_dedup, neighbours, quality, secrets, sentencepieces, suffix_dedup, toxicity


def queries():
    import corpus_pipeline

    return {
        "op1_language_id": language_id.op1_language_id,
        "op2_exact_dedup": exact_dedup.op2_exact_dedup,
        "op3_suffix_dedup": suffix_dedup.op3_suffix_dedup,
        "op4_quality": quality.op4_quality,
        "op5_near_dedup": near_dedup.op5_near_dedup,
        "op6_neighbours": neighbours.op6_neighbours,
        "op7_sentencepiece": sentencepieces.op7_sentencepiece,
        "op8_toxicity": toxicity.op8_toxicity,
        "op9_secrets": secrets.op9_secrets,
        "op10_mixing": mixing.op10_mixing,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_exact_dedup": exact_dedup.ORACLE, "op10_mixing": mixing.ORACLE}
