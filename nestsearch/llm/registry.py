"""The llm queries by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from nestsearch.llm import decontaminate, fingerprints, jaccard_join, language, lm_scoring, packing, quality, repeats, secrets, token_counts


def queries() -> dict:
    return {
        "op1_token_counts": token_counts.query,
        "op2_language_id": language.query,
        "op3_lm_scoring": lm_scoring.query,
        "op4_ngram_jaccard_join": jaccard_join.query,
        "op5_secret_scans": secrets.query,
        "op6_benchmark_decontamination": decontaminate.query,
        "op7_quality_classifier": quality.query,
        "op8_phrase_fingerprints": fingerprints.query,
        "op9_packing": packing.query,
        "op10_repeated_windows": repeats.query,
    }


def oracle_sql() -> dict:
    return {"op4_ngram_jaccard_join": jaccard_join.ORACLE, "op6_benchmark_decontamination": decontaminate.ORACLE}
