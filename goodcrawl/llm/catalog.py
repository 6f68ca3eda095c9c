"""Queries of this subpackage, and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from goodcrawl.llm import ann, exact_dedup, language_id, license_scan, near_dedup, packing, pii, secret_scan, source_mix, toxicity


def queries() -> dict:
    import corpus_pipeline

    return {
        "op1_toxicity": toxicity.op1_toxicity,
        "op2_license_scan": license_scan.op2_license_scan,
        "op3_source_mix": source_mix.op3_source_mix,
        "op4_pack": packing.op4_pack,
        "op5_exact_dedup": exact_dedup.op5_exact_dedup,
        "op6_pii_surrogates": pii.op6_pii_surrogates,
        "op7_near_dedup": near_dedup.op7_near_dedup,
        "op8_hnsw": ann.op8_hnsw,
        "op9_secret_scan": secret_scan.op9_secret_scan,
        "op10_language_id": language_id.op10_language_id,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_exact_dedup": exact_dedup.ORACLE, "op9_secret_scan": secret_scan.oracle()}
