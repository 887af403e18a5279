"""Queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from topictree.llm import decontamination, exact_dedup, html_extraction, language_model, near_dup, packing, quality, secrets, suffix_dedup, toxicity


def pipeline(spark, sf_dir: str):
    """All stages of the pipeline over the documents."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "pipeline": pipeline,
        "op1_secret_scan": secrets.op1_secret_scan,
        "op2_language_model": language_model.op2_language_model,
        "op3_html_extraction": html_extraction.op3_html_extraction,
        "op4_packing": packing.op4_packing,
        "op5_minhash_near_dedup": near_dup.op5_minhash_near_dedup,
        "op6_toxicity": toxicity.op6_toxicity,
        "op7_suffix_array_dedup": suffix_dedup.op7_suffix_array_dedup,
        "op8_exact_dedup": exact_dedup.op8_exact_dedup,
        "op9_quality_classifier": quality.op9_quality_classifier,
        "op10_benchmark_decontamination": decontamination.op10_benchmark_decontamination,
    }


def oracle_sql() -> dict[str, str]:
    return {"op8_exact_dedup": exact_dedup.OP8_SQL}
