"""The operators' queries over whole tables, and SQL for those it can express."""

from __future__ import annotations

from . import bpe, decontaminate, language, main_text, near_dup, quality_rules, resample, secrets, token_rollup, toxicity


def pipeline(spark, sf_dir):
    import corpus_pipeline  # at the repository's top; it imports the operators

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    "op1_quality_rules": quality_rules.op1,
    "op2_html_extraction": main_text.op2,
    "op3_importance_resampling": resample.op3,
    "op4_language_id": language.op4,
    "op5_token_counts": token_rollup.op5,
    "op6_toxicity": toxicity.op6,
    "op7_decontamination": decontaminate.op7,
    "op8_secret_scan": secrets.op8,
    "op9_bpe": bpe.op9,
    "op10_simhash_near_dup": near_dup.op10,
    "pipeline": pipeline,
}

SQL: dict[str, str] = {"op7_decontamination": decontaminate.OP7_SQL}
