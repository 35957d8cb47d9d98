"""The corpus operators' registered queries and the SQL that checks them where SQL can."""

from __future__ import annotations

from . import exact_dedup, line_dedup, ngram_join, packing, pieces, quality_classifier, quality_rules, sharding, suffix_dedup, token_counts


def _pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "pipeline": _pipeline,
        "op1_line_dedup": line_dedup.op1_line_dedup,
        "op2_exact_dedup": exact_dedup.op2_exact_dedup,
        "op3_quality_rules": quality_rules.op3_quality_rules,
        "op4_suffix_dedup": suffix_dedup.op4_suffix_dedup,
        "op5_ngram_join": ngram_join.op5_ngram_join,
        "op6_sharding": sharding.op6_sharding,
        "op7_sentencepiece": pieces.op7_sentencepiece,
        "op8_packing": packing.op8_packing,
        "op9_quality_classifier": quality_classifier.op9_quality_classifier,
        "op10_token_counts": token_counts.op10_token_counts,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_line_dedup": line_dedup.ORACLE,
        "op2_exact_dedup": exact_dedup.ORACLE,
        "op4_suffix_dedup": suffix_dedup.ORACLE,
        "op5_ngram_join": ngram_join.ORACLE,
    }
