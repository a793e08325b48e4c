"""Queries of this subpackage for the entry module, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from roadmatch.llm import chat_format, decontaminate, exact_dedup, language_id, pair_bpe, pii_bootstrap, pitman_yor, secret_scan, simhash_dedup, token_store


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_token_store": token_store.op1_token_store,
        "op2_secret_scan": secret_scan.op2_secret_scan,
        "op3_chat_format": chat_format.op3_chat_format,
        "op4_exact_dedup": exact_dedup.op4_exact_dedup,
        "op5_simhash_dedup": simhash_dedup.op5_simhash_dedup,
        "op6_pair_bpe": pair_bpe.op6_pair_bpe,
        "op7_language_id": language_id.op7_language_id,
        "op8_pitman_yor": pitman_yor.op8_pitman_yor,
        "op9_pii_bootstrap": pii_bootstrap.op9_pii_bootstrap,
        "op10_decontaminate": decontaminate.op10_decontaminate,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_exact_dedup": exact_dedup.SQL}
