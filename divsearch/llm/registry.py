"""The ``opN_*`` queries and the pipeline, for ``__spark_entry__``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, exact_dedup, html_text, langid, media, mixing, quality, simhash_dedup, token_counts, toxicity

Query = Callable[[SparkSession, str], DataFrame]


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Query]:
    return {
        "op1_language_id": langid.query,
        "op2_byte_bpe": bpe.query,
        "op3_media_chunks": media.query,
        "op4_exact_dedup": exact_dedup.query,
        "op5_html_text": html_text.query,
        "op6_simhash_golay": simhash_dedup.query,
        "op7_mixing": mixing.query,
        "op8_token_counts": token_counts.query,
        "op9_toxicity_crf": toxicity.query,
        "op10_quality_knn": quality.query,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_exact_dedup": exact_dedup.ORACLE}
