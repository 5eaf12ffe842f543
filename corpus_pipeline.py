"""A training corpus from ``documents``: five stages, each on all rows the one before
kept, each written as Parquet and read again.

1. language ID: documents without a recognised language go;
2. exact dedup: one document of each group of equal texts stays;
3. SimHash near-dedup: one document of each component stays;
4. mixing: documents are dropped or repeated to meet the source weights;
5. byte-level BPE: ids and decoded bytes of what is left, as digests.

All stages but the last return the columns of ``documents``.

Defined cases: documents with a null or empty text, or one without a letter, go in stage 1;
of equal texts the longest stays, then the smallest id; rows that repeat count as copies;
null ids and ids that stand for several texts are kept apart by their texts; a null source is
a source of its own; texts of any length are read whole; other columns travel along, whatever
their names; an empty table gives an empty result.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from divsearch.llm import bpe, exact_dedup, langid, mixing, simhash_dedup
from divsearch.llm.common import remove_at_end, shared_dir, table


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return langid.keep_identified(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash_dedup.drop_near_copies(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.take_mix(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(docs)


STAGES = [
    ("language_id", language_id),
    ("exact_dedup", exact),
    ("simhash_dedup", near),
    ("mixing", mix),
    ("byte_bpe", encode),
]

#: Language ID, fingerprints and BPE have no SQL form; tests/llm holds the pipeline
#: against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        remove_at_end(spark, path)
        docs = spark.read.parquet(path)
    return docs
