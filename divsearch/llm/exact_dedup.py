"""Exact dedup by skew-safe combining (DataFrame functions only).

Texts are equal when identical after deleting ASCII white space.  Groups are
combined in three steps, each an aggregate whose keys hold the full normalised
text beside its digest, so contents and not only digests are compared:

1. inside each task (the map-side half of the first aggregate);
2. per (digest, content, salt), salts dealt by row hash, so that a text that a
   third of all rows share is merged by many tasks;
3. over the winners of the salts, at most ``salts`` rows a text.

The winners then go back to the rows over the digest alone (ids and digests
move, no text).  Should two contents ever share a digest, the step fails loudly
rather than merge them.

Defined cases: a null text counts as empty; an empty table gives an empty
result; ties on length go to the smallest id (a null id loses to any other);
rows repeated with the same id and text have one group, count once each in
``group_size`` and are all flagged like their id; ``drop_copies`` keeps one of
them.  Extra columns, whatever their names, are left alone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE_CHARS, materialise, mix64, table

SALTS = 64


def normalised(text):
    return F.translate(F.coalesce(text, F.lit("")), SPACE_CHARS, "")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = SALTS) -> DataFrame:
    """One row per document: its id, ``keep_id``, ``group_size``, ``kept``, ``text_sha256``."""
    slim = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"))
    rows = slim.select(
        "__id",
        normalised(F.col("__text")).alias("__norm"),
        F.char_length(F.coalesce(F.col("__text"), F.lit(""))).alias("__len"),
    ).withColumn("__sha", F.unhex(F.sha2(F.col("__norm"), 256)))
    # order of preference: longest original text, then smallest id (null last)
    best = F.struct((-F.col("__len")).alias("neg"), F.col("__id").isNull().alias("nul"), F.col("__id").alias("id"))
    salted = (
        rows.withColumn("__salt", F.pmod(mix64(F.col("__id"), F.col("__len")), F.lit(salts)).cast("int"))
        .groupBy("__sha", "__norm", "__salt")
        .agg(F.min(best).alias("best"), F.count(F.lit(1)).alias("n"))
    )
    whole = salted.groupBy("__sha", "__norm").agg(F.min("best").alias("best"), F.sum("n").alias("n"))
    # written, so that the join below sees its size and, beyond the broadcast limit,
    # two plain exchanges whose hot partitions adaptive execution splits
    winners = whole.groupBy("__sha").agg(
        F.count(F.lit(1)).alias("contents"), F.min("best").alias("best"), F.sum("n").alias("n")
    ).select(
        "__sha",
        F.when(F.col("contents") > 1, F.raise_error(F.lit("two texts share a SHA-256 digest")).cast("bigint"))
        .otherwise(F.col("n")).alias("group_size"),
        F.col("best.id").alias("keep_id"),
    )
    winners = materialise(winners, "exact-winners")
    return (
        rows.select("__id", "__sha")
        .join(winners, "__sha")
        .select(
            F.col("__id").alias(id_col),
            "keep_id",
            "group_size",
            F.col("__id").eqNullSafe(F.col("keep_id")).alias("kept"),
            F.lower(F.hex("__sha")).alias("text_sha256"),
        )
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay, with their columns; one row where rows repeat."""
    flags = exact_groups(docs, id_col, text_col).where("kept")
    if docs.groupBy(id_col).count().where("count > 1").isEmpty():
        keys = flags.select(F.col(id_col).alias("__k"))
        return docs.join(keys, docs[id_col].eqNullSafe(keys["__k"]), "left_semi")
    # an id that stands for several rows: compare the contents too, keep one row of each
    keys = flags.select(F.col(id_col).alias("__k"), F.col("text_sha256").alias("__sha"))
    own = docs.withColumn("__own", F.sha2(normalised(F.col(text_col)), 256))
    hit = own.join(keys, own[id_col].eqNullSafe(keys["__k"]) & (own["__own"] == keys["__sha"]), "left_semi")
    return hit.dropDuplicates([id_col, "__own"]).drop("__own")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


#: DuckDB twin of ``query``.
ORACLE = r"""
WITH n AS (
  SELECT doc_id, coalesce(text, '') AS t,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm
  FROM documents),
r AS (
  SELECT doc_id, sha256(norm) AS text_sha256,
         first_value(doc_id) OVER (PARTITION BY norm ORDER BY length(t) DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY norm) AS group_size
  FROM n)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM r
"""
