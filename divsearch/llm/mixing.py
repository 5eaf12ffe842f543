"""Mixing sources to target weights by hash-threshold histograms.

Every document has a fixed hash.  A source takes the documents whose hash lies
below a threshold; a larger target has a larger threshold, so selections nest.
Thresholds come from sums of words by (source, hash bucket): the bucket in which
the budget runs out is cut into finer buckets, and only that bucket's documents
are looked at again, until it holds a single hash value.  Nothing is sorted; a
level reads only (source, hash, size) rows.

Targets: sources in code point order (null last) weigh 5, 2, 1, 5, 2, 1, ...;
together they share all words.  A target stops at ``max_repeat`` times the words
of its source, and what is cut off goes to the open sources by weight, until no
target is above its limit.  A target of ``r`` times its source's words takes
every document floor(r) times and once more those below the threshold for the
rest.  A long document at the threshold may leave a gap; further rounds fill it in
the same way from later documents that fit, so a selection is a few hash ranges.

Defined cases: null text has size 0; a null source is a source of its own; an
empty table gives an empty result; documents with equal ids have equal hashes
and are taken together; sources without words have target 0 and take nothing.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise, mix64, table, word_count

WEIGHTS = (5.0, 2.0, 1.0)
MAX_REPEAT = 3.0
LEVEL_BITS = 10
#: A source is done when the words it lacks are under this share of its target.
TOLERANCE = 0.001
#: Each round fills what a long document at the threshold left open.
ROUNDS = 6
HASH_BITS = 60


def _source_targets(sizes: DataFrame, weights: tuple[float, ...], max_repeat: float) -> DataFrame:
    """(source, source_size, target).  The table has one row per source.

    The water level: with sources ordered by limit / weight, source i is capped iff
    handing the open ones all that is left would lift it above its limit; prefix
    sums over that order give the level in one pass."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    everything = Window.partitionBy(F.lit(0))
    order = everything.orderBy(F.col("source").isNull(), "source")
    pick = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    per = per.withColumn("w", F.when(F.col("source_size") > 0, pick).otherwise(F.lit(0.0)))
    per = per.withColumn("cap", F.lit(max_repeat) * F.col("source_size"))
    by_cap = everything.orderBy(F.col("cap") / F.when(F.col("w") > 0, F.col("w")), F.col("source").isNull(), "source")
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    after = by_cap.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    per = per.withColumn("level", left / F.sum("w").over(after))
    per = per.withColumn("open", (F.col("w") > 0) & (F.col("level") * F.col("w") <= F.col("cap")))
    # the level of the first open source holds for all that follow it
    water = F.first(F.when(F.col("open"), F.col("level")), ignorenulls=True).over(
        by_cap.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    target = F.when(F.col("w") <= 0, F.lit(0.0)).otherwise(F.least("cap", F.coalesce(water * F.col("w"), F.col("cap"))))
    return per.select("source", "source_size", target.alias("target"))


def _thresholds(pool: DataFrame, budgets: DataFrame, level_bits: int) -> DataFrame:
    """For each source the hash at which its budget runs out: (s, budget, cut, below).

    ``below`` words have a hash under ``cut`` and fit the budget; the unit at ``cut``
    does not.  Sources whose pool fits whole have no row.  ``pool`` holds (source,
    size, h), ``budgets`` (s, budget)."""
    open_cuts = budgets.select("s", "budget", F.lit(0).cast("long").alias("low"), F.lit(0.0).alias("below"))
    closed, bits = [], HASH_BITS
    while True:
        step = min(level_bits, bits)
        inside = pool.join(open_cuts, pool["source"].eqNullSafe(F.col("s")))
        if bits < HASH_BITS:  # only the bucket in which the budget ran out
            inside = inside.where(F.shiftright("h", bits) == F.shiftright("low", bits))
        bits -= step
        hist = inside.groupBy("s", "budget", "below", F.shiftright("h", bits).alias("bucket")).agg(
            F.sum("size").alias("words"), F.min("h").alias("h0"), F.max("h").alias("h1"))
        run = F.col("below") + F.sum("words").over(Window.partitionBy("s").orderBy("bucket"))
        edge = (
            hist.withColumn("upto", run).where("upto > budget").groupBy("s")
            .agg(F.min(F.struct("bucket", "budget", "upto", "words", "h0", "h1")).alias("e")))
        level = materialise(
            edge.select(
                "s", "e.budget", F.expr(f"shiftleft(e.bucket, {bits})").alias("low"),
                (F.col("e.upto") - F.col("e.words")).alias("below"), F.col("e.h0").alias("h0"),
                ((F.col("e.h0") == F.col("e.h1")) | F.lit(bits == 0)).alias("single")),
            "mix-level")
        closed.append(level.where("single").select("s", "budget", F.col("h0").alias("cut"), "below"))
        open_cuts = level.where("not single").select("s", "budget", "low", "below")
        if bits == 0 or open_cuts.isEmpty():
            return reduce(DataFrame.unionByName, closed)


def _slim(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    return docs.select(
        F.col(id_col).alias("id"),
        F.col(source_col).alias("source"),
        word_count(F.col(text_col)).alias("size"),
        _hash(F.col(id_col), seed).alias("h"),
    )


def _hash(key: Column, seed: int) -> Column:
    return F.shiftrightunsigned(mix64(key, seed=seed), 64 - HASH_BITS)


def _times(size: Column, h: Column) -> Column:
    more = F.exists("rules", lambda r: (h >= r["lo"]) & (h < r["cut"]) & (size <= r["most"]))
    return F.col("whole") + more.cast("long")


def mix_plan(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[float, ...] = WEIGHTS,
    max_repeat: float = MAX_REPEAT,
    seed: int = 7,
    level_bits: int = LEVEL_BITS,
    tolerance: float = TOLERANCE,
    rounds: int = ROUNDS,
) -> tuple[DataFrame, DataFrame]:
    """The slim rows (id, source, size, h) and the plan, one row per source:
    (g, source_size, target, whole, rules)."""
    sizes = materialise(_slim(docs, id_col, text_col, source_col, seed), "mix-sizes")
    targets = materialise(_source_targets(sizes, weights, max_repeat), "mix-targets")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    goals = targets.withColumn("whole", whole).withColumn("budget", F.col("target") - F.col("whole") * F.col("source_size"))

    # a rule takes hashes from ``lo`` up to ``cut`` among documents of at most ``most`` words
    pool = sizes.select("source", "size", "h")
    budgets = goals.where("budget > 0").select(F.col("source").alias("s"), "budget")
    bounds = budgets.select("s", F.lit(0).cast("long").alias("lo"), F.lit((1 << 62)).cast("long").alias("most"))
    rules = []
    for turn in range(rounds):
        found = materialise(
            _thresholds(pool, budgets, level_bits).alias("f").join(bounds.alias("b"), F.col("f.s").eqNullSafe(F.col("b.s")))
            .select("f.s", "f.budget", "f.cut", "f.below", "b.lo", "b.most"), "mix-round")
        rules.append(found.select("s", F.struct("lo", "cut", "most").alias("rule")))
        if turn == 0:
            fits = budgets.join(found.select(F.col("s").alias("x")), F.col("s").eqNullSafe(F.col("x")), "left_anti")
            rules.append(fits.select("s", F.struct(F.lit(0).cast("long").alias("lo"), F.lit(1 << 62).alias("cut"), F.lit(1 << 62).alias("most")).alias("rule")))
        left = found.withColumn("left", F.col("budget") - F.col("below")).join(
            goals.select(F.col("source").alias("g"), "target"), F.col("s").eqNullSafe(F.col("g"))
        ).where((F.col("left") >= 1) & (F.col("left") > F.col("target") * tolerance))
        if left.isEmpty():
            break
        # what is still wanted comes from later, smaller documents
        rest = materialise(
            left.select("s", F.col("left").alias("budget"), (F.col("cut") + 1).alias("lo"), F.floor("left").alias("most")), "mix-rest")
        pool = sizes.join(rest, sizes["source"].eqNullSafe(F.col("s"))).where("h >= lo and size <= most").select("source", "size", "h")
        budgets, bounds = rest.select("s", "budget"), rest.select("s", "lo", "most")
        # sources whose later small documents all fit end here with one open rule
        sums = pool.groupBy("source").agg(F.sum("size").alias("there"))
        all_fit = materialise(
            rest.join(sums, F.col("s").eqNullSafe(F.col("source"))).where("there <= budget")
            .select("s", F.struct("lo", F.lit(1 << 62).alias("cut"), "most").alias("rule")), "mix-fit")
        rules.append(all_fit)
    by_source = reduce(DataFrame.unionByName, rules).groupBy("s").agg(F.collect_list("rule").alias("rules"))
    plan = materialise(
        goals.join(by_source, goals["source"].eqNullSafe(F.col("s")), "left").select(
            F.col("source").alias("g"), "source_size", "target", "whole",
            F.coalesce("rules", F.array().cast("array<struct<lo:bigint,cut:bigint,most:bigint>>")).alias("rules")),
        "mix-plan")
    return sizes, plan


def mix(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """One row per document: id, ``size``, ``source_size``, ``target``, ``taken``, ``times``."""
    sizes, plan = mix_plan(docs, id_col, **options)
    times = _times(F.col("size"), F.col("h"))
    return sizes.join(plan, sizes["source"].eqNullSafe(F.col("g"))).select(
        F.col("id").alias(id_col), "size", "source_size", "target", (F.col("size") * times).alias("taken"), times.alias("times"))


def take_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 7, **options) -> DataFrame:
    """The documents of the mix, each as often as it is taken (0 to 3 times).

    The plan has a row per source and joins the documents by source, so texts are
    not shuffled while it fits the broadcast limit."""
    _, plan = mix_plan(docs, id_col, text_col, source_col, seed=seed, **options)
    # rows travel as one struct, so that their columns may have any name
    packed = docs.select(
        F.struct("*").alias("doc"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), _hash(F.col(id_col), seed).alias("h"))
    times = _times(F.col("size"), F.col("h")).cast("int")
    copies = F.when(times > 0, F.sequence(F.lit(1), times)).otherwise(F.array().cast("array<int>"))
    return packed.join(plan, F.col("source").eqNullSafe(F.col("g"))).select("doc", F.explode(copies).alias("copy")).select("doc.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).drop("times")
