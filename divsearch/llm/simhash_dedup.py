"""SimHash near-dedup with Golay-code fuzzy keys.

Fingerprints: words are runs of non-white-space of the text with A-Z lowered; a
document's features are its 4-word shingles, repeats included (the whole sequence
when shorter, none when empty: fingerprint 0).  Bit i is set when more than half of
the shingles' XXH64 values (seed 42) have it set.

Links: distinct fingerprints at distance 4 or less.  64 bits are cut into segments
of 22, 21 and 21 bits, each a word of the Golay code with zeros above.  Of at most
4 differing bits, some two segments share

* 0 and at most 2: keys are the exact segment with each index of the other
  segment's list (both sides hold the lists, which meet at distance 2), or
* 1 and at most 2, the former in segment 0 or 1: keys are again a segment and an index
  of the next one's list; a fingerprint is filed under the segment as it is and looked up
  under each with one more bit set (of two segments one bit apart, one becomes the other).

So no link is missed, and a key has 33 bits or more, which keeps chance meetings rare.  Links are found in two passes that never list all pairs of a
group: (1) every fingerprint is compared with one leader of each of its keys, the
one that most documents have, and components are taken; (2) only keys that then
still hold several components are joined, and only pairs of different components
are compared.  Components of fingerprints then go back to all documents.

Defined cases: null text counts as empty; documents without words are linked to
each other (and to whatever is within 4 bits of 0); repeated rows share a component;
null ids never become a component's id unless all are null; empty table, empty
result.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise, ship_code, table
from .components import connected_components

SHINGLE = 4
MAX_BITS = 4
SEED = 42
#: Fingerprints whose keys one task makes.
ROWS_A_TASK = 5000
#: (shift, bits) of the three segments.
SEGMENTS = ((0, 22), (22, 21), (43, 21))


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """The SimHash of one text, as an unsigned integer."""
    import numpy as np
    from xxhash import xxh64_intdigest

    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        return xxh64_intdigest(b" ".join(words), SEED)
    flat = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lengths + 1) - 1
    starts = (ends - lengths)[: len(words) - shingle + 1].tolist()
    hashes = np.array([xxh64_intdigest(flat[a:b], SEED) for a, b in zip(starts, ends[shingle - 1:].tolist())], dtype="<u8")
    total = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 14):  # bounded memory for very long texts
        part = hashes[at:at + (1 << 14)]
        total += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = (2 * total > len(hashes)).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(id, ``fp``): the fingerprint as a signed 64-bit integer."""
    ship_code(docs.sparkSession)
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("fp", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for b in batches:
            fps = np.array([fingerprint(t, shingle) for t in b.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=[id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def fuzzy_keys(fps):
    """(owner, key, filed) arrays for an array of unsigned fingerprints: row numbers,
    64-bit keys, and whether the fingerprint is filed under the key or only looks it up."""
    import numpy as np

    from .golay import index_lists

    parts = [((fps >> np.uint64(shift)) & np.uint64((1 << bits) - 1)).astype(np.int64) for shift, bits in SEGMENTS]
    lists = [index_lists(p, bits) for p, (_, bits) in zip(parts, SEGMENTS)]
    owner, key, filed = [], [], []
    for i in range(3):
        for j in range(3):
            if i != j:  # segment i equal, segment j within 2
                rows, at = np.nonzero(lists[j] >= 0)
                owner.append(rows)
                key.append(((i * 3 + j) << 40) | (parts[i][rows] << 12) | lists[j][rows, at])
                filed.append(np.ones(len(rows), dtype=bool))
    for i, j in ((0, 1), (1, 2)):  # segment i one bit apart, segment j within 2
        rows, at = np.nonzero(lists[j] >= 0)
        index = lists[j][rows, at]
        owner.append(rows)
        key.append(((16 + i) << 40) | (parts[i][rows] << 12) | index)
        filed.append(np.ones(len(rows), dtype=bool))
        for bit in range(SEGMENTS[i][1]):
            unset = (parts[i][rows] >> bit & 1) == 0
            owner.append(rows[unset])
            key.append(((16 + i) << 40) | ((parts[i][rows[unset]] | 1 << bit) << 12) | index[unset])
            filed.append(np.zeros(int(unset.sum()), dtype=bool))
    return np.concatenate(owner), np.concatenate(key), np.concatenate(filed)


def _keyed(prints: DataFrame) -> DataFrame:
    """(key, fp, docs, filed) rows of a table (fp, docs) of distinct fingerprints."""
    schema = "key bigint, fp bigint, docs bigint, filed boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for b in batches:
            all_fp, all_n = b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)
            for at in range(0, len(all_fp), 2048):
                fp, n = all_fp[at:at + 2048], all_n[at:at + 2048]
                owner, key, filed = fuzzy_keys(fp.view(np.uint64))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(key), pa.array(fp[owner]), pa.array(n[owner]), pa.array(filed)], names=["key", "fp", "docs", "filed"])

    return prints.mapInArrow(run, schema)


def _near(a: str, b: str, most: int):
    return F.expr(f"bit_count({a} ^ {b}) <= {most}")


def fingerprint_components(prints: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(v, root) for the fingerprints of ``prints`` (fp, docs) that have a link."""
    if not 0 <= max_bits <= MAX_BITS:
        raise ValueError(f"max_bits must be 0 to {MAX_BITS}: the keys promise no more")
    # a row becomes some 150: deal the small table out by its size first
    rows = _keyed(prints.repartition(max(8, prints.count() // ROWS_A_TASK), "fp"))
    leaders = rows.groupBy("key").agg(
        F.max(F.when(F.col("filed"), F.struct("docs", "fp"))).alias("lead"), F.count(F.lit(1)).alias("n"),
    ).where("n > 1 and lead is not null").select(F.col("key").alias("k"), F.col("lead.fp").alias("leader"))
    leaders = materialise(leaders, "simhash-leaders")
    # the same kind of join at every size, whatever the leaders weigh
    shared = materialise(rows.join(leaders.hint("merge"), F.col("key") == F.col("k")).select("key", "fp", "filed", "leader"), "simhash-rows")
    first = shared.where(F.col("fp") != F.col("leader")).where(_near("fp", "leader", max_bits))
    labels = connected_components(first.select(F.col("fp").alias("a"), F.col("leader").alias("b")))

    known = labels.select(F.col("v").alias("lv"), F.col("root").alias("lr"))
    tagged = materialise(
        shared.join(known, F.col("fp") == F.col("lv"), "left").select("key", "fp", "filed", F.coalesce("lr", "fp").alias("comp")),
        "simhash-tagged")
    mixed = materialise(
        tagged.groupBy("key").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 <> c1").select(F.col("key").alias("k")),
        "simhash-mixed")
    open_rows = materialise(tagged.join(mixed, F.col("key") == F.col("k"), "left_semi"), "simhash-open")
    looked = open_rows.select("key", "fp", "comp")
    filed = open_rows.where("filed").select(F.col("key").alias("fk"), F.col("fp").alias("f2"), F.col("comp").alias("c2"))
    second = looked.join(
        filed, (F.col("key") == F.col("fk")) & (F.col("comp") != F.col("c2")) & _near("fp", "f2", max_bits)
    ).select(F.least("comp", "c2").alias("a"), F.greatest("comp", "c2").alias("b")).distinct()
    more = connected_components(second).select(F.col("v").alias("mv"), F.col("root").alias("mr"))
    # fingerprints linked in the second pass only have themselves as component so far
    alone = more.join(labels.select(F.col("root").alias("lr")).distinct(), F.col("mv") == F.col("lr"), "left_anti")
    every = labels.unionByName(alone.select(F.col("mv").alias("v"), F.col("mv").alias("root")))
    return every.join(more, F.col("root") == F.col("mv"), "left").select("v", F.coalesce("mr", "root").alias("root"))


def _named(docs: DataFrame, id_col: str, text_col: str, shingle: int, max_bits: int) -> DataFrame:
    """(id, ``fp``, ``root``, ``component_id``) of every row.  ``root`` tells components apart
    even where ids repeat or are null."""
    printed = materialise(fingerprints(docs, id_col, text_col, shingle).withColumnRenamed(id_col, "id"), "simhash-docs")
    prints = materialise(printed.groupBy("fp").agg(F.count(F.lit(1)).alias("docs"), F.min("id").alias("first_id")), "simhash-prints")
    roots = materialise(fingerprint_components(prints.select("fp", "docs"), max_bits), "simhash-roots")
    placed = materialise(prints.join(roots, F.col("fp") == F.col("v"), "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root")), "simhash-placed")
    firsts = materialise(placed.groupBy(F.col("root").alias("r")).agg(F.min("first_id").alias("component_id")), "simhash-firsts")
    named = materialise(placed.join(firsts, F.col("root") == F.col("r")).select(F.col("fp").alias("p"), "root", "component_id"), "simhash-named")
    return printed.join(named, F.col("fp") == F.col("p")).drop("p")


def near_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, max_bits: int = MAX_BITS) -> DataFrame:
    """One row per document: id, ``fingerprint`` (16 hex digits), ``component_id``."""
    return _named(docs, id_col, text_col, shingle, max_bits).select(
        F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, max_bits: int = MAX_BITS) -> DataFrame:
    """One document of each component, the one of the smallest id (null ids last)."""
    named = _named(docs, id_col, text_col, shingle, max_bits)
    if docs.groupBy(id_col).count().where("count > 1").isEmpty():
        stay = named.where(F.col("id").eqNullSafe(F.col("component_id"))).select(F.col("id").alias("__k"))
        return docs.join(stay, docs[id_col].eqNullSafe(F.col("__k")), "left_semi")
    # an id that stands for several rows: its fingerprint tells which of them stays
    best = named.groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("nul"), "id", "fp")).alias("w"))
    stay = materialise(best.select(F.col("w.id").alias("__k"), F.col("w.fp").alias("__p")), "simhash-stay")
    own = docs.withColumn("__fp", _print_column(shingle)(F.col(text_col)))
    hit = own.join(stay, own[id_col].eqNullSafe(F.col("__k")) & (F.col("__fp") == F.col("__p")), "left_semi")
    return hit.dropDuplicates([id_col, "__fp"]).drop("__fp")


def _print_column(shingle: int):
    """The fingerprint of a text column, as ``fingerprints`` gives it."""
    def signed(text: str | None) -> int:
        fp = fingerprint(text, shingle)
        return fp - (1 << 64) if fp >> 63 else fp

    return F.udf(signed, T.LongType(), useArrow=True)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_components(table(spark, sf_dir, "documents"))
