"""Vectors from the given tables: the experiments' data sets re-expressed."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import storage
from ..shipping import ship_code

LETTERS = "abcdefghijklmnopqrstuvwxyz"


def stored(make: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """Vectors are written once to the shared folder before they are indexed: else every use
    of a coordinate would repeat the expressions that made the array."""
    @wraps(make)
    def run(*args, **options) -> DataFrame:
        return storage.stored(make(*args, **options), make.__name__, spread=True)

    return run


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def smoothed(counts: list[Column], alpha: float = 1.0) -> Column:
    """Counts plus alpha each, as shares of their sum."""
    return shares(F.array(*[c.cast("double") + F.lit(alpha) for c in counts]))


def shares(values: Column) -> Column:
    """An array over its sum.  The fold over one element binds the array to a variable, so
    that it is made once and not for every element."""
    whole = lambda a: F.aggregate(a, F.lit(0.0), lambda s, y: s + y)
    return F.aggregate(F.array(values), F.array().cast("array<double>"), lambda _, a: F.transform(a, lambda x: x / whole(a)))


def letter_shares(df: DataFrame, text: Column, alpha: float = 1.0) -> Column:
    """Shares of the 26 letters (either case) in a text of ``df``, ``alpha`` added to each count;
    a null text has none.  Bytes are counted in one pass: no letter is a part of another
    character in UTF-8."""
    ship_code(df.sparkSession)
    kind = np.full(256, 26, dtype=np.uint8)
    for i, c in enumerate(LETTERS):
        kind[[ord(c), ord(c.upper())]] = i

    def count(texts: pa.Array) -> pa.Array:
        texts = pc.fill_null(texts.cast(pa.large_binary()), b"")
        at = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset:texts.offset + len(texts) + 1]
        data = texts.buffers()[2]
        codes = kind[np.frombuffer(data, dtype=np.uint8)] if data is not None and data.size else np.zeros(0, dtype=np.uint8)
        n = np.stack([np.bincount(codes[a:b], minlength=27)[:26] for a, b in zip(at, at[1:])]) + alpha if len(texts) else np.zeros((0, 26))
        shares = (n / n.sum(axis=1, keepdims=True)).ravel()
        return pa.ListArray.from_arrays(pa.array(np.arange(0, 26 * len(texts) + 1, 26), pa.int32()), pa.array(shares))

    return F.arrow_udf(count, "array<double>")(text)


@stored
def letter_hist(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """26-letter distributions of texts (id, vec)."""
    return df.select(F.col(id_col).cast("bigint").alias("id"), letter_shares(df, F.col(text_col)).alias("vec"))


def positions(df: DataFrame, order: list[str]) -> DataFrame:
    """Add ``pos``, the global row number from 0, without gathering rows in one task: range
    partition, number inside partitions, add the broadcast sizes of those before (one row a
    partition)."""
    # written: numbers and sizes must come from one and the same partitioning
    placed = storage.stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__p", F.spark_partition_id()).withColumn(
        "__m", F.monotonically_increasing_id()))
    inner = F.col("__m") - F.shiftleft(F.col("__p").cast("long"), 33)
    sizes = placed.groupBy("__p").count()
    before = F.coalesce(F.sum("count").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select(F.col("__p").alias("__q"), before.alias("__o"))
    return placed.join(F.broadcast(offsets), F.col("__p") == F.col("__q")).withColumn("pos", F.col("__o") + inner).drop("__p", "__q", "__m", "__o")


SHIP_ORDER = ["l_shipdate", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity"]


def ship_category() -> Column:
    """0 to 71: return flag (A, N, R), line status, month of shipping."""
    flag = F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 1).otherwise(2)
    return 24 * flag + 12 * (F.col("l_linestatus") == "O").cast("int") + F.month("l_shipdate") - 1


def windows_of(rows: DataFrame, categories: int, width: int, step: int) -> DataFrame:
    """(id, counts) over ``width`` consecutive positions, every ``step``; rows are (pos, cat).

    Panes of ``step`` rows are counted by one aggregate; a window is a sum of neighbouring
    panes, reached by sending each pane to the windows that hold it."""
    panes = width // step
    cells = rows.groupBy(F.floor(F.col("pos") / step).alias("pane"), "cat").count()
    last = rows.agg((F.floor((F.max("pos") + 1 - width) / step)).alias("last"))
    spread = cells.select("cat", "count", F.explode(F.sequence(F.col("pane") - (panes - 1), F.col("pane"))).alias("id"))
    sums = spread.join(F.broadcast(last), how="cross").where("id >= 0 and id <= last").groupBy("id", "cat").agg(F.sum("count").alias("n"))
    per = sums.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("cat", "n"))).alias("m"))
    return per.select("id", F.array(*[F.coalesce(F.col("m")[c], F.lit(0)) for c in range(categories)]).alias("counts"))


@stored
def ship_windows(spark: SparkSession, sf_dir: str, width: int = 500, step: int = 10) -> DataFrame:
    """72-category distributions over sliding row windows of line items in shipping order."""
    items = positions(read(spark, sf_dir, "lineitem").select(*SHIP_ORDER, "l_returnflag", "l_linestatus"), SHIP_ORDER)
    counts = windows_of(items.select("pos", ship_category().alias("cat")), 72, width, step)
    return counts.select("id", smoothed([F.col("counts")[i] for i in range(72)]).alias("vec"))


def event_types(events: DataFrame) -> list[str]:
    """All types that occur: they are the width of vectors and pivots."""
    return sorted(r[0] for r in events.select("event_type").where("event_type is not null").distinct().collect())


@stored
def event_windows(spark: SparkSession, sf_dir: str, width: int = 500, step: int = 10) -> DataFrame:
    """Distributions over (type, two-hour slot) in row windows of events: 60 categories where
    there are five types."""
    events = read(spark, sf_dir, "events").select("ts", "event_id", "event_type")
    types = event_types(events)
    known = F.array(*map(F.lit, types)) if types else F.array().cast("array<string>")
    cat = (F.array_position(known, F.col("event_type")) - 1) * 12 + F.floor(F.hour("ts") / 2)
    rows = positions(events.where("event_type is not null"), ["ts", "event_id"])
    counts = windows_of(rows.select("pos", cat.cast("int").alias("cat")), 12 * len(types), width, step)
    return counts.select("id", smoothed([F.col("counts")[i] for i in range(12 * len(types))]).alias("vec"))


def customer_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    items, orders = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("cust"), F.col("l_partkey").alias("part"))


def field_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, n0..n7): a customer's line items by band of part size."""
    part = read(spark, sf_dir, "part").select("p_partkey", F.floor((F.col("p_size") - 1) * 8 / 50).cast("int").alias("band"))
    rows = customer_parts(spark, sf_dir).join(part, F.col("part") == F.col("p_partkey"))
    hist = rows.groupBy("cust").agg(*[F.count_if(F.col("band") == b).alias(f"n{b}") for b in range(8)])
    every = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"))
    return every.join(hist, F.col("id") == F.col("cust"), "left").select("id", *[F.coalesce(f"n{b}", F.lit(0)).alias(f"n{b}") for b in range(8)])


@stored
def customer_fields(spark: SparkSession, sf_dir: str) -> DataFrame:
    """8-band distributions of customers (id, vec)."""
    return field_counts(spark, sf_dir).select("id", smoothed([F.col(f"n{b}") for b in range(8)]).alias("vec"))


#: Pairs that a task sorts at once, and that a part of them holds about.
PAIR_ROWS, PART_PAIRS = 1 << 22, 1 << 21


def co_customers(spark: SparkSession, sf_dir: str, shared: int = 6, buyers: int = 1000) -> DataFrame:
    """(src, dst), src < dst: customers with at least ``shared`` distinct parts in common.
    Pairs come from the part, so work is the sum of squared buyers a part, not all pairs.

    Most pairs share one part only and an aggregate would send each as a row.  Tasks make the
    pairs of their parts in arrays and send them sorted, as compressed differences, dealt by the
    first customer.  A part with more than ``buyers`` rows is dealt to several keys and joined."""
    ship_code(spark)
    owns = storage.stored(customer_parts(spark, sf_dir), "owns")
    sizes = storage.stored(owns.groupBy("part").count(), "buyers")
    low, high = owns.agg(F.min("cust"), F.max("cust")).first()
    pairs, some_hot = sizes.agg(F.sum(F.col("count") * F.col("count") / 2), F.max("count") > buyers).first()
    hot = sizes.where(F.col("count") > buyers).select("part", F.ceil(F.col("count") / buyers).cast("int").alias("salts"))
    if low is None or low < 0 or high >= 1 << 32:  # a pair is not one number
        hot, some_hot = sizes.select("part", F.ceil(F.col("count") / buyers).cast("int").alias("salts")), True
    if some_hot:
        rows = owns.distinct().join(hot, "part")
        one = rows.select("part", "cust", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"))
        other = rows.select("part", F.col("cust").alias("other"), F.pmod(F.xxhash64("cust"), F.col("salts")).cast("int").alias("salt"))
        met = one.join(other, ["part", "salt"]).where(F.col("cust") < F.col("other"))
        if low is None or low < 0 or high >= 1 << 32:
            return met.groupBy("cust", "other").count().where(F.col("count") >= shared).select(F.col("cust").alias("src"), F.col("other").alias("dst"))
        owns = owns.join(hot.select("part"), "part", "left_anti")
    buckets = int(min(65536, max(1, -(-(pairs or 0) // PART_PAIRS))))

    def pack(keys: list[np.ndarray]) -> pa.RecordBatch:
        """Sorted pairs of each bucket as differences, byte by byte."""
        every = np.concatenate(keys)
        to = (((every >> np.uint64(32)) * np.uint64(2654435761) % np.uint64(1 << 32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.uint16)
        every = every[np.argsort(to, kind="stable")]
        ends, codec, out = np.append(0, np.cumsum(np.bincount(to, minlength=buckets))), pa.Codec("zstd", 1), []
        for i in range(buckets):
            part = np.sort(every[ends[i]:ends[i + 1]])
            if len(part):
                out.append((i, len(part), codec.compress(np.diff(part, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T.tobytes(), asbytes=True)))
        return pa.RecordBatch.from_arrays([pa.array([o[c] for o in out], t) for c, t in enumerate((pa.int32(), pa.int64(), pa.binary()))], names=["bucket", "n", "data"])

    def packed(keys: Iterator[np.ndarray]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for k in keys:
            held.append(k)
            n += len(k)
            if n >= PAIR_ROWS:
                yield pack(held)
                held, n = [], 0
        if n:
            yield pack(held)

    def of_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[np.ndarray]:
        """Pairs of the customers of a part; rows come in the order of (part, cust)."""
        part, cust = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        for b in batches:
            part = np.concatenate([part, b.column(0).to_numpy()])
            cust = np.concatenate([cust, b.column(1).to_numpy()])
            done = int(np.searchsorted(part, part[-1])) if len(part) else 0  # the last part may go on
            yield combined(part[:done], cust[:done])
            part, cust = part[done:], cust[done:]
        yield combined(part, cust)

    def combined(part: np.ndarray, cust: np.ndarray) -> np.ndarray:
        first = np.append(True, (part[1:] != part[:-1]) | (cust[1:] != cust[:-1]))[:len(part)]
        part, cust = part[first], cust[first].astype(np.uint64)  # each customer once a part
        after = np.searchsorted(part, part, side="right") - np.arange(len(part)) - 1
        left = np.repeat(np.arange(len(part)), after)
        right = left + 1 + np.arange(len(left)) - np.repeat(np.cumsum(after) - after, after)
        return cust[left] << np.uint64(32) | cust[right]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, parts = pa.Codec("zstd", 1), []
        for b in batches:
            for n, data in zip(b.column(1).to_pylist(), b.column(2)):
                planes = np.frombuffer(codec.decompress(data.as_buffer(), 8 * n), dtype=np.uint8).reshape(8, n)
                parts.append(np.cumsum(np.ascontiguousarray(planes.T).view(np.uint64).ravel(), dtype=np.uint64))
        if parts:
            keys = np.sort(np.concatenate(parts))
            at = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
            found = keys[at[np.diff(at, append=len(keys)) >= shared]]
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in (found >> np.uint64(32), found & np.uint64((1 << 32) - 1))], names=["src", "dst"])

    schema = "bucket int, n bigint, data binary"
    rows = owns.select(F.col("part").cast("bigint").alias("part"), F.col("cust").cast("bigint").alias("cust"))
    sent = rows.repartition("part").sortWithinPartitions("part", "cust").mapInArrow(lambda b: packed(of_parts(b)), schema)
    if some_hot:
        key = lambda b: b.column(0).to_numpy().astype(np.uint64) << np.uint64(32) | b.column(1).to_numpy().astype(np.uint64)
        sent = sent.unionByName(met.select(F.col("cust").cast("bigint"), F.col("other").cast("bigint")).mapInArrow(lambda bs: packed(key(b) for b in bs), schema))
    return sent.repartition(buckets, "bucket").mapInArrow(count, "src bigint, dst bigint")


@stored
def hop_average(points: DataFrame, edges: DataFrame, hops: int, d: int) -> DataFrame:
    """Mean vector over everything within ``hops`` edges, oneself included, all alike.

    A frontier join per hop, stopped when nothing new is reached; lineage is cut each hop."""
    cut_lineage = storage.stored
    both = edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    reach = points.select(F.col("id").alias("root"), F.col("id").alias("node"))
    front = reach
    for _ in range(hops):
        step = front.join(both, F.col("node") == F.col("src")).select("root", F.col("dst").alias("node")).distinct()
        front = cut_lineage(step.join(reach, ["root", "node"], "left_anti"))
        if front.isEmpty():
            break
        reach = cut_lineage(reach.unionByName(front))
    near = reach.join(points.select(F.col("id").alias("node"), "vec"), "node")
    mean = near.groupBy("root").agg(*[F.avg(F.col("vec")[i]).alias(f"m{i}") for i in range(d)])
    return mean.select(F.col("root").alias("id"), F.array(*[F.col(f"m{i}") for i in range(d)]).alias("vec"))


@stored
def lineitem_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-uniform 4-dimensional measures of line items; id is the shipping position."""
    cols = [*SHIP_ORDER, "l_extendedprice", "l_discount", "l_tax"]
    rows = positions(read(spark, sf_dir, "lineitem").select(*cols), SHIP_ORDER)
    return rows.select(F.col("pos").alias("id"), F.array(
        F.col("l_quantity") / 50, F.col("l_extendedprice") / 105000, (F.col("l_discount") + 0.01) / 0.11, (F.col("l_tax") + 0.01) / 0.09).alias("vec"))


@stored
def lineitem_box8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 8-dimensional variant, with measures of part, order and supplier."""
    cols = [*SHIP_ORDER, "l_extendedprice", "l_discount", "l_tax"]
    rows = positions(read(spark, sf_dir, "lineitem").select(*cols), SHIP_ORDER)
    part = read(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    supp = read(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal")
    wide = rows.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    return wide.select(F.col("pos").alias("id"), F.array(
        F.col("l_quantity") / 50, F.col("l_extendedprice") / 105000, (F.col("l_discount") + 0.01) / 0.11, (F.col("l_tax") + 0.01) / 0.09,
        F.col("p_size") / 50, F.col("p_retailprice") / 1000, F.col("o_totalprice") / 500000, (F.col("s_acctbal") + 1000) / 11000).alias("vec"))


def uniform(seed: str, key: Column, i) -> Column:
    """Portable pseudo-random share in [0, 1): the first 8 hex digits of an md5."""
    text = F.concat_ws("|", F.lit(seed), key.cast("string"), F.lit(str(i)))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def dealt(ids: DataFrame) -> DataFrame:
    """Keys dealt to all cores before vectors are made of them: a small file is one task."""
    return ids.repartition(min(storage.MOST_FILES, ids.sparkSession.sparkContext.defaultParallelism))


@stored
def md5_uniform(ids: DataFrame, d: int, seed: str = "u") -> DataFrame:
    """Uniform vectors in [0.001, 1) keyed by id, to 6 digits."""
    return dealt(ids).select("id", F.array(*[F.round(0.001 + 0.999 * uniform(seed, F.col("id"), i), 6) for i in range(d)]).alias("vec"))


@stored
def md5_mixture(ids: DataFrame, d: int, seed: str = "g", components: int = 4, noise: float = 0.01) -> DataFrame:
    """Gaussian mixture with uniform noise, clipped to [0.001, 1], to 6 digits.  Centres are
    uniform, variances uniform in [0, 0.5]; normals by the Box-Muller transform."""
    comp = F.floor(uniform(seed + "c", F.col("id"), 0) * components).cast("int").alias("__comp")
    noise = (uniform(seed + "n", F.col("id"), 0) < noise).alias("__noise")
    # centres and spreads are constants of a component: a row only looks them up
    of = lambda make: F.array(*[make(F.lit(c)) for c in range(components)])[F.col("__comp")]
    parts = []
    for i in range(d):
        centre, spread = of(lambda c: uniform(seed + "m", c, i)), of(lambda c: F.sqrt(0.5 * uniform(seed + "s", c, i)))  # noqa: B023
        u1, u2 = uniform(seed + "a", F.col("id"), i), uniform(seed + "b", F.col("id"), i)
        normal = F.sqrt(-2 * F.ln(1 - u1)) * F.cos(2 * 3.141592653589793 * u2)
        value = F.when(F.col("__noise"), 0.001 + 0.999 * u1).otherwise(F.least(F.greatest(centre + spread * normal, F.lit(0.001)), F.lit(1.0)))
        parts.append(F.round(value, 6))
    return dealt(ids).select("id", comp, noise).select("id", F.array(*parts).alias("vec"))


def order_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"))


@stored
def user_spectrum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """24-hour spectra of users: summed values per hour plus 1."""
    events = read(spark, sf_dir, "events")
    sums = events.groupBy(F.col("user_id").alias("id")).agg(*[F.sum(F.when(F.hour("ts") == h, F.col("value")).otherwise(0.0)).alias(f"h{h}") for h in range(24)])
    return sums.select("id", F.array(*[F.col(f"h{h}") + 1 for h in range(24)]).alias("vec"))


@stored
def user_matrix3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packed 3x3 covariances of (value / 100, hour / 24, weekday / 7) per user, plus 0.01 on
    the diagonal."""
    xs = [F.col("value") / 100, F.hour("ts") / 24, F.dayofweek("ts") / 7]
    pair = lambda i, j: F.avg(xs[i] * xs[j]) - F.avg(xs[i]) * F.avg(xs[j]) + (0.01 if i == j else 0.0)
    return read(spark, sf_dir, "events").groupBy(F.col("user_id").alias("id")).agg(F.array(*[pair(i, j) for i in range(3) for j in range(i, 3)]).alias("vec"))


@stored
def user_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packed 2x2 covariances of (value / 100, hour / 24) per user, plus 0.01 on the diagonal."""
    x, y = F.col("value") / 100, F.hour("ts") / 24
    return read(spark, sf_dir, "events").groupBy(F.col("user_id").alias("id")).agg(
        F.array(F.avg(x * x) - F.avg(x) * F.avg(x) + 0.01, F.avg(x * y) - F.avg(x) * F.avg(y), F.avg(y * y) - F.avg(y) * F.avg(y) + 0.01).alias("vec"))


@stored
def embed_raw(spark: SparkSession, sf_dir: str, d: int = 64) -> DataFrame:
    return read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.array(*[F.col("embedding")[i].cast("double") for i in range(d)]).alias("vec"))


@stored
def embed_simplex(spark: SparkSession, sf_dir: str, d: int = 16, tau: float = 8.0) -> DataFrame:
    """Softmax of the first d coordinates."""
    return embed_raw(spark, sf_dir, d).select("id", shares(F.transform("vec", lambda x: F.exp(tau * x))).alias("vec"))


def query_set(points: DataFrame, remainder: int = 0) -> DataFrame:
    """(qid, vec): every point whose id is divisible by 20 (or leaves another remainder)."""
    return points.where(F.col("id") % 20 == remainder).select(F.col("id").alias("qid"), "vec")


def workload_sample(points: DataFrame) -> DataFrame:
    """(qid, vec): points that stand for queries seen before, none of them in ``query_set``."""
    return query_set(points, 10)


def query_sample(points: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """(qid, vec): the n points of least md5, the same in any engine."""
    key = F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("id").cast("string")))
    return points.orderBy(key, "id").limit(n).select(F.col("id").alias("qid"), "vec")


def query_log(points: DataFrame, spark: SparkSession, sf_dir: str) -> DataFrame:
    """(ts, qid, vec): events as queries for the point of their user's id."""
    events = read(spark, sf_dir, "events").select("ts", F.col("event_id").alias("qid"), F.col("user_id").alias("id"))
    return events.join(points, "id").select("ts", "qid", "vec")
