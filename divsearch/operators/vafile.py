"""Vector-approximation files over extended points.

Every dimension of the extended space is cut into 2^b intervals of equal width; a point's
approximation is its interval numbers.  Fitting is one aggregate scan, encoding one narrow
scan without a shuffle; the codes are a narrow table of small integers (Parquet packs them),
and search reads original vectors only for candidates.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import box_bounds
from ..functions.generators import UNROLL, Generator, generator
from ..functions.workload import QueryStats, allocate_bits, weights
from ..storage import stored
from . import arrays as ar
from . import boxes as bx
from .search import in_blocks, lift, prepared, projection, top_k


def _ext(i: int, d: int) -> Column:
    return F.col("f") if i == d else F.col("vec")[i]


def equal_width_grid(vmin: float, vmax: float, bits: int) -> list[float]:
    """Interval boundaries of one dimension."""
    return [vmin + (vmax - vmin) * j / (1 << bits) for j in range((1 << bits) + 1)]


def fit_ranges(lifted: DataFrame, d: int) -> list[tuple[float, float]]:
    """(least, greatest) of each extended dimension: one aggregate, d + 1 pairs."""
    row = lifted.agg(*[fn(_ext(i, d)).alias(f"{n}{i}") for i in range(d + 1) for n, fn in (("a", F.min), ("b", F.max))]).first()
    return [(row[f"a{i}"], row[f"b{i}"]) if row[f"a{i}"] is not None else (0.0, 0.0) for i in range(d + 1)]


def encode(lifted: DataFrame, ranges: list[tuple[float, float]], bits: list[int]) -> DataFrame:
    """(id, codes array<int>) of extended points."""
    d = len(bits) - 1
    codes = []
    for i, ((low, high), b) in enumerate(zip(ranges, bits)):
        width = (high - low) / (1 << b)
        cell = F.floor((_ext(i, d) - F.lit(low)) / F.lit(width)) if width > 0 else F.lit(0)
        codes.append(F.least(F.greatest(cell, F.lit(0)), F.lit((1 << b) - 1)).cast("int"))
    return lifted.select("id", F.array(*codes).alias("codes"))


def cell_box(ranges: list[tuple[float, float]], bits: list[int]) -> tuple[Column, Column]:
    """(lo, hi) of a row's ``codes``, a hair wider so that rounding never excludes a point."""
    lo, hi = [], []
    for i, ((low, high), b) in enumerate(zip(ranges, bits)):
        width, hair = (high - low) / (1 << b), 1e-12 * (abs(low) + abs(high))
        start = F.lit(low) + F.col("codes")[i] * F.lit(width)
        lo.append(start - F.lit(hair))
        hi.append(start + F.lit(width + hair))
    return F.array(*lo), F.array(*hi)


def code_text(bits: list[int]) -> Column:
    """A row's approximation as a bit string, dimensions in order."""
    return F.concat(*[F.lpad(F.bin(F.col("codes")[i]), b, "0") for i, b in enumerate(bits) if b > 0])


def pack_codes(bits: list[int]) -> Column:
    """The bit string as bytes, zero bits at the end."""
    text = code_text(bits)
    size = -(-sum(bits) // 8)
    padded = F.rpad(text, size * 8, "0")
    return F.unhex(F.concat(*[F.lpad(F.conv(F.substring(padded, 1 + 8 * j, 8), 2, 16), 2, "0") for j in range(size)]))


def unpack_codes(packed: Column, bits: list[int]) -> Column:
    """Interval numbers back from packed bytes."""
    size = -(-sum(bits) // 8)
    text = F.concat(*[F.lpad(F.conv(F.substring(F.hex(packed), 1 + 2 * j, 2), 16, 2), 8, "0") for j in range(size)])
    out, at = [], 1
    for b in bits:
        out.append(F.conv(F.substring(text, at, b), 2, 10).cast("int") if b else F.lit(0))
        at += b
    return F.array(*out)


def _bits(ranges: list[tuple[float, float]], bits: int, d: int, stats: QueryStats | None, most: int, allocate_f: bool) -> list[int]:
    if stats is None:
        return [bits] * (d + 1)
    w = weights(ranges, stats)
    return allocate_bits(w if allocate_f else [*w[:d], 0.0], bits * (d + 1), most)


@dataclass(frozen=True)
class VAFile:
    """Codes beside the lifted points they stand for, with the grid."""

    points: DataFrame  # id, vec, f
    codes: DataFrame  # id, codes
    ranges: list[tuple[float, float]]
    bits: list[int]
    gen: Generator
    d: int
    n: int

    @staticmethod
    def build(points: DataFrame, gen: str | Generator, bits: int = 12, allocation: str = "equal", stats: QueryStats | None = None,
              most_bits: int = 16, allocate_f: bool = True, policy: str = "reject") -> "VAFile":
        """``allocation='workload'`` gives the same total of bits by weight; ``allocate_f``
        False spends none on f, which separable bounds do not use."""
        gen = generator(gen)
        if allocation not in ("equal", "workload"):
            raise ValueError("allocation must be equal or workload")
        if allocation == "workload" and stats is None:
            raise ValueError("allocation='workload' needs workload statistics")
        points, d, n = prepared(points, gen, policy=policy)
        lifted = lift(points.select("id", "vec"), gen, d)
        ranges = fit_ranges(lifted, d)
        each = _bits(ranges, bits, d, stats if allocation == "workload" else None, most_bits, allocate_f)
        return VAFile(lifted, stored(encode(lifted, ranges, each), "codes"), ranges, each, gen, d, n)

    def regrid(self, bits: int, stats: QueryStats | None = None, most_bits: int = 16) -> "VAFile":
        """The same points and ranges under another number of bits; codes are made when read."""
        each = _bits(self.ranges, bits, self.d, stats, most_bits, True)
        return replace(self, codes=encode(self.points, self.ranges, each), bits=each)

    def _bounds(self, codes: DataFrame, vectors: DataFrame, bound: str, reach: DataFrame | None = None) -> DataFrame:
        """(qid, id, lb, ub) of every point's cell to every query, from codes alone; with
        ``reach`` (qid, t) those whose lower bound is within t."""
        lo, hi = cell_box(self.ranges, self.bits)
        # cells are decoded once below the join, not once per query above it
        cells = codes.select("id", lo.alias("lo"), hi.alias("hi"))
        if self.d > UNROLL:
            return bx.block_bounds(cells, vectors, self.gen, self.d, bound, reach)
        low, high = box_bounds(F.col("lo"), F.col("hi"), F.col("q"), F.col("v"), F.col("offset"), self.gen, self.d, bound)
        found = cells.join(vectors, how="cross").select("qid", "id", low.alias("lb"), high.alias("ub"))
        return found if reach is None else found.join(F.broadcast(reach), "qid", "left").where("t is null or lb <= t").drop("t")

    def bounds(self, queries: DataFrame, bound: str = "both") -> DataFrame:
        return in_blocks(queries, self.gen, self.d, lambda vectors: self._bounds(self.codes, vectors, bound))

    def _kth(self, bounds: DataFrame, k: int) -> DataFrame:
        """(qid, t): the k-th smallest upper bound, of queries that have as many."""
        rank = F.row_number().over(Window.partitionBy("qid").orderBy("ub"))
        few = bounds.select("qid", "ub").withColumn("r", rank).where(F.col("r") <= k)
        return few.groupBy("qid").agg(F.max("ub").alias("t"), F.count(F.lit(1)).alias("have")).where(F.col("have") >= k).select("qid", "t")

    def _seed(self, vectors: DataFrame, k: int, bound: str, rows: int | None = None) -> DataFrame:
        """(qid, t): the k-th smallest upper bound in a sample of about ``rows`` codes (by a
        hash of the id), for queries with k points in it: no k-th neighbour is beyond it."""
        share = min(1.0, (rows or 1000 + 100 * k) / max(1, self.n))
        few = self.codes.where(F.shiftrightunsigned(F.xxhash64("id"), 32) < int(share * (1 << 32)))
        return self._kth(self._bounds(few, vectors, bound), k)

    def _candidates(self, vectors: DataFrame, k: int, bound: str, theta_seed: str) -> DataFrame:
        if theta_seed == "sample":
            # points beyond a sample's threshold go during the scan; what is left is kept, so
            # that no bound is computed twice
            found = stored(self._bounds(self.codes, vectors, bound, stored(self._seed(vectors, k, bound), "seed")), "within")
        else:
            found = self._bounds(self.codes, vectors, bound)
        theta = F.broadcast(self._kth(found, k))
        return found.join(theta, "qid", "left").where("t is null or lb <= t").select("qid", "id", "lb")

    def candidates(self, queries: DataFrame, k: int, bound: str = "both", theta_seed: str = "sample") -> DataFrame:
        """Points whose lower bound is within the k-th smallest upper bound: (qid, id, lb).
        ``theta_seed='none'`` takes no threshold from a sample; the candidates are the same."""
        if k <= 0:
            raise ValueError("k must be positive")
        if theta_seed not in ("none", "sample"):
            raise ValueError("theta_seed must be none or sample")
        return in_blocks(queries, self.gen, self.d, lambda vectors: self._candidates(vectors, k, bound, theta_seed))

    def _refine(self, candidates: DataFrame, vectors: DataFrame) -> DataFrame:
        """(qid, id, distance, ...) of candidates, from original vectors."""
        score = projection(F.col("vec"), F.col("f"), F.col("v"), self.d) + F.col("offset")
        met = candidates.join(self.points, "id").join(vectors, "qid")
        return met.select(*candidates.columns, F.greatest(score, F.lit(0.0)).alias("distance"))

    def knn(self, queries: DataFrame, k: int, bound: str = "both", theta_seed: str = "sample", waves: bool = False, policy: str = "reject") -> DataFrame:
        """``waves`` refines candidates in the order of their lower bounds and stops beyond the
        k-th distance; else tasks filter cells and refine what is left at once, in arrays: by
        coarse cells very many points are candidates, too many to be written."""
        if k <= 0:
            raise ValueError("k must be positive")
        if theta_seed not in ("none", "sample"):
            raise ValueError("theta_seed must be none or sample")
        if not waves and theta_seed == "sample":
            laid = stored(self.codes.join(self.points, "id").select("id", "codes", "vec", "f"), "va", spread=True)
            find = lambda vectors: ar.search_cells(laid, self.n, vectors, self.ranges, self.bits, self.gen, self.d, bound, k)
            return in_blocks(queries, self.gen, self.d, lambda vectors: top_k(find(vectors), k), policy, ar.most_sent(self.d, k))

        def search(vectors: DataFrame) -> DataFrame:
            near = self._candidates(vectors, k, bound, theta_seed)
            return self._waves(near, vectors, k)[0] if waves else top_k(self._refine(near.select("qid", "id"), vectors), k)

        return in_blocks(queries, self.gen, self.d, search, policy)

    def _waves(self, near: DataFrame, vectors: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
        fetch = lambda wave: self._refine(wave.withColumnRenamed("key", "id"), vectors)
        return bx.in_waves(near.withColumnRenamed("id", "key"), fetch, k, first=2 * k)

    def visits(self, queries: DataFrame, k: int, bound: str = "both") -> DataFrame:
        """(qid, points, candidates, pruned, visited): candidates of the filter pass, the share
        of points that it prunes, and how many a scan in order of lower bounds reads that stops
        beyond the k-th distance (exactly those whose lower bound is within it)."""
        n = self.n

        def count(vectors: DataFrame) -> DataFrame:
            exact = stored(self._refine(self._candidates(vectors, k, bound, "sample"), vectors), "refined")
            kth = F.broadcast(top_k(exact, k).groupBy("qid").agg(F.max("distance").alias("dk")))
            return exact.join(kth, "qid").groupBy("qid").agg(
                F.lit(n).cast("long").alias("points"), F.count(F.lit(1)).alias("candidates"), (1 - F.count(F.lit(1)) / F.lit(max(n, 1))).alias("pruned"),
                F.count_if(F.col("lb") <= F.col("dk")).alias("visited"))

        return in_blocks(queries, self.gen, self.d, count)

    def range(self, queries: DataFrame, theta: float, bound: str = "both", policy: str = "reject") -> DataFrame:
        """Cells beyond theta are dropped, cells wholly within accepted, others refined."""
        if theta < 0:
            raise ValueError("theta must not be negative")

        def search(vectors: DataFrame) -> DataFrame:
            near = self._bounds(self.codes, vectors, bound).where(F.col("lb") <= theta).select("qid", "id", (F.col("ub") <= theta).alias("inside"))
            return self._refine(near, vectors).where(F.col("inside") | (F.col("distance") <= theta)).select("qid", "id", "distance")

        return in_blocks(queries, self.gen, self.d, search, policy)

    def append(self, more: DataFrame) -> "VAFile":
        """New points under the same grid; points outside it are an error, as their cells would
        not contain them."""
        more, d, n = prepared(more, self.gen)
        if not n:
            return self
        if self.needs_refit(more):
            raise ValueError("points lie outside the grid: build again")
        fresh = lift(more.select("id", "vec"), self.gen, self.d)
        return VAFile(self.points.unionByName(fresh), self.codes.unionByName(encode(fresh, self.ranges, self.bits)), self.ranges, self.bits, self.gen, self.d, self.n + n)

    def needs_refit(self, more: DataFrame) -> bool:
        outside = None
        for i, (low, high) in enumerate(self.ranges):
            bad = (_ext(i, self.d) < low) | (_ext(i, self.d) > high)
            outside = bad if outside is None else outside | bad
        return not lift(more.select("id", "vec"), self.gen, self.d).where(outside).isEmpty()
