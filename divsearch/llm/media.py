"""Media columns by content-defined chunking of payloads.

A text's payload is its UTF-8 bytes, padded with bytes 255 to a positive multiple of 576,
kept as 8-bit samples.  A rolling gear hash over the last 32 samples cuts it where its top
bits are zero, so equal passages give equal chunks wherever they stand.

Tables (all ordinary DataFrames; write them to keep them):

* ``manifests``: a row per document, with the length of its text and its payload's digest;
* ``chunk_refs``: a row per chunk of each payload, with the chunk's digest;
* ``links``: of the chunks that stand in several places, the place that lends its bytes and
  the places that borrow them, by one exchange on digests; chunks that stand once are not in it;
* ``bodies``: a row per distinct payload, with the ordered list of its chunks' lengths and the
  samples, compressed with a dictionary trained on a bounded sample of texts;
* what ``kept`` leaves of bodies is the chunk store: the bytes of each distinct chunk are
  there once, where it is lent from.

``reconstruct`` has the store give the chunks that it lends, joins these on digests with the
places that borrow them, and builds each payload from its ordered list of own and borrowed
chunks; a borrowed chunk that does not come is an error.  Chunks are checked against
their digests and the whole against the payload's digest (an error if it differs).  The stored
form is magic, counts, the list of chunk lengths and digests, then the samples; it does not
depend on the dictionary.  Texts that are equal share payload and stored form.

A body travels once, and beyond it only chunks that are shared.  A hot chunk is a hot join key
with a single lending row, and both sides of that join are plain exchanges, which adaptive
execution splits.  Places are keyed by half a payload's digest; where two payloads meet in
one, their chunks' digests tell them apart.

Defined cases: null text counts as empty (one padded block); repeated rows give repeated
results; null ids are allowed; empty table, empty result; extra columns are not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise, mix64, ship_code, table

UNIT, PAD = 576, b"\xff"
MAGIC = b"DSM1"
DIGEST = 16


@dataclass(frozen=True)
class Settings:
    least: int = 64
    most: int = 32768
    mask_bits: int = 6
    level: int = 13
    dictionary_bytes: int = 1 << 18
    sample: int = 1500  # texts from which the transport dictionary is trained
    seed: int = 576


_gears: dict[int, np.ndarray] = {}


def gear(seed: int) -> np.ndarray:
    """256 pseudo-random 32-bit values."""
    if seed not in _gears:
        _gears[seed] = np.random.Generator(np.random.PCG64(seed)).integers(0, 1 << 32, 256, dtype=np.uint32)
    return _gears[seed]


def payload_of(text: str | None) -> tuple[bytes, int]:
    """(payload, length of the text in UTF-8)."""
    raw = (text or "").encode()
    size = max(UNIT, -(-len(raw) // UNIT) * UNIT)
    return raw + PAD * (size - len(raw)), len(raw)


def cut_points(data: bytes, s: Settings) -> list[int]:
    """Ends of the chunks of ``data``.

    The gear hash at a sample is the sum of the gear values of the last 32 samples, each
    shifted left by its age; five doublings give it for all samples at once."""
    n = len(data)
    hits: list[int] = []
    block = 1 << 22
    for at in range(0, n, block):  # bounded memory for very long payloads
        h = gear(s.seed)[np.frombuffer(data, np.uint8, min(n, at + block) - max(0, at - 31), max(0, at - 31))]
        for k in (1, 2, 4, 8, 16):
            h[k:] += h[:-k] << np.uint32(k)
        found = np.nonzero(h >> np.uint32(32 - s.mask_bits) == 0)[0] + max(0, at - 31) + 1
        hits += found[found > at].tolist()
    ends, last = [], 0
    for cut in [*hits, n]:
        while cut - last > s.most:
            last += s.most
            ends.append(last)
        if cut - last >= s.least or (cut == n and cut > last):
            ends.append(cut)
            last = cut
    return ends


def chunks_of(data: bytes, s: Settings) -> list[bytes]:
    ends = cut_points(data, s)
    return [data[a:b] for a, b in zip([0, *ends], ends)]


def digest_of(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=DIGEST).digest()


def stored_form(chunks: list[bytes]) -> bytes:
    head = struct.pack("<4sIQ", MAGIC, len(chunks), sum(map(len, chunks)))
    return head + b"".join(struct.pack("<I", len(c)) + digest_of(c) for c in chunks) + b"".join(chunks)


def read_stored(data: bytes) -> bytes:
    """The payload in a stored form, every chunk verified."""
    magic, count, size = struct.unpack_from("<4sIQ", data)
    if magic != MAGIC:
        raise ValueError("not a stored payload")
    at, listed = 16, []
    for _ in range(count):
        listed.append((struct.unpack_from("<I", data, at)[0], data[at + 4:at + 4 + DIGEST]))
        at += 4 + DIGEST
    parts = []
    for length, digest in listed:
        parts.append(data[at:at + length])
        if digest_of(parts[-1]) != digest:
            raise ValueError("a chunk differs from its digest")
        at += length
    payload = b"".join(parts)
    if len(payload) != size or at != len(data):
        raise ValueError("sizes differ")
    return payload


def feature_of(payload: bytes, chunks: int) -> str:
    """Chunk count, mean, spread, and crossings of the middle level of the samples."""
    x = np.frombuffer(payload, np.uint8)
    hist = np.bincount(x, minlength=256).astype(object)
    total, square = int(sum(hist * range(256))), int(sum(hist * [i * i for i in range(256)]))
    n = len(x)
    high = x >= 128
    return f"chunks={chunks};mean={1000 * total // n};var={(n * square - total * total) // (n * n)};cross={int((high[1:] != high[:-1]).sum())}"


def transport_dictionary(docs: DataFrame, text_col: str, s: Settings) -> bytes:
    """Compression dictionary from a bounded sample of texts (empty if there are too few)."""
    import zstandard

    # about ``sample`` rows, those of smallest hash, by a threshold: no task or driver
    # holds more than the sample
    known = docs.select(F.col(text_col).alias("t"), mix64(F.col(text_col), seed=s.seed).alias("h")).where("t is not null")
    share = min(1.0, s.sample / max(1, docs.count()))
    rows = known.where(F.shiftrightunsigned("h", 32) < int(share * (1 << 32))).collect()
    texts = [t for t, _ in sorted(set(map(tuple, rows)), key=lambda r: (r[1], r[0]))]
    parts = [c for t in texts for c in chunks_of(payload_of(t)[0], s)]
    if sum(map(len, parts)) < 4 * s.dictionary_bytes:
        return b""
    return zstandard.train_dictionary(s.dictionary_bytes, parts).as_bytes()


def source_of(key: bytes) -> int:
    """Half the digest of a payload, as a number that names it in joins."""
    return struct.unpack_from("<q", key)[0]


class Seen:
    """Payloads that a task has met: a copy beside its first is not sent again."""

    def __init__(self, most: int = 1 << 18):
        self.keys: set[bytes] = set()
        self.most = most

    def new(self, key: bytes) -> bool:
        if key in self.keys:
            return False
        if len(self.keys) >= self.most:
            self.keys.clear()
        self.keys.add(key)
        return True


def manifests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ``n_bytes``, ``pkey``) of every document."""
    ship_code(docs.sparkSession)
    schema = T.StructType([
        T.StructField("id", docs.schema[id_col].dataType), T.StructField("n_bytes", T.LongType()), T.StructField("pkey", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [payload_of(text) for text in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([size for _, size in found], pa.int64()), pa.array([digest_of(data) for data, _ in found], pa.binary())],
                names=["id", "n_bytes", "pkey"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def chunk_refs(docs: DataFrame, text_col: str = "text", s: Settings = Settings()) -> DataFrame:
    """(``digest``, ``src``, ``seq``) of every chunk of every payload; a task leaves out copies
    of payloads that it has met."""
    ship_code(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = Seen()
        for b in batches:
            for at in range(0, b.num_rows, 512):
                digests, sources, counts = [], [], []
                for text in b.column(0).slice(at, 512).to_pylist():
                    data = payload_of(text)[0]
                    key = digest_of(data)
                    if seen.new(key):
                        parts = chunks_of(data, s)
                        digests += map(digest_of, parts)
                        sources.append(source_of(key))
                        counts.append(len(parts))
                if digests:
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(digests, pa.binary()), pa.array(np.repeat(np.array(sources, np.int64), counts)),
                         pa.array(np.concatenate([np.arange(n, dtype=np.int32) for n in counts]))], names=["digest", "src", "seq"])

    return docs.select(text_col).mapInArrow(run, "digest binary, src bigint, seq int")


def bodies(docs: DataFrame, dictionary: bytes, text_col: str = "text", s: Settings = Settings()) -> DataFrame:
    """(``src``, ``pkey``, ``body``) of every distinct payload, by ``src``; ``body`` is the
    compressed list of the lengths of the ordered chunks, then the samples."""
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(dictionary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, pack = Seen(), packer(sent.value, s)
        for b in batches:
            for at in range(0, b.num_rows, 512):
                keys, packed = [], []
                for text in b.column(0).slice(at, 512).to_pylist():
                    data = payload_of(text)[0]
                    key = digest_of(data)
                    if seen.new(key):
                        ends = cut_points(data, s)
                        lengths = np.diff(ends, prepend=0).astype("<u4").tobytes()
                        keys.append(key)
                        packed.append(pack(struct.pack("<I", len(ends)) + lengths + data))
                if keys:
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(map(source_of, keys), pa.int64()), pa.array(keys, pa.binary()), pa.array(packed, pa.binary())],
                        names=["src", "pkey", "body"])

    # the condition, which joins would add, makes the exchange the same in both its uses: it runs once
    sent_once = docs.select(text_col).mapInArrow(run, "src bigint, pkey binary, body binary").where("src is not null").repartition("src")
    return sent_once.groupBy("src", "pkey").agg(F.first("body").alias("body"))


def packer(dictionary: bytes, s: Settings):
    """Function that compresses bytes for transport."""
    import zstandard

    known = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    if known:
        known.precompute_compress(level=s.level)
    return zstandard.ZstdCompressor(level=s.level, dict_data=known, write_checksum=False, write_dict_id=False).compress


def unpacker(dictionary: bytes):
    import zstandard

    return zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None).decompress


def opened(body: bytes) -> list[bytes]:
    """The ordered chunks in an unpacked body."""
    count = struct.unpack_from("<I", body)[0]
    ends = 4 + 4 * count + np.cumsum(np.frombuffer(body, "<u4", count, 4), dtype=np.int64)
    return [body[a:b] for a, b in zip([4 + 4 * count, *ends.tolist()], ends.tolist())]


def kept(body: bytes, lacks: list) -> list[bytes | None]:
    """What the chunk store keeps of an unpacked body: its ordered chunks, without those that
    stand elsewhere (None)."""
    parts = opened(body)
    for place in lacks or ():
        at = place["seq"]
        # else the place is one of another payload of this source
        if at < len(parts) and parts[at] is not None and digest_of(parts[at]) == place["digest"]:
            parts[at] = None
    return parts


def stored_bytes(docs: DataFrame, text_col: str = "text", s: Settings = Settings()) -> tuple[int, int]:
    """(bytes of the distinct payloads, bytes of the distinct chunks): their difference is
    what chunks save beyond equal payloads."""
    ship_code(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for text in b.column(0).to_pylist():
                data = payload_of(text)[0]
                parts = chunks_of(data, s)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([True] + [False] * len(parts)), pa.array([digest_of(x) for x in (data, *parts)], pa.binary()),
                     pa.array([len(x) for x in (data, *parts)], pa.int64())], names=["whole", "digest", "n"])

    rows = docs.select(text_col).mapInArrow(run, "whole boolean, digest binary, n bigint").distinct()
    sizes = {r["whole"]: r["n"] for r in rows.groupBy("whole").agg(F.sum("n").alias("n")).collect()}
    return sizes.get(True, 0), sizes.get(False, 0)


def links(refs: DataFrame) -> DataFrame:
    """(``digest``, ``src``, ``seq``, ``lends``): of each chunk that stands in several places,
    the least place, which lends its bytes, and the others, which borrow them."""
    ship_code(refs.sparkSession)
    placed = refs.select("digest", "src", "seq").repartition("digest").sortWithinPartitions("digest", "src", "seq")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, last, given = None, None, False  # lending place, place before, whether the former is out
        for b in batches:
            out = []
            for place in zip(*(c.to_pylist() for c in b.columns)):
                if first is None or place[0] != first[0]:
                    first, given = place, False
                elif place != last:
                    if not given:
                        out.append((*first, True))
                        given = True
                    out.append((*place, False))
                last = place
            if out:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, kind) for c, kind in zip(zip(*out), (pa.binary(), pa.int64(), pa.int32(), pa.bool_()))],
                    names=["digest", "src", "seq", "lends"])

    return placed.mapInArrow(run, "digest binary, src bigint, seq int, lends boolean")


def lent_chunks(held: DataFrame, linked: DataFrame, dictionary: bytes, s: Settings = Settings()) -> DataFrame:
    """(``digest``, ``packed``) of every chunk that a body of the store lends."""
    ship_code(held.sparkSession)
    sent = held.sparkSession.sparkContext.broadcast(dictionary)
    places = F.struct("seq", "digest")
    lends = linked.groupBy("src").agg(F.collect_list(F.when(F.col("lends"), places)).alias("out"), F.collect_list(F.when(~F.col("lends"), places)).alias("lacks")).where(F.size("out") > 0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack, unpack = packer(sent.value, s), unpacker(sent.value)
        for b in batches:
            for at in range(0, b.num_rows, 512):
                digests, packed = [], []
                for body, out, lacks in zip(*(c.slice(at, 512).to_pylist() for c in b.columns)):
                    parts = kept(unpack(body), [place for place in lacks if place not in out])  # both only where payloads meet in one source
                    for place in out:
                        mine = parts[place["seq"]] if place["seq"] < len(parts) else None
                        if mine is not None and digest_of(mine) == place["digest"]:
                            digests.append(place["digest"])
                            packed.append(pack(mine))
                yield pa.RecordBatch.from_arrays([pa.array(digests, pa.binary()), pa.array(packed, pa.binary())], names=["digest", "packed"])

    return held.join(lends, "src").select("body", "out", "lacks").mapInArrow(run, "digest binary, packed binary")


def reconstruct(held: DataFrame, linked: DataFrame, dictionary: bytes, s: Settings = Settings()) -> DataFrame:
    """Stored form and features of each distinct payload of ``held``, from the chunk store: its
    ordered own and borrowed chunks."""
    ship_code(held.sparkSession)
    sent = held.sparkSession.sparkContext.broadcast(dictionary)
    # a place whose chunk nobody lends stays in the list: its payload cannot be built
    borrowed = linked.where("not lends").select("src", "seq", "digest").join(lent_chunks(held, linked, dictionary, s), "digest", "left").groupBy("src").agg(
        F.collect_list(F.when(F.col("packed").isNotNull(), F.struct("seq", "digest", "packed"))).alias("got"), F.collect_list(F.struct("seq", "digest")).alias("lacks"))
    schema = T.StructType([
        T.StructField("pkey", T.BinaryType()), T.StructField("payload_bytes", T.LongType()), T.StructField("payload_sha256", T.BinaryType()),
        T.StructField("tail_crc32", T.LongType()), T.StructField("media_bytes", T.LongType()), T.StructField("media_sha256", T.BinaryType()),
        T.StructField("feature", T.StringType())])
    kinds = [pa.binary(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.binary(), pa.string()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = unpacker(sent.value)

        def finish(key, body, got, lacks):
            body = unpack(body)
            parts, digests = kept(body, lacks), [digest_of(p) for p in opened(body)]
            lent = {(place["seq"], place["digest"]): place["packed"] for place in got or ()}
            for at, digest in enumerate(digests):
                if parts[at] is None:
                    if (at, digest) not in lent:
                        raise ValueError("a borrowed chunk is missing")
                    parts[at] = unpack(lent[at, digest])
                    if digest_of(parts[at]) != digest:
                        raise ValueError("a chunk differs from its digest")
            media = stored_form(parts)
            payload = read_stored(media)
            if digest_of(payload) != key:
                raise ValueError("a payload differs from its digest")
            return (key, len(payload), hashlib.sha256(payload).digest(), zlib.crc32(payload[-32:]),
                    len(media), hashlib.sha256(media).digest(), feature_of(payload, len(parts)))

        for b in batches:
            for at in range(0, b.num_rows, 512):
                rows = [finish(*row) for row in zip(*(c.slice(at, 512).to_pylist() for c in b.columns))]
                yield pa.RecordBatch.from_arrays([pa.array(col, kind) for col, kind in zip(zip(*rows), kinds)], names=schema.names)

    return held.join(borrowed, "src", "left").select("pkey", "body", "got", "lacks").mapInArrow(run, schema)


def media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", s: Settings = Settings()) -> DataFrame:
    """One row per document: id, ``n_bytes`` and what was read back."""
    dictionary = transport_dictionary(docs, text_col, s)
    linked = materialise(links(chunk_refs(docs, text_col, s)), "media-links")
    read = reconstruct(bodies(docs, dictionary, text_col, s), linked, dictionary, s)
    return manifests(docs, id_col, text_col).select(F.col("id").alias(id_col), "n_bytes", F.col("pkey").alias("k")).join(
        read, F.col("k") == F.col("pkey")
    ).select(
        id_col, "n_bytes", "payload_bytes", F.lower(F.hex("payload_sha256")).alias("payload_sha256"), "tail_crc32",
        "media_bytes", F.lower(F.hex("media_sha256")).alias("media_sha256"), "feature")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media(table(spark, sf_dir, "documents"))
