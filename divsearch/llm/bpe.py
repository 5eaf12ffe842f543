"""Byte-level BPE encoding and decoding with the tiktoken library.

The vocabulary is a rank file on local disk (a parameter; every executor has the
tokenizer package).  Long texts are cut at safe boundaries before encoding: a
space between two letters always starts a new match of the pattern, whatever
stands around it, so the pieces encode to the same ids as the whole.  A long text
without such a boundary is walked match by match.  Decoding joins raw bytes and
never assumes that a token is valid UTF-8.

Defined cases: a null text counts as empty (no tokens, hash of nothing); special
strings are ordinary text; rows are independent, so ties, repeated rows, empty
tables and extra columns need no rule.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import ship_code, table

RANK_FILE = "byte_bpe_50k.tiktoken"
#: Texts above this many characters are cut; the parts have about this length.
LONG = 1 << 16

_SAFE = regex.compile(r"(?<=\p{L}) (?=\p{L})")
_codecs: dict[str, "Codec"] = {}


def default_path() -> str:
    from divsearch import _tokenizer_assets

    return _tokenizer_assets.path(RANK_FILE)


class Codec:
    """Encoder and decoder over one rank file."""

    def __init__(self, path: str, pattern: str, long: int = LONG):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
        self._enc = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self._bytes = {rank: token for token, rank in ranks.items()}
        self._match, self._long = regex.compile(pattern), long

    def parts(self, text: str) -> Iterator[str]:
        """Consecutive parts of ``text`` whose ids, joined, are the text's ids."""
        at = 0
        while len(text) - at > self._long:
            cut = _SAFE.search(text, at + self._long // 2, at + self._long)
            if cut:
                yield text[at:cut.start()]
                at = cut.start()
                continue
            # no safe boundary in reach: the pattern's own matches up to the next one
            stop = _SAFE.search(text, at + self._long)
            end = stop.start() if stop else len(text)
            for m in self._match.finditer(text[at:end]):
                yield m[0]
            at = end
        yield text[at:]

    def encode(self, text: str | None) -> list[int]:
        if not text:
            return []
        if len(text) <= self._long:
            return self._enc.encode_ordinary(text)
        ids: list[int] = []
        for part in self.parts(text):
            ids += self._enc.encode_ordinary(part)
        return ids

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self._bytes.__getitem__, ids))


def codec(path: str, pattern: str) -> Codec:
    """The worker's codec of a rank file, built once per process."""
    if path not in _codecs:
        _codecs[path] = Codec(path, pattern)
    return _codecs[path]


def _id_field(docs: DataFrame, id_col: str) -> T.StructField:
    return T.StructField(id_col, docs.schema[id_col].dataType)


def encode_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, pattern: str | None = None) -> DataFrame:
    """(id, ``ids`` array<int>) of every document."""
    from divsearch import _tokenizer_assets

    ship_code(docs.sparkSession)
    path, pattern = path or default_path(), pattern or _tokenizer_assets.PATTERN
    schema = T.StructType([_id_field(docs, id_col), T.StructField("ids", T.ArrayType(T.IntegerType(), False))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(path, pattern)
        for b in batches:
            ids = [enc.encode(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "ids"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def encode_decode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, pattern: str | None = None) -> DataFrame:
    """(id, ``n_tokens``, ``ids_sha256``, ``decoded_sha256``): the round trip in one pass."""
    from divsearch import _tokenizer_assets

    ship_code(docs.sparkSession)
    path, pattern = path or default_path(), pattern or _tokenizer_assets.PATTERN
    schema = T.StructType([
        _id_field(docs, id_col),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("ids_sha256", T.StringType()),
        T.StructField("decoded_sha256", T.StringType()),
    ])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        enc = codec(path, pattern)
        for b in batches:
            n, coded, decoded = [], [], []
            for text in b.column(1).to_pylist():
                ids = enc.encode(text)
                n.append(len(ids))
                coded.append(hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest())
                decoded.append(hashlib.sha256(enc.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(n, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())],
                names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(table(spark, sf_dir, "documents"))
