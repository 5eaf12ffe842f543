"""Exact token counts at every prefix, by dynamic programming over byte-level BPE.

Within one piece (a match of the tokenizer's split pattern) the BPE encoding of each
prefix ends in exactly one vocabulary token that follows compatibly on the last token
of the shorter prefix: the pair of them encodes to itself.  So one pass over the
prefixes gives last token and count of each of them from those before, and nothing is
encoded again.  Over a text, the count at a prefix is the count of the whole pieces
before plus the count of a piece's prefix, with two rules for the cut: trailing white
space forms one piece, and a cut contraction falls apart into mark and letters.
Special strings are tokens of their own, as in the library's default.

Defined cases: a null text counts as empty (0 bytes, 0 tokens); an empty table gives
an empty result; rows are independent, so ties, repeats and extra columns need no rule; a
very long text takes four bytes a character for its table, one text at a time.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from itertools import accumulate, chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import ship_code, table

TOKENIZER_FILE = "byte_bpe_50k.json"
LIMIT = 512
#: Split pattern of the byte-level pre-tokenizer (fixed value).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Pieces kept in a worker's memo, and the longest that are.
MEMO, MEMO_CHARS = 1 << 20, 64

_SPACE = regex.compile(r"\s")
_counters: dict[str, "PrefixCounter"] = {}


def default_path() -> str:
    from divsearch import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER_FILE)


def byte_letters() -> dict[str, int]:
    """Letter -> byte of the byte-level alphabet: printable Latin-1 letters stand for
    themselves, the other bytes follow from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class PrefixCounter:
    """Counts of a byte-level BPE tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        before = spec.get("pre_tokenizer") or {}
        if spec.get("normalizer") or before.get("type") != "ByteLevel" or before.get("add_prefix_space") or not before.get("use_regex", True):
            raise ValueError("the tokenizer file does not split texts as this counter does")
        letters = byte_letters()
        raw = lambda token: bytes(map(letters.__getitem__, token))
        self.vocab = {raw(t): i for t, i in spec["model"]["vocab"].items()}
        pairs = (m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"])
        self.rank = {(raw(a), raw(b)): r for r, (a, b) in enumerate(pairs)}
        self.longest, self.empty = max(map(len, self.vocab)), max(self.vocab.values()) + 1
        specials = sorted((t["content"] for t in spec["added_tokens"]), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, specials))) if specials else None
        self.pattern = regex.compile(PATTERN)
        self._fits: dict[int, bool] = {}  # by token numbers of the pair
        self._memo: dict[str, int] = {}
        self._memo_inner: dict[str, tuple[tuple[int, ...], bool]] = {}

    # -- one piece ---------------------------------------------------------

    def _merge(self, data: bytes) -> list[bytes]:
        parts = [data[i:i + 1] for i in range(len(data))]
        while len(parts) > 1:
            rank, at = min((self.rank.get((a, b), 1 << 60), i) for i, (a, b) in enumerate(zip(parts, parts[1:])))
            if rank == 1 << 60:
                break
            parts[at:at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _follows(self, last: bytes, token: bytes) -> bool:
        """Whether ``token`` may stand after ``last``: together they encode to the pair."""
        return self._merge(last + token) == ([last, token] if last else [token])

    def piece_counts(self, piece: bytes) -> list[int]:
        """Token counts of all byte prefixes of a piece, from 0 bytes on."""
        number, fits, longest = self.vocab.get, self._fits, self.longest
        counts, last, ids = [0], [b""], [self.empty]
        for end in range(1, len(piece) + 1):
            for start in range(end - longest if end > longest else 0, end):
                token = piece[start:end]
                i = number(token)
                if i is None:
                    continue
                pair = ids[start] << 20 | i
                fit = fits.get(pair)
                if fit is None:
                    if len(fits) >= MEMO:
                        fits.clear()
                    fit = fits[pair] = self._follows(last[start], token)
                if fit:
                    counts.append(counts[start] + 1)
                    last.append(token)
                    ids.append(i)
                    break
            else:
                raise ValueError("a byte has no token")
        return counts

    def _piece(self, piece: str) -> int:
        """Count of a whole piece, from the memo."""
        n = self._memo.get(piece)
        if n is None:
            n = self.piece_counts(piece.encode())[-1]
            if len(piece) <= MEMO_CHARS:
                if len(self._memo) >= MEMO:
                    self._memo.clear()
                self._memo[piece] = n
        return n

    # -- a text ------------------------------------------------------------

    def _segments(self, text: str) -> Iterator[tuple[int, str | None]]:
        """(offset, segment) between special strings; a special string is (offset, None)."""
        at = 0
        if self.special:
            for m in self.special.finditer(text):
                if m.start() > at:
                    yield at, text[at:m.start()]
                yield m.start(), None
                at = m.end()
        if at < len(text):
            yield at, text[at:]

    def _inner(self, piece: str) -> tuple[tuple[int, ...], bool]:
        """(token counts of a piece's prefixes of 1, 2, ... characters, whether it is white
        space), from the memo.  A cut contraction falls apart into its mark and letters."""
        found = self._memo_inner.get(piece)
        if found is None:
            counts = self.piece_counts(piece.encode())
            if piece.isascii():
                inner = counts[1:]
            else:
                ends = accumulate(len(ch.encode()) for ch in piece)
                inner = [counts[e] for e in ends]
            if piece[0] == "'" and len(piece) > 2 and piece[1].isalpha():
                inner[1:-1] = [self._piece("'") + self._piece(piece[1:i + 1]) for i in range(1, len(piece) - 1)]
            found = (tuple(inner), _SPACE.match(piece[-1]) is not None)
            if len(piece) <= MEMO_CHARS:
                if len(self._memo_inner) >= MEMO:
                    self._memo_inner.clear()
                self._memo_inner[piece] = found
        return found

    def _segment_prefixes(self, text: str):
        """Token counts of text[:i] for every i from 1 on (an int32 array)."""
        import numpy as np

        parts, bases, base = [], [], 0  # base: tokens of the whole pieces before
        blank, blank_base = "", 0  # white space that ends where the next piece begins
        memo = self._memo_inner.get
        for piece in self.pattern.findall(text):
            inner, space = memo(piece) or self._inner(piece)
            bases.append(base)
            base += inner[-1]
            if blank and _SPACE.match(piece):  # a prefix that ends here has all of it as one piece
                counts, i = list(inner), 0
                while i < len(piece) and _SPACE.match(piece, i):
                    i += 1
                    counts[i - 1] = blank_base - bases[-1] + self._piece(blank + piece[:i])
                inner = counts
            parts.append(inner)
            if space:
                blank, blank_base = (blank + piece, blank_base) if blank else (piece, bases[-1])
            else:
                blank = ""
        out = np.fromiter(chain.from_iterable(parts), np.int32, len(text))
        out += np.repeat(np.array(bases, dtype=np.int32), np.fromiter(map(len, parts), np.int64, len(parts)))
        return out

    def prefix_table(self, text: str | None):
        """Token counts of text[:i] for every i from 0 to the length (an int32 array)."""
        import numpy as np

        parts, plain, base = [np.zeros(1, dtype=np.int32)], "", 0
        for at, segment in self._segments(text or ""):
            last = int(parts[-1][-1])
            if segment is not None:
                plain, base = segment, last
                parts.append(last + self._segment_prefixes(segment))
                continue
            # a cut special string is ordinary text that goes on from the segment before
            whole = self.special.match(text, at)[0]
            if not plain:
                base = last
            cut = self._segment_prefixes(plain + whole[:-1])[len(plain):]
            parts.append(np.append(base + cut, last + 1).astype(np.int32))
            plain = ""
        return np.concatenate(parts)

    def answers(self, text: str | None, limit: int) -> tuple[int, int]:
        """(tokens of the text, length of its longest prefix of at most ``limit`` tokens),
        both looked up in its table."""
        counts = self.prefix_table(text)
        n = int(counts[-1])
        return n, len(counts) - 1 if n <= limit else int((counts <= limit).nonzero()[0][-1])


def counter(path: str) -> PrefixCounter:
    if path not in _counters:
        _counters[path] = PrefixCounter(path)
    return _counters[path]


def prefix_tables(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """(id, ``prefix_tokens``): element i is the token count of the first i characters.
    Any truncation or budget question about a stored text is then a look-up."""
    ship_code(docs.sparkSession)
    path = path or default_path()
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("prefix_tokens", T.ArrayType(T.IntegerType(), False))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = counter(path)
        for b in batches:
            for at in range(0, b.num_rows, 64):
                part = b.slice(at, 64)
                tables = [c.prefix_table(t) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(tables, pa.list_(pa.int32()))], names=[id_col, "prefix_tokens"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, path: str | None = None) -> DataFrame:
    """(id, ``n_bytes``, ``n_tokens``, ``over_limit``, ``chars_within_limit``)."""
    ship_code(docs.sparkSession)
    path = path or default_path()
    schema = T.StructType([
        T.StructField(id_col, docs.schema[id_col].dataType),
        T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()),
        T.StructField("over_limit", T.BooleanType()), T.StructField("chars_within_limit", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = counter(path)
        for b in batches:
            texts = [t or "" for t in b.column(1).to_pylist()]
            n, within = zip(*[c.answers(t, limit) for t in texts]) if texts else ((), ())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(n, pa.int64()),
                 pa.array([k > limit for k in n], pa.bool_()), pa.array(within, pa.int64())],
                names=[id_col, "n_bytes", "n_tokens", "over_limit", "chars_within_limit"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
