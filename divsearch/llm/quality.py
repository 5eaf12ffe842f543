"""Quality by nearest-neighbour voting in a latent semantic space.

Documents become TF-IDF vectors over hashed terms: each word gives its letters (lower
case) and its shape (runs of upper case, lower case, digits and each other character),
and a word that repeats the one before gives one more.
Document frequencies come from all documents.  A truncated singular value decomposition
of a bounded labelled sample gives the latent space; the sample's unit vectors (bounded
by ``per_class``) are broadcast.  Every document's cosines with all of them come from
blocked matrix products, exactly, and the ``neighbours`` nearest vote with weights
``max(cosine, 0) ** power`` over the sampling rate of their class; equal cosines go to the smaller row of the sample.

Defined cases: a null or empty text, or one whose vector is zero, gets the weighted
share of label 1 in the sample, as does any document when nobody can vote; without training rows the
score is 0; empty table, empty result; extra columns and repeated rows need no rule.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ship_code, table
from .labelled import is_held_out, training_texts

_LETTERS = re.compile(r"[\W_]+")
_RUN = re.compile(r"[^\W\d_]+|\d+")


@dataclass(frozen=True)
class Settings:
    per_class: int = 1200  # bound of the labelled sample
    dims_log2: int = 13
    rank: int = 64
    neighbours: int = 25
    power: float = 4.0
    block: int = 256
    seed: int = 9
    threshold: float = 0.5


def shape(word: str) -> str:
    """'Word.' -> 'l.', 'WORD!!' -> 'U!', 'x9$$' -> 'l9$'."""
    word = _RUN.sub(_mark, word)
    return word if len(word) < 2 else "".join(c for i, c in enumerate(word) if i == 0 or c != word[i - 1])


def _mark(run: re.Match) -> str:
    return "9" if run[0][0].isdigit() else "U" if run[0].isupper() else "l"


class Terms:
    """Word -> (letters, shape) term numbers, with a memo bounded in size."""

    def __init__(self, s: Settings):
        self.dims, self.memo = 1 << s.dims_log2, {}
        self.again = crc32(b"again", 2) % self.dims  # a word like the one before

    def __call__(self, word: str) -> tuple[int, int]:
        found = self.memo.get(word)
        if found is None:
            letters = (word if word.isalpha() else _LETTERS.sub("", word)).lower().encode()
            found = (crc32(letters) % self.dims, crc32(shape(word).encode(), 1) % self.dims)
            if len(word) <= 64:
                if len(self.memo) >= 1 << 19:
                    self.memo.clear()
                self.memo[word] = found
        return found

    def present(self, text: str | None) -> np.ndarray:
        """Which terms a text has: each different word is looked at once."""
        words = (text or "").split()
        out = np.zeros(self.dims, dtype=bool)
        if words:
            out[np.array(list(map(self, set(words))), dtype=np.int64).ravel()] = True
            out[self.again] |= any(map(eq, words, words[1:]))
        return out

    def counts(self, text: str | None) -> np.ndarray:
        words = (text or "").split()
        out = np.zeros(self.dims)
        for at in range(0, len(words), 1 << 16):
            part = words[at:at + (1 << 16)]
            out[self.again] += sum(map(eq, part, part[1:]))
            out += np.bincount(np.array(list(map(self, part)), dtype=np.int64).ravel(), minlength=self.dims)
        return out


def document_frequencies(texts: DataFrame, s: Settings) -> tuple[np.ndarray, int]:
    """(df, number of documents) over all rows of a one-column table."""
    ship_code(texts.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms = Terms(s)
        df, n = np.zeros(terms.dims, dtype=np.int64), 0
        for b in batches:
            for text in b.column(0).to_pylist():
                df += terms.present(text)
                n += 1
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.arange(-1, terms.dims), pa.int32()), pa.array(np.append(n, df), pa.int64())], names=["i", "n"])

    rows = texts.mapInArrow(run, "i int, n bigint").groupBy("i").agg(F.sum("n").alias("n")).collect()
    out = np.zeros((1 << s.dims_log2) + 1)
    for i, n in rows:
        out[i + 1] = n
    return out[1:], int(out[0])


@dataclass
class Voters:
    basis: np.ndarray  # (dims, rank): idf times right singular vectors
    vectors: np.ndarray  # (sample, rank), unit length
    labels: np.ndarray
    weights: np.ndarray  # inverse sampling rates
    settings: Settings

    def embed(self, counts: np.ndarray) -> np.ndarray:
        v = np.log1p(counts).astype(np.float32) @ self.basis
        norm = np.linalg.norm(v, axis=1, keepdims=True)
        return v / np.where(norm > 0, norm, 1)

    def score(self, v: np.ndarray) -> np.ndarray:
        cos = v @ self.vectors.T
        k = min(self.settings.neighbours, cos.shape[1])
        kth = np.partition(cos, cos.shape[1] - k, axis=1)[:, cos.shape[1] - k][:, None]
        # all above the k-th, and of those equal to it as many as are wanted, in order
        above, equal = cos > kth, cos == kth
        room = k - above.sum(axis=1, keepdims=True)
        near = above | (equal & (np.cumsum(equal, axis=1) <= room))
        w = np.where(near, np.maximum(cos, 0) ** self.settings.power, 0) * self.weights
        total = w.sum(axis=1)
        return np.where(total > 0, (w @ self.labels) / np.where(total > 0, total, 1), np.average(self.labels, weights=self.weights))


def latent_basis(x: np.ndarray, rank: int, seed: int, rounds: int = 3) -> np.ndarray:
    """(columns, rank) leading right singular vectors by randomised subspace iteration."""
    rank = min(rank, *x.shape)
    q = np.random.default_rng(seed).standard_normal((x.shape[1], rank + 8)).astype(x.dtype)
    for _ in range(rounds):
        q, _ = np.linalg.qr(x.T @ (x @ q))
    _, _, vt = np.linalg.svd(x @ q, full_matrices=False)
    return q @ vt[:rank].T


def fit(texts: list[str], labels: list[int], df: np.ndarray, docs: int, s: Settings = Settings(), weights: list[float] | None = None) -> Voters | None:
    if not texts:
        return None
    terms = Terms(s)
    idf = (np.log((docs + 1) / (df + 1)) + 1).astype(np.float32)
    x = np.stack([np.log1p(terms.counts(t)).astype(np.float32) for t in texts]) * idf
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    x /= np.where(norm > 0, norm, 1)
    basis = idf[:, None] * latent_basis(x, s.rank, s.seed).astype(np.float32)
    voters = Voters(basis, np.zeros((0, 0)), np.array(labels, dtype=np.float64), np.ones(len(labels)) if weights is None else np.array(weights), s)
    voters.vectors = np.concatenate(
        [voters.embed(np.stack([terms.counts(t) for t in texts[at:at + s.block]])) for at in range(0, len(texts), s.block)])
    return voters


def score(docs: DataFrame, voters: Voters | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ``score``).  Voters are bounded by the sample's size and broadcast."""
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(voters)
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("score", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        terms = Terms(m.settings) if m else None
        for b in batches:
            for at in range(0, b.num_rows, m.settings.block if m else 4096):
                part = b.slice(at, m.settings.block if m else 4096)
                if m is None:
                    scores = np.zeros(part.num_rows)
                else:
                    scores = m.score(m.embed(np.stack([terms.counts(t) for t in part.column(1).to_pylist()])))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.clip(scores, 0.0, 1.0), pa.float64())], names=[id_col, "score"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str, settings: Settings = Settings()) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sample = training_texts(docs, table(spark, sf_dir, "labels"), "quality", settings.per_class)
    voters = fit(sample.texts, sample.labels, *document_frequencies(docs.select("text"), settings), settings, sample.weights)
    return score(docs, voters).select(
        "doc_id", is_held_out().alias("held_out"), "score",
        (F.col("score") >= settings.threshold).cast("int").alias("predicted"))
