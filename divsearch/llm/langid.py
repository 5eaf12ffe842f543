"""Language identification: sparse multinomial logistic regression on TF-IDF character
n-grams, trained by follow-the-regularised-leader with elastic-net penalties, then
temperature-calibrated.

Features: hashed 1- to 3-grams of code points of the lower-cased whole text; term
frequency is the share of a text's n-grams, weighted by log((N + 1) / (df + 1)) + 1.
Document frequencies come from every training row.  The weights are fitted on a
bounded sample, about ``per_class`` rows of each language (those of smallest hash);
a fifth of it is held back to fit the temperature.  Since the score is a plain sum
over n-grams, prediction is a table lookup over the text in slices of bounded size.

Defined cases: a null text, or one without a letter, is ``und`` with score 0; rows
without a language are never learned from; without any training row all is ``und``;
empty table, empty result; equal scores go to the language first in code point
order; repeated rows and extra columns need no rule.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_mod, mix64, ship_code, table

UNKNOWN = "und"


@dataclass(frozen=True)
class Settings:
    dims_log2: int = 17
    orders: tuple[int, ...] = (1, 2, 3)
    per_class: int = 500  # bound of the fitting sample, per language
    epochs: int = 3
    alpha: float = 0.5  # FTRL learning rate
    beta: float = 1.0
    l1: float = 2e-4
    l2: float = 1e-4
    scale: float = 30.0  # multiplies relative frequencies
    seed: int = 11
    slice_chars: int = 1 << 20


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


def gram_slices(text: str, s: Settings):
    """Hashed n-grams of the text, as arrays of bounded length."""
    import numpy as np

    low = text.lower()
    longest = max(s.orders)
    shift = np.uint32(32 - s.dims_log2)
    for at in range(0, len(low), s.slice_chars):
        part = low[at:at + s.slice_chars + longest - 1]
        code = np.frombuffer(part.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        starts = min(s.slice_chars, len(low) - at)
        h = np.zeros(len(code), dtype=np.uint32)
        for n in range(1, longest + 1):
            m = len(code) - n + 1
            if m <= 0:
                break
            h = (h[:m] + code[n - 1:]) * np.uint32(0x9E3779B1)
            h ^= h >> np.uint32(15)
            if n in s.orders:
                yield ((h[:starts] * np.uint32(0x85EBCA77 + 2 * n)) >> shift).astype(np.int32)


def gram_counts(text: str, s: Settings):
    """(indices, counts) of a text's n-grams."""
    import numpy as np

    parts = list(gram_slices(text, s))
    if not parts:
        return np.zeros(0, dtype=np.int32), np.zeros(0)
    return np.unique(np.concatenate(parts), return_counts=True)


def document_frequencies(texts: DataFrame, s: Settings):
    """(df array, number of documents) over all rows of a one-column table."""
    import numpy as np

    ship_code(texts.sparkSession)
    dims = 1 << s.dims_log2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, seen, n = np.zeros(dims, dtype=np.int64), np.zeros(dims, dtype=bool), 0
        for b in batches:
            for text in b.column(0).to_pylist():
                if not has_letter(text):
                    continue
                seen[:] = False
                for grams in gram_slices(text, s):
                    seen[grams] = True
                df += seen
                n += 1
        hit = np.nonzero(df)[0]
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.append(hit, -1), pa.int32()), pa.array(np.append(df[hit], n), pa.int64())], names=["i", "n"])

    sums = texts.mapInArrow(run, "i int, n bigint").groupBy("i").agg(F.sum("n").alias("n")).collect()
    out, docs = np.zeros(dims), 0
    for i, n in sums:
        if i < 0:
            docs = n
        else:
            out[i] = n
    return out, docs


class FtrlSoftmax:
    """FTRL-proximal for multinomial logistic regression with L1 and L2 penalties."""

    def __init__(self, dims: int, classes: int, s: Settings):
        import numpy as np

        self.z, self.n = np.zeros((dims, classes)), np.zeros((dims, classes))
        self.s = s

    def weights(self, rows):
        import numpy as np

        z, n, s = self.z[rows], self.n[rows], self.s
        shrunk = np.sign(z) * np.maximum(np.abs(z) - s.l1, 0.0)
        return -shrunk / ((s.beta + np.sqrt(n)) / s.alpha + s.l2)

    def learn(self, rows, values, label: int) -> None:
        import numpy as np

        w = self.weights(rows)
        p = softmax((values @ w)[None, :])[0]
        p[label] -= 1.0
        g = values[:, None] * p[None, :]
        n = self.n[rows]
        sigma = (np.sqrt(n + g * g) - np.sqrt(n)) / self.s.alpha
        self.z[rows] += g - sigma * w
        self.n[rows] = n + g * g


def softmax(scores):
    import numpy as np

    e = np.exp(scores - scores.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def fit_temperature(scores, labels) -> float:
    """The temperature of least log loss, by golden-section search over its log."""
    import numpy as np

    def loss(t: float) -> float:
        p = softmax(scores / np.exp(t))[np.arange(len(labels)), labels]
        return float(-np.log(np.maximum(p, 1e-300)).mean())

    lo, hi, ratio = -4.0, 4.0, (5 ** 0.5 - 1) / 2
    for _ in range(60):
        a, b = hi - ratio * (hi - lo), lo + ratio * (hi - lo)
        lo, hi = (lo, b) if loss(a) < loss(b) else (a, hi)
    return float(np.exp((lo + hi) / 2))


@dataclass
class Model:
    languages: list[str]
    table: object  # float32 (dims, classes): idf * weight * scale
    bias: object
    temperature: float
    settings: Settings

    def score(self, text: str):
        import numpy as np

        total, n = np.zeros(len(self.languages)), 0
        for grams in gram_slices(text, self.settings):
            total += self.table[grams].sum(axis=0, dtype=np.float64)
            n += len(grams)
        return total / max(n, 1) + self.bias

    def predict(self, text: str | None) -> tuple[str, float]:
        if not self.languages or not has_letter(text):
            return UNKNOWN, 0.0
        p = softmax(self.score(text)[None, :] / self.temperature)[0]
        k = int(p.argmax())
        return self.languages[k], float(p[k])


def fit(train: DataFrame, key: str, text_col: str, label_col: str, s: Settings) -> Model:
    """Fit on ``train`` (rows with a null label or text are left out)."""
    import numpy as np

    train = train.where(F.col(label_col).isNotNull() & F.col(text_col).isNotNull())
    sizes = {r[0]: r[1] for r in train.groupBy(label_col).count().collect()}
    languages = sorted(sizes)
    if not languages:
        return Model([], None, None, 1.0, s)
    df, docs = document_frequencies(train.select(text_col), s)
    idf = np.log((docs + 1) / (df + 1)) + 1
    # the rows of smallest hash: a share of each language that gives per_class rows
    h = F.shiftrightunsigned(mix64(F.col(key), seed=s.seed), 32)
    share = F.lit(0)
    for lang, n in sizes.items():
        share = F.when(F.col(label_col) == lang, F.lit(int(min(1.0, s.per_class / n) * (1 << 32)))).otherwise(share)
    rows = train.where(h < share).select(text_col, label_col, h.alias("h")).collect()
    rows = sorted((r for r in rows if has_letter(r[0])), key=lambda r: (r[2], r[1], r[0]))
    data = []
    for text, lang, _ in rows:
        at, n = gram_counts(text, s)
        data.append((np.append(at, 1 << s.dims_log2), np.append(s.scale * n / n.sum() * idf[at], 1.0), languages.index(lang)))
    held, kept = data[::5], [d for i, d in enumerate(data) if i % 5] or data
    ftrl = FtrlSoftmax((1 << s.dims_log2) + 1, len(languages), s)
    order = np.random.default_rng(s.seed)
    for _ in range(s.epochs):
        for i in order.permutation(len(kept)):
            ftrl.learn(*kept[i])
    w = ftrl.weights(slice(None))
    scores = np.array([v @ w[at] for at, v, _ in held]) if held else np.zeros((0, len(languages)))
    t = fit_temperature(scores, np.array([y for *_, y in held])) if len(held) else 1.0
    return Model(languages, (w[:-1] * idf[:, None] * s.scale).astype(np.float32), w[-1], t, s)


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ``lang_pred``, ``score``).  The model is of fixed size and broadcast."""
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([
        T.StructField(id_col, docs.schema[id_col].dataType),
        T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for b in batches:
            out = [m.predict(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([x for x, _ in out], pa.string()), pa.array([p for _, p in out], pa.float64())],
                names=[id_col, "lang_pred", "score"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def is_held_out(id_col: str = "doc_id") -> Column:
    return crc_mod(id_col, 4) == 2


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", settings: Settings = Settings()) -> DataFrame:
    """(id, ``held_out``, ``lang_pred``, ``score``) of every document."""
    model = fit(docs.where(~is_held_out(id_col)), id_col, text_col, label_col, settings)
    return predict(docs, model, id_col, text_col).select(id_col, is_held_out(id_col).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", min_score: float = 0.3, settings: Settings = Settings()) -> DataFrame:
    """The documents whose language is known with at least ``min_score``."""
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(fit(docs.where(~is_held_out(id_col)), id_col, text_col, label_col, settings))
    cols, at = docs.schema, docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for b in batches:
            keep = []
            for text in b.column(at).to_pylist():
                lang, p = m.predict(text)
                keep.append(lang != UNKNOWN and p >= min_score)
            yield b.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, cols)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(table(spark, sf_dir, "documents"))
