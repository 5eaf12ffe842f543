"""Toxic spans by a linear-chain conditional random field over two tags.

The labels speak of documents, so the training tokens are labelled by lift: in a toxic
document, words far more frequent among toxic than among clean training documents (by
the log-likelihood ratio) carry the toxic tag, all others the plain one.  Frequencies
count all training rows; the least ratio is the one whose tags, as document features,
tell a third of the sample apart best after counting without that third.  Emission
features of a token are hashes of the word, of its first letters and of its neighbours.
Weights are fitted by AdaGrad on the conditional log-likelihood with L2 shrinkage, over
a bounded sample of ``per_class`` documents of each class; the link from document
features to the score weights each class by its inverse sampling rate.

Scoring takes whole texts.  The tokens of a batch form one chain whose transition
matrices reset at document starts; it is folded into blocks so that forward and backward
messages are numpy operations over all blocks at once.  Marginals aggregate to a document
score (a calibrated logistic function of their largest value, their sum and the share of
toxic words) and to character offsets of the offending spans.

Defined cases: null and empty texts have no tokens and get the score of no evidence;
without both classes in the training rows every score is 0; empty table, empty result;
rows are independent, so ties, repeats and extra columns need no rule.
"""

from __future__ import annotations

import re
import string
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from math import log
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise, ship_code, table
from .labelled import Sample, is_check, is_held_out, known_labels, training_texts

_WORD = re.compile(r"\S+")
#: What may stand around a word without being part of it.
_MARKS = string.punctuation + "¿¡«»„“”‘’…"


@dataclass(frozen=True)
class Settings:
    per_class: int = 1500  # bound of the fitting sample
    dims_log2: int = 18
    least_lift: float = 25.0  # log-likelihood ratio from which a word is labelled, where no rows can choose it
    lowest_lift: float = 6.0  # where the choice begins
    segment: int = 64  # training chains are cut to this many tokens
    batch: int = 256
    epochs: int = 4
    rate: float = 0.3
    l2: float = 1e-6
    seed: int = 3
    threshold: float = 0.7
    span_marginal: float = 0.5


class Features:
    """Word -> hashed features, with a memo bounded in size."""

    def __init__(self, s: Settings):
        self.mask, self.memo = (1 << s.dims_log2) - 1, {}

    def __call__(self, word: str) -> tuple[int, int, int, int]:
        found = self.memo.get(word)
        if found is None:
            core = word.strip(_MARKS).encode()
            h = crc32(core)
            found = (h & self.mask, crc32(core[:5], 1) & self.mask, crc32(core, 2) & self.mask, crc32(core, 3) & self.mask)
            if len(word) <= 64:
                if len(self.memo) >= 1 << 19:
                    self.memo.clear()
                self.memo[word] = found
        return found

    def matrix(self, words: list[str]) -> np.ndarray:
        """(n, 4) features: word, first letters, word before, word after."""
        own = np.array(list(map(self, words)), dtype=np.int32).reshape(-1, 4)
        out = own.copy()
        out[1:, 2], out[:-1, 3] = own[:-1, 2], own[1:, 3]
        out[:1, 2] = out[-1:, 3] = crc32(b"<edge>") & self.mask
        return out


def lifted_words(texts: list[str], labels: list[int], least: float) -> set[str]:
    """Words whose document frequency among toxic texts is above that among clean ones by
    a log-likelihood ratio of at least ``least``."""
    seen, size = (Counter(), Counter()), [0, 0]
    for text, y in zip(texts, labels):
        size[y] += 1
        seen[y].update({w.strip(_MARKS) for w in text.lower().split()})
    found = set()
    for w, a in seen[1].items():
        b = seen[0][w]
        rate = (a + b) / (size[0] + size[1])
        if w and a / size[1] > b / size[0]:
            g = a * log(a / (size[1] * rate)) + (b * log(b / (size[0] * rate)) if b else 0.0)
            if 2 * g >= least:
                found.add(w)
    return found


def training_lifts(docs: DataFrame, labels: DataFrame, s: Settings, id_col: str = "doc_id", text_col: str = "text") -> tuple[dict[str, float], dict[str, float]]:
    """Log-likelihood ratios of ``lifted_words`` by word, where at least ``lowest_lift``: over
    all training rows, and over those outside the third for choices."""
    ship_code(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for b in batches:
            for text, slot in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                # the empty word counts documents
                seen.update((w, slot) for w in {w.strip(_MARKS) for w in (text or "").lower().split()} | {""})
                if len(seen) > 1 << 18:
                    yield pack(seen)
                    seen.clear()
        yield pack(seen)

    def pack(seen: Counter) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array([w for w, _ in seen], pa.string()), pa.array([i for _, i in seen], pa.int32()), pa.array(list(seen.values()), pa.int64())],
            names=["w", "slot", "n"])

    known = known_labels(labels, "toxic", id_col).select("k", (F.col("y") * 2 + is_check().cast("int")).cast("int").alias("slot"))
    slim = docs.where(~is_held_out(id_col)).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # labels grow with the documents: both sides are shuffled, at every size alike
    rows = slim.join(known.hint("merge"), F.col("id") == F.col("k")).select("text", "slot")
    slots = [F.sum(F.when(F.col("slot") == i, F.col("n")).otherwise(0)).cast("double").alias(f"n{i}") for i in range(4)]
    counts = materialise(rows.mapInArrow(run, "w string, slot int, n bigint").groupBy("w").agg(*slots), "toxic-words")
    size = counts.where("w = ''").first()
    if size is None:
        return {}, {}
    n = F.col
    every = _lift(n("n2") + n("n3"), n("n0") + n("n1"), size["n2"] + size["n3"], size["n0"] + size["n1"])
    part = _lift(n("n2"), n("n0"), size["n2"], size["n0"])
    found = counts.where("w <> ''").select("w", every.alias("every"), part.alias("part")).where(F.greatest("every", "part") >= s.lowest_lift).collect()
    return {r["w"]: r["every"] for r in found}, {r["w"]: r["part"] for r in found}


def _lift(a: Column, b: Column, toxic: float, clean: float) -> Column:
    if not toxic or not clean:
        return F.lit(0.0)
    rate = (a + b) / (toxic + clean)
    g = a * F.ln(a / (toxic * rate)) + F.when(b > 0, b * F.ln(b / (clean * rate))).otherwise(0.0)
    return F.when((a > 0) & (a / toxic > b / clean), 2 * g).otherwise(0.0)


def choose_lift(part: dict[str, float], sample: Sample, s: Settings) -> float:
    """The least ratio with the smallest logarithmic loss on the sample's third for choices;
    ``part`` are ratios counted without it."""
    check, y, w = np.array(sample.check, dtype=bool), np.array(sample.labels, dtype=float), np.array(sample.weights)
    if len(set(y[check])) < 2 or len(set(y[~check])) < 2:
        return s.least_lift
    lifts = [np.array([part.get(x.strip(_MARKS), 0.0) for x in t.lower().split()]) for t in sample.texts]
    best, cut = (np.inf, s.least_lift), s.lowest_lift
    top = max(part.values(), default=0.0)
    while cut <= top:
        x = np.array([document_features((v >= cut).astype(float)) for v in lifts])
        link = _fit_link(x[~check], y[~check], w[~check])
        z = np.clip(x[check] @ link[:-1] + link[-1], -30, 30)
        loss = float(np.average(np.logaddexp(0, np.where(y[check] > 0, -z, z)), weights=w[check]))
        if loss <= best[0]:
            best = (loss, cut)
        cut *= 1.3
    return best[1]


@dataclass
class Crf:
    emit: np.ndarray  # (dims,) logit of the toxic tag against the plain one, per feature
    start: np.ndarray  # (2,)
    step: np.ndarray  # (2, 2)
    link: np.ndarray  # weights of the document features, bias last
    settings: Settings

    def marginals(self, feats: np.ndarray, first: np.ndarray) -> np.ndarray:
        """P(toxic) of every token of chains laid end to end; ``first`` marks chain starts."""
        return chain_marginals(self.emit[feats].sum(axis=1), first, self.start, self.step)


def chain_marginals(logit: np.ndarray, first: np.ndarray, start: np.ndarray, step: np.ndarray) -> np.ndarray:
    """Forward-backward over one long chain in blocks: products of the 2x2 step matrices
    within all blocks at once, messages across blocks, then messages within them."""
    n = len(logit)
    if n == 0:
        return np.zeros(0)
    width = max(1, int(n ** 0.5))
    rows = -(-n // width)
    emit = np.ones((rows * width, 2))
    emit[:n, 1] = np.exp(np.clip(logit, -30, 30))
    m = np.empty((rows * width, 2, 2))
    m[:n] = np.where(first[:, None, None], np.exp(start)[None, None, :], np.exp(step)[None]) * emit[:n, None, :]
    m[n:] = np.eye(2)
    m /= m.max(axis=(1, 2), keepdims=True)
    m = m.reshape(rows, width, 2, 2)
    product = m[:, 0].copy()
    for t in range(1, width):
        product = product @ m[:, t]
        product /= product.max(axis=(1, 2), keepdims=True)
    into, out = np.empty((rows, 2)), np.empty((rows, 2))
    v = np.array([0.5, 0.5])
    for r in range(rows):
        into[r] = v
        v = v @ product[r]
        v = v / v.sum()
    v = np.array([0.5, 0.5])
    for r in range(rows - 1, -1, -1):
        out[r] = v
        v = product[r] @ v
        v = v / v.sum()
    forward = np.empty((rows, width, 2))
    a = into
    for t in range(width):
        a = np.einsum("ri,rij->rj", a, m[:, t])
        a = a / a.sum(axis=1, keepdims=True)
        forward[:, t] = a
    backward, b = np.empty((rows, width, 2)), out
    for t in range(width - 1, -1, -1):
        backward[:, t] = b
        b = np.einsum("rij,rj->ri", m[:, t], b)
        b = b / b.sum(axis=1, keepdims=True)
    p = forward * backward
    return (p[..., 1] / p.sum(axis=2)).reshape(-1)[:n]


def _train_chains(chains: list[tuple[np.ndarray, np.ndarray]], s: Settings) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Emission, start and step weights from (features, tags) chains of equal tag set."""
    rng = np.random.default_rng(s.seed)
    emit, start, step = np.zeros(1 << s.dims_log2), np.zeros(2), np.zeros((2, 2))
    squares = [np.full_like(x, 1e-6) for x in (emit, start, step)]
    for _ in range(s.epochs):
        order = rng.permutation(len(chains))
        for at in range(0, len(order), s.batch):
            part = [chains[i] for i in order[at:at + s.batch]]
            feats = np.concatenate([f for f, _ in part])
            tags = np.concatenate([y for _, y in part])
            first = np.zeros(len(tags), dtype=bool)
            first[np.cumsum([0] + [len(y) for _, y in part[:-1]])] = True
            logit = emit[feats].sum(axis=1)
            p = chain_marginals(logit, first, start, step)
            grad = [np.bincount(feats.ravel(), np.repeat(p - tags, feats.shape[1]), minlength=len(emit)), np.zeros(2), np.zeros((2, 2))]
            dist = np.stack([1 - p, p], axis=1)
            seen = np.eye(2)[tags]
            grad[1] = (dist[first] - seen[first]).sum(axis=0)
            inner = ~first[1:]
            # pair marginals: with near-certain tags the product of neighbours, exact otherwise
            pair = _pair_marginals(logit, first, start, step, p)
            grad[2] = pair - np.einsum("ti,tj->ij", seen[:-1][inner], seen[1:][inner])
            for w, g, q in zip((emit, start, step), grad, squares):
                g = g / len(part) + s.l2 * w
                q += g * g
                w -= s.rate * g / np.sqrt(q)
    return emit, start, step


def _pair_marginals(logit, first, start, step, p) -> np.ndarray:
    """Sum over neighbouring tokens of P(tag, next tag), from exact conditionals: the pair
    is P(tag) times the chance of the next tag given it and all later evidence."""
    n = len(logit)
    emit = np.stack([np.zeros(n), logit], axis=1)
    back = np.zeros((n, 2))
    # backward messages in log space, chains walked together from their ends
    ends = np.append(np.nonzero(first)[0][1:], n) - 1
    begins = np.nonzero(first)[0]
    length = ends - begins + 1
    total = np.zeros((2, 2))
    for k in range(1, int(length.max(initial=1))):
        live = length > k
        t = ends[live] - k  # pair (t, t + 1)
        nxt = step[None] + (emit[t + 1] + back[t + 1])[:, None, :]
        top = np.logaddexp(nxt[..., 0], nxt[..., 1])
        back[t] = top
        total += np.einsum("ti,tij->ij", np.stack([1 - p[t], p[t]], axis=1), np.exp(nxt - top[..., None]))
    return total


def document_features(p: np.ndarray) -> tuple[float, float, float]:
    """Largest marginal, log of their sum, share of toxic words."""
    if not len(p):
        return 0.0, 0.0, 0.0
    total = float(p.sum())
    return float(p.max()), log(1 + total), total / len(p)


def _fit_link(x: np.ndarray, y: np.ndarray, weights: np.ndarray | None = None, ridge: float = 0.05) -> np.ndarray:
    """Ridge logistic regression by Newton steps; bias last, unpenalised.  Weights count
    relative to their mean."""
    each = np.ones(len(y)) if weights is None else weights / weights.mean()
    x = np.hstack([x, np.ones((len(x), 1))])
    w, penalty = np.zeros(x.shape[1]), np.append(np.full(x.shape[1] - 1, ridge), 1e-6)
    for _ in range(30):
        q = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (each * q * (1 - q))[:, None]).T @ x + np.diag(penalty)
        w = w - np.linalg.solve(h, x.T @ (each * (q - y)) + penalty * w)
    return w


def fit(texts: list[str], labels: list[int], s: Settings = Settings(), weights: list[float] | None = None, lifted: set[str] | None = None) -> Crf | None:
    """None when a class has no training row.  ``lifted``: the words for the toxic tag, by
    default those of the given texts."""
    if len(set(labels)) < 2:
        return None
    lifted = lifted_words(texts, labels, s.least_lift) if lifted is None else lifted
    features, chains = Features(s), []
    docs = [text.lower().split() for text in texts]
    for words, y in zip(docs, labels):
        feats = features.matrix(words)
        tags = np.array([y and w.strip(_MARKS) in lifted for w in words], dtype=np.int64)
        for at in range(0, len(words), s.segment):
            part = tags[at:at + s.segment]
            if part.any() or at == 0 or (at // s.segment) % 4 == 0:  # plain stretches: every fourth
                chains.append((feats[at:at + s.segment], part))
    emit, start, step = _train_chains(chains, s)
    crf = Crf(emit, start, step, np.zeros(4), s)
    rows = np.array([document_features(p) for p in _per_document(crf, features, docs)])
    crf.link = _fit_link(rows, np.array(labels, dtype=float), None if weights is None else np.array(weights))
    return crf


def _per_document(crf: Crf, features: Features, docs: list[list[str]], most: int = 1 << 20) -> Iterator[np.ndarray]:
    """Marginals of each document, several documents to a chain of bounded length."""
    held, size = [], 0
    for i, words in enumerate(docs):
        held.append(words)
        size += len(words)
        if size >= most or i == len(docs) - 1:
            full = [w for w in held if w]
            feats = np.concatenate([features.matrix(w) for w in full]) if full else np.zeros((0, 4), dtype=np.int32)
            first = np.zeros(len(feats), dtype=bool)
            first[np.cumsum([0] + [len(w) for w in full])[:-1]] = True
            p, at = crf.marginals(feats, first), 0
            for w in held:
                yield p[at:at + len(w)]
                at += len(w)
            held, size = [], 0


def toxic_spans(text: str, p: np.ndarray, least: float) -> list[tuple[int, int]]:
    """Character offsets (begin, end) of runs of words with marginals of at least ``least``."""
    spans: list[tuple[int, int]] = []
    if not (p >= least).any():
        return spans
    before = False
    for m, q in zip(_WORD.finditer(text), p):
        if q >= least:
            spans[-1:] = [(spans[-1][0], m.end())] if before else spans[-1:] + [(m.start(), m.end())]
        before = q >= least
    return spans


SPANS = T.ArrayType(T.StructType([T.StructField("begin", T.IntegerType()), T.StructField("end", T.IntegerType())]))


def score(docs: DataFrame, crf: Crf | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ``score``, ``spans``).  The model has a fixed size and is broadcast."""
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(crf)
    schema = T.StructType([
        T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("score", T.DoubleType()), T.StructField("spans", SPANS)])
    arrow_spans = pa.list_(pa.struct([("begin", pa.int32()), ("end", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        features = Features(m.settings) if m else None
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                texts = [t or "" for t in part.column(1).to_pylist()]
                if m is None:
                    scores, spans = [0.0] * len(texts), [[] for _ in texts]
                else:
                    scores, spans = [], []
                    for text, p in zip(texts, _per_document(m, features, [t.lower().split() for t in texts])):
                        z = float(np.dot(m.link[:-1], document_features(p)) + m.link[-1])
                        scores.append(1 / (1 + float(np.exp(-np.clip(z, -30, 30)))))
                        spans.append([{"begin": x, "end": y} for x, y in toxic_spans(text, p, m.settings.span_marginal)])
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(scores, pa.float64()), pa.array(spans, arrow_spans)], names=[id_col, "score", "spans"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def fit_tables(docs: DataFrame, labels: DataFrame, settings: Settings = Settings()) -> Crf | None:
    sample = training_texts(docs, labels, "toxic", settings.per_class)
    if len(set(sample.labels)) < 2:
        return None
    every, part = training_lifts(docs, labels, settings)
    least = choose_lift(part, sample, settings)
    return fit(sample.texts, sample.labels, settings, sample.weights, {w for w, g in every.items() if g >= least})


def query(spark: SparkSession, sf_dir: str, settings: Settings = Settings()) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    crf = fit_tables(docs, table(spark, sf_dir, "labels"), settings)
    return score(docs, crf).select(
        "doc_id", is_held_out().alias("held_out"), "score",
        (F.col("score") >= settings.threshold).cast("int").alias("predicted"), F.size("spans").alias("n_spans"))
