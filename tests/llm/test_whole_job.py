"""Findings of the first review: each test failed on the code before it."""

import random

import numpy as np
import pytest

from divsearch.llm import labelled, media, quality, simhash_dedup, toxicity

DOC = "doc_id bigint, text string"


def prose(r, n, letters="abcdefghij"):
    return " ".join("".join(r.choice(letters) for _ in range(r.randint(3, 7))) for _ in range(n))


def test_near_dedup_keeps_unrelated_rows_of_one_id(spark):
    r = random.Random(11)
    a, b, c, d, e = (prose(r, 120) for _ in range(5))
    # null ids on unrelated texts; id 5 on two unrelated texts, one of them a copy of id 3
    rows = [(None, a), (None, b), (None, c + " end"), (3, c), (5, d), (5, c), (5, e), (7, d + "  "), (5, e)]
    for n in (1, 4):
        kept = simhash_dedup.drop_near_copies(spark.createDataFrame(rows, DOC).repartition(n)).collect()
        prints = [simhash_dedup.fingerprint(t.text) for t in kept]
        want = {simhash_dedup.fingerprint(t) for _, t in rows}
        assert len(kept) == 5 and all(any((x ^ y).bit_count() <= 4 for y in prints) for x in want)
        assert {(x.doc_id, x.text) for x in kept} == {(None, a), (None, b), (3, c), (5, d), (5, e)}


def toxic_tables(spark, clean=900, toxic=90):
    r = random.Random(3)
    rows = [(i, prose(r, 30) + (f" slur{i % 9}" if i < toxic else "")) for i in range(clean + toxic)]
    labels = spark.createDataFrame([(i, int(i < toxic), int(i >= toxic)) for i, _ in rows], "doc_id bigint, toxic int, quality int")
    return spark.createDataFrame(rows, DOC), labels


def test_toxic_words_are_counted_over_all_training_rows(spark):
    """Words of some seven toxic training documents carry the tag although the sample holds few of them."""
    docs, labels = toxic_tables(spark)
    s = toxicity.Settings(per_class=30, epochs=1)
    every, part = toxicity.training_lifts(docs, labels, s)
    sample = labelled.training_texts(docs, labels, "toxic", 1000)
    held = toxicity.lifted_words(sample.texts, sample.labels, s.lowest_lift)
    assert {w for w, g in every.items() if g >= s.lowest_lift} == held and {f"slur{i}" for i in range(9)} <= held
    fit_rows = [(t, y) for t, y, c in zip(sample.texts, sample.labels, sample.check) if not c]
    assert {w for w, g in part.items() if g >= s.lowest_lift} == toxicity.lifted_words(*map(list, zip(*fit_rows)), s.lowest_lift)
    assert toxicity.choose_lift(part, sample, s) < s.least_lift


def test_sampling_rates_are_undone(spark):
    docs, labels = toxic_tables(spark)
    whole, some = (labelled.training_texts(docs, labels, "toxic", n) for n in (1000, 40))
    for y in (0, 1):
        n = whole.labels.count(y)
        assert set(whole.weights) == {1.0}
        assert sum(w for w, v in zip(some.weights, some.labels) if v == y) == pytest.approx(n, rel=0.35)
    assert 6 < max(some.weights) / min(some.weights) < 15
    r = np.random.default_rng(2)
    y = (r.random(20000) < 0.1).astype(float)
    x = r.normal(size=(20000, 3)) + y[:, None]
    keep = (y == 1) | (r.random(20000) < 0.12)
    near = toxicity._fit_link(x[keep], y[keep], np.where(y == 1, 1, 1 / 0.12)[keep])
    assert near[-1] == pytest.approx(toxicity._fit_link(x, y)[-1], abs=0.25)
    v = quality.Voters(np.zeros((1, 1)), np.ones((2, 1)), np.array([0.0, 1.0]), np.array([1.0, 3.0]), quality.Settings())
    assert v.score(np.ones((1, 1))) == pytest.approx([0.75]) and v.score(np.zeros((1, 1))) == pytest.approx([0.75])


def test_shared_passages_are_shared_chunks(spark):
    """Passages of 50 words in unrelated texts become equal chunks."""
    r, s = random.Random(8), media.Settings()
    met = 0
    for _ in range(20):
        passage = prose(r, 50)
        a, b = (media.chunks_of(media.payload_of(f"{prose(r, n)} {passage} {prose(r, 70)}")[0], s) for n in (60, 90))
        met += bool(set(a) & set(b))
    assert met >= 15  # none at a minimum of 2 KB
    p = prose(r, 50)
    rows = [(i, f"{prose(r, 60)} {p} {prose(r, 60)}") for i in range(6)]
    payloads, chunks = media.stored_bytes(spark.createDataFrame(rows, DOC))
    assert payloads - chunks > len(p) // 2
