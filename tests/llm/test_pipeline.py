"""The pipeline stage by stage against brute force, and odd tables through the operators."""

import hashlib
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from divsearch.llm import bpe, exact_dedup, langid, media, mixing, simhash_dedup, token_counts

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORDS = {"en": "the of and to in is that was for with on at by".split(), "de": "der die und das ist nicht mit auf für von zu".split()}


def rows():
    r = random.Random(9)
    out = []
    for i in range(160):
        lang = "en" if i % 2 else "de"
        out.append([i, " ".join(r.choice(WORDS[lang]) + r.choice(["", "x", "ung", "ing"]) for _ in range(r.randint(60, 200))), lang, f"s{i % 3}"])
    out += [[200 + i, out[4][1].replace(" ", "  "), "de", "s1"] for i in range(6)]  # equal but for white space
    out += [[300, out[7][1] + " end", "en", "s0"], [301, "1234 5678", "en", "s2"], [302, None, None, None], [303, "", "en", None]]
    return [(i, t, lang, s, len(t or "")) for i, t, lang, s in out]


def plain(t):
    return "".join(c for c in t or "" if c not in " \t\n\x0b\x0c\r")


def test_pipeline_against_brute_force(spark, tmp_path):
    spark.createDataFrame(rows(), SCHEMA).coalesce(2).write.parquet(str(tmp_path / "documents.parquet"))
    docs, seen = spark.read.parquet(str(tmp_path / "documents.parquet")), {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, str(tmp_path)).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen[name] = (before.collect(), docs.collect())
        assert name == "byte_bpe" or docs.columns == before.columns
    # language ID: documents without a letter go, the rest stay
    before, after = seen["language_id"]
    assert {r.doc_id for r in after} == {r.doc_id for r in before if any(c.isalpha() for c in r.text or "")}
    # exact dedup: of equal texts the longest, then the smallest id
    before, after = seen["exact_dedup"]
    best = {}
    for r in sorted(before, key=lambda r: (-len(r.text), r.doc_id)):
        best.setdefault(plain(r.text), r.doc_id)
    assert {r.doc_id for r in after} == set(best.values()) and len(after) == len(best)
    # SimHash: one row of every component of links by at most four bits
    before, after = seen["simhash_dedup"]
    fp = {r.doc_id: simhash_dedup.fingerprint(r.text) for r in before}
    group = {i: {j for j in fp if (fp[i] ^ fp[j]).bit_count() <= 4} for i in fp}
    parts = []
    while group:
        part, todo = set(), [next(iter(group))]
        while todo:
            i = todo.pop()
            if i not in part:
                part.add(i)
                todo += group.pop(i)
        parts.append(part)
    kept = {r.doc_id for r in after}
    assert len(after) == len(kept) == len(parts) and all(len(p & kept) == 1 for p in parts)
    # mixing: whole rows, none over three times, each source near its target
    before, after = seen["mixing"]
    times, known = Counter(r.doc_id for r in after), {r.doc_id: r for r in before}
    assert set(times) <= set(known) and max(times.values()) <= 3
    assert all(known[r.doc_id].text == r.text for r in after)
    size = {s: sum(len(r.text.split()) for r in before if r.source == s) for s in ("s0", "s1", "s2")}
    # weights 5, 2, 1; the first source's share is over three times its size only if it is small
    total, want = sum(size.values()), {}
    left, free = float(total), dict(zip(size, (5, 2, 1)))
    while free:
        share = {s: left * w / sum(free.values()) for s, w in free.items()}
        full = [s for s in free if share[s] > 3 * size[s]]
        for s in full or list(free):
            want[s] = 3 * size[s] if full else share[s]
            left -= want[s]
            del free[s]
    for s, target in want.items():
        assert abs(sum(len(r.text.split()) for r in after if r.source == s) - target) <= 220
    # encoding: every row comes back as its own bytes
    before, after = seen["byte_bpe"]
    assert Counter((r.doc_id, hashlib.sha256(r.text.encode()).hexdigest()) for r in before) == Counter((r.doc_id, r.decoded_sha256) for r in after)


OPERATORS = {
    "language": langid.identify, "bpe": bpe.encode_decode, "media": media.media, "exact": exact_dedup.exact_groups,
    "near": simhash_dedup.near_components, "mix": mixing.mix, "tokens": token_counts.token_counts,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_tables(spark, name):
    """Empty tables give no rows; a table of nulls, empty texts, emoji and columns with the
    operators' own names gives one row a document."""
    odd = [(1, None, None, None, None), (2, "", None, None, None), (3, " \t\x0b", "en", "s", 3), (4, "😀 é  ", None, "s", 5), (5, "a", "en", None, 1)]
    df = spark.createDataFrame(odd, SCHEMA).select("*", *[F.lit("x").alias(c) for c in ("size", "n_tokens", "score", "component_id", "salt", "key", "path", "chunk", "g", "whole", "k", "y", "fp", "root", "h", "id")])
    assert OPERATORS[name](df.limit(0)).count() == 0
    found = [r.doc_id for r in OPERATORS[name](df).collect()]
    assert sorted(found) == [1, 2, 3, 4, 5]


def test_pipeline_on_odd_tables(spark, tmp_path):
    """An empty table, and one of null and repeated ids with columns of the stages' own names."""
    names = ("g", "whole", "rules", "h", "k", "root", "fp", "v", "id")
    base = [(None, rows()[1][1], "en", None, 1), (7, rows()[3][1], "en", "s", 1), (7, rows()[5][1], "en", "s", 1), (8, rows()[3][1], "en", "s", 1), (9, None, None, None, None)]
    df = spark.createDataFrame(base, SCHEMA).select("*", *[F.lit("x").alias(c) for c in names])
    for at, docs in {"odd": df, "none": df.limit(0)}.items():
        docs.coalesce(1).write.parquet(str(tmp_path / at / "documents.parquet"))
        for name, stage in corpus_pipeline.STAGES[1:]:
            after = stage(spark, docs, str(tmp_path / at))
            assert name == "byte_bpe" or after.columns == df.columns
            after.write.parquet(str(tmp_path / at / name))
            docs = spark.read.parquet(str(tmp_path / at / name))
            if name == "simhash_dedup":
                assert sorted(r.text or "" for r in docs.collect()) == (sorted(["", rows()[1][1], rows()[3][1], rows()[5][1]]) if at == "odd" else [])
        assert corpus_pipeline.run(spark, str(tmp_path / at)).count() >= 0
