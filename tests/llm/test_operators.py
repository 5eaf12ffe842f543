"""Operators against brute force on small fixtures, with nulls, empties, ties and repeats."""

import hashlib
import random
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from divsearch.llm import bpe, exact_dedup, golay, html_text, langid, media, mixing, quality, simhash_dedup, token_counts, toxicity

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, keep_id string"
WORDS = {"en": "the of and to in is that was for with on at by".split(), "de": "der die und das ist nicht mit auf für von zu".split()}


def texts():
    r = random.Random(5)
    out = []
    for i in range(120):
        lang = "en" if i % 2 else "de"
        out.append((i, " ".join(r.choice(WORDS[lang]) + r.choice(["", "x", "ung", "ing"]) for _ in range(r.randint(20, 90))), lang, f"s{i % 4}"))
    out += [(200 + i, out[3][1].replace(" ", "  " * (i % 2 + 1)), "de", "s0") for i in range(5)]
    out += [(300, None, None, None), (301, "", "en", "s1"), (302, "  \n ", "en", None), (303, "123 456", "en", "s1"), (304, "ab " * 40000, "en", "s2"), (305, "a", None, "s2")]
    return [(i, t, lang, s, len(t or ""), "clash") for i, t, lang, s in out]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(texts(), SCHEMA).cache()


def test_exact(docs):
    rows = {r.doc_id: r for r in exact_dedup.exact_groups(docs).collect()}
    norm = {t[0]: "".join(c for c in t[1] or "" if c not in " \t\n\x0b\x0c\r") for t in texts()}
    for i, t, *_ in texts():
        same = [x for x in texts() if norm[x[0]] == norm[i]]
        keep = min(same, key=lambda x: (-len(x[1] or ""), x[0]))[0]
        assert (rows[i].keep_id, rows[i].group_size, rows[i].kept) == (keep, len(same), keep == i)
        assert rows[i].text_sha256 == hashlib.sha256(norm[i].encode()).hexdigest()
    kept = exact_dedup.drop_copies(docs)
    assert kept.columns == docs.columns and kept.count() == len(set(norm.values()))
    assert exact_dedup.drop_copies(docs.union(docs)).count() == kept.count()
    assert exact_dedup.exact_groups(docs.limit(0)).count() == 0


def test_simhash(docs):
    rows = simhash_dedup.near_components(docs).collect()
    fp = {r.doc_id: int(r.fingerprint, 16) for r in rows}
    for i, t, *_ in texts():
        assert fp[i] == simhash_dedup.fingerprint(t)
    root = {i: i for i in fp}
    changed = True
    while changed:
        changed = False
        for a in fp:
            for b in fp:
                if (fp[a] ^ fp[b]).bit_count() <= 4 and root[a] != root[b]:
                    root[a] = root[b] = min(root[a], root[b])
                    changed = True
    assert {r.doc_id: r.component_id for r in rows} == root
    assert simhash_dedup.near_components(docs.limit(0)).count() == 0


def test_fuzzy_keys_meet():
    r = np.random.default_rng(1)
    u = r.integers(0, 1 << 64, 500, dtype=np.uint64)
    v = u.copy()
    for i in range(len(u)):
        for b in r.choice(64, r.integers(1, 5), replace=False):
            v[i] ^= np.uint64(1 << int(b))
    sides = []
    for x in (u, v):
        every, filed = [set() for _ in x], [set() for _ in x]
        for o, k, f in zip(*simhash_dedup.fuzzy_keys(x)):
            every[o].add(k)
            if f:
                filed[o].add(k)
        sides.append((every, filed))
    assert all(sides[0][0][i] & sides[1][1][i] or sides[0][1][i] & sides[1][0][i] for i in range(len(u)))


def test_golay_is_perfect():
    t = golay.index_table()
    assert len(np.unique(t)) == 4096 and np.bincount(t).min() == np.bincount(t).max() == 2048


def brute_mix(rows, weights=(5.0, 2.0, 1.0), most_times=3.0, tolerance=mixing.TOLERANCE, rounds=mixing.ROUNDS):
    """{id: (source size, target, times)} from (id, source, size, hash), one source at a time."""
    sources = sorted({r[1] for r in rows}, key=lambda s: (s is None, s or ""))
    sizes = {s: sum(r[2] for r in rows if r[1] == s) for s in sources}
    free, left, target = {s: weights[i % 3] for i, s in enumerate(sources) if sizes[s]}, float(sum(sizes.values())), dict.fromkeys(sources, 0.0)
    while free:
        share = {s: left * w / sum(free.values()) for s, w in free.items()}
        full = [s for s in free if share[s] > most_times * sizes[s]]
        for s in full or list(free):
            target[s] = most_times * sizes[s] if full else share[s]
            left -= target[s]
            del free[s]
    out = {}
    for s in sources:
        mine = sorted((r[3], r[2], r[0]) for r in rows if r[1] == s)
        whole = int(target[s] // sizes[s]) if sizes[s] else 0
        budget, low, fits, taken = target[s] - whole * sizes[s], 0, 1 << 62, set()
        for turn in range(rounds):
            pool = [r for r in mine if r[0] >= low and r[1] <= fits]
            used, cut = 0, None
            for h in sorted({r[0] for r in pool}):
                unit = sum(r[1] for r in pool if r[0] == h)
                if used + unit > budget:
                    cut = h
                    break
                used += unit
            if budget > 0:
                taken |= {r[2] for r in pool if cut is None or r[0] < cut}
            if cut is None or budget - used < 1 or budget - used <= target[s] * tolerance:
                break
            budget, low, fits = budget - used, cut + 1, int(budget - used)
        out |= {r[2]: (sizes[s], target[s], whole + (r[2] in taken)) for r in mine}
    return out


def test_mixing(docs):
    hashes = {r[0]: r[1] for r in docs.select("doc_id", mixing._hash(F.col("doc_id"), 7)).collect()}
    want = brute_mix([(i, s, len((t or "").split()), hashes[i]) for i, t, _, s in [x[:4] for x in texts()]])
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(want)
    for r in rows:
        size, target, times = want[r.doc_id]
        assert (r.source_size, r["times"], r.taken) == (size, times, times * r["size"]) and r.target == pytest.approx(target)
    again = {(r.doc_id, r.taken) for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {(r.doc_id, r.taken) for r in rows}
    assert mixing.mix(docs.limit(0)).count() == 0
    names = ["g", "whole", "rules", "target", "source_size", "size", "h", "s", "doc", "copy", "a.b"]
    odd = docs.select("*", *[F.lit(n).alias(n) for n in names])
    mixed = mixing.take_mix(odd)
    assert mixed.columns == odd.columns
    assert sorted(r.doc_id for r in mixed.collect()) == sorted(r.doc_id for r in rows for _ in range(r["times"]))


def test_bpe(docs):
    import base64

    from divsearch import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path(bpe.RANK_FILE), "rb"))}
    enc = tiktoken.Encoding("t", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rows = {r.doc_id: r for r in bpe.encode_decode(docs).collect()}
    for i, t, *_ in texts():
        ids = enc.encode_ordinary(t or "")
        assert rows[i].n_tokens == len(ids) and rows[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert rows[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()
    small, r = bpe.Codec(P.path(bpe.RANK_FILE), P.PATTERN, long=40), random.Random(2)
    for _ in range(200):
        x = "".join(r.choice(["ab", " ", "  ", "\n", "'s", "é", "1", "!!", " the", "日本", "\t "]) for _ in range(100))
        assert small.encode(x) == enc.encode_ordinary(x)


def test_token_counts(docs):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(token_counts.default_path())
    n = lambda x: len(lib.encode(x, add_special_tokens=False).ids)
    for r in token_counts.token_counts(docs).join(docs.select("doc_id", "text"), "doc_id").collect():
        assert r.n_tokens == n(r.text or "") and r.over_limit == (r.n_tokens > 512) and r.n_bytes == len((r.text or "").encode())
        assert n((r.text or "")[: r.chars_within_limit]) <= 512
    c, rnd = token_counts.PrefixCounter(token_counts.default_path()), random.Random(3)
    parts = ["ab", " ", "  ", "\n", "'s", "'re", "é", "1", "!!", " the", "日本", "<|endoftext|>", "<|endo", "hello", "\x85"]
    for _ in range(60):
        x = "".join(rnd.choice(parts) for _ in range(15))
        want = [n(x[:i]) for i in range(len(x) + 1)]
        assert c.prefix_table(x).tolist() == want
        for limit in (1, 4, 9):
            assert c.answers(x, limit) == (want[-1], max(i for i, k in enumerate(want) if k <= limit))
    assert token_counts.prefix_tables(docs.limit(3)).count() == 3
    for x in (" " * 3000, "\n \n  a", "'ll've", "a" * 2000 + " b"):
        assert c.answers(x, 5)[0] == n(x)


def test_media(docs):
    s = media.Settings()
    for r in media.media(docs.union(docs.limit(3))).join(docs.select("doc_id", "text"), "doc_id").collect():
        data, size = media.payload_of(r.text)
        form = media.stored_form(media.chunks_of(data, s))
        assert (r.n_bytes, r.payload_bytes, r.media_bytes) == (size, len(data), len(form)) and media.read_stored(form) == data
        assert r.payload_sha256 == hashlib.sha256(data).hexdigest() and r.tail_crc32 == zlib.crc32(data[-32:])
        assert r.media_sha256 == hashlib.sha256(form).hexdigest()
    assert media.media(docs.limit(0)).count() == 0
    with pytest.raises(ValueError):
        media.read_stored(form[:-1] + b"?")


def test_language(docs):
    out = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert all(r.lang_pred == "und" and r.score == 0 for r in out if r.doc_id in (300, 301, 302, 303))
    held = [r for r in out if r.held_out and r.doc_id < 120]
    assert sum(r.lang == r.lang_pred for r in held) >= 0.95 * len(held)
    assert {r.lang_pred for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert langid.identify(docs.limit(0)).count() == 0
    # scores against plain sums over n-grams
    m = langid.fit(docs.where(~langid.is_held_out()), "doc_id", "text", "lang", langid.Settings())
    for r in langid.identify(docs).join(docs.select("doc_id", "text"), "doc_id").collect():
        if r.lang_pred == "und":
            continue
        at, n = langid.gram_counts(r.text, m.settings)
        z = (sum(float(c) * m.table[i].astype(float) for i, c in zip(at, n)) / n.sum() + m.bias) / m.temperature
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        assert r.lang_pred == m.languages[int(p.argmax())] and r.score == pytest.approx(p.max(), abs=1e-6)


def test_ftrl_is_the_textbook_update():
    r, s = np.random.default_rng(2), langid.Settings()
    ftrl, z, n = langid.FtrlSoftmax(5, 3, s), np.zeros((5, 3)), np.zeros((5, 3))
    for _ in range(40):
        rows, x, y = r.choice(5, 3, replace=False), r.random(3), int(r.integers(3))
        ftrl.learn(rows, x, y)
        w = [[0.0 if abs(z[i, c]) <= s.l1 else -(z[i, c] - np.sign(z[i, c]) * s.l1) / ((s.beta + n[i, c] ** 0.5) / s.alpha + s.l2) for c in range(3)] for i in rows]
        e = np.exp([sum(x[j] * w[j][c] for j in range(3)) for c in range(3)])
        for j, i in enumerate(rows):
            for c in range(3):
                g = x[j] * (e[c] / e.sum() - (c == y))
                sigma = ((n[i, c] + g * g) ** 0.5 - n[i, c] ** 0.5) / s.alpha
                z[i, c] += g - sigma * w[j][c]
                n[i, c] += g * g
    assert ftrl.z == pytest.approx(z) and ftrl.n == pytest.approx(n)


def test_votes_are_brute_force():
    r = np.random.default_rng(3)
    unit = lambda n: (lambda v: v / np.linalg.norm(v, axis=1, keepdims=True))(r.normal(size=(n, 4)))
    s = quality.Settings(neighbours=5)
    known = unit(40)
    known[7] = known[8]
    v = quality.Voters(np.eye(4), known, r.integers(0, 2, 40).astype(float), r.random(40) + 0.5, s)
    asked = np.vstack([unit(30), known[7:8]])
    for x, got in zip(asked, v.score(asked)):
        cos = [float(x @ k) for k in known]
        near = sorted(range(40), key=lambda i: (-round(cos[i], 12), i))[:5]
        w = {i: max(cos[i], 0) ** s.power * v.weights[i] for i in near}
        assert got == pytest.approx(sum(w[i] * v.labels[i] for i in near) / sum(w.values()))


def test_crf_marginals_are_exact():
    r = np.random.default_rng(4)
    logit, start, step = r.normal(size=7), r.normal(size=2), r.normal(size=(2, 2))
    first = np.array([1, 0, 0, 1, 0, 0, 0], dtype=bool)
    total, hit = 0.0, np.zeros(7)
    for code in range(128):
        tags = [code >> i & 1 for i in range(7)]
        w = np.exp(sum(logit[i] * t for i, t in enumerate(tags)) + sum(start[tags[i]] if first[i] else step[tags[i - 1], tags[i]] for i in range(7)))
        total += w
        hit += w * np.array(tags)
    assert toxicity.chain_marginals(logit, first, start, step) == pytest.approx(hit / total)


def test_toxicity_and_quality_learn(spark, docs):
    r = random.Random(6)
    clean = [" ".join(r.choice(WORDS["en"]) for _ in range(40)) for _ in range(120)]
    bad = [t.replace(" the ", " scum ", 2) + " scum idiot" for t in clean]
    crf = toxicity.fit(clean + bad, [0] * 120 + [1] * 120, toxicity.Settings(epochs=3))
    bad_text = "the of scum and scum " + bad[0]
    rows = [(1, bad_text), (2, clean[0]), (3, None)]
    out = {x.doc_id: x for x in toxicity.score(spark.createDataFrame(rows, "doc_id int, text string"), crf).collect()}
    assert out[1].score > 0.7 > out[2].score and out[3].score < 0.7 and out[2].spans == []
    found = " ".join(bad_text[x.begin:x.end] for x in out[1].spans).split()
    assert set(found) == {"scum", "idiot"} and bad_text[out[1].spans[-1].end - 5:] == "idiot"
    assert {x.score for x in toxicity.score(docs, toxicity.fit([], [])).collect()} == {0.0}
    junk = [" ".join(w + "%%%" for w in t.split()) for t in clean]
    s = quality.Settings(rank=8)
    voters = quality.fit(clean + junk, [1] * 120 + [0] * 120, *quality.document_frequencies(docs.select("text"), s), s)
    got = {x.doc_id: x.score for x in quality.score(spark.createDataFrame([(1, clean[0]), (2, junk[0]), (3, None)], "doc_id int, text string"), voters).collect()}
    assert got[1] > 0.5 > got[2] and got[3] == pytest.approx(0.5)


PAGE = "page_id int, url string, html string"


def test_html(spark):
    page = "<html><body><nav><a>Menu</a></nav><div class='ad'>Buy</div><article><h1>A &amp; B</h1><p>One<br>two <b>x</p><p>Two&nbsp;&lt;3</article><section id=comments><p>Nice</section><footer>&copy;</footer>"
    plain = "<body><p>Top</p><p>{}</p><p>End</p></body>"
    rows = [(1, "http://h/a", page), (2, "http://h2/x/1", plain.format("first one")), (3, "http://h2/x/2", plain.format("second one")), (4, None, None), (5, "::", "text <script>x</script>")]
    out = {r.page_id: r.text for r in html_text.extract(spark.createDataFrame(rows, PAGE)).collect()}
    assert out == {1: "A & B\n\nOne two x\n\nTwo <3", 2: "first one", 3: "second one", 4: "", 5: "text"}
    # pages that share nearly all words are versions of one another: nothing is template
    whole = "<p>Top</p><p>The very same eleven words on both of the pages here</p><p>{}</p>"
    rows = [(i, f"http://h2/x/{i}", whole.format(w)) for i, w in ((2, "one"), (3, "two"))]
    assert [r.n_chars for r in html_text.extract(spark.createDataFrame(rows, PAGE)).collect()] == [62, 62]


def test_html_markup():
    lines = lambda page: [x for x, *_ in html_text.parse_lines(page)]
    text = lambda page: html_text.main_text(html_text.Page(html_text.parse_lines(page)), [], [])
    assert text('<body class="has-sidebar"><article class="post comments-open"><p>x</article>') == "x"
    assert text('<article><h2 class="share-title">Share</h2><p class="advert">Buy<p>stay</article>') == "stay"
    assert text("<p class=it's>don't lose me</p>1 < 2 <p>a<b") == "don't lose me\n\n1 < 2\n\na"
    assert text("<ul><li class=promo>a<li>b</ul><!-- c --><!d><?e?></ f>g<script>if (a<b) {}</script >h") == "b\n\ng h"
    for broken in ('<a "' * 250_000, "<p class=\"" * 90_000, "<div>" * 90_000 + "</p>" * 90_000, "<!--" * 250_000, "<script>" * 90_000, "a<b " * 200_000):
        began = time.perf_counter()
        lines(broken)
        assert time.perf_counter() - began < 2
    assert lines("a" * 3_000_000) == ["a" * 3_000_000]


def brute_lcs(a, b):
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
    return best[-1][-1]


def test_alignment_is_longest():
    r = random.Random(12)
    for _ in range(300):
        a, b = ([r.choice("abcd") for _ in range(r.randint(0, 14))] for _ in range(2))
        pairs = html_text.common_subsequence(a, b)
        assert len(pairs) == brute_lcs(a, b) and all(a[i] == b[j] for i, j in pairs)
        assert all(i < k and j < m for (i, j), (k, m) in zip(pairs, pairs[1:]))


def site(r):
    """(rows, wanted text): templates that only differencing can tell, with and without marks."""
    rows, want = [], {}
    for i in range(90):
        host, marked = f"h{i % 3}", i % 3 == 1
        body = [" ".join(f"{r.choice('abcdefgh')}{r.randint(0, 99999)}" for _ in range(r.randint(25, 40))) for _ in range(r.randint(1, 4))]
        quote = "a passage that many pages quote in full " * 5
        if marked and i % 2:
            body.insert(0, quote.strip())
        inner = "".join(f"<p>{p}</p>" for p in body)
        if marked:
            html = f"<body><div>Site {host}</div><main><div>By staff</div>{inner}<div>Read on <a>here</a></div></main><div>About us</div>"
        else:
            html = f"<body><div>Site {host}</div><p>Welcome to {host}</p>{inner}<div>About us</div><nav>{i}</nav>"
        rows.append((i, f"https://{host}.org/{i // 30}/p{i:03}?x={r.random()}", html))
        want[i] = "\n\n".join(body)
    return rows, want


def test_html_differencing_decides(spark, monkeypatch):
    rows, want = site(random.Random(4))
    pages = spark.createDataFrame(rows, PAGE).select("*", F.lit(1).alias("bucket"), F.lit(2).alias("key"), F.lit(3).alias("text"))
    for parts, size in ((1, 512), (5, 7), (3, 1)):
        got = {r.page_id: r.text for r in html_text.extract(pages.repartition(parts), bucket_rows=size).collect()}
        ends = {min(i for i in want if i % 3 == 1), max(i for i in want if i % 3 == 1)}  # no page on both sides
        assert {i: t for i, t in got.items() if i not in ends} == {i: t for i, t in want.items() if i not in ends}
    assert all(got[i] == f"By staff\n\n{want[i]}\n\nRead on here" for i in ends)
    # without differencing every kind of page keeps its template
    bare = {i: html_text.main_text(html_text.Page(html_text.parse_lines(h)), [], []) for i, _, h in rows}
    assert all(bare[i] != want[i] for i in want)


def test_html_odd_rows(spark):
    same = "<p>one two three</p>"
    rows = [(1, "http://h/a", same)] * 40 + [(2, "http://h/b", same), (None, None, None), (3, "http://h/c", ""), (4, "http://h/d", "<p>" + "x " * 400_000)]
    out = [(r.page_id, r.n_chars) for r in html_text.extract(spark.createDataFrame(rows, PAGE).repartition(6), bucket_rows=3).collect()]
    assert sorted(out, key=str) == sorted([(1, 13)] * 40 + [(2, 13), (None, 0), (3, 0), (4, 799_999)], key=str)
    assert html_text.extract(spark.createDataFrame([], PAGE)).count() == 0


def test_queries_of_learned_operators(spark, tmp_path):
    """Held-out flags, columns of the contracts, odd rows and clashing names, empty tables."""
    r = random.Random(8)
    rows = [(i, " ".join(r.choice(WORDS["en"]) for _ in range(30)) + (" scum" if i % 4 == 0 else ""), "en" if i % 2 else "de") for i in range(150)]
    rows += [(500, None, None), (501, "", "en"), (502, " \t ", "en"), (503, rows[0][1], "en"), (504, "the of " * 60_000, "en"), (504, "the of", "en")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string").select("*", *[F.lit("x").alias(c) for c in ("source", "k", "y", "t", "c", "score", "id", "toxic")])
    labels = spark.createDataFrame([(i, int(i % 4 != 0), int(i % 4 == 0)) for i in range(150)] + [(3, None, None), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    small = {"toxicity": toxicity.Settings(epochs=1, per_class=40), "quality": quality.Settings(rank=4, per_class=40)}
    for at, (d, lab) in {"full": (docs, labels), "none": (docs.limit(0), labels.limit(0)), "bare": (docs, labels.limit(0))}.items():
        d.coalesce(1).write.parquet(str(tmp_path / at / "documents.parquet"))
        lab.coalesce(1).write.parquet(str(tmp_path / at / "labels.parquet"))
        want = sorted(i for i, *_ in rows) if at != "none" else []
        for found, mod, left in ((langid.query(spark, str(tmp_path / at)), 4, 2), (toxicity.query(spark, str(tmp_path / at), small["toxicity"]), 3, 1), (quality.query(spark, str(tmp_path / at), small["quality"]), 3, 1)):
            got = found.collect()
            assert sorted(x.doc_id for x in got) == want
            assert all(x.held_out == (zlib.crc32(str(x.doc_id).encode()) % mod == left) and 0 <= x.score <= 1 for x in got)
            equal = {x.doc_id: x.score for x in got}
            assert not got or equal[0] == equal[503]
