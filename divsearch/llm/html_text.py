"""Main text of web pages by differencing nearest-URL pages.

Pages are dealt to buckets in the order of (host, path, id), so the pages whose paths are
most alike stand side by side and a host of any size is spread over buckets.  Each page is
paired with the page of its host that shares the longest path prefix, the text lines of the
two are aligned by longest common subsequence, and shared lines are deleted.  A bucket also
gets the two pages before and the two after it, so the result does not depend on the cuts.

Two pages that share nearly all their text (``VERSION`` of the words of either) are versions
of one another, and what they share says nothing about templates: the next nearest page
decides.  Markup is used beside differencing:

* lines of marked menus, footers, asides, forms, adverts, notices or comments go, whether a
  neighbour shares them or not;
* on a page that marks an article (``article`` or ``main``), unmarked lines outside it go,
  and inside it the frame is up to differencing: lines at its start and end that are no
  paragraphs or headings (bylines, prompts, lists of links) and that the pages on both sides
  share, neither a version of the page or of the other.  Shared paragraphs of an article are
  passages that pages quote; they stay;
* on a page without such marks every shared line goes.

A line is a block: character references decoded, white space turned into single spaces,
trimmed.  Blocks are joined by a blank line.

Defined cases: null html counts as empty and gives an empty text; null or odd URLs have
host and path ''; a page without a neighbour in its host, or with versions of itself only,
keeps its unmarked lines; rows with equal ids and URLs are neighbours like others, and equal
rows that fill a bucket are dealt to several; text after an unfinished tag, comment or script
at the end of a page belongs to it, as in browsers; a page is parsed in time linear in its
length, however broken or long; other columns of the input are not read; empty table, empty
result.
"""

from __future__ import annotations

import html
import re
from collections import Counter, deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import mix64, ship_code, table

ARTICLE, BOILERPLATE, NEUTRAL = 0, 1, 2
#: Share of a page's words beyond which another page is a version of it.
VERSION = 0.7
#: Neighbours on each side that are looked at.
REACH = 2
BUCKET_ROWS = 512
MOST_BUCKET_BITS = 14
SAMPLE_PER_BUCKET = 24

# Names of HTML elements by role, and words that mark boilerplate in class
# and id attributes.
RAW = frozenset("script style noscript template textarea title iframe svg select option".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
BOILER_TAGS = frozenset("nav footer aside form menu dialog button".split())
BOILER_WORDS = frozenset(
    "ad ads advert adverts advertisement banner breadcrumb breadcrumbs comment comments cookie cookies consent disqus footer "
    "masthead menu modal nav navbar navigation newsletter notice notices pagination popup promo promotion related reply replies "
    "share sharing sidebar signup social sponsor sponsored subscribe toolbar widget".split())
#: Elements whose classes tell of the whole page or article, not of a part to be dropped.
WHOLE = frozenset("html body article main".split())
#: Elements that hold prose.
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre article main".split())
#: Elements that a start tag of the same name ends.
REPEAT = frozenset("p li dt dd tr td th option".split())

_NAME = re.compile(r"[a-zA-Z][^\s/>]*")
_GAP = re.compile(r"[\s/]*")
_KEY = re.compile(r"[^\s/>][^\s/>=]*")
_EQUALS = re.compile(r"\s*=\s*")
_BARE = re.compile(r"[^\s>]*")
_SPLIT = re.compile(r"[^a-z0-9]+")
_ENDS = {name: re.compile(rf"</{name}(?=[\s/>])", re.I) for name in RAW}


class _Tags:
    """The markup of a page in one pass: nothing is looked for twice."""

    def __init__(self, page: str):
        self.page, self.end = page, len(page)
        self.last = {c: page.rfind(c) for c in "\"'"}

    def attributes(self, at: int) -> tuple[int, list[str], bool]:
        """From behind a tag's name: where the tag ends, the values of class, id and role, and
        whether it closes itself."""
        marks, page, slash = [], self.page, False
        while True:
            gap = _GAP.match(page, at)
            slash = gap[0].endswith("/")
            at = gap.end()
            if at >= self.end:
                return self.end, marks, slash
            if page[at] == ">":
                return at + 1, marks, slash
            key = _KEY.match(page, at)
            at, equals = key.end(), _EQUALS.match(page, key.end())
            if not equals:
                continue
            at = equals.end()
            quote = page[at:at + 1]
            if quote and quote in "\"'":
                # a quote that never closes takes the rest of the page
                stop = page.find(quote, at + 1) if self.last[quote] > at else self.end
                value, at = page[at + 1:stop], min(stop + 1, self.end)
            else:
                bare = _BARE.match(page, at)
                value, at = bare[0], bare.end()
            if key[0].lower() in ("class", "id", "role"):
                marks.append(value)

    def after(self, what: str, at: int) -> int:
        found = self.page.find(what, at)
        return self.end if found < 0 else found + len(what)


def _marks_boilerplate(name: str, marks: list[str]) -> bool:
    return name in BOILER_TAGS or name not in WHOLE and any(BOILER_WORDS.intersection(_SPLIT.split(v.lower())) for v in marks)


def parse_lines(page: str | None) -> list[tuple[str, int, bool]]:
    """(line, zone, whether it is prose) of each block of a page, in order."""
    page = page or ""
    tags = _Tags(page)
    lines: list[tuple[str, int, bool]] = []
    words: list[str] = []
    stack: list[tuple[str, int]] = []  # open blocks and the zone inside them
    opened: Counter = Counter()
    at = 0

    def zone() -> int:
        return stack[-1][1] if stack else NEUTRAL

    def flush() -> None:
        if words:
            line = " ".join(html.unescape("".join(words)).split())
            if line:
                lines.append((line, zone(), not stack or stack[-1][0] in PROSE))
            words.clear()

    def pop() -> str:
        name, _ = stack.pop()
        opened[name] -= 1
        return name

    while True:
        start = page.find("<", at)
        if start < 0:
            words.append(page[at:])
            flush()
            return lines
        words.append(page[at:start])
        closing = page.startswith("/", start + 1)
        tag = _NAME.match(page, start + 1 + closing)
        if tag is None:
            if page.startswith("!--", start + 1):
                at = tags.after("-->", start + 2)
            elif closing or page.startswith(("!", "?"), start + 1):
                at = tags.after(">", start + 1)
            else:
                words.append("<")
                at = start + 1
            continue
        name = tag[0].lower()
        at, marks, alone = tags.attributes(tag.end())
        if name in RAW and not closing:
            end = None if alone and name == "svg" else _ENDS[name].search(page, at)
            at = tags.after(">", end.end()) if end else (at if alone and name == "svg" else len(page))
            words.append(" ")
        elif name == "br":
            words.append(" ")
        elif name in BLOCKS or name in BOILER_TAGS:
            flush()
            if closing:
                if opened[name]:
                    while pop() != name:
                        pass
                continue
            while stack and (stack[-1][0] == "p" or stack[-1][0] == name in REPEAT):
                pop()
            if name == "hr" or alone:
                continue
            inner = zone()
            if inner == BOILERPLATE or _marks_boilerplate(name, marks) or (name == "header" and inner != ARTICLE):
                inner = BOILERPLATE
            elif name in ("article", "main"):
                inner = ARTICLE
            stack.append((name, inner))
            opened[name] += 1


def common_subsequence(a: list, b: list) -> list[tuple[int, int]]:
    """Index pairs of a longest common subsequence.

    Equal ends are cut off, items without a partner dropped, and the rest is halved
    recursively; lengths come from bit-parallel rows, so memory stays linear."""
    pairs: list[tuple[int, int]] = []
    lo, hi = 0, 0
    while lo < min(len(a), len(b)) and a[lo] == b[lo]:
        pairs.append((lo, lo))
        lo += 1
    while hi < min(len(a), len(b)) - lo and a[-1 - hi] == b[-1 - hi]:
        hi += 1
    both = set(a[lo:len(a) - hi]) & set(b[lo:len(b) - hi])
    ia = [i for i in range(lo, len(a) - hi) if a[i] in both]
    ib = [j for j in range(lo, len(b) - hi) if b[j] in both]
    pairs += [(ia[x], ib[y]) for x, y in _align([a[i] for i in ia], [b[j] for j in ib])]
    return pairs + [(len(a) - k, len(b) - k) for k in range(hi, 0, -1)]


def _row(a: list, b: list) -> list[int]:
    """LCS lengths of ``a`` with every prefix of ``b``, by one big-integer row per item."""
    where: dict = {}
    for j, y in enumerate(b):
        where[y] = where.get(y, 0) | 1 << j
    full = (1 << len(b)) - 1
    v = full
    for x in a:
        u = v & where.get(x, 0)
        v = ((v + u) | (v - u)) & full
    out, n = [0], 0
    bits = bin(v | 1 << len(b))[:2:-1]
    for c in bits:
        n += c == "0"
        out.append(n)
    return out


def _align(a: list, b: list) -> list[tuple[int, int]]:
    found: list[tuple[int, int]] = []
    work = [(0, len(a), 0, len(b))]
    while work:
        a0, a1, b0, b1 = work.pop()
        if a0 == a1 or b0 == b1:
            continue
        if a1 - a0 == 1:
            if a[a0] in b[b0:b1]:
                found.append((a0, b.index(a[a0], b0, b1)))
            continue
        mid = (a0 + a1) // 2
        left = _row(a[a0:mid], b[b0:b1])
        right = _row(a[mid:a1][::-1], b[b0:b1][::-1])
        width = b1 - b0
        cut = max(range(width + 1), key=lambda j: left[j] + right[width - j])
        work += [(a0, mid, b0, b0 + cut), (mid, a1, b0 + cut, b1)]
    return sorted(found)


class Page:
    """Parsed lines of a page, and those that are up to differencing."""

    def __init__(self, lines: list[tuple[str, int, bool]]):
        self.lines = [x for x, *_ in lines]
        self.article = any(z == ARTICLE for _, z, _ in lines)
        self.open = {i for i, (_, z, _) in enumerate(lines) if z == (ARTICLE if self.article else NEUTRAL)}
        self.prose = [p for *_, p in lines]
        self.words = [len(x.split()) for x in self.lines]
        self.size = sum(self.words[i] for i in self.open)

    def meet(self, other: "Page") -> tuple[set[int], bool]:
        """(indices of lines shared with the other page, whether they are versions)."""
        pairs = common_subsequence(self.lines, other.lines)
        mine = sum(self.words[i] for i, j in pairs if i in self.open)
        theirs = sum(self.words[i] for i, j in pairs if j in other.open)
        return {i for i, _ in pairs}, mine >= VERSION * self.size or theirs >= VERSION * other.size


def main_text(page: Page, before: list[tuple[int, Page]], after: list[tuple[int, Page]]) -> str:
    """The page's text after deleting what it shares with its neighbours: pages of its host,
    nearest first, each with the length of the path prefix it shares."""
    # nearest first, the page before on ties
    near = sorted([(-n, i, 0, p) for i, (n, p) in enumerate(before)] + [(-n, i, 1, p) for i, (n, p) in enumerate(after)], key=lambda x: x[:3])
    side, nearest, shared = next(((side, p, shared) for *_, side, p in near for shared, version in [page.meet(p)] if not version), (0, None, set()))
    if page.article and shared:  # a marked article loses only what the page on its other side shares too
        rest = (s for _, p in (before if side else after) for s, version in [page.meet(p)] if not version and not nearest.meet(p)[1])
        drop = _frame(page, shared & next(rest, set()))
    else:
        drop = shared
    return "\n\n".join(page.lines[i] for i in sorted(page.open - drop))


def _frame(page: Page, shared: set[int]) -> set[int]:
    """What differencing may delete of a marked article: lines at its ends, other than prose."""
    own, drop = sorted(page.open), set()
    for side in (own, own[::-1]):
        for i in side:
            if i not in shared or page.prose[i]:
                break
            drop.add(i)
    return drop


def _prefix(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return n


def _bucketed(keyed: DataFrame, cuts: list[tuple[str, int]], depth: int) -> DataFrame:
    """Add the bucket of the sort key: a walk down the cuts, held in heap order in a broadcast
    row.  ``deal`` places rows whose key equals several cuts."""
    heap: list = [None] * len(cuts)
    work = [(0, 0, len(cuts))]
    while work:
        node, lo, hi = work.pop()
        if lo < hi:
            mid = (lo + hi) // 2
            heap[node] = cuts[mid]
            work += [(2 * node + 1, lo, mid), (2 * node + 2, mid + 1, hi)]
    tree = keyed.sparkSession.createDataFrame([([k for k, _ in heap], [x for _, x in heap])], "__keys array<string>, __deals array<bigint>")
    key, deal, keys, deals = (F.col(c) for c in ("key", "deal", "__keys", "__deals"))
    step = lambda n, _: F.lit(2) * n + 1 + F.when((key > keys[n]) | ((key == keys[n]) & (deal > deals[n])), 1).otherwise(0)
    bucket = F.aggregate(F.sequence(F.lit(1), F.lit(depth)), F.lit(0), step) - F.lit((1 << depth) - 1)
    return keyed.join(F.broadcast(tree), how="cross").withColumn("bucket", bucket).drop("__keys", "__deals")


def _dealt(keyed: DataFrame, bucket_rows: int) -> DataFrame:
    """``keyed`` with ``bucket`` and ``own``: every row once in its bucket, and the pages next
    to a bucket once more in it, not as its own.

    Cuts come from a sample of keys, its size bounded by the number of buckets (at most
    2^14); the rows beside cuts are found among keys alone, so pages are shuffled once."""
    slim = keyed.select("key", "deal")
    n = slim.count()
    depth = min(MOST_BUCKET_BITS, max(0, (n // bucket_rows).bit_length()))
    if not depth:
        return keyed.withColumn("bucket", F.lit(0)).withColumn("own", F.lit(True))
    wanted = SAMPLE_PER_BUCKET << depth
    share = F.lit(min(1 << 32, (wanted << 32) // n)).cast("long")
    drawn = sorted((r[0], r[1]) for r in slim.where(F.shiftrightunsigned(mix64(F.col("key"), F.col("deal"), seed=3), 32) < share).collect())
    if not drawn:
        return keyed.withColumn("bucket", F.lit(0)).withColumn("own", F.lit(True))
    cuts = [drawn[min(len(drawn) - 1, (i * len(drawn)) >> depth)] for i in range(1, 1 << depth)]
    placed = _bucketed(keyed, cuts, depth)
    # a key that fills a bucket by itself is dealt to several, and is no neighbour across cuts
    heavy = {k for k, times in Counter(k for k, _ in drawn).items() if times >= SAMPLE_PER_BUCKET}

    # the two first and last keys of each bucket, by aggregates that tasks combine on their side
    rest = placed.select("bucket", "key").where(~F.col("key").isin(*heavy)) if heavy else placed.select("bucket", "key")
    first = rest.groupBy("bucket").agg(F.min("key").alias("a1"), F.max("key").alias("b1"))
    edge = F.broadcast(first)
    second = rest.join(edge, "bucket").groupBy("bucket", "a1", "b1").agg(
        F.min(F.when(F.col("key") > F.col("a1"), F.col("key"))).alias("a2"), F.max(F.when(F.col("key") < F.col("b1"), F.col("key"))).alias("b2"))
    rows = {r["bucket"]: r for r in second.collect()}
    ends = {bucket: set() for bucket in range(1 << depth)}
    below: list[str] = []
    for bucket in range(1 << depth):
        ends[bucket] |= set(below)
        if bucket in rows:
            r = rows[bucket]
            below = ([x for x in dict.fromkeys([r["b1"], r["b2"]]) if x] + below)[:REACH]
    above: list[str] = []
    for bucket in reversed(range(1 << depth)):
        ends[bucket] |= set(above)
        if bucket in rows:
            r = rows[bucket]
            above = ([x for x in dict.fromkeys([r["a1"], r["a2"]]) if x] + above)[:REACH]
    to: dict[str, list[int]] = {}
    for bucket, keys in ends.items():
        for k in keys:
            to.setdefault(k, []).append(bucket)
    guests = keyed.sparkSession.createDataFrame(list(to.items()), "guest string, also array<int>")
    met = placed.withColumnRenamed("bucket", "home").join(F.broadcast(guests), F.col("key") == F.col("guest"), "left")
    mine = F.array(F.struct(F.col("home").alias("bucket"), F.lit(True).alias("own")))
    others = F.transform(F.coalesce("also", F.array().cast("array<int>")), lambda b: F.struct(b.alias("bucket"), F.lit(False).alias("own")))
    return met.select(*keyed.columns, F.explode(F.concat(mine, others)).alias("w")).select(*keyed.columns, "w.bucket", "w.own")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """(id, url, ``text``, ``n_chars``) of every page."""
    ship_code(pages.sparkSession)
    url = F.coalesce(F.col(url_col), F.lit(""))
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:www\.)?([^/?#]*)", 1))
    path = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)", 1)
    same = F.coalesce(F.hex(F.xxhash64(F.col(html_col))), F.lit(""))
    # a separator below any character keeps the order of the parts
    key = F.concat_ws("\x01", host, path, F.lpad(F.coalesce(F.col(id_col).cast("string"), F.lit("")), 20, "0"), url, same)
    keyed = pages.select(
        F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"), host.alias("host"), path.alias("path"), key.alias("key"),
        F.shiftrightunsigned(F.xxhash64(F.monotonically_increasing_id()), 1).alias("deal"))
    placed = _dealt(keyed, bucket_rows).select("id", "url", "html", "host", "path", "bucket", "own", "key")
    placed = placed.repartition("bucket").sortWithinPartitions("bucket", "key").drop("key")
    schema = T.StructType([
        T.StructField(id_col, pages.schema[id_col].dataType), T.StructField(url_col, T.StringType()),
        T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows():
            for b in batches:
                for row in zip(b.column(0), *(b.column(i).to_pylist() for i in range(1, 7))):
                    yield (*row, Page(parse_lines(row[2])))

        def text_of(window, at):
            row = window[at]
            near = lambda side: [(_prefix(x[4], row[4]), x[7]) for x in side if x[3] == row[3] and x[5] == row[5]]
            past = [window[i] for i in range(at - 1, max(-1, at - 1 - REACH), -1)]
            return row[0], row[1], main_text(row[7], near(past), near([window[i] for i in range(at + 1, min(len(window), at + 1 + REACH))]))

        def texts():
            window: deque = deque()
            todo = 0  # index in the window of the next row to answer
            for row in rows():
                window.append(row)
                while len(window) - 1 - todo >= REACH:
                    if window[todo][6]:
                        yield text_of(window, todo)
                    todo += 1
                while todo > REACH:
                    window.popleft()
                    todo -= 1
            for at in range(todo, len(window)):
                if window[at][6]:
                    yield text_of(window, at)

        held: list = []
        for row in texts():
            held.append(row)
            if len(held) == 512:
                yield pack(held)
                held = []
        if held:
            yield pack(held)

    def pack(held: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array([x[0].as_py() for x in held], held[0][0].type), pa.array([x[1] for x in held], pa.string()),
             pa.array([x[2] for x in held], pa.string()), pa.array([len(x[2]) for x in held], pa.int64())],
            names=[id_col, url_col, "text", "n_chars"])

    return placed.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
