"""Main text of web pages: nearest-URL page differencing over text blocks.

Pages are sorted by host and URL path, and each is compared with the page before and the page after it on
its host.  The text blocks of two pages are aligned by longest common subsequence.  Outside of article and
main elements a block shared with either neighbour is deleted.  Inside of them authors repeat
themselves, so only what both neighbours share and what stands in one run with the element's first or last block is
template and deleted.  A neighbour that is a copy (over half of the text shared, and much of the rest) tells nothing.
Marked-up boilerplate (menus, headers, footers, asides, forms, scripts, adverts, comments) is left out by
its tags and classes before the comparison.

The first and last page of a sorted partition meet their neighbours from the next partitions by a join, so the result
doesn't depend on how pages are dealt.

Defined results: null or empty html gives an empty text; a page alone on its host is only stripped of
marked boilerplate; repeated rows are copies of a page, so nothing is deleted between them; rows with null ids or
urls (no host) are pages like others; an empty table gives no rows.
"""

from __future__ import annotations

import bisect
import html
import re
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table

#: Elements that are never main text, elements that end a block, elements without content,
#: elements whose start closes an open paragraph, and elements that a paragraph outside of them doesn't see.
DROP = frozenset("nav header footer aside form script style noscript template svg iframe button select option textarea head dialog menu object".split())
BLOCK = frozenset("p div article main section h1 h2 h3 h4 h5 h6 li ul ol dl dt dd table tr td th blockquote pre br hr figure figcaption body html address details summary tbody thead caption".split())
VOID = frozenset("br hr img input meta link area base col embed source track wbr".split())
CLOSES_P = frozenset("p div article aside main nav section header footer form h1 h2 h3 h4 h5 h6 ul ol dl table blockquote pre hr figure figcaption address details dialog menu".split())
SCOPE = frozenset("td th caption button object template html".split())
#: Words of classes, ids and roles that mark boilerplate anywhere, and those that do so outside of article and main only.
_ANY = r"ad|ads|advert\w*|banner|sponsor\w*|promo\w*|cookie\w*|consent|notice\w*|popup|modal|comment\w*|reply|replies|disqus|respond|newsletter|subscribe|nav|navbar|menu|sidebar\w*|breadcrumb\w*"
_OUTSIDE = r"nav\w*|menu\w*|header|footer|side|aside|share|sharing|social|related|widget\w*|copyright|legal|login|search"
MARKED = {inside: re.compile(rf"(?i)(?:^|[\s_-])(?:{words})(?:$|[\s_-])") for inside, words in ((True, _ANY), (False, f"{_ANY}|{_OUTSIDE}"))}
_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?\]\]>|<![^>]*>|<\?[^>]*>|</?[a-zA-Z][^\s/>]*(?:\"[^\"]*\"|'[^']*'|[^>\"'])*>", re.S)
_NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
_CLASS = re.compile(r"""(?i)\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""")
_HIDDEN = re.compile(r"""(?i)\shidden(?:\s|>|=)|display\s*:\s*none""")
_RAW = {n: re.compile(rf"(?i)</{n}\s*>") for n in ("script", "style", "textarea")}
#: Pairs of equal blocks up to which an alignment lists them.
LISTED = 1 << 20

Blocks = list[tuple[bool, str]]


class _Open:
    """The open elements; what is asked of them is kept as counts, so no question scans them."""

    def __init__(self):
        self.stack: list[tuple[str, bool, bool]] = []
        self.names: Counter[str] = Counter()
        self.dropped = self.article = 0
        self.paragraphs: list[int] = []
        self.scopes: list[int] = []

    def push(self, name: str, dropped: bool) -> None:
        article = name in ("article", "main")
        for places, own in ((self.paragraphs, name == "p"), (self.scopes, name in SCOPE)):
            if own:
                places.append(len(self.stack))
        self.stack.append((name, dropped, article))
        self.names[name] += 1
        self.dropped += dropped
        self.article += article

    def pop(self) -> str:
        name, dropped, article = self.stack.pop()
        self.names[name] -= 1
        self.dropped -= dropped
        self.article -= article
        for places in (self.paragraphs, self.scopes):
            if places and places[-1] == len(self.stack):
                places.pop()
        return name

    def close(self, name: str) -> None:
        if self.names[name]:
            while self.pop() != name:
                pass

    def end_paragraph(self) -> None:
        """Closes a paragraph left open, however many elements are open inside it."""
        if self.paragraphs and self.paragraphs[-1] > (self.scopes[-1] if self.scopes else -1):
            self.close("p")


def blocks(page: str) -> Blocks:
    """(inside article or main, text) of each unmarked block, in page order."""
    out: Blocks = []
    at_, text, within = _Open(), [], False

    def end() -> None:
        if text:
            if own := " ".join(html.unescape("".join(text)).split()):
                out.append((within, own))
            text.clear()

    at = 0
    for m in _TOKEN.finditer(page):
        if m.start() < at:
            continue
        if m.start() > at and not at_.dropped:
            within = at_.article > 0
            text.append(page[at : m.start()])
        at = m.end()
        tag = m.group()
        if tag[1] in "!?":
            continue
        name = _NAME.match(tag)[1].lower()
        if name in BLOCK or name in DROP:
            end()
        if tag[1] == "/":
            at_.close(name)
        elif name in _RAW:
            close = _RAW[name].search(page, at)
            at = close.end() if close else len(page)
        else:
            if name in CLOSES_P:
                at_.end_paragraph()
            if name not in VOID and not tag.endswith("/>"):
                marked = name in DROP and not (name == "header" and at_.article) or any(MARKED[at_.article > 0].search(a or b or c) for a, b, c in _CLASS.findall(tag)) or bool(_HIDDEN.search(tag))
                at_.push(name, marked and name not in ("html", "body"))
    if at < len(page) and not at_.dropped:
        within = at_.article > 0
        text.append(page[at:])
    end()
    return out


def _listed(a: list[str], b: list[str], where: dict[str, list[int]]) -> list[int]:
    """Places of a in a longest common subsequence, by the pairs of equal lines (Hunt and Szymanski's method)."""
    ends: list[int] = []
    links: list[tuple] = []
    for i, x in enumerate(a):
        for j in reversed(where.get(x, ())):
            k = bisect.bisect_left(ends, j)
            link = (i, links[k - 1] if k else None)
            if k == len(ends):
                ends.append(j)
                links.append(link)
            else:
                ends[k], links[k] = j, link
    out, at = [], links[-1] if links else None
    while at:
        out.append(at[0])
        at = at[1]
    return out


def _lengths(a: list[str], b: list[str]) -> np.ndarray:
    """Length of a longest common subsequence of a and every prefix of b: one row of bits, a line of a at a time."""
    n, full = len(b), (1 << len(b)) - 1
    where: dict[str, int] = {}
    places: dict[str, list[int]] = {}
    for j, x in enumerate(b):
        places.setdefault(x, []).append(j)
    row = full
    for x in a:
        if x not in places:
            continue
        mask = where.get(x)
        if mask is None:
            bits = np.zeros(n, np.uint8)
            bits[places[x]] = 1
            mask = int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")
            if 64 * len(places[x]) > n:  # frequent lines only are worth keeping
                where[x] = mask
        both = row & mask
        row = ((row + both) | (row - both)) & full
    bits = np.unpackbits(np.frombuffer(row.to_bytes(n // 8 + 1, "little"), np.uint8), bitorder="little")[:n]
    return np.concatenate([[0], np.cumsum(1 - bits.astype(np.int64))])


def shared(a: list[str], b: list[str], base: int = 0) -> set[int]:
    """Indexes of a in a longest common subsequence of a and b.

    Many equal lines would make a list of all their pairs quadratic: then a is halved, b is cut where the
    halves' subsequences are longest together, and both parts are aligned (Hirschberg's method on rows of bits)."""
    out, todo = set(), [(a, b, base)]
    while todo:
        a, b, base = todo.pop()
        head = 0
        while head < min(len(a), len(b)) and a[head] == b[head]:
            head += 1
        tail = 0
        while tail < min(len(a), len(b)) - head and a[-1 - tail] == b[-1 - tail]:
            tail += 1
        out.update(range(base, base + head))
        out.update(range(base + len(a) - tail, base + len(a)))
        a, b, base = a[head : len(a) - tail], b[head : len(b) - tail], base + head
        if not a or not b:
            continue
        where: dict[str, list[int]] = {}
        for j, x in enumerate(b):
            where.setdefault(x, []).append(j)
        if len(a) == 1 or sum(len(where.get(x, ())) for x in a) <= LISTED:
            out.update(base + i for i in _listed(a, b, where))
            continue
        half = len(a) // 2
        cut = int((_lengths(a[:half], b) + _lengths(a[half:][::-1], b[::-1])[::-1]).argmax())
        todo += [(a[:half], b[:cut], base), (a[half:], b[cut:], base + half)]
    return out


def compared(own: Blocks, partner: Blocks) -> tuple[set[int], bool]:
    """(indexes of own's blocks shared with the partner, whether the two are copies of one page).

    Copies share over half of the text of both, and what they don't share is empty on one side or
    half the same in pairs of words: a menu longer than two bodies doesn't make these copies."""
    gone = shared([t for _, t in own], [t for _, t in partner])
    both = sum(len(own[i][1]) for i in gone)
    if 2 * both <= max(sum(len(t) for _, t in own), sum(len(t) for _, t in partner)):
        return gone, False
    left = Counter(t for _, t in partner) - Counter(own[i][1] for i in gone)
    a, b = _pairs(t for i, (_, t) in enumerate(own) if i not in gone), _pairs(left.elements())
    return gone, 2 * len(a & b) >= min(len(a), len(b))


def _pairs(texts: Iterable[str]) -> set[tuple[str, ...]]:
    return {p for t in texts for w in [t.split()] for p in (zip(w, w[1:], strict=False) if len(w) > 1 else [tuple(w)])}


def main_text(own: Blocks, before: Blocks | None = None, after: Blocks | None = None) -> str:
    """The blocks that stay, beside the neighbours' blocks (None: no neighbour)."""
    told = [gone for other in (before, after) if other is not None for gone, copy in [compared(own, other)] if not copy]
    if not told:
        return " ".join(t for _, t in own)
    either, both = set().union(*told), told[0] & told[1] if len(told) == 2 else set()
    inside = [i for i, (article, _) in enumerate(own) if article]
    edge = set()
    for run in (inside, inside[::-1]):
        for i in run:
            if i not in both:
                break
            edge.add(i)
    return " ".join(t for i, (article, t) in enumerate(own) if i not in (edge if article else either))


TEXT = "page_id long, url string, text string"
#: What a partition tells of its ends: to itself (OWN) the first and the last page, to the partition before it
#: (AFTER) its first one, and to the partition after it (BEFORE) its last one.
BEFORE, OWN, AFTER = -1, 0, 1
EDGE = "place long, kind long, page_id long, url string, html string, host string, before string, after string, first boolean, last boolean"
_EDGE = pa.schema([(c, pa.int64()) for c in ("place", "kind", "page_id")] + [(c, pa.string()) for c in ("url", "html", "host", "before", "after")] + [(c, pa.bool_()) for c in ("first", "last")])
Row = tuple[int | None, str | None, str, str]


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[Row]:
    for batch in batches:
        yield from zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True)


def _texts(found: list[tuple]) -> pa.RecordBatch:
    ids, urls, texts = zip(*found, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(urls, pa.string()), pa.array(texts, pa.string())], names=["page_id", "url", "text"])


def _inner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts of a sorted partition's pages (page_id, url, html, host) but for the first and the last one."""
    found, size, window = [], 0, []
    for page_id, url, page, host in _rows(batches):
        window = [*window[-2:], (page_id, url, host, blocks(page))]
        if len(window) == 3:
            before, own, after = window
            found.append((*own[:2], main_text(own[3], *(x[3] if x[2] == own[2] else None for x in (before, after)))))
            size += len(page)
        if len(found) >= 1000 or size > 1 << 24:
            yield _texts(found)
            found, size = [], 0
    if found:
        yield _texts(found)


def _edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The ends of a sorted partition, with the html of their neighbours there if these are of the same host."""
    from pyspark import TaskContext

    place, first, last = TaskContext.get().partitionId(), [], []
    for row in _rows(batches):
        first = [*first, row] if len(first) < 2 else first
        last = [*last[-1:], row]
    if not first:
        return
    near = lambda own, x: x[2] if x[3] == own[3] else None
    if len(last) == 1:
        own = [(*first[0], None, None, True, True)]
    else:
        own = [(*first[0], None, near(*first), True, False), (*last[1], near(*last[::-1]), None, False, True)]
    told = [(place, OWN, *x) for x in own] + [(place - 1, AFTER, *first[0], None, None, True, False), (place + 1, BEFORE, *last[-1], None, None, False, True)]
    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*told, strict=True), _EDGE, strict=True)], schema=_EDGE)


def _met(table: pa.Table) -> pa.Table:
    """Texts of a partition's ends, beside the ends of the partitions around it: four rows at most."""
    rows = table.to_pylist()
    told = {r["kind"]: r for r in rows if r["kind"] != OWN}

    def near(own: dict, kind: int) -> str | None:
        other = told.get(kind)
        return other["html"] if other and other["host"] == own["host"] else None

    found = []
    for r in rows:
        if r["kind"] == OWN:
            around = near(r, BEFORE) if r["first"] else r["before"], near(r, AFTER) if r["last"] else r["after"]
            found.append((r["page_id"], r["url"], main_text(blocks(r["html"]), *(None if x is None else blocks(x) for x in around))))
    if not found:
        return pa.table({"page_id": pa.array([], pa.int64()), "url": pa.array([], pa.string()), "text": pa.array([], pa.string())})
    return pa.Table.from_batches([_texts(found)])


def extracted(pages: DataFrame, parts: int | None = None) -> DataFrame:
    """(page_id, url, text) of every page."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    rows = rows.withColumn("host", F.coalesce(F.expr("lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1))"), F.lit(""))).withColumn("path", F.coalesce(F.expr("regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://[^/?#]*([^?#]*)', 1)"), F.lit("")))
    parts = parts or max(1, rows.rdd.getNumPartitions())
    # samples of what pages are ordered by go to the driver: a hash stands for the html
    rows, order = rows.withColumn("hash", F.xxhash64("html")), ["host", "path", "page_id", "url", "hash"]
    # both readers of the sorted pages share one exchange
    sorted_ = rows.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("page_id", "url", "html", "host")
    # a range's upper bound is a row of it, so no range between others is empty
    edges = sorted_.mapInArrow(_edges, EDGE).groupBy("place").applyInArrow(_met, TEXT)
    return sorted_.mapInArrow(_inner, TEXT).unionByName(edges)


def op9_page_text(spark, sf_dir: str) -> DataFrame:
    return extracted(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))
