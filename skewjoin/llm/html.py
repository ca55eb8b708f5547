"""HTML extraction: the difference between a page and its nearest neighbour by URL.

Pages of one host with equal lines count as one, the first of them. Pages are sorted by host and path over the whole
cluster; each page's partner is whichever neighbour on the same host shares the longer start of the path. All lines of both, menus and footers too, are aligned by longest common
subsequence, and what they share is the site's, not the page's, and is deleted. Markup is a check after that, on every
page: lines of an ``article`` (or else ``main``) element that were deleted come back, since sentences recur in texts,
and lines of navigation, footers, forms, adverts, comments and the like that no other page shows go as well.

A partner that shares almost all may be an edited copy or show the same template, which two pages cannot tell: then
only what the next page beyond shares too is the site's. Where the host has no third page, the partner decides.

Defined results: null or empty html gives an empty text. A page alone on its host (copies aside), and one of which
nothing would remain, lose no lines to differencing. Pages with a null or odd URL form a host of their own kind. Rows that
repeat are each answered; ties in the order go by page_id.
"""

from __future__ import annotations

import bisect
import functools
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from html import unescape
from urllib.parse import urlsplit

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.llm.common import map_rows, stored, tidy

#: Elements whose content is never read as markup (fixed values).
RAW = frozenset("script style textarea title noscript iframe template xmp noembed noframes svg math object canvas".split())
#: Elements that are never part of the text (fixed values).
CHROME = frozenset("nav footer aside form button select menu dialog head label input fieldset datalist".split())
#: Elements that begin and end a line (fixed values).
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody tfoot thead tr ul caption".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HEADING = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Words in class, id or role that mark chrome (fixed values).
MARKS = frozenset(
    """ad ads advert adverts advertisement advertising adbox adsense banner sponsor sponsored promo promotion nav navbar navigation menu menubar
    sidebar sidebars breadcrumb breadcrumbs footer header masthead topbar toolbar cookie cookies consent gdpr notice notices alert popup modal
    overlay newsletter subscribe subscription signup login share sharing social comment comments disqus reply replies respond related
    recommended widget skip pagination pager complementary contentinfo search tags outbrain taboola paywall""".split()
)
#: Where markup may begin, and what ends a tag or opens and closes a quoted value inside one.
OPENING = re.compile(r"<(?:!--|[!?]|(/?)([a-zA-Z][^\s/>\"'<]*))")
SPECIAL = re.compile("[>\"']")
#: The rest of a tag, looked for among so many characters before all of the page is prepared for it.
TAIL = re.compile(r"""(?:[^>"']++|"[^"]*+"|'[^']*+')*+>""")
NEAR = 1000
NAMES = re.compile(r"""(?<![\w-])(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.IGNORECASE)
HIDDEN = re.compile(r"""(?<![\w-])hidden(?![\w-])|aria-hidden\s*=\s*["']?true|display\s*:\s*none|visibility\s*:\s*hidden""", re.IGNORECASE)
SPLIT = re.compile(r"[^a-z]+")
CAMEL = re.compile(r"([a-z])([A-Z])")

#: A partner with which at least this of the longer page's lines is shared does not decide alone.
COPY_SHARE = 0.8


class Ends:
    """Where a tag that is open at some place ends: after the first > outside quotes, or if a quote never closes, the first >.

    All places are answered from the characters > " ' alone, from the last one back, so a page costs time in proportion
    to its length whatever stands open in it.
    """

    def __init__(self, html: str):
        self.html = html

    @functools.cached_property
    def _prepared(self) -> tuple[list[int], list[int], list[int]]:
        html = self.html
        at = [m.start() for m in SPECIAL.finditer(html)]
        n = len(at)
        plain, ends = [-1] * (n + 1), [-1] * (n + 1)
        next_of: dict[str, int] = {}
        for k in range(n - 1, -1, -1):
            c = html[at[k]]
            plain[k] = at[k] if c == ">" else plain[k + 1]
            close = next_of.get(c, -1)
            ends[k] = at[k] if c == ">" else -1 if close < 0 else ends[close + 1]
            next_of[c] = k
        return at, plain, ends

    def after(self, place: int) -> int:
        """The place after the tag's end; -1 if there is none."""
        if m := TAIL.match(self.html, place, place + NEAR):
            return m.end()
        at, plain, ends = self._prepared
        k = bisect.bisect_left(at, place)
        return (ends[k] if ends[k] >= 0 else plain[k]) + 1 or -1


def is_chrome(name: str, attributes: str, inside: bool) -> bool:
    """Whether an element is menu, header, footer, sidebar, notice, advert, form, comment or hidden."""
    if name in CHROME or (name == "header" and not inside):
        return True
    if not attributes:
        return False
    if HIDDEN.search(NAMES.sub("", attributes)):
        return True
    if name in ("body", "html", "article", "main"):
        return name == "article" and inside and bool(mark_words(attributes) & {"comment", "comments", "reply"})
    return bool(mark_words(attributes) & MARKS)


def mark_words(attributes: str) -> set[str]:
    return {w for m in NAMES.finditer(attributes) for w in SPLIT.split(CAMEL.sub(r"\1 \2", m[2] or m[3] or m[4] or "").lower())}


@functools.cache
def closing_of(name: str) -> re.Pattern:
    return re.compile(rf"</{re.escape(name)}(?![\w-])", re.IGNORECASE)


def lines_of(html: str | None, chrome: bool = False) -> tuple[list[str], list[int]]:
    """The page's lines, and for each 2 inside an article, 1 inside main, else 0; with ``chrome`` also those of chrome, as -1."""
    if not html:
        return [], []
    lines: list[str] = []
    homes: list[int] = []
    parts: list[str] = []
    stack: list[str] = []  # open elements other than void ones
    open_ = Counter()  # how many of each name they are
    ends = Ends(html)
    skip_at = -1  # depth of the element that is skipped
    home = {"article": 0, "main": 0}
    at = seek = 0

    def flush() -> None:
        if parts:
            text = " ".join(unescape("".join(parts)).split())
            parts.clear()
            if text:
                lines.append(text)
                homes.append(-1 if skip_at >= 0 else 2 if home["article"] else 1 if home["main"] else 0)

    def close(depth: int) -> None:
        nonlocal skip_at
        for gone in stack[depth:]:
            open_[gone] -= 1
            if gone in home:
                home[gone] = max(0, home[gone] - 1)
        del stack[depth:]
        if 0 <= skip_at >= len(stack):
            flush()
            skip_at = -1

    while True:
        m = OPENING.search(html, seek)
        if m is None:
            break
        if m[2] is not None:
            end = ends.after(m.end())
        elif m[0] == "<!--":
            end = html.find("-->", m.end())
            end = end + 3 if end >= 0 else len(html)
        else:
            end = html.find(">", m.end()) + 1 or -1
        if end < 0:  # nothing ends here or later: the rest is text, but for comments
            seek = html.find("<!--", m.end())
            if seek < 0:
                break
            continue
        if (chrome or skip_at < 0) and m.start() > at:
            parts.append(html[at : m.start()])
        at = seek = end
        if m[2] is None:
            continue
        attributes = html[m.end() : end - 1]
        name = m[2].lower()
        if m[1]:
            if name in BLOCK and (chrome or skip_at < 0):
                flush()
            if open_[name] > 0:
                close(len(stack) - 1 - stack[::-1].index(name))
            continue
        if name in RAW:
            if not attributes.endswith("/"):
                closing = closing_of(name).search(html, at)
                at = seek = (html.find(">", closing.end()) + 1 or len(html)) if closing else len(html)
            continue
        if name in BLOCK:
            if chrome or skip_at < 0:
                flush()
            if open_["p"] > 0:  # a paragraph ends where a block begins
                for depth in range(len(stack) - 1, -1, -1):
                    if stack[depth] == "p":
                        close(depth)
                        break
                    if stack[depth] in BLOCK:
                        break
            if name == "li" and open_["li"] > 0:
                for depth in range(len(stack) - 1, -1, -1):
                    if stack[depth] == "li":
                        close(depth)
                        break
                    if stack[depth] in ("ul", "ol", "menu", "nav", "div"):
                        break
        elif name in ("br", "td", "th", "option") and (chrome or skip_at < 0):
            parts.append(" ")
        if name in VOID:
            continue
        inside = bool(home["article"] or home["main"])
        stack.append(name)
        open_[name] += 1
        if name in home:
            home[name] += 1
        if skip_at < 0 and is_chrome(name, attributes, inside):
            flush()
            skip_at = len(stack) - 1
    if chrome or skip_at < 0:
        parts.append(html[at:])
    flush()
    return lines, homes


def shared_lines(a: list, b: list) -> list[bool]:
    """Which lines of ``a`` lie on a longest common subsequence with ``b`` (the earliest one)."""
    out = [False] * len(a)
    start = 0
    while start < min(len(a), len(b)) and a[start] == b[start]:
        out[start] = True
        start += 1
    end = 0
    while end < min(len(a), len(b)) - start and a[-1 - end] == b[-1 - end]:
        out[len(a) - 1 - end] = True
        end += 1
    common = set(a[start : len(a) - end]) & set(b[start : len(b) - end])
    left = [i for i in range(start, len(a) - end) if a[i] in common]  # other lines lie on no common subsequence
    right = [x for x in b[start : len(b) - end] if x in common]
    if not left or not right:
        return out
    ids = {x: k for k, x in enumerate(sorted(common))}
    x = np.array([ids[a[i]] for i in left], np.int64)
    y = np.array([ids[r] for r in right], np.int64)
    for i in matched(x, y):
        out[left[i]] = True
    return out


def lengths_row(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Lengths of the longest common subsequences of ``x`` with every start of ``y``; one vector step a line."""
    row = np.zeros(len(y) + 1, np.int64)
    for v in x:
        row[1:] = np.maximum.accumulate(np.maximum(row[1:], np.where(y == v, row[:-1] + 1, 0)))
    return row


def matched(x: np.ndarray, y: np.ndarray, at: int = 0) -> list[int]:
    """Positions in ``x`` of a longest common subsequence, halving ``x`` each time: memory stays linear."""
    if not len(x) or not len(y):
        return []
    if len(x) == 1:
        return [at] if (y == x[0]).any() else []
    half = len(x) // 2
    total = lengths_row(x[:half], y) + lengths_row(x[half:][::-1], y[::-1])[::-1]
    cut = int(total.argmax())
    return matched(x[:half], y[:cut], at) + matched(x[half:], y[cut:], at + half)


def line_hashes(lines: list[str]) -> list[int]:
    """Signed 64-bit names of lines; lines travel between pages as these."""
    return [xxhash.xxh3_64_intdigest(x) - (1 << 63) for x in lines]


def unshared(lines: list[str], partner: list[int] | None, other: list[int] | None = None, copy_share: float = COPY_SHARE) -> list[bool]:
    """Which lines the partner (named lines) leaves to the page; ``other`` is the next page beyond."""
    if not partner:
        return [True] * len(lines)
    named = line_hashes(lines)
    shared = shared_lines(named, partner)
    if other and sum(shared) >= copy_share * max(len(lines), len(partner)):
        shared = [a and b for a, b in zip(shared, shared_lines(named, other))]
    return [not x for x in shared] if not all(shared) else [True] * len(lines)


def own_lines(lines: list[str], homes: list[int], partner: list[int] | None, other: list[int] | None = None, copy_share: float = COPY_SHARE) -> list[str]:
    """A page's text: the lines that its partner (named lines) does not share, less chrome, and all of its article, or else main."""
    best = max(homes, default=0)
    return [x for x, own, h in zip(lines, unshared(lines, partner, other, copy_share), homes) if h >= 0 and (own or 0 < h == best)]


def place_of(url: str | None) -> tuple[str, str]:
    """Host and path, both lower-cased where case says nothing; an unreadable URL is its own host."""
    try:
        parts = urlsplit(url or "")
        return (parts.hostname or ""), parts.path
    except ValueError:
        return url or "", ""


def common_start(a: str, b: str) -> int:
    n = min(len(a), len(b))
    return next((i for i in range(n) if a[i] != b[i]), n)


def partners(pages: DataFrame) -> DataFrame:
    """(row_id, partner, other) for pages (row_id, host, path): the neighbours in (host, path, row_id) order, nearer first.

    The rows are range-partitioned and sorted; each task sees the neighbours inside its range. Only the first and the
    last row of each range go through one small window, to find the neighbours across the borders.
    """
    cols = ["host", "path", "row_id"]
    n = max(1, int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ordered = pages.select(*cols).repartitionByRange(n, *cols).sortWithinPartitions(*cols)
    names = ["row_id", "host", "path", "prev_id", "prev_host", "prev_path", "next_id", "next_host", "next_path", "edge"]
    arrow = pa.schema([(c, pa.int32() if c == "edge" else pa.string()) for c in names])

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = (None, None, None)
        before, now = none, none

        def rows() -> Iterator[tuple]:
            nonlocal before, now
            for batch in batches:
                for row in zip(*(batch.column(c).to_pylist() for c in ("row_id", "host", "path"))):
                    if now[0] is not None:
                        yield (*now, *before, *row, int(before[0] is None))
                        before = now
                    now = row
            if now[0] is not None:
                yield (*now, *before, *none, 2 + int(before[0] is None))

        held: list[tuple] = []
        for row in rows():
            held.append(row)
            if len(held) == 5000:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*held), arrow)], schema=arrow)
                held = []
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*held), arrow)], schema=arrow)

    linked = stored(ordered.mapInArrow(tidy(link), ", ".join(f"{c} {'int' if c == 'edge' else 'string'}" for c in names)), "neighbours")
    order = W.orderBy("host", "path", "row_id")  # two rows a range: the number of ranges bounds it
    edges = linked.where("edge > 0")
    for side, step in (("prev", F.lag), ("next", F.lead)):
        for c, of in (("id", "row_id"), ("host", "host"), ("path", "path")):
            edges = edges.withColumn(f"{side}_{c}", F.coalesce(f"{side}_{c}", step(of).over(order)))
    every = linked.where("edge = 0").unionByName(edges)

    def nearer(ids: list, hosts: list, paths: list, pi: list, ph: list, pp: list, ni: list, nh: list, np_: list, edge: list) -> dict:
        out, others = [], []
        for h, p, a, ah, ap, b, bh, bp in zip(hosts, paths, pi, ph, pp, ni, nh, np_):
            before = common_start(p, ap) if a is not None and ah == h else -1
            after = common_start(p, bp) if b is not None and bh == h else -1
            out.append(None if before < 0 and after < 0 else a if before >= after else b)
            others.append(None if before < 0 or after < 0 else b if before >= after else a)
        return {"row_id": ids, "partner": out, "other": others}

    return map_rows(every, nearer, "row_id string, partner string, other string", None).where("partner is not null")


def row_id(page_id: int | None, url: str | None, hashes: list[int]) -> str:
    """Names a page by its id, URL and lines: rows that repeat all three are answered alike."""
    return f"{'' if page_id is None else page_id}/{xxhash.xxh3_64_hexdigest(repr((url, hashes)))}"


def group_id(host: str, hashes: list[int]) -> str:
    """Names the pages of a host that have equal lines."""
    return f"{host}/{xxhash.xxh3_128_hexdigest(repr(hashes))}"


def extract(pages: DataFrame, copy_share: float = COPY_SHARE) -> DataFrame:
    """(page_id, url, text, n_chars) of every page; ``text`` is the page's own lines joined by a line feed.

    Pages are parsed anew in the second pass. Every page asks its partners for their lines, by name, so the lines of all
    pages are shuffled once.
    """
    pages = pages.select("page_id", "url", "html")

    def place(ids: list, urls: list, htmls: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("row_id", "group_id", "host", "path", "hashes")}
        for i, u, h in zip(ids, urls, htmls):
            named = line_hashes(lines_of(h, chrome=True)[0])
            host, path = place_of(u)
            for c, v in zip(out, (row_id(i, u, named), group_id(host, named), host, path, named)):
                out[c].append(v)
        return out

    placed = stored(map_rows(pages, place, "row_id string, group_id string, host string, path string, hashes array<long>", 2), "places")
    first = stored(placed.groupBy("group_id").agg(F.min(F.struct("path", "row_id", "host", "hashes")).alias("p")).select("group_id", "p.*"), "first")
    pairs = partners(first)
    # the first and the last page of a host have neighbours on one side only: theirs stands in
    beyond = pairs.select(F.col("row_id").alias("partner"), F.col("partner").alias("b1"), F.col("other").alias("b2"))
    pairs = pairs.join(beyond, "partner", "left").select("row_id", "partner", F.coalesce("other", F.expr("if(b1 = row_id, b2, b1)")).alias("other"))
    lines = first.select(F.col("row_id").alias("named"), "hashes")
    near, far = lines.withColumnsRenamed({"named": "partner", "hashes": "partner_lines"}), lines.withColumnsRenamed({"named": "other", "hashes": "other_lines"})
    answers = pairs.join(near, "partner").join(far, "other", "left").join(first.select("row_id", "group_id"), "row_id").select("group_id", "partner_lines", "other_lines")

    def parsed(ids: list, urls: list, htmls: list) -> dict:
        every = [(u, *lines_of(h, chrome=True)) for u, h in zip(urls, htmls)]
        return {"page_id": ids, "url": urls, "group_id": [group_id(place_of(u)[0], line_hashes(a)) for u, a, _ in every], "lines": [zlib.compress("\n".join(x[1]).encode("utf-8", "surrogatepass"), 3) for x in every], "homes": [x[2] for x in every]}

    def finish(ids: list, urls: list, lines: list, homes: list, partner: list, other: list) -> dict:
        spelled = (zlib.decompress(x).decode("utf-8", "surrogatepass").split("\n") if h else [] for x, h in zip(lines, homes))  # no line holds a line feed
        return texts([(i, u, own_lines(a, h, p, o, copy_share)) for i, u, a, h, p, o in zip(ids, urls, spelled, homes, partner, other)])

    both = map_rows(pages, parsed, "page_id long, url string, group_id string, lines binary, homes array<tinyint>", 2).join(answers, "group_id", "left")
    return map_rows(both.select("page_id", "url", "lines", "homes", "partner_lines", "other_lines"), finish, "page_id long, url string, text string, n_chars long", None)


def texts(rows: list[tuple]) -> dict:
    """Columns of the result from (page_id, url, lines)."""
    joined = ["\n".join(x[2]) for x in rows]
    return {"page_id": [x[0] for x in rows], "url": [x[1] for x in rows], "text": joined, "n_chars": [len(t) for t in joined]}
