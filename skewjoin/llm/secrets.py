"""Secret scans: fixed patterns, and a battery of randomness tests over tokens.

A token's encoding is inferred (hexadecimal, base32, base64). Three tests hold its characters against an even and
independent draw from the alphabet: chi-squared, runs of one character class, serial correlation of ranks. A token that an
even draw would hardly give is none. For the others the chi-squared excess and the share of class changes are put together
to the probability that ordinary text of this length looks as random; both were measured on ordinary tokens (words of four
languages, joined with and without marks, with numbers and in all cases), their dependence included. Marks that may join
words (- and _) are left out of the statistics. Tokens are cut at inner =, and where no encoding spells a part, at / and at
- and _.

The share of false finds is bounded over all documents together: a step-up rule, with weights that grow with length, over
all tokens' probabilities, of which the documents give a histogram of fixed size in a first pass.

Defined results: null and empty texts have no spans. Positions are code points, ends exclusive. Repeated rows are
each scanned; texts are scanned whole.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import re
from collections import Counter

from pyspark.sql import DataFrame

from skewjoin.llm.common import map_rows

KINDS = ("assign", "access", "hex", "random")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
#: Words that the assign pattern must contain (fixed values).
ASSIGN_WORDS = ("passw", "secret", "token", "apikey", "api_key")
#: Tokens that the battery looks at: the characters of common encodings, this long or longer.
TOKEN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
HAS_DIGIT = re.compile(r"[0-9]")
HAS_LETTER = re.compile(r"[A-Za-z]")
#: What stands between inner equals signs, padding at the token's end included.
PART = re.compile(r"[^=]+(?:=+\Z)?")
#: Where a part that no encoding spells is cut: all of its encodings lack one kind of these.
CUTS = (re.compile(r"[^/]+"), re.compile(r"[^_-]+"))
SHORTEST = 20
#: Expected share of false finds among random tokens.
FALSE_SHARE = 0.01
#: An even draw gives each of the three tests a value beyond its limit with a chance below one in some 100,000.
LIMIT = 4.4
#: Probabilities are counted in bins of this width in powers of ten, down to LEAST.
BIN, LEAST = 0.05, -40.0

#: Encodings in the order they are tried: name, alphabet (fixed values).
ENCODINGS = (
    ("hex", "0123456789abcdef"),
    ("hex", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"),
)
#: Ordinary tokens of n characters, measured: sum of squared character shares (less what short ones lack), spread of the
#: chi-squared excess a character, mean and spread of the share of class changes, dependence of the two.
TEXT_SQUARES, SHORT_LACK = 0.075, 0.28
TEXT_SPREAD, SHORT_SPREAD = 0.75, 6.0
CHANGES, CHANGES_SPREAD = 0.25, 0.19
DEPENDENCE = 0.4
#: The same of decimal numbers with few letters, the ordinary tokens in the hexadecimal alphabet.
HEX_EXCESS, HEX_SPREAD, HEX_SHORT_SPREAD = 0.6, 0.05, 4.0


def encoding_of(token: str) -> str | None:
    """The alphabet of the narrowest encoding that can spell the token, padding aside."""
    body = set(token.rstrip("="))
    return next((alphabet for _, alphabet in ENCODINGS if body <= set(alphabet)), None)


def tail(z: float) -> float:
    """Chance of a standard normal value above z."""
    return 0.5 * math.erfc(z / math.sqrt(2))


def char_class(c: str) -> int:
    return 0 if c.isdigit() else 1 if c.islower() else 2 if c.isupper() else 3


def even_draw(body: str, alphabet: str, steps: list[tuple[int, int]]) -> tuple[float, float, float]:
    """Chi-squared, class changes and serial correlation in standard deviations from what an even draw gives on average."""
    n, a = len(body), len(alphabet)
    chi = sum(body.count(c) ** 2 for c in set(body)) * a / n - n
    z_chi = (chi - (a - 1)) / math.sqrt(2 * (a - 1) * (n - 1) / n)
    shares = [k / a for k in Counter(map(char_class, alphabet)).values()]
    squares, cubes = sum(q**2 for q in shares), sum(q**3 for q in shares)
    m = max(1, len(steps))
    # changes at neighbouring steps share a character, hence the second term
    spread = m * squares * (1 - squares) + 2 * (m - 1) * (cubes - squares**2)
    z_runs = (sum(x != y for x, y in steps) - m * (1 - squares)) / math.sqrt(max(spread, 1e-9))
    ranks = [alphabet.find(c) for c in body]
    mean = sum(ranks) / n
    var = sum((r - mean) ** 2 for r in ranks)
    z_serial = (sum((x - mean) * (y - mean) for x, y in zip(ranks, ranks[1:])) / var * n + 1) / math.sqrt(n) if var else math.inf
    return z_chi, z_runs, z_serial


def battery(token: str) -> float:
    """Probability that an ordinary token of this length looks as random (1.0 where an even draw would not give it)."""
    if encoding_of(token) is None:
        return 1.0
    body = token.rstrip("=").replace("-", "").replace("_", "")
    n = len(body)
    steps = [(char_class(x), char_class(y)) for x, y in zip(token, token[1:]) if x not in "-_=" and y not in "-_="]
    if n < 16 or not steps:
        return 1.0
    alphabet = encoding_of(body)
    a = len(alphabet)
    z_chi, z_runs, z_serial = even_draw(body, alphabet, steps)
    if z_chi > LIMIT or z_runs < -LIMIT or abs(z_serial) > LIMIT:
        return 1.0
    excess = z_chi * math.sqrt(2 * (a - 1) * (n - 1) / n) / n
    if a == 16:
        far = (HEX_EXCESS - excess) / (HEX_SPREAD + HEX_SHORT_SPREAD / n)
    else:
        far = (a * (TEXT_SQUARES - SHORT_LACK / n) - 1 - excess) / (a / 64 * (TEXT_SPREAD + SHORT_SPREAD / n))
    changes = (sum(x != y for x, y in steps) / len(steps) - CHANGES) / CHANGES_SPREAD
    joined = tail((2 * far + changes) / math.sqrt(5 + 4 * DEPENDENCE))
    # words joined by marks may hold many different letters, but keep to one class between marks
    return max(joined, tail(changes)) if max(map(len, re.split("[_-]", token.rstrip("=")))) < 16 else joined


def candidates(token: str, at: int = 0) -> list[tuple[int, int, str]]:
    """(start, end, part) of what the battery is to judge in a token that begins at ``at``; parts of two cuts may overlap."""
    out = set()
    for part in PART.finditer(token):
        start = at + part.start()
        if encoding_of(part[0]):
            out.add((start, start + len(part[0]), part[0]))
        else:
            out |= {(start + m.start(), start + m.end(), m[0]) for cut in CUTS for m in cut.finditer(part[0]) if encoding_of(m[0])}
    return sorted(c for c in out if len(c[2]) >= SHORTEST and HAS_DIGIT.search(c[2]) and HAS_LETTER.search(c[2]))


def weighed(found: list[tuple[int, int, str]]) -> list[tuple[float, int, int]]:
    """(probability over length, start, end): what the step-up rule compares, so that long tokens, whose tests have power,
    get more of the allowance than short ones."""
    return [(battery(t) / (e - s), s, e) for s, e, t in found]


def step_up(bins: dict[int, tuple[int, int]], share: float = FALSE_SHARE) -> float:
    """The largest probability over length that may count, from (number, total length) of the tokens in each bin.

    A token's weight is its length over the mean length, so weights average one. Tokens count by the upper end of their bin.
    """
    m, length = (sum(x[k] for x in bins.values()) for k in (0, 1))
    cut, below = 0.0, 0
    for b in sorted(bins):
        below += bins[b][0]
        top = 10 ** (LEAST + BIN * (b + 1))
        if top * length / m <= share * below / m:
            cut = top
    return cut


def bin_of(q: float) -> int:
    return max(0, math.floor((math.log10(max(q, 1e-300)) - LEAST) / BIN))


def binned(rows: list[tuple[float, int, int]]) -> dict[int, tuple[int, int]]:
    out: dict[int, tuple[int, int]] = {}
    for q, s, e in rows:
        k, length = out.get(bin_of(q), (0, 0))
        out[bin_of(q)] = (k + 1, length + e - s)
    return out


def found_in(text: str) -> list[tuple[int, int, str]]:
    """All tokens of a text that the battery is to judge."""
    return [c for m in TOKEN.finditer(text) if HAS_DIGIT.search(m[0]) and HAS_LETTER.search(m[0]) for c in candidates(m[0], m.start())]


def cutoff(docs: DataFrame, share: float = FALSE_SHARE) -> float:
    """``step_up`` over the tokens of all documents; the driver gets one row a bin."""

    def run(texts: list) -> dict:
        got = binned([w for t in texts if t for w in weighed(found_in(t))])
        return {"bin": list(got), "k": [k for k, _ in got.values()], "length": [n for _, n in got.values()]}

    rows = map_rows(docs.select("text"), run, "bin int, k long, length long", 0).groupBy("bin").sum("k", "length").collect()
    return step_up({r[0]: (r[1], r[2]) for r in rows}, share)


def apart(spans: list[tuple[int, int]], taken: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Those of ``spans`` (joined where they overlap) that touch none of ``taken``; both are sorted first."""

    def joined(some: list[tuple[int, int]]) -> list[tuple[int, int]]:
        out: list[tuple[int, int]] = []
        for s, e in sorted(some):
            if out and s < out[-1][1]:
                out[-1] = (out[-1][0], max(e, out[-1][1]))
            else:
                out.append((s, e))
        return out

    taken = joined(taken)
    starts = [s for s, _ in taken]
    before = lambda e: bisect.bisect_left(starts, e) - 1  # noqa: E731  the last that begins before e
    return [(s, e) for s, e in joined(spans) if (k := before(e)) < 0 or taken[k][1] <= s]


def spans_of(text: str | None, cut: float | None = None) -> list[tuple[int, int, int]]:
    """All spans of a text as (start, kind's number, end), sorted; without a ``cut`` its own tokens alone set one."""
    if not text:
        return []
    out = []
    folded = text.lower()
    if any(w in folded for w in ASSIGN_WORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    for m in TOKEN.finditer(text):
        if len(m[0]) >= 24:  # a run of 24 hexadecimal characters always lies within such a token
            out += [(m.start() + h.start(), 2, m.start() + h.end()) for h in HEX.finditer(m[0])]
    judged = weighed(found_in(text))
    if cut is None:
        cut = step_up(binned(judged))
    out += [(s, 3, e) for s, e in apart([(s, e) for q, s, e in judged if q <= cut], [(s, e) for s, _, e in out])]
    return sorted(out)


def scan(docs: DataFrame) -> DataFrame:
    """Per document its spans as an array of (kind, start, end), sorted by start, then by kind as listed in KINDS."""
    cut = cutoff(docs)

    def run(ids: list, texts: list) -> dict:
        return {"doc_id": ids, "spans": [[{"kind": KINDS[k], "start": s, "end": e} for s, k, e in spans_of(t, cut)] for t in texts]}

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, spans array<struct<kind:string,start:long,end:long>>")


def redacted(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``docs`` with every span of the text replaced by ``mark``; overlapping spans become one mark. Other columns stay."""
    names = docs.columns
    cut = cutoff(docs)

    def hide(text: str | None) -> str | None:
        if not text:
            return text
        parts, at = [], 0
        for s, _, e in spans_of(text, cut):
            if s >= at:
                parts += [text[at:s], mark]
            at = max(at, e)
        return "".join(parts) + text[at:]

    where = names.index("text")

    def run(*columns: list) -> dict:
        out = dict(zip(names, columns))
        return out | {"text": [hide(t) for t in columns[where]]}

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return map_rows(docs, run, schema, where)


def digest(docs: DataFrame) -> DataFrame:
    """Counts of the base kinds, the hash of their spans, and all spans, per document."""
    cut = cutoff(docs)

    def run(ids: list, texts: list) -> dict:
        out: dict[str, list] = {k: [] for k in ("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")}
        for i, t in zip(ids, texts):
            spans = spans_of(t, cut)
            kinds = [k for _, k, _ in spans]
            out["doc_id"].append(i)
            for k, name in enumerate(("n_assign", "n_access", "n_hex")):
                out[name].append(kinds.count(k))
            said = [(k, f"{KINDS[k]}:{s}:{e}") for s, k, e in spans]
            out["base_sha256"].append(hashlib.sha256(",".join(x for k, x in said if k < 3).encode()).hexdigest())
            out["spans"].append(",".join(x for _, x in said))
        return out

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
