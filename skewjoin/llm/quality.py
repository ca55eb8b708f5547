"""Quality rules: boosted trees over document statistics.

The trees are trained here, on a bounded sample of labelled rows, with monotonic constraints on chosen
features, and are flattened into numpy node arrays so that a batch of documents is scored level by level.

Defined results: a null or empty text has no words, fails the base rule and is not kept. Repeated rows are each
scored. Without labels of both kinds the trees are empty and only the base rule decides. Only the columns
asked for are read, so further columns of any name do no harm.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import chunks, map_rows, tidy

#: At most so many labelled rows train the trees, those of the smallest hashed id: documented bound.
TRAIN_ROWS = 8_000
#: A document is kept if its probability of good quality is at least this.
KEEP_AT = 0.2
#: Characters counted as symbols (fixed values).
SYMBOLS = b"#*$%&|<>"
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(SYMBOLS)] = True
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_PUNCT = np.zeros(256, bool)
_PUNCT[list(b"!?.,;:")] = True
_HIGH = np.zeros(256, bool)
_HIGH[128:] = True

#: Features in order, and the sign by which the probability may move with each (0: free).
FEATURES = {
    "log_words": 0,
    "mean_word": 0,
    "symbol_share": -1,
    "dup_line_share": -1,
    "repeat_share": -1,
    "upper_share": -1,
    "digit_share": 0,
    "punct_share": 0,
    "distinct_share": 0,
    "words_a_line": 0,
    "bang_share": -1,
    "top_word_share": 0,
}

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def text_counts(text: str | None) -> tuple[list[int], list[float]]:
    """The five counts of a whole text, and its features."""
    if not text:
        return [0] * 5, [0.0] * len(FEATURES)
    raw = text.encode("utf-8", "surrogatepass")
    b = np.frombuffer(raw, np.uint8)
    hist = np.bincount(b, minlength=256)
    words = raw.split()
    n = len(words)
    word_chars = len(text) - int(hist[_SPACE].sum())
    n_symbols = int(hist[_SYMBOL].sum())
    lines = raw.split(b"\n")
    seen: set[bytes] = set()
    n_dup = n_lines = 0
    for line in lines:
        if line.strip(b" \t\n\v\f\r"):
            n_lines += 1
            if line in seen:
                n_dup += 1
            else:
                seen.add(line)
    n_repeat, distinct, top = 0, 0, 0
    if n:
        ids: dict[bytes, int] = {}
        put = ids.setdefault
        seq = np.fromiter((put(w, len(ids)) for w in words), np.int64, n)
        distinct = len(ids)
        top = int(np.bincount(seq).max())
        n_repeat = repeated_words(seq, distinct)
    d = max(1, n)
    c = max(1, len(raw))
    features = [
        float(np.log1p(n)),
        word_chars / d,
        n_symbols / max(1, word_chars),
        n_dup / max(1, n_lines),
        n_repeat / d,
        int(hist[_UPPER].sum()) / c,
        int(hist[_DIGIT].sum()) / c,
        int(hist[_PUNCT].sum()) / c,
        distinct / d,
        n / max(1, n_lines),
        int(hist[33]) / d,
        top / d,
    ]
    return [n, word_chars, n_symbols, n_dup, n_repeat], features


def repeated_words(seq: np.ndarray, distinct: int) -> int:
    """Words inside 3-word windows that the sequence holds twice or more."""
    if len(seq) < 4:
        return 0
    pair = seq[:-1] * distinct + seq[1:]
    if distinct**3 < 2**62:
        key = pair[:-1] * distinct + seq[2:]
    else:  # renumber the pairs first, so that the key still fits
        pair = np.unique(pair, return_inverse=True)[1]
        key = pair[:-1] * distinct + seq[2:]
    order = np.argsort(key, kind="stable")
    s = key[order]
    same = s[1:] == s[:-1]
    hit = np.zeros(len(key), bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    covered = np.zeros(len(seq), bool)
    for k in range(3):
        covered[k : k + len(key)] |= hit
    return int(covered.sum())


@dataclass
class Trees:
    """A boosted ensemble as flat node arrays; node i's children are left[i] and left[i] + 1."""

    feature: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))
    cut: np.ndarray = field(default_factory=lambda: np.zeros(0))
    left: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))
    value: np.ndarray = field(default_factory=lambda: np.zeros(0))
    roots: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))
    start: float = 0.0
    depth: int = 0

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probability of good quality for each row of features; all rows walk one level at a time."""
        total = np.full(len(x), self.start)
        rows = np.arange(len(x))
        for root in self.roots:
            at = np.full(len(x), root, np.int32)
            for _ in range(self.depth):
                inner = self.left[at] >= 0
                right = x[rows, self.feature[at]] > self.cut[at]
                at = np.where(inner, self.left[at] + right, at)
            total += self.value[at]
        return 1 / (1 + np.exp(-total))


def fit(x: np.ndarray, y: np.ndarray, signs: list[int], n_trees: int = 60, depth: int = 3, rate: float = 0.15, bins: int = 48, least: float = 4.0, ridge: float = 1.0) -> Trees:
    """Histogram boosting of the logistic loss with monotonic constraints.

    A split on a constrained feature is taken only if its two values lie the right way round, and the values'
    midpoint then bounds all that grows below each side.
    """
    if len(y) < 20 or y.min() == y.max():
        return Trees()
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
    binned = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], 1)
    mean = y.mean()
    start = float(np.log(mean / (1 - mean)))
    raw = np.full(len(y), start)
    feature, cut, left, value, roots = [], [], [], [], []

    def node() -> int:
        feature.append(0), cut.append(0.0), left.append(-1), value.append(0.0)
        return len(left) - 1

    for _ in range(n_trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = y - p, p * (1 - p)
        roots.append(node())
        todo = [(roots[-1], np.arange(len(y)), 0, -np.inf, np.inf)]
        while todo:
            k, rows, level, low, high = todo.pop()
            gs, hs = g[rows].sum(), h[rows].sum()
            value[k] = rate * float(np.clip(gs / (hs + ridge), low, high))
            raw_now = None
            if level < depth and hs >= 2 * least:
                best = (1e-6, None)
                for f, c in enumerate(cuts):
                    if not len(c):
                        continue
                    bf = binned[rows, f]
                    gl = np.cumsum(np.bincount(bf, g[rows], len(c) + 1))[:-1]
                    hl = np.cumsum(np.bincount(bf, h[rows], len(c) + 1))[:-1]
                    gr, hr = gs - gl, hs - hl
                    ok = (hl >= least) & (hr >= least)
                    vl, vr = np.clip(gl / (hl + ridge), low, high), np.clip(gr / (hr + ridge), low, high)
                    if signs[f]:
                        ok &= (vr - vl) * signs[f] >= 0
                    gain = np.where(ok, gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - gs**2 / (hs + ridge), -1)
                    j = int(gain.argmax())
                    if gain[j] > best[0]:
                        best = (gain[j], (f, j, float(vl[j]), float(vr[j])))
                raw_now = best[1]
            if raw_now is None:
                raw[rows] += value[k]
                continue
            f, j, vl, vr = raw_now
            feature[k], cut[k] = f, float(cuts[f][j])
            left[k] = node()
            node()
            goes = binned[rows, f] > j
            mid = (vl + vr) / 2
            bounds = {1: ((low, mid), (mid, high)), -1: ((mid, high), (low, mid)), 0: ((low, high), (low, high))}[signs[f]]
            todo.append((left[k], rows[~goes], level + 1, *bounds[0]))
            todo.append((left[k] + 1, rows[goes], level + 1, *bounds[1]))
    return Trees(np.array(feature, np.int32), np.array(cut), np.array(left, np.int32), np.array(value), np.array(roots, np.int32), start, depth)


def train(docs: DataFrame, labels: DataFrame, max_rows: int = TRAIN_ROWS) -> Trees:
    """Trees from at most ``max_rows`` labelled documents, those whose hashed id is smallest (the same at any partitioning)."""
    chosen = (
        labels.select("doc_id", "quality")
        .where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull())
        .groupBy("doc_id")
        .agg(F.max("quality").alias("quality"))
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(max_rows)
    )
    label_of = {r.doc_id: r.quality for r in chosen.collect()}  # bounded by max_rows
    if not label_of:
        return Trees()
    spark = docs.sparkSession
    wanted = spark.createDataFrame([(k,) for k in sorted(label_of)], "doc_id long")
    few = docs.select("doc_id", "text").join(F.broadcast(wanted), "doc_id", "left_semi")
    each = map_rows(few, lambda ids, texts: {"doc_id": ids, "x": [text_counts(t)[1] for t in texts]}, "doc_id long, x array<double>")
    rows = each.groupBy("doc_id").agg(F.min("x").alias("x")).collect()  # one a doc_id, however often it occurs
    rows.sort(key=lambda r: (r.doc_id, r.x))
    x = np.array([r.x for r in rows], float).reshape(len(rows), len(FEATURES))
    y = np.array([label_of[r.doc_id] for r in rows], float)
    return fit(x, y, list(FEATURES.values()))


def score(docs: DataFrame, trees: Trees, keep_at: float = KEEP_AT) -> DataFrame:
    """Per document its counts, whether the base rule fails it, its probability of good quality, and the verdict."""

    def run(ids: list, texts: list) -> dict:
        both = [text_counts(t) for t in texts]
        failed, kept, p = verdicts(both, trees, keep_at)
        counts = np.array([c for c, _ in both], np.int64).reshape(-1, len(COUNTS))
        return {"doc_id": ids} | {c: counts[:, i] for i, c in enumerate(COUNTS)} | {"base_failed": failed, "kept": kept, "p_good": p}

    schema = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", base_failed boolean, kept boolean, p_good double"
    return map_rows(docs.select("doc_id", "text"), run, schema)


def keep(docs: DataFrame, trees: Trees, keep_at: float = KEEP_AT) -> DataFrame:
    """The rows of ``docs`` that ``score`` keeps, with all their columns."""
    where = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch, where):
                yield part.filter(pa.array(verdicts([text_counts(t) for t in part.column(where).to_pylist()], trees, keep_at)[1]))

    return docs.mapInArrow(tidy(run), docs.schema)


def verdicts(both: list, trees: Trees, keep_at: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(base_failed, kept, probability) from texts' counts and features."""
    counts = np.array([c for c, _ in both], np.int64).reshape(-1, len(COUNTS))
    p = trees.score(np.array([x for _, x in both], float).reshape(-1, len(FEATURES)))
    failed = (counts[:, 0] < 50) | (100 * counts[:, 4] > 50 * counts[:, 0])
    return failed, ~failed & (p >= keep_at if len(trees.roots) else True), p


def quality_rules(docs: DataFrame, labels: DataFrame, max_rows: int = TRAIN_ROWS, keep_at: float = KEEP_AT) -> DataFrame:
    """Trains on ``labels`` and scores all of ``docs``; columns as in ``score``."""
    return score(docs, train(docs, labels, max_rows), keep_at)
