"""Suffix-array removal of repeated byte strings.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts earlier in the corpus. Sorting every suffix of
the corpus would settle that; here suffixes are first dealt so that any two with a common prefix of ``LENGTH`` bytes
meet in one task, and what a task cannot settle by looking is sorted there by the difference-cover algorithm.

1. Each window of ``LENGTH`` bytes is named by the smallest hash among its ``GRAM``-byte grams. Equal windows have equal
   names, and windows that follow one another mostly share a name: a run. A run's context is the bytes under it.
2. Runs are dealt by name. Of runs with equal contexts all but the first are repeats, decided inside each task before
   anything is sent and again after. A name with a single context, met once in itself, is settled.
3. The first run of every context of an unsettled name sends its bytes. The suffixes of those bytes are sorted:
   sampled triples, recursion on their names, a merge with the remaining suffixes; neighbours with equal prefixes form
   a class, of which all windows but the first are repeats.
4. Names with more contexts than one task should hold (a passage in very many documents, at its borders) are dealt
   again by the hash of each whole window, which spreads them evenly, and settled as in 2.

Defined results: null and empty texts have no bytes. Texts are taken whole as UTF-8. Documents are ordered by doc_id,
null ids last; rows that share a doc_id by a 64-bit hash of their text; rows that repeat both are answered alike.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import chunks, map_rows, stored, tidy, window_hash, window_min

LENGTH = 100
GRAM = 36
#: Contexts of one name that a task sorts; names with more are dealt by whole windows.
MOST_CONTEXTS = 512
#: Suffixes are sorted in so many times more buckets than runs are settled in: a sort holds some 100 bytes a suffix.
FINER = 8
#: Runs gathered in a task before they are sent.
FLUSH_RUNS = 300_000
#: Bytes of text whose runs a task settles.
BUCKET_BYTES = 16_000_000
LAST = (1 << 63) - 1

#: Packed columns of runs and their numpy types.
RUN_TYPES = (("name", "<u8"), ("context", "<u8"), ("doc", "<i8"), ("key", "<i8"), ("start", "<i4"), ("n", "<i4"), ("odd", "u1"))


def runs_of(raw: bytes, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, number of windows, name, odd) of a text's runs; odd: the run may hold equal windows."""
    b = np.frombuffer(raw, np.uint8).astype(np.uint64)
    h = window_hash(b * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1), gram)
    w = length - gram + 1
    m = window_min(h, w)
    starts = np.flatnonzero(np.r_[True, m[1:] != m[:-1]])
    n = np.diff(np.r_[starts, len(m)])
    name = m[starts]
    # grams that are smallest somewhere: as many as runs, unless some run holds its smallest gram twice
    padded = np.concatenate([np.zeros(w - 1, np.uint64), m, np.zeros(w - 1, np.uint64)])
    smallest = np.flatnonzero(h == ~window_min(~padded, w))
    odd = np.zeros(len(starts), bool)
    if len(smallest) != len(starts):
        values, at = h[smallest], smallest
        for k, (s, c, v) in enumerate(zip(starts.tolist(), n.tolist(), name.tolist())):
            lo, hi = np.searchsorted(at, [s, s + c + w - 1])
            odd[k] = np.count_nonzero(values[lo:hi] == np.uint64(v)) > 1
    return starts, n, name, odd


def text_key(raw: bytes) -> int:
    """Spark's ``xxhash64`` of the text."""
    h = xxhash.xxh64_intdigest(raw, 42)
    return h - (1 << 64) if h >> 63 else h


def first_of_each(cols: dict[str, np.ndarray]) -> tuple[dict[str, np.ndarray], dict[str, np.ndarray]]:
    """Runs split into the first of every (name, context), sorted by name, and all others."""
    order = np.lexsort([cols[c] for c in ("start", "key", "doc", "context", "name")])
    cols = {c: v[order] for c, v in cols.items()}
    new = np.r_[True, (cols["name"][1:] != cols["name"][:-1]) | (cols["context"][1:] != cols["context"][:-1])][: len(order)]
    again = ~new
    if again.any():  # the same run of a row that is repeated whole is not another place
        again[1:] &= ~((cols["doc"][1:] == cols["doc"][:-1]) & (cols["key"][1:] == cols["key"][:-1]) & (cols["start"][1:] == cols["start"][:-1]) & ~new[1:])
    return {c: v[new] for c, v in cols.items()}, {c: v[again] for c, v in cols.items()}


OUT = pa.schema([("bucket", pa.int32()), *((c, pa.binary()) for c, _ in RUN_TYPES), ("flags", pa.binary())])
OUT_SQL = "bucket int, " + ", ".join(f"{c} binary" for c, _ in RUN_TYPES) + ", flags binary"
FLAGS = np.dtype([("doc", "<i8"), ("key", "<i8"), ("start", "<i4"), ("end", "<i4")])


def flag_bytes(cols: dict[str, np.ndarray], length: int = LENGTH) -> bytes:
    """Runs as packed (doc, key, start, end) byte ranges; ranges of one text that touch are joined."""
    order = np.lexsort([cols["start"], cols["key"], cols["doc"]])
    d, k, s = (cols[c][order] for c in ("doc", "key", "start"))
    e = s + cols["n"][order] + length - 1
    if not len(d):
        return b""
    new = np.r_[True, (d[1:] != d[:-1]) | (k[1:] != k[:-1]) | (s[1:] > e[:-1])]
    at = np.flatnonzero(new)
    out = np.empty(len(at), FLAGS)
    out["doc"], out["key"], out["start"] = d[at], k[at], s[at]
    out["end"] = np.maximum.reduceat(e, at)
    return out.tobytes()


def packed(cols: dict[str, np.ndarray], buckets: int) -> pa.RecordBatch:
    """Runs as one row a bucket, and the repeats found on the way as one row without runs, in some bucket."""
    first, rest = first_of_each(cols)
    b = (first["name"] % np.uint64(buckets)).astype(np.int32)
    order = np.lexsort([first["start"], first["doc"], b])
    first, b = {c: v[order] for c, v in first.items()}, b[order]
    cuts = np.flatnonzero(np.r_[True, b[1:] != b[:-1]])[: len(b)]
    ends = np.r_[cuts[1:], len(b)][: len(cuts)]
    some = len(rest["doc"]) > 0
    columns = [pa.array([*b[cuts].tolist(), *[int(rest["start"].sum()) % buckets] * some], pa.int32())]
    for c, t in RUN_TYPES:
        columns.append(pa.array([*(first[c][i:j].astype(t).tobytes() for i, j in zip(cuts, ends)), *[None] * some], pa.binary()))
    columns.append(pa.array([*[None] * len(cuts), *[flag_bytes(rest)] * some], pa.binary()))
    return pa.RecordBatch.from_arrays(columns, schema=OUT)


def joined(parts: list[dict[str, np.ndarray]]) -> dict[str, np.ndarray]:
    return {c: np.concatenate([p[c] for p in parts]) for c, _ in RUN_TYPES}


def sent_runs(docs: DataFrame, buckets: int) -> DataFrame:
    """All runs of all texts, packed by bucket of their name."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict[str, np.ndarray]] = []
        size = 0
        for batch in batches:
            for part in chunks(batch, 1):
                for doc, text in zip(*(c.to_pylist() for c in part.columns)):
                    raw = text.encode("utf-8", "surrogatepass") if text else b""
                    if len(raw) < LENGTH:
                        continue
                    start, n, name, odd = runs_of(raw)
                    hashed = xxhash.xxh3_64_intdigest
                    context = np.fromiter((hashed(raw[s : s + c + LENGTH - 1]) for s, c in zip(start.tolist(), n.tolist())), np.uint64, len(start))
                    one = np.ones(len(start), np.int64)
                    held.append({"name": name, "context": context, "doc": one * (LAST if doc is None else doc), "key": one * text_key(raw), "start": start, "n": n, "odd": odd})
                    size += len(start)
                if size > FLUSH_RUNS:
                    yield packed(joined(held), buckets)
                    held, size = [], 0
        if held:
            yield packed(joined(held), buckets)

    return docs.select("doc_id", "text").mapInArrow(tidy(run), OUT_SQL)


def settled(sent: DataFrame, buckets: int) -> DataFrame:
    """What the runs of a name show together: packed repeats, and packed first runs of unsettled names (odd: 2 if too many).

    Repeats that the senders found pass through, so that nothing has to be stored before.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by: dict[int, list] = {}
        for batch in batches:
            for b, *raw, found in zip(*(c.to_pylist() for c in batch.columns)):
                if found is None:
                    by.setdefault(b, []).append({c: np.frombuffer(x, t) for (c, t), x in zip(RUN_TYPES, raw)})
                else:
                    yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), *[pa.nulls(1, pa.binary())] * len(RUN_TYPES), pa.array([found], pa.binary())], schema=OUT)
        for b in list(by):
            first, rest = first_of_each(joined(by.pop(b)))
            at = np.flatnonzero(np.r_[True, first["name"][1:] != first["name"][:-1]])
            size = np.diff(np.r_[at, len(first["name"])])
            odd = np.maximum.reduceat(first["odd"], at) > 0
            open_ = np.repeat((size > 1) | odd, size)
            first["odd"] = np.repeat(np.where(size > MOST_CONTEXTS, 2, 1), size).astype(np.uint8)
            first = {c: v[open_] for c, v in first.items()}
            row = [pa.array([b], pa.int32()), *(pa.array([first[c].astype(t).tobytes()], pa.binary()) for c, t in RUN_TYPES), pa.array([flag_bytes(rest)], pa.binary())]
            yield pa.RecordBatch.from_arrays(row, schema=OUT)

    return sent.repartitionById(buckets, F.col("bucket")).mapInArrow(tidy(run), OUT_SQL)


def flags_of(*tables: DataFrame) -> DataFrame:
    """(doc, key, start, end) of every packed repeat."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                f = np.frombuffer(raw, FLAGS)
                for i in range(0, len(f), 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(f[c][i : i + 100_000].astype(t)) for c, t in (("doc", np.int64), ("key", np.int64), ("start", np.int32), ("end", np.int32))], names=["doc", "key", "start", "end"])

    every = None
    for t in tables:
        some = t.select("flags").where("flags is not null and length(flags) > 0").mapInArrow(tidy(run), "doc long, key long, start int, end int")
        every = some if every is None else every.unionByName(some)
    return every


def open_runs(table: DataFrame) -> DataFrame:
    """(doc, key, runs) of every text with unsettled runs; runs: (name, start, n, odd)."""
    names = ["doc", "key", "name", "start", "n", "odd"]
    kinds = [np.int64, np.int64, np.int64, np.int32, np.int32, np.int32]
    types = dict(RUN_TYPES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw in zip(*(c.to_pylist() for c in batch.columns)):
                cols = [np.frombuffer(x, types[c]) for c, x in zip(names, raw)]
                for i in range(0, len(cols[0]), 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c[i : i + 100_000].astype(t)) for c, t in zip(cols, kinds)], names=names)

    rows = table.where("name is not null").select(*names).mapInArrow(tidy(run), "doc long, key long, name long, start int, n int, odd int")
    return rows.groupBy("doc", "key").agg(F.collect_list(F.struct("name", "start", "n", "odd")).alias("runs"))


def suffix_array(t: np.ndarray) -> np.ndarray:
    """Positions of ``t`` (integers above 0) in order of their suffixes, by the difference cover {1, 2} of 3.

    Suffixes at places that are not multiples of three are named by their first three characters and, where names
    repeat, sorted by recursion on the names; the others follow from one character and the rank after it; both lists
    are merged by comparing ranks. All steps are sorts and gathers of whole arrays.
    """
    n = len(t)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: t[i:].tolist()), np.int64)
    s = np.concatenate([t.astype(np.int64), np.zeros(3, np.int64)])
    ones, twos = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)  # a place past the end keeps the halves apart
    sample = np.concatenate([ones, twos])
    names, distinct = named(s[sample], s[sample + 1], s[sample + 2])
    if distinct < len(sample):
        order = suffix_array(names)
        rank_of = np.empty(len(sample), np.int64)
        rank_of[order] = np.arange(1, len(sample) + 1)
    else:
        rank_of = names
    rank = np.zeros(n + 3, np.int64)
    rank[sample] = rank_of
    sorted_sample = np.empty(len(sample), np.int64)
    sorted_sample[rank_of - 1] = sample
    sorted_sample = sorted_sample[sorted_sample < n]
    zeros = np.arange(0, n, 3)
    zeros = zeros[np.argsort(s[zeros] * (len(sample) + 2) + rank[zeros + 1], kind="stable")]
    # merge: how many sampled suffixes precede each of the others; the two kinds of sampled places compare differently
    before = np.zeros(len(zeros), np.int64)
    wide = len(sample) + 2
    for kind in (1, 2):
        mine = sorted_sample[sorted_sample % 3 == kind]
        if kind == 1:
            left, right = s[mine] * wide + rank[mine + 1], s[zeros] * wide + rank[zeros + 1]
        else:
            k = int(s.max()) + 1
            if k * k * wide < 2**62:
                left, right = ((s[x] * k + s[x + 1]) * wide + rank[x + 2] for x in (mine, zeros))
            else:
                both = np.concatenate([mine, zeros])
                pair = np.unique(s[both] * k + s[both + 1], return_inverse=True)[1] * wide + rank[both + 2]
                left, right = pair[: len(mine)], pair[len(mine) :]
        before += np.searchsorted(left, right, side="left")
    out = np.empty(n, np.int64)
    at = before + np.arange(len(zeros))
    out[at] = zeros
    free = np.ones(n, bool)
    free[at] = False
    out[free] = sorted_sample
    return out


def named(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, int]:
    """Ranks from 1 of triples, and how many differ."""
    k = int(max(a.max(), b.max(), c.max())) + 1
    if k**3 < 2**63:
        key = (a * k + b) * k + c
        order = np.argsort(key, kind="stable")
        s = key[order]
        new = np.r_[True, s[1:] != s[:-1]]
    else:
        order = np.lexsort([c, b, a])
        new = np.r_[True, (np.diff(a[order]) != 0) | (np.diff(b[order]) != 0) | (np.diff(c[order]) != 0)]
    rank = np.cumsum(new)
    out = np.empty(len(a), np.int64)
    out[order] = rank
    return out, int(rank[-1])


def repeats_among(contexts: list[bytes], n: np.ndarray, place: list[np.ndarray], length: int = LENGTH) -> dict[str, np.ndarray]:
    """Windows of the contexts that are equal to one with a smaller place; each context starts ``n`` windows.

    ``place``: (doc, key, start) of each context. Contexts are parted by marks of their own, the suffixes sorted, and
    neighbours compared over ``length`` bytes.
    """
    sizes = np.array([len(c) for c in contexts])
    offset = np.concatenate([[0], np.cumsum(sizes + 1)])[:-1]
    total = int(sizes.sum() + len(sizes))
    raw = np.frombuffer(b"\0".join(contexts) + b"\0" * 9, np.uint8)
    text = raw[:total].astype(np.int64) + 1
    text[offset + sizes] = 257 + np.arange(len(sizes))  # larger than any byte, each its own
    of = np.repeat(np.arange(len(sizes)), n)
    at = np.arange(len(of)) - np.repeat(np.concatenate([[0], np.cumsum(n)])[:-1], n)
    where = offset[of] + at
    order = suffix_array(text)
    rank = np.empty(total, np.int64)
    rank[order] = np.arange(total)
    by = np.argsort(rank[where], kind="stable")
    where, of, at = where[by], of[by], at[by]
    eight = np.lib.stride_tricks.sliding_window_view(raw, 8).copy().view("<u8").reshape(-1)
    same = np.ones(max(0, len(where) - 1), bool)
    for k in [*range(0, length - 7, 8), length - 8]:
        x = eight[where + k]
        same &= x[1:] == x[:-1]
    group = np.concatenate([[0], np.cumsum(~same)]) if len(where) else np.zeros(0, np.int64)
    doc, key, start = (p[of] for p in place)
    start = start + at
    o = np.lexsort([start, key, doc, group])
    again = np.r_[False, group[o][1:] == group[o][:-1]][: len(o)]
    o = o[again]
    return {"doc": doc[o], "key": key[o], "start": start[o], "n": np.ones(len(o), np.int64)}


def sorted_repeats(docs: DataFrame, opened: DataFrame, buckets: int) -> tuple[DataFrame, DataFrame]:
    """Packed repeats of unsettled names: by suffix sorting, and for names with too many contexts packed runs of one window each."""
    keyed = docs.select(F.coalesce("doc_id", F.lit(LAST)).alias("doc"), F.xxhash64("text").alias("key"), "text").where("text is not null").dropDuplicates(["doc", "key"])
    both = opened.join(keyed, ["doc", "key"]).select("doc", "text", "key", "runs")
    schema = pa.schema([("bucket", pa.int32()), ("doc", pa.binary()), ("key", pa.binary()), ("start", pa.binary()), ("n", pa.binary()), ("bytes", pa.binary()), *((f"w_{c}", pa.binary()) for c, _ in RUN_TYPES), ("flags", pa.binary())])
    sql = "bucket int, doc binary, key binary, start binary, n binary, bytes binary, " + ", ".join(f"w_{c} binary" for c, _ in RUN_TYPES) + ", flags binary"

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by: dict[int, list] = {}
        windows: list[dict[str, np.ndarray]] = []
        size = n_windows = 0

        def flush_contexts() -> pa.RecordBatch:
            order = sorted(by)
            packs = [list(zip(*by[b])) for b in order]
            cols = [pa.array(order, pa.int32())]
            cols += [pa.array([np.array(p[k], t).tobytes() for p in packs], pa.binary()) for k, t in ((0, "<i8"), (1, "<i8"), (2, "<i4"), (3, "<i4"))]
            cols += [pa.array([b"".join(p[4]) for p in packs], pa.binary()), *[pa.nulls(len(order), pa.binary())] * (len(RUN_TYPES) + 1)]
            by.clear()
            return pa.RecordBatch.from_arrays(cols, schema=schema)

        def flush_windows() -> pa.RecordBatch:
            p = packed(joined(windows), buckets)
            windows.clear()
            none = [pa.nulls(p.num_rows, pa.binary())] * 5
            return pa.RecordBatch.from_arrays([p.column(0), *none, *p.columns[1:]], schema=schema)

        for batch in batches:
            for part in chunks(batch, 1):
                for doc, text, key, runs in zip(*(c.to_pylist() for c in part.columns)):
                    raw = text.encode("utf-8", "surrogatepass")
                    every = None
                    for r in runs:
                        s, n = r["start"], r["n"]
                        if r["odd"] == 1:
                            by.setdefault(r["name"] % (buckets * FINER), []).append((doc, key, s, n, raw[s : s + n + LENGTH - 1]))
                            size += n + LENGTH
                        else:
                            if every is None:
                                every = window_hash(np.frombuffer(raw, np.uint8).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) + np.uint64(1), LENGTH)
                            one = np.ones(n, np.int64)
                            windows.append({"name": every[s : s + n], "context": one * 0, "doc": one * doc, "key": one * key, "start": s + np.arange(n), "n": one, "odd": one * 0})
                            n_windows += n
                    if size > 8_000_000:
                        yield flush_contexts()
                        size = 0
                    if n_windows > FLUSH_RUNS:
                        yield flush_windows()
                        n_windows = 0
        if by:
            yield flush_contexts()
        if windows:
            yield flush_windows()

    sent = stored(both.mapInArrow(tidy(contexts), sql), "contexts", freed=True)
    names = ["bucket", "doc", "key", "start", "n", "bytes"]

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by: dict[int, list] = {}
        for batch in batches:
            for b, *raw in zip(*(c.to_pylist() for c in batch.columns)):
                by.setdefault(b, []).append(raw)
        for b in list(by):
            rows = by.pop(b)
            doc, key, start, n = (np.concatenate([np.frombuffer(r[k], t) for r in rows]).astype(np.int64) for k, t in enumerate(("<i8", "<i8", "<i4", "<i4")))
            contexts = []
            for r in rows:
                at = 0
                for c in np.frombuffer(r[3], "<i4").tolist():
                    contexts.append(r[4][at : at + c + LENGTH - 1])
                    at += c + LENGTH - 1
            found = repeats_among(contexts, n, [doc, key, start])
            yield pa.RecordBatch.from_arrays([pa.array([flag_bytes(found)], pa.binary())], names=["flags"])

    by_sorting = sent.where("bytes is not null").select(*names).repartitionById(buckets, F.col("bucket") % buckets).mapInArrow(tidy(sort), "flags binary")
    by_window = sent.where("bytes is null").select("bucket", *(F.col(f"w_{c}").alias(c) for c, _ in RUN_TYPES), "flags")
    return by_sorting, by_window


def repeated_ranges(docs: DataFrame) -> DataFrame:
    """(doc, key, start, end): byte ranges that repeat earlier ones, by document id (2^63-1 for null) and text checksum."""
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length("text")).alias("n")).first().n or 0
    buckets = max(32, int(spark.conf.get("spark.sql.shuffle.partitions")), size // BUCKET_BYTES)
    first = stored(settled(sent_runs(docs, buckets), buckets), "settled", freed=True)
    by_sorting, by_window = sorted_repeats(docs, open_runs(first), buckets)
    return flags_of(first, by_sorting, settled(by_window, buckets))


def removed(docs: DataFrame) -> DataFrame:
    """``docs`` as (doc_id, text, ranges): ranges are the byte ranges to remove, merged and sorted; null if none."""
    ranges = repeated_ranges(docs).groupBy("doc", "key").agg(F.collect_list(F.struct("start", "end")).alias("found"))
    keyed = docs.select("doc_id", "text", F.coalesce("doc_id", F.lit(LAST)).alias("doc"), F.xxhash64("text").alias("key"))
    return keyed.join(ranges, ["doc", "key"], "left").select("doc_id", "text", "found")


def merged(found: list | None) -> list[tuple[int, int]]:
    """Sorted ranges without overlaps or touching ends."""
    out: list[list[int]] = []
    for s, e in sorted((r["start"], r["end"]) for r in found or ()):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def kept_bytes(raw: bytes, ranges: list[tuple[int, int]]) -> bytes:
    at, parts = 0, []
    for s, e in ranges:
        parts.append(raw[at:s])
        at = e
    parts.append(raw[at:])
    return b"".join(parts)


def deduplicated(docs: DataFrame) -> DataFrame:
    """(doc_id, kept): the bytes of each text that stay; a cut may fall inside a character."""

    def run(ids: list, texts: list, found: list) -> dict:
        return {"doc_id": ids, "kept": [None if t is None else kept_bytes(t.encode("utf-8", "surrogatepass"), merged(f)) for t, f in zip(texts, found)]}

    return map_rows(removed(docs), run, "doc_id long, kept binary")


def digest(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row of ``docs``."""

    def run(ids: list, texts: list, found: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")}
        for i, t, f in zip(ids, texts, found):
            raw = t.encode("utf-8", "surrogatepass") if t else b""
            ranges = merged(f)
            for c, v in zip(out, (i, len(raw), sum(e - s for s, e in ranges), len(ranges), hashlib.sha256(kept_bytes(raw, ranges)).hexdigest())):
                out[c].append(v)
        return out

    return map_rows(removed(docs), run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
