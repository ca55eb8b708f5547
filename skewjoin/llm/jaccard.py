"""N-gram Jaccard join over count vectors and an R-tree.

A document is the set of its 5-word shingles, hashed to 64 bits. Two sets link when 100 * common >= 75 * all.

1. Equal sets collapse to one node before anything is compared, inside each task first.
2. Two linked sets share a shingle among the first n - ceil(0.75 n) + 1 of each in any one fixed order. The order puts
   rare shingles first, by a sketch of fixed size over the whole corpus, so that common lines and passages come last.
   Sets meeting in such a shingle form a block. Shingles whose blocks prove too large for a task are put at the very end
   of the order, and the blocks made once more: what the sketch of a large corpus cannot tell from its noise.
3. Each set's shingles are hashed into groups and counted: a point. A coordinate says whether its group is hit, one more
   coordinate counts the shingles beyond the first of each group. The sum of the smaller coordinates bounds the number of
   common shingles. Blocks index their points in an R-tree, whose nodes hold the largest count of each coarse group below
   them, and are joined with it. What the bound lets through ties sets to candidate clusters; a block gives a forest, not
   its pairs.
4. Each set travels to its candidate cluster once. There the tree is asked again, and the pairs that it lets through are
   verified on the whole sets, unless both sets are linked through others already; a cluster gives a forest of links.

Blocks and clusters with more members than a task should hold are cut into tiles that are joined pair by pair. Of large
blocks the members are first held against a few of the block's own, which settles large groups of near copies; then only
members outside the block's largest component meet all others.

Defined results: null and empty texts have the empty set and link with nothing, not with each other either. Fewer than
five words are one shingle. Rows with the same doc_id are one node each by their text, and their component is named by
the smallest doc_id reachable; rows with a null doc_id take part in links and name a component only if no doc_id does
(then null).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import ascii_lower_words, chunks, emptied_after_task, map_rows, mixed, stored, tidy, window_hash
from skewjoin.llm.components import components

WORDS = 5
SHARE = (75, 100)
#: The sketch's cells; its size never changes with the corpus.
CELLS = 1 << 18
CELL_BLOCKS = 64
#: Prefix shingles that a task gathers before they are looked at together.
BUCKET_ENTRIES = 500_000
#: Groups of the coarse counts, by which trees are built, and the fewest and the most of a point (powers of two).
GROUPS = 64
MOST_GROUPS = 1 << 24
#: R-tree leaf and inner node sizes.
LEAF, FAN = 16, 16
#: Members of a block or cluster that one task joins at once, and bytes of their points or sets.
TILE = 2048
TILE_BYTES = 24_000_000
#: Members of a large block that its others are held against before the tree.
LEADERS = 3
#: Shingles of large blocks that are put last, those of the largest blocks (8 bytes each, broadcast).
MOST_HEAVY = 1_000_000
#: Rows (24 bytes each) up to which document ids are broadcast to find texts again; beyond it the texts are shuffled.
BROADCAST_IDS = 1_000_000
#: Bytes of numpy temporaries that a comparison of many points makes at once.
SLICE_BYTES = 16_000_000


class _Hashes(dict):
    """Word hashes of a task, some 100 bytes each; emptied when they are many, and when the task ends."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


_hash_of = emptied_after_task(_Hashes())


def shingles(text: str | None, k: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's k-word shingles."""
    ws = ascii_lower_words(text)
    if not ws:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_hash_of.__getitem__, ws), np.uint64, len(ws))
    return np.unique(window_hash(h, k) if len(ws) >= k else window_hash(h, len(ws)) ^ np.uint64(len(ws)))


def set_id(s: np.ndarray) -> int:
    """A signed 64-bit name of a non-empty set."""
    return xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63)


def prefix_length(n: int, share: tuple[int, int] = SHARE) -> int:
    """How many first shingles are enough for two linked sets to meet."""
    return n - -(-share[0] * n // share[1]) + 1


def enough(common, n, m, share: tuple[int, int] = SHARE):
    """Whether ``common`` shingles of sets of sizes n and m make a link."""
    return share[1] * common >= share[0] * (n + m - common)


def point(s: np.ndarray) -> bytes:
    """Which groups a set's shingles hit, one bit each; what is counted beyond that is n less the number of bits.

    There are two to four times as many groups as shingles, a power of two, so two points can be folded to one length.
    """
    groups = GROUPS
    while groups < 2 * len(s) and groups < MOST_GROUPS:
        groups *= 2
    hit = np.zeros(groups, bool)
    hit[(mixed(s) >> np.uint64(40)) % np.uint64(groups)] = True
    return np.packbits(hit).tobytes()


def folded(bits: np.ndarray, size: int) -> np.ndarray:
    """A point (bytes) over fewer groups: a group's number modulo the new number is its new one."""
    return bits if len(bits) == size else np.bitwise_or.reduce(bits.reshape(-1, size), 0)


def coarse(bits: np.ndarray) -> np.ndarray:
    """How many groups are hit in each of the ``GROUPS`` coarse ones."""
    return np.unpackbits(bits).reshape(-1, GROUPS).sum(0, dtype=np.uint32)


def cell_of(s: np.ndarray) -> np.ndarray:
    return (s >> np.uint64(64 - CELLS.bit_length() + 1)).astype(np.int64)


def sets_and_sketch(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, n, node, point) of all documents, and per task the counts of its shingles' cells: (cell_block, counts).

    A task gives the point of a set once.
    """
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("node", pa.int64()), ("point", pa.binary()), ("cell_block", pa.int32()), ("counts", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, np.int64)
        seen: set[int] = set()
        for batch in batches:
            for part in chunks(batch, 1):
                ids, texts = (c.to_pylist() for c in part.columns)
                ns, nodes, points, fresh = [], [], [], []
                for t in texts:
                    s = shingles(t)
                    ns.append(len(s))
                    nodes.append(set_id(s) if len(s) else None)
                    points.append(None)
                    if len(s) and nodes[-1] not in seen:
                        if len(seen) < 200_000:
                            seen.add(nodes[-1])
                        fresh.append(s)
                        points[-1] = point(s)
                if fresh:
                    total += np.bincount(cell_of(np.concatenate(fresh)), minlength=CELLS)
                blank = pa.nulls(len(ids))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ns, pa.int64()), pa.array(nodes, pa.int64()), pa.array(points, pa.binary()), blank.cast(pa.int32()), blank.cast(pa.binary())], schema=schema)
        if total.any():
            parts = total.reshape(CELL_BLOCKS, -1)
            blank = pa.nulls(CELL_BLOCKS, pa.int64())
            yield pa.RecordBatch.from_arrays([blank, blank, blank, pa.nulls(CELL_BLOCKS, pa.binary()), pa.array(range(CELL_BLOCKS), pa.int32()), pa.array([p.astype("<i8").tobytes() for p in parts], pa.binary())], schema=schema)

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, n long, node long, point binary, cell_block int, counts binary")


def summed_sketch(rows: DataFrame) -> np.ndarray:
    """All tasks' counts added up: CELLS numbers, whatever the corpus. Sums by pairs of tasks' halves inside Spark."""

    def add(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total: dict[int, np.ndarray] = {}
        for part in parts:
            for b, raw in zip(part["cell_block"], part["counts"]):
                now = np.frombuffer(raw, "<i8")
                total[b] = total[b] + now if b in total else now
        yield pd.DataFrame({"cell_block": list(total), "counts": [v.tobytes() for v in total.values()]})

    cells = rows.where("cell_block is not null").select("cell_block", "counts")
    summed = cells.repartition(CELL_BLOCKS, "cell_block").mapInPandas(add, "cell_block int, counts binary")
    out = np.zeros((CELL_BLOCKS, CELLS // CELL_BLOCKS), np.int64)
    for r in summed.collect():  # CELLS numbers
        out[r.cell_block] += np.frombuffer(r.counts, "<i8")
    return out.reshape(-1)


def heavy_blocks(met: DataFrame, tile: int = TILE) -> np.ndarray:
    """Sorted names of the blocks beyond one tile, at most ``MOST_HEAVY`` of them, the largest first."""
    sizes = met.groupBy("block").agg(F.count("*").alias("size")).where(F.col("size") > tile)
    return np.sort(np.array([r.block for r in sizes.orderBy(F.desc("size"), "block").limit(MOST_HEAVY).collect()], np.int64))


def prefixes(docs: DataFrame, sketch: np.ndarray, buckets: int, heavy: np.ndarray, hot_entries: int = BUCKET_ENTRIES) -> DataFrame:
    """(bucket, hot, shingles, nodes): the prefix shingles of every set, packed by bucket; a shingle by its high half.

    A task sends each distinct set once. Shingles of ``heavy`` blocks come last in the order. Shingles go to buckets by their hash, but those of cells that hold far more than
    others are dealt by node (``hot``): one of them may be in a third of all sets.
    """
    ranks = docs.sparkSession.sparkContext.broadcast((sketch, heavy))
    hot_at = 2 * sketch.mean() + hot_entries
    schema = pa.schema([("bucket", pa.int32()), ("hot", pa.bool_()), ("shingles", pa.binary()), ("nodes", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketch, heavy = ranks.value
        seen: set[int] = set()
        held: list[tuple] = []
        size = 0

        def last(s: np.ndarray) -> np.ndarray:
            if not len(heavy):
                return np.zeros(len(s), bool)
            block = np.where(sketch[cell_of(s)] > hot_at, s.view(np.int64), block_of((s >> np.uint64(32)).astype(np.int64), (s % np.uint64(buckets)).astype(np.int64)))
            return heavy[np.minimum(np.searchsorted(heavy, block), len(heavy) - 1)] == block

        def flush() -> Iterator[pa.RecordBatch]:
            s = np.concatenate([h[0] for h in held])
            node = np.repeat(np.array([h[1] for h in held], np.int64), [len(h[0]) for h in held])
            held.clear()
            hot = sketch[cell_of(s)] > hot_at
            for spread in (False, True):
                x, y = s[hot == spread], node[hot == spread]
                if not len(x):
                    continue
                b = ((y.view(np.uint64) if spread else x) % np.uint64(buckets)).astype(np.int32)
                order = np.argsort(b, kind="stable")
                x, y, b = x[order], y[order], b[order]
                cuts = np.flatnonzero(np.r_[True, b[1:] != b[:-1]])
                ends = np.r_[cuts[1:], len(b)]
                # of a hot shingle all bits, of others those that the bucket does not say
                x = x if spread else (x >> np.uint64(32)).astype(np.uint32)
                parts = ([v[i:j].tobytes() for i, j in zip(cuts, ends)] for v in (x, y))
                yield pa.RecordBatch.from_arrays([pa.array(b[cuts]), pa.array([spread] * len(cuts)), *(pa.array(v, pa.binary()) for v in parts)], schema=schema)

        for batch in batches:
            for part in chunks(batch, 1):
                for t in part.column(1).to_pylist():
                    s = shingles(t)
                    if not len(s):
                        continue
                    node = set_id(s)
                    if node in seen:
                        continue
                    if len(seen) < 200_000:
                        seen.add(node)
                    p = prefix_length(len(s))
                    held.append((s[np.lexsort((s, sketch[cell_of(s)], last(s)))[:p]], node))
                    size += p
                if size > 400_000:
                    yield from flush()
                    size = 0
        if held:
            yield from flush()

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "bucket int, hot boolean, shingles binary, nodes binary")


def block_of(high: np.ndarray, bucket) -> np.ndarray:
    return (high << 31) | bucket


def meetings(packed: DataFrame, buckets: int) -> DataFrame:
    """(block, node) of every prefix shingle that two or more sets share, and of hot ones; blocks are named by 64 bits.

    Shingles of one bucket with equal high halves share a block: the tree and the whole sets tell their members apart.
    """
    schema = pa.schema([("block", pa.int64()), ("node", pa.int64())])

    def rows(block: np.ndarray, node: np.ndarray) -> Iterator[pa.RecordBatch]:
        for i in range(0, len(block), 200_000):
            yield pa.RecordBatch.from_arrays([pa.array(block[i : i + 200_000]), pa.array(node[i : i + 200_000])], schema=schema)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for part in parts:
            for b, hot, *raw in zip(*(c.to_pylist() for c in part.columns)):
                if hot:
                    yield from rows(np.frombuffer(raw[0], np.int64), np.frombuffer(raw[1], np.int64))
                else:
                    held.setdefault(b, []).append(raw)
        for b in list(held):
            raws = held.pop(b)
            s = np.concatenate([np.frombuffer(r[0], np.uint32) for r in raws])
            node = np.concatenate([np.frombuffer(r[1], np.int64) for r in raws])
            order = np.lexsort((node, s))
            s, node = s[order], node[order]
            fresh = np.r_[True, (s[1:] != s[:-1]) | (node[1:] != node[:-1])]
            s, node = s[fresh], node[fresh]
            counts = np.diff(np.r_[np.flatnonzero(np.r_[True, s[1:] != s[:-1]]), len(s)])
            keep = np.repeat(counts > 1, counts)
            yield from rows(block_of(s[keep].astype(np.int64), b), node[keep])

    return packed.repartitionById(buckets, F.col("bucket")).mapInArrow(tidy(run), "block long, node long")


class RTree:
    """A packed R-tree over points of many groups, and its join with itself inside each group.

    Points are sorted by group, size and heaviest coarse coordinate. Nodes keep the ranges of groups and sizes, the largest
    coarse counts, and the largest number of shingles beyond the first of a point's groups.
    """

    def __init__(self, group: np.ndarray, n: np.ndarray, points: list[bytes], leaf: int = LEAF, fan: int = FAN):
        bits = [np.frombuffer(p, np.uint8) for p in points]
        counts = np.stack([coarse(b) for b in bits]) if bits else np.zeros((0, GROUPS), np.uint32)
        self.order = np.lexsort((counts.argmax(1), n, group))
        self.bits = [bits[i] for i in self.order.tolist()]
        self.size = np.array([len(b) for b in self.bits], np.int64)
        self.group, self.n, self.v = group[self.order], n[self.order].astype(np.int64), counts[self.order]
        self.rest = self.n - self.v.sum(1, dtype=np.int64)
        self.levels = []
        now, width = (self.group, self.group, self.n, self.n, self.v, self.rest), leaf
        while len(now[0]) > 1 or not self.levels:
            at = np.arange(0, len(now[0]), width)
            ways = (np.minimum, np.maximum, np.minimum, np.maximum, np.maximum, np.maximum)
            now = tuple(f.reduceat(x, at) for f, x in zip(ways, now)) if len(at) else now
            self.levels.append((width, now))
            width = fan

    def _bounded(self, q: np.ndarray, at: np.ndarray, top: np.ndarray, rest: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Which of the points ``q`` may link with something in the nodes (or points) ``at``, by the bound."""
        out = np.zeros(len(q), bool)
        step = max(1, SLICE_BYTES // (8 * GROUPS))
        for i in range(0, len(q), step):
            x, y = q[i : i + step], at[i : i + step]
            n = self.n[x]
            most = np.minimum(self.v[x], top[y]).sum(1, dtype=np.int64) + np.maximum(self.rest[x], rest[y])
            # of the sizes from low to high the smallest makes a link easiest
            out[i : i + step] = enough(np.minimum(most, np.minimum(n, high[y])), n, low[y])
        return out

    def joined(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of places in the tree's order (x < y) of one group whose coarse bound allows a link, some at a time."""
        step = 512
        for start in range(0, len(self.n), step):
            q = np.arange(start, min(start + step, len(self.n)))
            at = np.zeros(len(q), np.int64)
            for k in range(len(self.levels) - 1, -1, -1):
                width, (first, last, low, high, top, rest) = self.levels[k]
                g, n = self.group[q], self.n[q]
                # a pair is found from its first point: the group's nodes from there on, and not smaller sets
                near = (first[at] <= g) & (g <= last[at]) & (SHARE[1] * n >= SHARE[0] * low[at]) & (high[at] >= n)
                q, at = q[near], at[near]
                ok = self._bounded(q, at, top, rest, low, high)
                q, at = q[ok], at[ok]
                below = len(self.levels[k - 1][1][0]) if k else len(self.n)
                q, at = np.repeat(q, width), (at[:, None] * width + np.arange(width)).reshape(-1)
                inside = at < below
                q, at = q[inside], at[inside]
            near = (at > q) & (self.group[at] == self.group[q]) & (SHARE[1] * self.n[q] >= SHARE[0] * self.n[at])
            q, at = q[near], at[near]
            ok = self._bounded(q, at, self.v, self.rest, self.n, self.n)
            if ok.any():
                yield q[ok], at[ok]

    def allowed(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Which of the pairs (x, y) the bound by all groups allows; of different lengths the longer point is folded."""
        out = np.zeros(len(x), bool)
        least = np.minimum(self.size[x], self.size[y])
        for size in np.unique(least).tolist():
            pairs = np.flatnonzero(least == size)
            step = max(1, SLICE_BYTES // (4 * size))
            for i in range(0, len(pairs), step):
                some = pairs[i : i + step]
                used, where = np.unique(np.concatenate([x[some], y[some]]), return_inverse=True)
                m = np.stack([folded(self.bits[k], size) for k in used.tolist()]).view(np.uint64)
                beyond = self.n[used] - np.bitwise_count(m).sum(1, dtype=np.int64)
                a, b = where[: len(some)], where[len(some) :]
                most = np.bitwise_count(m[a] & m[b]).sum(1, dtype=np.int64) + np.minimum(beyond[a], beyond[b])
                out[some] = enough(most, self.n[x[some]], self.n[y[some]])
        return out


class Forest:
    """Which of 0..n-1 are tied, directly or through others."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def tie(self, x: np.ndarray, y: np.ndarray) -> None:
        while len(x):
            a, b = self.root[x], self.root[y]
            open_ = a != b
            x, y, a, b = x[open_], y[open_], a[open_], b[open_]
            np.minimum.at(self.root, np.maximum(a, b), np.minimum(a, b))
            while not np.array_equal(up := self.root[self.root], self.root):
                self.root = up

    def apart(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return self.root[x] != self.root[y]


def common_of(x: np.ndarray, y: np.ndarray) -> int:
    """How many values two sorted arrays without repeats share."""
    both = np.sort(np.concatenate([x, y]), kind="stable")
    return int(np.count_nonzero(both[1:] == both[:-1]))


def forest_of_blocks(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(a, b): members of blocks (block, p, q, part, node, component, n, point) tied to what they may link with."""
    tree, who, nodes, kept = tree_of(table, table.column("point").to_pylist(), table.column("n").to_numpy())
    component = table.column("component").to_numpy()[kept][tree.order]
    forest = Forest(len(nodes))
    for x, y in tree.joined():
        x, y = differ(tree, table, kept, x, y)
        open_ = (component[x] != component[y]) & forest.apart(who[x], who[y])
        x, y = x[open_], y[open_]
        ok = tree.allowed(x, y)
        forest.tie(who[x[ok]], who[y[ok]])
    tied = np.flatnonzero(forest.root != np.arange(len(nodes)))
    return nodes[tied], nodes[forest.root[tied]]


def forest_of_links(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(a, b): links among members of clusters (block, p, q, part, node, members), enough to tie all that link."""
    sets = [np.frombuffer(m, np.uint64) for m in table.column("members").to_pylist()]
    tree, who, nodes, kept = tree_of(table, [point(s) for s in sets], np.array([len(s) for s in sets], np.int64))
    sets = [sets[i] for i in kept[tree.order].tolist()]
    forest = Forest(len(nodes))
    out: list[tuple[int, int]] = []
    for x, y in tree.joined():
        x, y = differ(tree, table, kept, x, y)
        ok = tree.allowed(x, y)
        x, y = x[ok], y[ok]
        while len(x):
            open_ = forest.apart(who[x], who[y])
            x, y = x[open_], y[open_]
            first = np.unique(x, return_index=True)[1]
            links = [i for i in first.tolist() if enough(common_of(sets[x[i]], sets[y[i]]), len(sets[x[i]]), len(sets[y[i]]))]
            for i in links:
                if forest.apart(who[x[i]], who[y[i]]):
                    out.append((nodes[who[x[i]]], nodes[who[y[i]]]))
                    forest.tie(who[x[i : i + 1]], who[y[i : i + 1]])
            x, y = np.delete(x, first), np.delete(y, first)
    got = np.array(out, np.int64).reshape(-1, 2)
    return got[:, 0], got[:, 1]


def tree_of(table: pa.Table, points: list[bytes], n: np.ndarray) -> tuple[RTree, np.ndarray, np.ndarray, np.ndarray]:
    """The tree of a table's groups; for each place in it the number of its node; the nodes; and the rows it was made of."""
    group = np.repeat(np.arange(len(starts := group_starts(table))), np.diff(np.r_[starts, table.num_rows]))
    node = table.column("node").to_numpy()
    kept = np.unique(np.stack([group, node]), axis=1, return_index=True)[1]  # a set may come from several rows
    tree = RTree(group[kept], n[kept], [points[i] for i in kept.tolist()])
    nodes, who = np.unique(node[kept], return_inverse=True)
    return tree, who[tree.order], nodes, kept


def differ(tree: RTree, table: pa.Table, kept: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The pairs that a tile is there for: all of a tile with itself, else those between its two sides."""
    row = kept[tree.order]
    p, q, part = (table.column(c).to_numpy()[row] for c in ("p", "q", "part"))
    ok = (p[x] == q[x]) | (part[x] != part[y])
    return x[ok], y[ok]


def group_starts(table: pa.Table) -> np.ndarray:
    keys = [table.column(c).to_numpy() for c in ("block", "p", "q")]
    new = np.zeros(len(keys[0]), bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


def by_groups(dealt: DataFrame, forest: Callable[[pa.Table], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """(a, b) that ``forest`` finds in the groups (block, p, q), of which a task holds some whole ones at a time."""
    groups = ["block", "p", "q"]
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        rows = size = 0
        for batch in batches:  # sorted by group: all but the last group of what has come is complete
            held.append(batch)
            rows, size = rows + batch.num_rows, size + batch.nbytes
            if rows < 2 * TILE and size < TILE_BYTES:
                continue
            table = pa.Table.from_batches(held)
            cut = int(group_starts(table)[-1])
            if cut:
                yield pa.RecordBatch.from_arrays(list(map(pa.array, forest(table.slice(0, cut)))), schema=schema)
                held = pa.Table.from_batches(table.slice(cut).to_batches()).combine_chunks().to_batches()
                rows, size = sum(h.num_rows for h in held), sum(h.nbytes for h in held)
        if rows:
            yield pa.RecordBatch.from_arrays(list(map(pa.array, forest(pa.Table.from_batches(held)))), schema=schema)

    return dealt.repartition(*groups).sortWithinPartitions(*groups).mapInArrow(tidy(run), "a long, b long")


def tiled(members: DataFrame) -> DataFrame:
    """Members (block, parts, part, ...) dealt to pairs of tiles (p, q): part p meets part q, each pair of parts once."""
    others = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other")
    spread = members.select("*", others)
    return spread.select(*(c for c in members.columns if c != "parts"), F.least("part", "other").alias("p"), F.greatest("part", "other").alias("q"))


def blocks_of(met: DataFrame, comp: DataFrame | None, points: DataFrame, tile: int = TILE) -> DataFrame:
    """(block, p, q, part, node, component, n, point): blocks with more than one component, cut into tiles.

    A passage makes many blocks of the same members, of which one is enough. Of a block beyond one tile, the members of
    its largest component meet only the others, which travel to each of that component's parts.
    """
    named = met.withColumn("component", F.col("node")) if comp is None else met.join(comp, "node", "left").withColumn("component", F.coalesce("component", "node"))
    members = (F.sum(F.xxhash64("node").cast("decimal(38,0)")).alias("total"), F.bit_xor(F.xxhash64(F.lit(1), "node")).alias("mixed"))
    blocks = named.groupBy("block").agg(F.count("*").alias("size"), F.min("component").alias("least"), F.max("component").alias("most"), *members).where("least != most")
    blocks = stored(blocks.groupBy("size", "total", "mixed").agg(F.min("block").alias("block")).select("block", "size"), "blocks")
    small = named.join(blocks.where(F.col("size") <= tile), "block").select("block", F.lit(0).alias("p"), F.lit(0).alias("q"), F.lit(0).alias("part"), "node", "component")
    if (large := blocks.where(F.col("size") > tile)).isEmpty():
        return small.join(points, "node")
    open_ = stored(named.join(large.select("block"), "block"), "large-blocks")
    sizes = open_.groupBy("block", "component").agg(F.count("*").alias("k")).groupBy("block")
    sizes = sizes.agg(F.max(F.struct("k", "component")).alias("m"), F.sum("k").alias("size")).select("block", F.col("m.component").alias("main"), F.col("m.k").alias("k"), "size")
    part = lambda n: F.pmod(F.xxhash64(F.lit(2), "node"), F.greatest(F.lit(1), F.ceil(n / tile))).cast("int")
    told = open_.join(sizes, "block")
    parts = F.greatest(F.lit(1), F.ceil((F.col("size") - F.col("k")) / tile)).cast("int")
    others = told.where("component != main").select("block", "node", "component", parts.alias("parts"), part(F.col("size") - F.col("k")).alias("part"))
    main = told.where("component = main").select("block", "node", "component", part(F.col("k")).alias("part"), parts.alias("others"))
    # tiles of the others among themselves are (p, q); those with the main component's part m are (-1 - m, q)
    rows = ["block", "p", "q", "part", "node", "component"]
    among = tiled(others).select(*rows)
    beside = main.select("block", (-1 - F.col("part")).alias("p"), F.explode(F.sequence(F.lit(0), F.col("others") - 1)).alias("q"), F.lit(-1).alias("part"), "node", "component")
    mains = sizes.select("block", F.explode(F.sequence(F.lit(0), F.greatest(F.lit(1), F.ceil(F.col("k") / tile)).cast("int") - 1)).alias("m"))
    facing = others.join(mains, "block").select("block", (-1 - F.col("m")).alias("p"), F.col("part").alias("q"), "part", "node", "component")
    return small.unionByName(among).unionByName(beside).unionByName(facing).join(points, "node")


def seeded(met: DataFrame, docs: DataFrame, rows: DataFrame, tile: int = TILE, leaders: int = LEADERS) -> DataFrame | None:
    """Links (a, b) of large blocks' members with those of the block whose hashes are smallest; None without large blocks."""
    large = stored(met.groupBy("block").agg(F.count("*").alias("size")).where(F.col("size") > tile).select("block"), "large")
    if large.isEmpty():
        return None
    some = [F.min_by("node", F.xxhash64(F.lit(k), "node")).alias(f"a{k}") for k in range(leaders)]
    heads = met.join(large, "block").groupBy("block").agg(*some).select("block", F.explode(F.array(*(f"a{k}" for k in range(leaders)))).alias("a"))
    pairs = stored(met.join(heads, "block").where("a != node").select("a", F.col("node").alias("b")).distinct(), "pairs")
    s = sets_of(docs, members_of(rows, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("block", F.col("node")), 1 << 30)).select("node", "members")
    both = pairs.join(s.toDF("a", "sa"), "a").join(s.toDF("b", "sb"), "b").select("a", "b", "sa", "sb")

    def run(a: list, b: list, sa: list, sb: list) -> dict:
        every = ((np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) for x, y in zip(sa, sb))
        keep = [bool(enough(common_of(x, y), len(x), len(y))) for x, y in every]
        return {"a": [x for x, k in zip(a, keep) if k], "b": [x for x, k in zip(b, keep) if k]}

    return stored(map_rows(both, run, "a long, b long", 2), "links")


def members_of(rows: DataFrame, clusters: DataFrame, tile: int = TILE) -> DataFrame:
    """(node, block, doc_id, parts, part) of clusters' members (node, block), with one document of each."""
    found = rows.join(clusters, "node").groupBy("node", "block").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n"))
    found = stored(found, "members")
    parts = F.ceil(F.greatest(F.count("*") / tile, F.sum("n") * 8 / TILE_BYTES)).cast("int")
    sizes = found.groupBy("block").agg(parts.alias("parts"))
    return stored(found.join(sizes, "block").select("node", "block", "doc_id", "parts", F.pmod(F.xxhash64(F.lit(2), "node"), F.col("parts")).cast("int").alias("part")), "members")


def sets_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """``wanted`` (node, block, doc_id, parts, part) with the sorted hashes of each node's set, from each task once."""
    texts = docs.select("doc_id", "text")
    named = wanted.where("doc_id is not null")
    both = texts.join(F.broadcast(named) if named.count() <= BROADCAST_IDS else named, "doc_id").select("node", "text", "block", "parts", "part")

    names = ["node", "block", "parts", "part", "members"]
    seen: set[tuple[int, int]] = set()

    def run(nodes: list, text: list, block: list, parts: list, part: list) -> dict:
        out: dict[str, list] = {c: [] for c in names}
        for *row, t in zip(nodes, block, parts, part, text):
            if tuple(row[:2]) in seen:
                continue
            s = shingles(t)
            if len(s) and set_id(s) == row[0]:
                if len(seen) < 200_000:
                    seen.add(tuple(row[:2]))
                for c, v in zip(names, (*row, s.tobytes())):
                    out[c].append(v)
        return out

    def unnamed(ids: list, text: list) -> dict:
        every = [s for s in map(shingles, text) if len(s)]
        return {"node": [set_id(s) for s in every], "members": [s.tobytes() for s in every]}

    out = map_rows(both, run, "node long, block long, parts int, part int, members binary")
    if (rest := wanted.where("doc_id is null").drop("doc_id")).isEmpty():
        return out
    found = map_rows(texts.where("doc_id is null"), unnamed, "node long, members binary").join(rest, "node").dropDuplicates(["node", "block"])
    return out.unionByName(found.select(*out.columns))


def links(docs: DataFrame, tile: int = TILE) -> tuple[DataFrame, DataFrame]:
    """(rows of (doc_id, n, node), (node, component)): components of sets that link, directly or through others."""
    spark = docs.sparkSession
    made = stored(sets_and_sketch(docs), "rows")
    rows = made.where("cell_block is null").select("doc_id", "n", "node")
    points = stored(made.where("point is not null").groupBy("node").agg(F.first("n").alias("n"), F.first("point").alias("point")), "points")
    sketch = summed_sketch(made)
    entries = int(sketch.sum()) * (SHARE[1] - SHARE[0]) // SHARE[1]
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), entries // BUCKET_ENTRIES + 1)
    met = stored(meetings(prefixes(docs, sketch, buckets, np.zeros(0, np.int64)), buckets), "meetings")
    if len(heavy := heavy_blocks(met, tile)):
        met = stored(meetings(prefixes(docs, sketch, buckets, heavy), buckets), "meetings")
    seeds = seeded(met, docs, rows, tile)
    comp = None if seeds is None else stored(components(seeds), "components")
    tied = stored(by_groups(blocks_of(met, comp, points, tile), forest_of_blocks).distinct(), "tied")
    if tied.isEmpty():
        return rows, components(tied if seeds is None else seeds)
    clusters = components(tied).withColumnRenamed("component", "block")
    found = by_groups(tiled(sets_of(docs, members_of(rows, clusters, tile))), forest_of_links)
    return rows, components(stored(found if seeds is None else found.unionByName(seeds), "links"))


def classes(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of ``docs``."""
    rows, comp = links(docs)
    named = rows.join(comp, "node", "left").withColumn("component", F.coalesce("component", "node"))
    small = named.where("node is not null").groupBy("component").agg(F.min("doc_id").alias("component_id"))
    both = named.join(small.withColumnRenamed("component", "c"), F.col("component") == F.col("c"), "left")
    return both.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one document of each component kept: the one that names it. Other columns stay, whatever their names.

    Rows that share the naming doc_id all stay, and so do rows without a doc_id.
    """
    kept = stored(classes(docs).where("doc_id = component_id").select("doc_id").distinct(), "kept")
    kept = F.broadcast(kept) if kept.count() <= BROADCAST_IDS else kept
    return docs.join(kept, "doc_id", "left_semi").select(*(F.col(f"`{c}`") for c in docs.columns)).unionByName(docs.where("doc_id is null"))
