"""Packing: best-fit decreasing into windows of a fixed number of tokens.

Documents are tokenised and closed with an end id. What exceeds a window is cut into full windows first; the rest is
placed, longest piece first, into the open window whose free space is smallest yet large enough, which a segment tree
over free space finds in log(window) steps. Pieces are numbered and dealt by the hash of their number into groups of
bounded size that are packed independently, so no task sees more than a group, whatever repeats.

Defined results: null and empty texts are the end id alone. Repeated rows are packed each. The order of pieces within
a group is total (length, number), so a task that runs again packs alike. Ids travel as they are: null, or any 64 bits.
"""

from __future__ import annotations

import re
import zlib
from array import array

import numpy as np
from skewjoin import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import map_rows, stored

WINDOW = 2048
END_ID = 1
#: Pieces packed together; enough that the windows left open weigh nothing, few enough for one task.
GROUP_PIECES = 3_000


def _byte_characters() -> dict[int, str]:
    """Byte-level vocabularies spell bytes as characters: printable Latin-1 as itself, the rest in order from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(256 + k) for k, b in enumerate(rest)}


_AS_CHARACTERS = _byte_characters()


#: A blank after anything but these begins a pre-token; after one of these it may belong to what is before it.
_FREE = re.compile("[^\\s\\x00-\\x1f\\x7f-\\xa0\\u1680\\u180e\\u2000-\\u200f\\u2028-\\u202f\\u205f-\\u206f\\u3000\\ufeff] ")
#: Characters of a text that are spelled at once, and what follows up to a blank that begins a pre-token.
SPELLED = 1_000_000


class Encoder:
    """A text, to the little-endian bytes of its ids.

    Long texts are spelled in parts. Pre-tokens of the vocabulary hold white space only at their start or throughout, so a
    blank after anything but white space begins one, and a text may be parted there. The contents of added tokens are cut
    out first and are one id each; what stands between them is encoded by itself.
    """

    def __init__(self, path: str, pattern: str):
        import json

        import tiktoken

        with open(path, encoding="utf-8") as f:
            stored_as = json.load(f)
        as_byte = {c: b for b, c in _AS_CHARACTERS.items()}
        ranks = {bytes(as_byte.get(c, ord(c)) for c in word): i for word, i in stored_as["model"]["vocab"].items() if all(c in as_byte or ord(c) < 256 for c in word)}
        self.added = {t["content"]: array("I", [t["id"]]).tobytes() for t in stored_as.get("added_tokens", [])}
        for content in self.added:
            ranks.pop(content.encode(), None)
        longest_first = sorted(map(re.escape, self.added), key=len, reverse=True)
        self.cut = re.compile(f"({'|'.join(longest_first)})") if longest_first else None
        # ids of this vocabulary are in the order of its merges, which is all that a rank says
        self.spell = tiktoken.Encoding("vocabulary", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    def encode(self, text: str | None) -> bytes:
        """All ids of a text, little-endian unsigned 32-bit."""
        if not text:
            return b""
        if self.cut and self.cut.search(text):
            return b"".join(self.added[x] if k % 2 else self.between(x) for k, x in enumerate(self.cut.split(text)))
        return self.between(text)

    def between(self, text: str) -> bytes:
        """The ids of a text without added tokens."""
        out, at = array("I"), 0
        while len(text) - at > SPELLED and (free := _FREE.search(text, at + SPELLED - 1)):
            out += array("I", self.spell(text[at : free.end() - 1]))
            at = free.end() - 1
        return (out + array("I", self.spell(text[at:]))).tobytes()


_encoders: dict[tuple, Encoder] = {}


def encoder(path: str, pattern: str) -> Encoder:
    """One encoder per Python worker."""
    if (path, pattern) not in _encoders:
        _encoders[path, pattern] = Encoder(path, pattern)
    return _encoders[path, pattern]


class FreeSpace:
    """A segment tree over free space 0..window: which amounts some open window has, and the least one that fits."""

    def __init__(self, window: int):
        self.size = 1
        while self.size <= window:
            self.size *= 2
        self.count = [0] * (2 * self.size)
        self.open: list[list[int]] = [[] for _ in range(window + 1)]

    def _add(self, space: int, by: int) -> None:
        at = space + self.size
        while at:
            self.count[at] += by
            at >>= 1

    def put(self, space: int, window_id: int) -> None:
        self.open[space].append(window_id)
        self._add(space, 1)

    def take(self, need: int) -> tuple[int, int] | None:
        """(space, window) of the tightest open window with at least ``need`` free, which is then closed; or none."""
        at = need + self.size
        count = self.count
        if not count[at]:
            while at > 1 and (at & 1 or not count[at + 1]):  # climb until a right-hand neighbour holds something
                at >>= 1
            if at <= 1:
                return None
            at += 1
            while at < self.size:
                at = 2 * at if count[2 * at] else 2 * at + 1
        space = at - self.size
        self._add(space, -1)
        return space, self.open[space].pop()


def best_fit(lengths: list[int], window: int = WINDOW) -> tuple[list[int], list[int]]:
    """Window number and offset of each piece; ``lengths`` come in decreasing order, each at most ``window``."""
    tree, opened = FreeSpace(window), 0
    where, offset = [], []
    for n in lengths:
        found = tree.take(n)
        if found is None:
            found = (window, opened)
            opened += 1
        space, k = found
        where.append(k)
        offset.append(window - space)
        if space > n:
            tree.put(space - n, k)
    return where, offset


def pieces(docs: DataFrame, path: str, pattern: str, window: int = WINDOW, end_id: int = END_ID, with_ids: bool = False, wide: bool = True) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens[, ids]) of every piece: full windows first, then the rest.

    ``ids`` are 32 bits each, or 16 if not ``wide``; the checksum is over 32.
    """
    end = np.array([end_id], "<u4").tobytes()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", *["ids"] * with_ids]

    def run(ids: list, texts: list) -> dict:
        enc = encoder(path, pattern)
        out: dict[str, list] = {c: [] for c in names}
        for i, text in zip(ids, texts):
            all_ids = enc.encode(text) + end
            n = len(all_ids) // 4
            for s in range(0, n, window):
                part = all_ids[4 * s : 4 * (s + window)]
                ids_out = part if wide or not with_ids else np.frombuffer(part, "<u4").astype("<u2").tobytes()
                for c, v in zip(names, (i, s, len(part) // 4, zlib.crc32(part), n, ids_out)):
                    out[c].append(v)
        return out

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids)


def numbered_pieces(docs: DataFrame, path: str | None, pattern: str | None, window: int, end_id: int, with_ids: bool) -> DataFrame:
    """``pieces`` with a number each in ``piece``, frozen by a table."""
    cut = pieces(docs, path or _tokenizer_assets.path("byte_bpe_50k.json"), pattern or _tokenizer_assets.PATTERN, window, end_id, with_ids)
    return stored(cut.withColumn("piece", F.monotonically_increasing_id()), "pieces")


def place(cut: DataFrame, n_pieces: int, window: int = WINDOW, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """``cut`` (with ``piece``) with sequence_id and offset; sequence ids are group number * 2^32 + window number in it."""
    groups = max(1, -(-n_pieces // group_pieces))
    dealt = cut.withColumn("grp", F.pmod(F.xxhash64("piece"), F.lit(groups)))
    names = [c for c in cut.columns if c != "piece"]

    def pack(rows: pa.Table) -> pa.Table:
        rows = rows.take(pc.sort_indices(rows, [("length", "descending"), ("piece", "ascending")]))
        where, offset = best_fit(rows.column("length").to_pylist(), window)
        sequence = (rows.column("grp")[0].as_py() << 32) + np.array(where, np.int64)
        return rows.select(names).append_column("sequence_id", pa.array(sequence)).append_column("offset", pa.array(offset, pa.int64()))

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in cut.schema if f.name != "piece") + ", sequence_id long, offset long"
    return dealt.groupBy("grp").applyInArrow(pack, schema)


def pack(docs: DataFrame, path: str | None = None, pattern: str | None = None, window: int = WINDOW, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """All documents as pieces with their place: (doc_id, start, length, ids_crc32, doc_tokens[, ids], sequence_id, offset)."""
    cut = numbered_pieces(docs, path, pattern, window, end_id, with_ids)
    return place(cut, cut.count(), window)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids, length, doc_ids) of every window from ``pack(..., with_ids=True)``; a window is bounded."""
    row = F.struct("offset", "ids", "length", "doc_id")
    got = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(row)).alias("p"))
    return got.select(
        "sequence_id",
        F.aggregate("p", F.lit(b""), lambda a, x: F.concat(a, x["ids"])).alias("ids"),
        F.aggregate("p", F.lit(0).cast("long"), lambda a, x: a + x["length"]).alias("length"),
        F.transform("p", lambda x: x["doc_id"]).alias("doc_ids"),
    )
