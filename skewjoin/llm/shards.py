"""Training-order materialisation: every sequence gets a global slot by a keyed permutation, shards hold slots in order.

Tasks tokenise, cut and pack their documents into sequences as they read them. A balanced Feistel network over the
smallest even number of bits that holds all sequence numbers permutes these; numbers that fall outside are permuted
again until they fall inside (cycle-walking), so the slots are exactly 0..n-1 and anyone with the key and n can compute
them, either way. Shard k holds the slots from k * rows on, each in a row of fixed width, so slot s lies at
(s mod rows) * stride: a reader starts or resumes anywhere without an index.

Slots are dealt to ranges of whole shards, which are known beforehand, so nothing has to be sampled. ``write`` makes one
folder a range, with the shards in order inside, in any store; ``read`` opens the folder that holds a slot and those after
it, one at a time. ``write_raw`` puts bare blocks on a mounted file system, one file a shard, by write and rename, so that a
task that runs again changes nothing; ``read_raw`` seeks in them.

Defined results: null and empty texts are their end id. Repeated rows are separate pieces. An empty table has no
sequences and no shards.
"""

from __future__ import annotations

import hashlib
import itertools
import os
import zlib
from collections.abc import Iterator

import numpy as np
from skewjoin import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.llm.common import chunks, map_rows, stored, tidy
from skewjoin.llm.packing import END_ID, GROUP_PIECES, WINDOW, best_fit, encoder

ROUNDS = 6
SHARD_ROWS = 512
#: Shards of 2 MB that a range, and so a task and a file, holds at most.
RANGE_SHARDS = 64
#: Sequences that a group gives back to the next one.
CARRIED = 8
#: Sequences are counted by task of the first pass; tasks are summed in runs of this many first.
RUN = 4096


class Feistel:
    """A keyed permutation of 0..n-1 and its inverse, over whole arrays."""

    def __init__(self, n: int, key: str, rounds: int = ROUNDS):
        self.n = n
        self.half = max(1, -(-max(1, n - 1).bit_length() // 2))
        self.mask = np.uint64((1 << self.half) - 1)
        self.keys = [np.uint64(int.from_bytes(hashlib.sha256(f"{key}:{r}".encode()).digest()[:8], "little")) for r in range(rounds)]

    def _mixed(self, x: np.ndarray, key: np.uint64) -> np.ndarray:
        h = (x + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) ^ key
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(32)
        return h & self.mask

    def _once(self, x: np.ndarray, back: bool) -> np.ndarray:
        high, low = x >> np.uint64(self.half), x & self.mask
        for k in reversed(self.keys) if back else self.keys:
            high, low = (low ^ self._mixed(high, k), high) if back else (low, high ^ self._mixed(low, k))
        return high << np.uint64(self.half) | low

    def _walk(self, x, back: bool) -> np.ndarray:
        out = self._once(np.asarray(x, np.uint64), back)
        while (outside := out >= self.n).any():
            out[outside] = self._once(out[outside], back)
        return out.astype(np.int64)

    def slots(self, numbers) -> np.ndarray:
        """Slots of sequence numbers."""
        return self._walk(numbers, False)

    def numbers(self, slots) -> np.ndarray:
        """Sequence numbers of slots."""
        return self._walk(slots, True)


def sequences(docs: DataFrame, path: str, pattern: str, window: int = WINDOW, end_id: int = END_ID, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """(task, seq, ids) of packed sequences, ids of 16 bits each, unpadded; seq counts the task's sequences from 0.

    A task packs what it reads, best fit first, ``group_pieces`` at a time. The emptiest sequences of a group are taken apart
    for the task's next group, so only its last group leaves gaps. The same files, split alike, give the same sequences.
    """
    schema = pa.schema([("task", pa.int32()), ("seq", pa.int64()), ("ids", pa.binary())])
    end = np.array([end_id], "<u2").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, task = encoder(path, pattern), TaskContext.get().partitionId()
        held: list[bytes] = []
        done = 0

        def flush(last: bool) -> pa.RecordBatch:
            nonlocal done
            held.sort(key=len, reverse=True)  # stable: equal lengths stay in the order of reading
            windows: list[list[bytes]] = []
            for piece, w in zip(held, best_fit([len(p) // 2 for p in held], window)[0]):
                if w == len(windows):
                    windows.append([])
                windows[w].append(piece)
            held.clear()
            windows.sort(key=lambda pieces: -sum(map(len, pieces)))
            again = 0 if last else min(CARRIED, len(windows) // 2)
            out = [b"".join(pieces) for pieces in windows[: len(windows) - again]]
            for pieces in windows[len(out) :]:
                held.extend(pieces)
            first, done = done, done + len(out)
            return pa.RecordBatch.from_arrays([pa.array([task] * len(out), pa.int32()), pa.array(range(first, done), pa.int64()), pa.array(out, pa.binary())], schema=schema)

        for batch in batches:
            for part in chunks(batch, 0):
                for text in part.column(0).to_pylist():
                    ids = np.frombuffer(enc.encode(text), "<u4").astype("<u2").tobytes() + end
                    held += [ids[i : i + 2 * window] for i in range(0, len(ids), 2 * window)]
                    if len(held) >= group_pieces + len(ids) // (2 * window):
                        yield flush(False)
        if held:
            yield flush(True)

    return docs.select("text").mapInArrow(tidy(run), "task int, seq long, ids binary")


def numbered(packed: DataFrame) -> tuple[DataFrame, int]:
    """(task, first): how many sequences earlier tasks have; and how many there are. One row a task.

    Tasks are summed in runs of ``RUN`` and the runs in one short line, so nothing is counted one by one.
    """
    sizes = stored(packed.groupBy("task").agg(F.count("*").alias("k")).withColumn("run", F.expr(f"task div {RUN}")), "sizes")
    runs = sizes.groupBy("run").agg(F.sum("k").alias("all")).withColumn("before", F.sum("all").over(W.orderBy("run")) - F.col("all"))
    within = F.sum("k").over(W.partitionBy("run").orderBy("task")) - F.col("k")
    first = sizes.withColumn("within", within).join(runs, "run").select("task", (F.col("within") + F.col("before")).alias("first"))
    return first, int(sizes.agg(F.sum("k").alias("n")).first().n or 0)


def materialised(docs: DataFrame, key: str, path: str | None = None, pattern: str | None = None, window: int = WINDOW, end_id: int = END_ID, shard_rows: int = SHARD_ROWS, pad_id: int = 0) -> DataFrame:
    """(shard, first_slot, n_rows, lengths, block) of every shard; a block is n_rows * window ids, little-endian 16 bit.

    Partitions hold ranges of shards in order. Only vocabularies of up to 65,536 ids fit.
    """
    spark = docs.sparkSession
    packed = stored(sequences(docs, path or _tokenizer_assets.path("byte_bpe_50k.json"), pattern or _tokenizer_assets.PATTERN, window, end_id), "sequences")
    first, n = numbered(packed)
    feistel = Feistel(max(1, n), key)

    def slot(number: list, ids: list) -> dict:
        return {"slot": feistel.slots(number) if number else [], "ids": ids}

    counted = packed.join(F.broadcast(first), "task").select((F.col("first") + F.col("seq")).alias("number"), "ids")
    rows = map_rows(counted, slot, "slot long, ids binary", 1)
    n_shards = -(-n // shard_rows)
    width = range_shards(n_shards, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ranges = max(1, -(-n_shards // width))
    dealt = rows.repartitionById(ranges, F.expr(f"cast(slot div {shard_rows * width} as int)")).sortWithinPartitions("slot")
    schema = pa.schema([("shard", pa.int64()), ("first_slot", pa.int64()), ("n_rows", pa.int64()), ("lengths", pa.list_(pa.int32())), ("block", pa.binary())])

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, block, lengths = None, None, None

        def done() -> pa.RecordBatch:
            n_rows = min(shard_rows, n - now * shard_rows)
            values = ([now], [now * shard_rows], [n_rows], [lengths[:n_rows].tolist()], [block[:n_rows].tobytes()])
            return pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(values, schema)], schema=schema)

        for batch in batches:
            for s, ids in zip(*(c.to_pylist() for c in batch.columns)):
                if s // shard_rows != now:
                    if now is not None:
                        yield done()
                    now, block, lengths = s // shard_rows, np.full((shard_rows, window), pad_id, "<u2"), np.zeros(shard_rows, np.int32)
                got = np.frombuffer(ids, "<u2")
                block[s - now * shard_rows, : len(got)] = got
                lengths[s - now * shard_rows] = len(got)
        if now is not None:
            yield done()

    return dealt.mapInArrow(tidy(build), "shard long, first_slot long, n_rows long, lengths array<int>, block binary")


def range_shards(n_shards: int, tasks: int) -> int:
    """Shards a range: as many as keep all tasks busy, up to ``RANGE_SHARDS``."""
    return max(1, min(RANGE_SHARDS, -(-n_shards // max(1, tasks))))


def write(shards: DataFrame, folder: str) -> None:
    """One folder ``range=k`` for every ``RANGE_SHARDS`` shards, in which the shards lie in order."""
    spread = shards.withColumn("range", F.expr(f"shard div {RANGE_SHARDS}"))
    spread.sortWithinPartitions("range", "shard").write.partitionBy("range").option("compression", "zstd").parquet(folder)


def read(spark: SparkSession, folder: str, slot: int = 0, window: int = WINDOW, shard_rows: int = SHARD_ROWS) -> Iterator[np.ndarray]:
    """Sequences from ``slot`` on, in order: only the range that holds it is searched, and later ranges follow one by one."""
    for k in itertools.count(slot // shard_rows // RANGE_SHARDS):
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/range={k}")
        if not path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path):
            return
        rows = spark.read.parquet(f"{folder}/range={k}").where(F.col("shard") >= slot // shard_rows).select("shard", "first_slot", "block")
        for r in rows.repartitionByRange(RANGE_SHARDS, "shard").sortWithinPartitions("shard").toLocalIterator():  # a shard or so at a time
            yield from np.frombuffer(r.block, "<u2").reshape(-1, window)[max(0, slot - r.first_slot) :]


def digest(shards: DataFrame, window: int = WINDOW) -> DataFrame:
    """(slot, shard, n_tokens, row_crc32) of every sequence in its shard."""

    def run(shard: list, first: list, lengths: list, block: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("slot", "shard", "n_tokens", "row_crc32")}
        for k, f, ns, b in zip(shard, first, lengths, block):
            for i, n in enumerate(ns):
                for c, v in zip(out, (f + i, k, n, zlib.crc32(b[2 * window * i : 2 * window * (i + 1)]))):
                    out[c].append(v)
        return out

    return map_rows(shards.select("shard", "first_slot", "lengths", "block"), run, "slot long, shard long, n_tokens long, row_crc32 long", None)


def write_raw(shards: DataFrame, folder: str) -> DataFrame:
    """Writes shard-NNNNNNNN.bin files below ``folder``, which every executor must have mounted; (shard, n_bytes)."""

    def run(shard: list, block: list) -> dict:
        os.makedirs(folder, exist_ok=True)
        for k, b in zip(shard, block):
            part = os.path.join(folder, f".shard-{k:08d}.{os.getpid()}")
            with open(part, "wb") as f:
                f.write(b)
                f.flush()
                os.fsync(f.fileno())
            os.replace(part, os.path.join(folder, f"shard-{k:08d}.bin"))
        return {"shard": shard, "n_bytes": [len(b) for b in block]}

    return map_rows(shards.select("shard", "block"), run, "shard long, n_bytes long", None)


def read_raw(folder: str, slot: int = 0, window: int = WINDOW, shard_rows: int = SHARD_ROWS) -> Iterator[np.ndarray]:
    """Sequences from ``slot`` on out of the files of ``write_raw``: a seek to the slot's place, then straight on."""
    at = slot % shard_rows * 2 * window
    for k in itertools.count(slot // shard_rows):
        try:
            f = open(os.path.join(folder, f"shard-{k:08d}.bin"), "rb")  # noqa: SIM115
        except FileNotFoundError:
            return
        with f:
            f.seek(at)
            while row := f.read(2 * window):
                yield np.frombuffer(row, "<u2")
        at = 0
