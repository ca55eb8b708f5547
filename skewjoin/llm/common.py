"""What the corpus operators share: reading tables, the shared folder, Arrow mapping, rolling hashes."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Odd 64-bit multipliers of the rolling hashes (fixed values).
MIX = np.uint64(0x9E3779B97F4A7C15)
BASE = 0x100000001B3
MASK64 = (1 << 64) - 1
#: Texts handled at once inside a Python worker, in bytes of UTF-8; bounds the memory of numpy temporaries.
CHUNK_BYTES = 4_000_000
#: Whether Spark deletes the shuffle files of a query when it ends, or leaves them until the driver's JVM collects its garbage.
FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given tables, narrowed to ``columns`` before anything else sees it."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where it is unset, one of our own, but only if everything runs in this process: a cluster's executors would not see it.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    now = spark.sparkContext._jsc.sc().getCheckpointDir()
    if now.isDefined():
        return now.get()
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    folder = tempfile.mkdtemp(prefix="corpus-")
    spark.sparkContext.setCheckpointDir(folder)
    return folder


def stored(df: DataFrame, name: str, freed: bool = False) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again: cuts lineage and survives lost executors.

    ``freed``: what was shuffled for it is deleted at once, by every executor.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(FREED)
    try:
        if freed:
            spark.conf.set(FREED, "true")
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(FREED, before)
    return spark.read.schema(df.schema).parquet(path)


def drop_stored(df: DataFrame) -> None:
    """Deletes the files behind a table that ``stored`` made, once nothing lazy reads it any more."""
    spark = df.sparkSession
    jvm = spark._jvm
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


_caches: list = []


def emptied_after_task(cache):
    """``cache`` (anything with ``clear``), which a worker that is used again must not carry from task to task."""
    _caches.append(cache)
    return cache


def release() -> None:
    """Gives back what a task's temporaries held: caches, Arrow's pool, the allocator's free pages."""
    for cache in _caches:
        cache.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL(None).malloc_trim(0)


def tidy(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` over a task's batches, and ``release`` when the task ends, however it ends."""

    def wrapped(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped


def map_rows(df: DataFrame, fn: Callable[..., dict], schema: str, bytes_of: int | None = 1) -> DataFrame:
    """``fn(*columns as Python lists) -> dict of columns`` over bounded chunks of rows.

    ``bytes_of``: the index of the text column whose lengths bound a chunk.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunks(batch, bytes_of):
                out = fn(*(c.to_pylist() for c in part.columns))
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(tidy(run), schema)


def chunks(batch: pa.RecordBatch, bytes_of: int | None) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of at most ``CHUNK_BYTES`` of text, or one row."""
    n = batch.num_rows
    if bytes_of is None or not n:
        if n:
            yield batch
        return
    import pyarrow.compute as pc

    size = pc.fill_null(pc.binary_length(batch.column(bytes_of)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    start, total = 0, 0
    for i, s in enumerate(size.tolist()):
        if i > start and total + s > CHUNK_BYTES:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += s
    yield batch.slice(start)


def mixed(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that low and high bits alike depend on all of the input."""
    h = h.copy()
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


def window_hash(values: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all ``n``-long windows of a uint64 array (empty if shorter), by doubling; ~log n vector steps."""
    if len(values) < n:
        return np.empty(0, np.uint64)
    cur, length, power = values, 1, BASE
    out, done = None, 0
    k = n
    while True:
        if k & 1:
            if out is None:
                out, done = cur, length
            else:
                m = len(values) - (done + length) + 1
                out = out[:m] * np.uint64(power) + cur[done : done + m]
                done += length
        k >>= 1
        if not k:
            return mixed(out)
        m = len(cur) - length
        cur = cur[:m] * np.uint64(power) + cur[length : length + m]
        power = power * power & MASK64
        length *= 2


def window_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum over each window of ``w`` values."""
    n = len(h) - w + 1
    if n <= 0:
        return h[:0]
    cur, length = h, 1
    while length * 2 <= w:
        cur = np.minimum(cur[: len(cur) - length], cur[length:])
        length *= 2
    return np.minimum(cur[:n], cur[w - length : w - length + n])


def deal(n_bytes_hint: int, spark: SparkSession) -> int:
    """How many buckets packed arrays are dealt into: no fewer than the session's shuffle partitions."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), n_bytes_hint)


def ascii_lower_words(text: str | None) -> list[bytes]:
    """UTF-8 words between ASCII white space (blank, tab to carriage return), A-Z lower-cased; other case stays."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


__all__ = [n for n in dir() if not n.startswith("_")] + ["F"]
