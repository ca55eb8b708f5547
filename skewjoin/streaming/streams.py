"""Outer joins and aggregates over streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.operators.request_reply import REPLY_FRAG, misses, probe, replies, requests, settle
from skewjoin.plans.spec import FRAG, SKEY, JoinSpec, key_of, null_extended, outputs, with_keys
from skewjoin.sources import fragments
from skewjoin.sources.store import frozen


def source(spark: SparkSession, path: str, schema, max_files: int | None = None) -> DataFrame:
    """A folder of Parquet files as a stream."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", max_files) if max_files else reader).parquet(path)


def watermarked(df: DataFrame, ts: str, delay: str) -> DataFrame:
    """Rows later than ``delay`` behind the newest seen may be dropped by what follows."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def window_counts(df: DataFrame, ts: str, keys: list[str], kind: str, size: str, slide: str | None = None) -> DataFrame:
    """Counts per tumbling, sliding or session window."""
    span = F.session_window(ts, size) if kind == "session" else F.window(ts, size, slide) if kind == "sliding" else F.window(ts, size)
    return df.groupBy(span.alias("span"), *keys).agg(F.count("*").alias("n_rows")).select(F.col("span.start").alias("start"), F.col("span.end").alias("end"), *keys, "n_rows")


def enrich(stream: DataFrame, static: DataFrame, spec: JoinSpec) -> DataFrame:
    """A stream with a table, unmatched rows at once."""
    left, right = with_keys(stream, static, spec)
    return left.join(right, F.col("__r_key") == F.col(SKEY), "left").select(*outputs(stream, static, spec))


def outer(left: DataFrame, right: DataFrame, spec: JoinSpec, left_ts: str, right_ts: str, bound: str) -> DataFrame:
    """Two watermarked streams, partners at most ``bound`` later; unmatched rows once the watermark has passed them."""
    left, right = with_keys(left, right, spec)
    near = F.expr(f"{right_ts} >= {left_ts} AND {right_ts} <= {left_ts} + INTERVAL {bound}")
    return left.join(right, (F.col("__r_key") == F.col(SKEY)) & near, "left").drop("__r_key", SKEY)


def dedup(df: DataFrame, keys: list[str]) -> DataFrame:
    """First of each key within the watermark."""
    return df.dropDuplicatesWithinWatermark(keys)


def request_reply_batches(s: DataFrame, spec: JoinSpec, fragment: Column, n: int, write: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function: each micro-batch is R. S is pinned once and its requests are gathered once; a batch moves
    its own rows and their replies, S never again."""
    keyed = s.withColumn(SKEY, key_of(spec.right_on, spec.null_safe))
    table = fragments.pin(keyed, n, fragment_by=fragment)
    asked = frozen(requests(fragments.open_pinned(s.sparkSession, table)), "requests")

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession  # a stream plans in a session of its own
        fragments.allow_subset_copartition(spark)
        rk, _ = with_keys(batch, s, spec)
        probed = probe(rk, asked)
        routed = replies(probed).withColumn(REPLY_FRAG, F.col(FRAG)).drop(FRAG).repartition(n, REPLY_FRAG)
        done = settle(routed, fragments.open_pinned(spark, table), "inner", "merge").select(*outputs(batch, s, spec))
        write(done.unionByName(null_extended(misses(probed), batch, s)), number)

    return each


def running_counts(stream: DataFrame, key: str) -> DataFrame:
    """Occurrences of each key so far, in update mode: the hot list for the next batch."""
    return stream.where(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("n_rows"))
