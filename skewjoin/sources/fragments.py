"""Fragments: units of placement of the skewed table.

A pinned table is S written once, each task to a bucket of its own, with the fragment's label stored. Later joins on
(label, key) find S where it is. Labels are chosen so that Spark's bucket hash maps them one to one to buckets.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.plans.spec import FRAG
from skewjoin.sources.store import shared_dir

COPARTITION = "spark.sql.requireAllClusterKeysForCoPartition"


def murmur_int(value: int, seed: int = 42) -> int:
    """Spark's hash of one integer, signed; public algorithm (32-bit Murmur3 of one block)."""
    m = 0xFFFFFFFF
    k = (value & m) * 0xCC9E2D51 & m
    k = ((k << 15 | k >> 17) & m) * 0x1B873593 & m
    h = seed ^ k
    h = (h << 13 | h >> 19) & m
    h = h * 5 + 0xE6546B64 & m
    h ^= 4
    for shift, by in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
        h = (h ^ h >> shift) * by & m
    h ^= h >> 16
    return h - (1 << 32) if h >> 31 else h


def fragment_labels(n: int) -> list[int]:
    """For each bucket 0..n-1 the smallest label that Spark puts there."""
    out: dict[int, int] = {}
    label = 0
    while len(out) < n:
        out.setdefault(murmur_int(label) % n, label)
        label += 1
    return [out[b] for b in range(n)]


def label_of(fragment: Column, n: int) -> Column:
    """The label of fragment number 0..n-1."""
    return F.element_at(F.split(F.lit(",".join(map(str, fragment_labels(n)))), ",").cast("array<int>"), (fragment + 1).cast("int"))


def pin(s: DataFrame, n: int, table: str | None = None, fragment_by: Column | None = None) -> str:
    """Writes ``s`` as a table of n fragments and returns its name; unmoved, unless ``fragment_by`` deals the rows anew.

    Without ``fragment_by`` a row's fragment is its partition at writing, n at most; the stored label stays true
    afterwards, whatever task reads it.
    """
    spark = s.sparkSession
    table = table or f"pinned_{uuid.uuid4().hex[:12]}"
    where = F.spark_partition_id() if fragment_by is None else fragment_by
    labelled = s.withColumn(FRAG, label_of(F.pmod(where, F.lit(n)), n))
    labelled.write.mode("overwrite").bucketBy(n, FRAG).option("path", f"{shared_dir(spark)}/{table}").saveAsTable(table)
    return table


def open_pinned(spark: SparkSession, table: str) -> DataFrame:
    """The pinned table with its label column."""
    return spark.table(table)


def unpin(spark: SparkSession, table: str) -> None:
    """Forgets the table; its files are deleted with it."""
    location = next((r.data_type for r in spark.sql(f"DESCRIBE EXTENDED {table}").collect() if r.col_name == "Location"), None)
    spark.sql(f"DROP TABLE IF EXISTS {table}")
    if location:
        path = spark._jvm.org.apache.hadoop.fs.Path(location)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def allow_subset_copartition(spark: SparkSession) -> None:
    """Lets a join on (label, key) use a table that is bucketed by label alone. A runtime setting, read when planning."""
    spark.conf.set(COPARTITION, "false")
