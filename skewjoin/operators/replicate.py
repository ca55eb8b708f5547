"""Joins by replication of R, and three ways to find the rows of R that nothing matched anywhere.

A row of R that finds nothing in one fragment may find a partner in another, so no fragment may emit it as unmatched
by itself. The copies of R go through the driver: R's size is checked against a bound before any broadcast, and an R
beyond the size of two portions is copied and joined portion by portion, one at a time.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewjoin.plans.spec import FRAG, RID, RKEY, SKEY, JoinSpec, null_extended, outputs, with_keys
from skewjoin.sources.store import shared_dir, with_rid

#: R is copied to every executor only up to this many rows, and bytes of their values.
MOST_ROWS = 4_000_000
MOST_BYTES = 256_000_000

#: R beyond two portions is copied portion by portion; the driver holds all broadcasts of a plan together, with room to grow.
PORTION_ROWS = 625_000
PORTION_BYTES = 32_000_000


def row_bytes(df: DataFrame) -> Column:
    """Bytes of a row's values: text and binary by their length, numbers and dates as 8, nested values as their JSON."""
    size = F.lit(0)
    for f in df.schema.fields:
        kind, c = f.dataType.typeName(), F.col(f"`{f.name}`")
        if kind in ("string", "binary"):
            size = size + F.coalesce(F.octet_length(c), F.lit(0))
        elif kind in ("struct", "array", "map"):
            size = size + F.coalesce(F.octet_length(F.to_json(F.struct(c.alias("v")))), F.lit(0))
        else:
            size = size + F.lit(8)
    return size


def checked(r: DataFrame, most: int = MOST_ROWS, most_bytes: int = MOST_BYTES) -> DataFrame:
    """``r`` if it may be replicated; else an error that names the strategies without a bound."""
    got = r.limit(most + 1).agg(F.count("*").alias("n"), F.coalesce(F.sum(row_bytes(r)), F.lit(0)).alias("size")).first()
    if got.n > most or got.size > most_bytes:
        raise ValueError(f"R has more than {most} rows or {most_bytes} bytes; replication is refused, use request_reply or split_outer")
    return F.broadcast(r)


def in_portions(r: DataFrame, rid: tuple[str, ...], join: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``join`` of all of R, for joins whose result is that of R's rows put together: all kinds that give no row to an
    unmatched row of S.

    An R beyond two portions is dealt by row id, and each portion's result is written before the next portion is copied, so
    that one portion at a time is held and there is no bound on R; S is read once more for each.
    """
    got = r.agg(F.count("*").alias("n"), F.coalesce(F.sum(row_bytes(r)), F.lit(0)).alias("size")).first()
    portions = max(-(-got.n // PORTION_ROWS), -(-got.size // PORTION_BYTES))
    if portions <= 2:
        return join(r)
    rr = with_rid(r, rid)
    path = f"{shared_dir(r.sparkSession)}/portions-{uuid.uuid4().hex}"
    for k in range(portions):
        rows = join(rr.where(F.pmod(F.xxhash64(RID), F.lit(portions)) == k).drop(RID))
        rows.write.mode("append").parquet(path)
    return r.sparkSession.read.schema(rows.schema).parquet(path)


def hits(rk: DataFrame, sk: DataFrame, spec: JoinSpec) -> DataFrame:
    """T: rows of S, unmoved, with the R rows they match. Inner, because only the copied side could be preserved."""
    cond = F.col(RKEY) == F.col(SKEY)
    if spec.residual:
        cond = cond & F.expr(spec.residual)
    return sk.where(F.col(SKEY).isNotNull()).join(checked(rk.where(F.col(RKEY).isNotNull())), cond)


def replicate_outer(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """T is made in place, then R is joined with T by row id: T's skew is moved once more."""
    return in_portions(r, spec.rid, lambda part: _replicate_outer(part, s, spec))


def _replicate_outer(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    rr = with_rid(r, spec.rid)
    rk, sk = with_keys(rr, s, spec)
    t = hits(rk, sk, spec).select(F.col(RID).alias("__t"), *s.columns)
    return rr.join(t.hint("merge"), F.col(RID) == F.col("__t"), spec.how).select(*outputs(r, s, spec))


def fragment_count(sk: DataFrame, n: int | None) -> int:
    return n or max(1, int(sk.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def local_hits(rk: DataFrame, sk: DataFrame, fragment: Column) -> DataFrame:
    """(rid, frag): R rows that a fragment has a partner for, each once; the distinct keys of a fragment meet copies of R's ids."""
    keys = sk.where(F.col(SKEY).isNotNull()).select(fragment.alias(FRAG), SKEY).distinct()
    return keys.join(checked(rk.where(F.col(RKEY).isNotNull()).select(RID, RKEY)), F.col(RKEY) == F.col(SKEY)).select(RID, FRAG)


def with_finders(rk: DataFrame, sk: DataFrame, fragment: Column) -> DataFrame:
    """R with ``found``: the fragments that have a partner for the row. Only hits travel, not what n fragments miss."""
    found = local_hits(rk, sk, fragment).groupBy(F.col(RID).alias("__id")).agg(F.collect_set(FRAG).cast("array<int>").alias("found"))
    both = rk.join(found, F.col(RID).eqNullSafe(F.col("__id")), "left").drop("__id")
    return both.withColumn("found", F.coalesce("found", F.array().cast("array<int>")))


def local_misses(rk: DataFrame, sk: DataFrame, fragment: Column, n: int) -> DataFrame:
    """(rid, frag) of every R row that a fragment has no partner for; fragments without rows miss everything.

    What the fragments missed is what is left of 0..n-1: the reports arise where ids and hits meet.
    """
    left = F.array_except(F.sequence(F.lit(0), F.lit(n - 1)), F.col("found"))
    return with_finders(rk.select(RID, RKEY), sk, fragment).select(RID, F.explode(left).alias(FRAG))


def global_misses(rk: DataFrame, sk: DataFrame, fragment: Column, n: int) -> DataFrame:
    """R rows that all ``n`` fragments report; their reports are counted, not made."""
    return with_finders(rk, sk, fragment).where(F.lit(n) - F.size("found") == n).drop("found")


def replicate_outer_rows(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int) -> DataFrame:
    """As ``replicate_outer_ids``, but whole rows of R travel and are counted: the wide way."""
    return in_portions(r, spec.rid, lambda part: _replicate_outer_rows(part, s, spec, fragment, n))


def _replicate_outer_rows(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int) -> DataFrame:
    rr = with_rid(r, spec.rid)
    rk, sk = with_keys(rr, s, spec)
    t = hits(rk, sk, spec).select(*outputs(r, s, spec))
    wide = local_misses(rk, sk, fragment, n).join(rr.withColumnRenamed(RID, "__id"), F.col(RID).eqNullSafe(F.col("__id"))).drop("__id")
    whole = [F.first(c, ignorenulls=False).alias(c) for c in r.columns]
    missed = wide.groupBy(RID).agg(F.count("*").alias("__n"), *whole).where(F.col("__n") == n)
    return t.unionByName(null_extended(missed, r, s))


def replicate_outer_ids(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int, report: str = "misses") -> DataFrame:
    """Only ids of R rows travel. ``misses``: ids a fragment has no partner for, an R row is unmatched if all n report
    it. ``hits``: ids that found one, an R row is unmatched if it is not among them; fewer where few match."""
    return in_portions(r, spec.rid, lambda part: _replicate_outer_ids(part, s, spec, fragment, n, report))


def _replicate_outer_ids(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column, n: int, report: str) -> DataFrame:
    rr = with_rid(r, spec.rid)
    rk, sk = with_keys(rr, s, spec)
    t = hits(rk, sk, spec)
    rows = t.select(*outputs(r, s, spec))
    if report == "hits":
        missed = rr.join(t.select(RID).distinct(), RID, "left_anti")
    else:
        missed = global_misses(rk, sk, fragment, n)
    return rows.unionByName(null_extended(missed, r, s))


def reported_by_tasks(rk: DataFrame, sk: DataFrame) -> DataFrame:
    """(rid, hits, tasks): in how many of the tasks over S's physical partitions each R row found a partner, and how many
    tasks reported. Both come from one scan, in which a task also reports one marker without an id; a task without rows
    has nothing to match and is not waited for."""
    task = F.spark_partition_id()
    keys = sk.select(task.alias(FRAG), SKEY).distinct()
    pairs = checked(rk.where(F.col(RKEY).isNotNull()).select(RID, RKEY))
    reports = keys.join(pairs, F.col(RKEY) == F.col(SKEY), "left").groupBy(RID).agg(F.countDistinct(FRAG).alias("hits"))
    tasks = keys.agg(F.countDistinct(FRAG).alias("tasks"))
    return rk.select(RID).join(reports.where(F.col(RID).isNotNull()).withColumnRenamed(RID, "__id"), F.col(RID).eqNullSafe(F.col("__id")), "left").join(F.broadcast(tasks)).select(RID, F.coalesce("hits", F.lit(0)).alias("hits"), "tasks")


def replicate_outer_reported(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """``replicate_outer_ids`` with reports from the tasks that hold S's partitions, however many there are."""
    return in_portions(r, spec.rid, lambda part: _replicate_outer_reported(part, s, spec))


def _replicate_outer_reported(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    rr = with_rid(r, spec.rid)
    rk, sk = with_keys(rr, s, spec)
    missed_ids = reported_by_tasks(rk, sk).where("tasks - hits = tasks").select(F.col(RID).alias("__id"))
    missed = rr.join(missed_ids, F.col(RID).eqNullSafe(F.col("__id")), "left_semi")
    return hits(rk, sk, spec).select(*outputs(r, s, spec)).unionByName(null_extended(missed, r, s))


def semijoin_outer(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """R reduced by S's distinct keys before it is copied; the rest of R is the unmatched part."""
    rk, sk = with_keys(r, s, spec)
    keys = sk.where(F.col(SKEY).isNotNull()).select(SKEY).distinct()
    matched = rk.join(keys, F.col(RKEY) == F.col(SKEY), "left_semi")
    missed = rk.join(keys, F.col(RKEY) == F.col(SKEY), "left_anti")
    rows = in_portions(matched, spec.rid, lambda part: sk.join(checked(part), F.col(RKEY) == F.col(SKEY)).select(*outputs(r, s, spec)))
    return rows.unionByName(null_extended(missed, r, s))
