"""Redistribution by a balanced plan over key histograms.

Phase one counts: how often each key occurs in R and in S, fragment by fragment and over all, and the work R times S of
each key. Phase two cuts the keys, in order, into n slots of equal work; a key heavier than a slot gets several, over
which its S rows are dealt while its R rows are copied. A row finds its slot by comparing its key with the slots' first
keys. Only rows that take part in the join are moved; the rest of R is the unmatched part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.operators.replicate import MOST_ROWS
from skewjoin.plans.spec import RKEY, SKEY, JoinSpec, null_extended, outputs, with_keys
from skewjoin.sources.fragments import allow_subset_copartition, label_of
from skewjoin.sources.store import frozen


def key_histogram(rk: DataFrame, sk: DataFrame, fragment: Column) -> DataFrame:
    """(key, frag, f_s) of S, with f_r of R and the work of the key in that fragment; local counts feed the global ones."""
    local_s = sk.where(F.col(SKEY).isNotNull()).groupBy(F.col(SKEY).alias("key"), fragment.cast("int").alias("frag")).agg(F.count("*").alias("f_s"))
    counts_r = rk.where(F.col(RKEY).isNotNull()).groupBy(F.col(RKEY).alias("key")).agg(F.count("*").alias("f_r"))
    return local_s.join(counts_r, "key").select("key", "frag", "f_r", "f_s", (F.col("f_r") * F.col("f_s")).alias("work"))


def balance_plan(histogram: DataFrame, n: int, chunks: int | None = None) -> DataFrame:
    """(key, f_r, f_s, work, first_slot, last_slot): slots 0..n-1 by equal shares of the work, in key order.

    Running sums are taken in two levels: within ranges of keys found by quantiles (as many as shuffle partitions), and
    over the few ranges; no window spans all keys.
    """
    chunks = chunks or max(1, int(histogram.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    keys = histogram.groupBy("key").agg(F.max("f_r").alias("f_r"), F.sum("f_s").alias("f_s"), F.sum("work").alias("work"))
    keys = frozen(keys.repartitionByRange(chunks, "key").withColumn("chunk", F.spark_partition_id()), "histogram")
    sums = keys.groupBy("chunk").agg(F.sum("work").alias("total"))
    over = W.orderBy("chunk").rowsBetween(W.unboundedPreceding, -1)  # as many rows as chunks
    offsets = sums.select("chunk", F.coalesce(F.sum("total").over(over), F.lit(0)).alias("before"))
    whole = sums.agg(F.sum("total").alias("whole"))
    running = F.sum("work").over(W.partitionBy("chunk").orderBy("key").rowsBetween(W.unboundedPreceding, W.currentRow))
    placed = keys.withColumn("upto", running).join(F.broadcast(offsets), "chunk").crossJoin(F.broadcast(whole))
    end = F.col("before") + F.col("upto")
    slot = lambda x: F.least(F.lit(n - 1), F.expr(f"({x}) * {n} div whole")).cast("int")
    return placed.withColumn("end", end).select("key", "f_r", "f_s", "work", slot("end - work").alias("first_slot"), slot("end - 1").alias("last_slot"))


def slot_table(planned: DataFrame) -> DataFrame:
    """One row: ``starts``, the first key of every slot that begins with one, and ``wide``, the keys of several slots.

    Both are as few as slots, whatever the number of keys.
    """
    starts = planned.groupBy("first_slot").agg(F.min("key").alias("key")).select(F.struct("key", F.col("first_slot").alias("slot")).alias("x"))
    wide = planned.where("last_slot > first_slot").select(F.struct("key", F.col("first_slot").alias("slot"), "last_slot").alias("x"))
    listed = lambda df, name: df.agg(F.array_sort(F.collect_list("x")).alias(name))
    return listed(starts, "starts").join(listed(wide, "wide"))


def with_slots(rows: DataFrame, key: str, table: DataFrame) -> DataFrame:
    """Rows with first_slot and last_slot of their key, by comparison with the slots' first keys; nothing is exchanged.

    Keys before the first slot's, which take no part, get slot 0.
    """
    before = F.filter("starts", lambda x: x["key"] <= F.col(key))
    own = F.filter("wide", lambda x: x["key"] == F.col(key))
    first = F.coalesce(F.try_element_at(before, F.lit(-1))["slot"], F.lit(0))
    found = rows.join(F.broadcast(table)).withColumn("first_slot", first)
    return found.withColumn("last_slot", F.coalesce(F.try_element_at(own, F.lit(1))["last_slot"], F.col("first_slot"))).drop("starts", "wide")


def histogram_outer(r: DataFrame, s: DataFrame, spec: JoinSpec, n: int = 8, fragment: Column | None = None, most_keys: int = MOST_ROWS) -> DataFrame:
    """Left and inner joins by the plan.

    Rows of S find their slot by themselves, so a hot key is never brought together. Those that take no part stay behind
    if the list of keys that do may be broadcast (``most_keys``); beyond it they travel and meet nothing. R is matched
    with the list by key.
    """
    if spec.how not in ("left", "inner") or spec.residual:
        raise ValueError("histogram joins are left or inner, without residual")
    allow_subset_copartition(s.sparkSession)
    rk, sk = with_keys(r, s, spec)
    planned = frozen(balance_plan(key_histogram(rk, sk, F.lit(0) if fragment is None else fragment), n), "plan")
    table = slot_table(planned)
    keys = planned.select(F.col("key").alias("__key"))
    part = with_slots(rk.join(keys, F.col(RKEY) == F.col("__key"), "left_semi"), RKEY, table).withColumn("__slot", F.explode(F.sequence("first_slot", "last_slot")))
    rows = part.select(*r.columns, RKEY, label_of(F.col("__slot"), n).alias("__slot")).repartition(n, "__slot")
    simple = [f"`{f.name}`" for f in s.schema.fields if f.dataType.typeName() != "map"]
    dealt = F.col("first_slot") + F.pmod(F.xxhash64(*simple), F.col("last_slot") - F.col("first_slot") + 1)
    some = sk.where(F.col(SKEY).isNotNull())
    if planned.limit(most_keys + 1).count() <= most_keys:
        some = some.join(F.broadcast(keys), F.col(SKEY) == F.col("__key"), "left_semi")
    moved = with_slots(some, SKEY, table).select(*s.columns, SKEY, label_of(dealt.cast("int"), n).alias("__slot_s")).repartition(n, "__slot_s")
    done = rows.join(moved.hint("merge"), (F.col("__slot") == F.col("__slot_s")) & (F.col(RKEY) == F.col(SKEY))).select(*outputs(r, s, spec))
    if spec.how == "inner":
        return done
    missed = rk.join(keys, F.col(RKEY) == F.col("__key"), "left_anti")
    return done.unionByName(null_extended(missed, r, s))
