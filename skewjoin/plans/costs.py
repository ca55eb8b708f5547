"""What each strategy moves, counted exactly in rows, and how it loads its units; all of it plain aggregates.

``unit`` of an integer key is the key modulo n; ``fragment`` is any expression over S. R and S come as (a, ...) and
(b, ...); null keys move but never match.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

STRATEGIES = ("shuffle", "replicate", "replicate_ids", "split_replicate", "split_ids", "request_reply")


def unit_of(key: Column, n: int) -> Column:
    return F.pmod(key, F.lit(n)).cast("int")


def counts(r: DataFrame, s: DataFrame, a: str, b: str, fragment: Column, hot: DataFrame) -> DataFrame:
    """One row per key of S: f_s rows, in how many fragments, f_r rows of R, hot or not."""
    per_s = s.where(F.col(b).isNotNull()).groupBy(F.col(b).alias("key")).agg(F.count("*").alias("f_s"), F.countDistinct(fragment).alias("frags"))
    per_r = r.where(F.col(a).isNotNull()).groupBy(F.col(a).alias("key")).agg(F.count("*").alias("f_r"))
    marked = hot.select("key", F.lit(True).alias("hot"))
    return per_s.join(per_r, "key", "left").join(marked, "key", "left").select("key", "f_s", "frags", F.coalesce("f_r", F.lit(0)).alias("f_r"), F.coalesce("hot", F.lit(False)).alias("hot"))


def split_sizes(r: DataFrame, s: DataFrame, a: str, b: str, hot: DataFrame) -> DataFrame:
    """(s_loc, s_redis, r_dup, r_redis) in one row."""
    keys = hot.select("key", F.lit(1).alias("hot"))
    in_s = s.join(keys, F.col(b) == F.col("key"), "left").agg(F.count("hot").alias("s_loc"), (F.count("*") - F.count("hot")).alias("s_redis"))
    in_r = r.join(keys, F.col(a) == F.col("key"), "left").agg(F.count("hot").alias("r_dup"), (F.count("*") - F.count("hot")).alias("r_redis"))
    return in_s.crossJoin(in_r)  # one row each


def rows_moved(r: DataFrame, s: DataFrame, a: str, b: str, n: int, fragment: Column, hot: DataFrame) -> DataFrame:
    """(strategy, n_rows): rows sent over the network, copies counted once for each receiver."""
    k = counts(r, s, a, b, fragment, hot)
    asked = F.col("frags") * F.col("f_r")
    out = F.col("f_s") * F.col("f_r")
    total = k.agg(
        F.coalesce(F.sum("frags"), F.lit(0)).alias("u"),
        F.coalesce(F.sum(asked), F.lit(0)).alias("m"),
        F.coalesce(F.sum(out), F.lit(0)).alias("o"),
        F.coalesce(F.sum(F.when(F.col("hot"), out)), F.lit(0)).alias("o_hot"),
        F.coalesce(F.sum(F.when(F.col("hot"), asked)), F.lit(0)).alias("m_hot"),
    )
    sizes = split_sizes(r, s, a, b, hot)
    one = total.crossJoin(sizes).select("*", (F.col("r_dup") + F.col("r_redis")).alias("nr"), (F.col("s_loc") + F.col("s_redis")).alias("ns"))
    split = f"r_redis + s_redis + {n} * r_dup"
    formulas = {
        "shuffle": "nr + ns",
        "replicate": f"{n} * nr + nr + o",
        "replicate_ids": f"{n} * nr + ({n} * nr - m)",
        "split_replicate": f"{split} + r_dup + o_hot",
        "split_ids": f"{split} + ({n} * r_dup - m_hot)",
        "request_reply": "nr + u + m",
    }
    rows = ", ".join(f"struct('{name}' as strategy, cast({formula} as bigint) as n_rows)" for name, formula in formulas.items())
    return one.select(F.inline(F.expr(f"array({rows})")))


def request_stats(r: DataFrame, s: DataFrame, a: str, b: str, fragment: Column) -> DataFrame:
    """(requests, hit_requests, replies, misses) in one row."""
    asked = s.where(F.col(b).isNotNull()).select(F.col(b).alias("key"), fragment.alias("frag")).distinct()
    per_r = r.where(F.col(a).isNotNull()).groupBy(F.col(a).alias("key")).agg(F.count("*").alias("f_r"))
    first = asked.join(per_r, "key", "left").agg(F.count("*").alias("requests"), F.count("f_r").alias("hit_requests"), F.coalesce(F.sum("f_r"), F.lit(0)).alias("replies"))
    missed = r.join(asked.select("key").distinct(), F.col(a) == F.col("key"), "left_anti").agg(F.count("*").alias("misses"))
    return first.crossJoin(missed)  # one row each


def load_per_unit(r: DataFrame, s: DataFrame, a: str, b: str, n: int, fragment: Column) -> DataFrame:
    """(stage, unit, n_rows): rows that each unit gets, for a shuffle, for the probe, and for the replies."""
    asked = s.where(F.col(b).isNotNull()).select(F.col(b).alias("key"), fragment.cast("int").alias("frag")).distinct()
    keys_r = r.where(F.col(a).isNotNull()).select(F.col(a).alias("key"))
    got = {
        "shuffle": keys_r.select(unit_of(F.col("key"), n).alias("unit")).unionByName(s.where(F.col(b).isNotNull()).select(unit_of(F.col(b), n).alias("unit"))),
        "probe": keys_r.select(unit_of(F.col("key"), n).alias("unit")).unionByName(asked.select(unit_of(F.col("key"), n).alias("unit"))),
        "replies": asked.join(keys_r, "key").select(F.col("frag").alias("unit")),
    }
    units = r.sparkSession.range(n).select(F.col("id").cast("int").alias("unit"))
    every = None
    for stage, rows in got.items():
        counted = rows.groupBy("unit").agg(F.count("*").alias("n_rows"))
        filled = units.join(counted, "unit", "left").select(F.lit(stage).alias("stage"), "unit", F.coalesce("n_rows", F.lit(0)).alias("n_rows"))
        every = filled if every is None else every.unionByName(filled)
    return every


def imbalance(load: DataFrame) -> DataFrame:
    """(stage, most, total, percent): the fullest unit against the mean, in hundredths rounded down."""
    return load.groupBy("stage").agg(F.max("n_rows").alias("most"), F.sum("n_rows").alias("total"), F.count("*").alias("units")).select("stage", "most", "total", F.expr("case when total = 0 then null else (most * units * 100) div total end").alias("percent"))


def skew_stats(s: DataFrame, key: str) -> DataFrame:
    """(n_keys, n_rows, top1, top10): distinct keys, rows with a key, rows of the most frequent one and ten."""
    counted = s.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.count("*").alias("n"))
    whole = counted.agg(F.count("*").alias("n_keys"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_rows"), F.coalesce(F.max("n"), F.lit(0)).alias("top1"))
    ten = counted.orderBy(F.desc("n"), "key").limit(10).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("top10"))
    return whole.crossJoin(ten)


def top_keys(s: DataFrame, key: str, k: int = 10) -> DataFrame:
    """(key, n, rank) of the ``k`` most frequent keys; ties by key."""
    counted = s.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "key").limit(k)
    return counted.withColumn("rank", F.row_number().over(W.orderBy(F.desc("n"), "key")))


def skew_class(stats: DataFrame) -> DataFrame:
    """``skew_stats`` with none, low, moderate or high, by the share of the most frequent key."""
    share = F.col("top1") * 100
    label = F.when(share < F.col("n_rows"), "none").when(share < 8 * F.col("n_rows"), "low").when(share < 15 * F.col("n_rows"), "moderate").otherwise("high")
    return stats.withColumn("skew_class", F.when(F.col("n_rows") == 0, "none").otherwise(label))


def selectivity(r: DataFrame, s: DataFrame, a: str, b: str) -> DataFrame:
    """(n_rows, matched): rows of R, and those with a partner."""
    keys = s.where(F.col(b).isNotNull()).select(F.col(b).alias("key")).distinct().withColumn("met", F.lit(1))
    return r.join(keys, F.col(a) == F.col("key"), "left").agg(F.count("*").alias("n_rows"), F.count("met").alias("matched"))


def miss_errors(out: DataFrame, r: DataFrame, s: DataFrame, a: str, b: str, rid: str) -> DataFrame:
    """(false_misses, missing_misses, repeated_misses) of a left outer result: all must be 0."""
    keys = s.where(F.col(b).isNotNull()).select(F.col(b).alias("key")).distinct()
    lone = r.join(keys, F.col(a) == F.col("key"), "left_anti").select(F.col(rid).alias("want"))
    got = out.where(F.col(b).isNull()).groupBy(F.col(rid).alias("got")).agg(F.count("*").alias("times"))
    both = got.join(lone, F.col("got") == F.col("want"), "full")
    return both.agg(
        F.count(F.when(F.col("want").isNull(), 1)).alias("false_misses"),
        F.count(F.when(F.col("got").isNull(), 1)).alias("missing_misses"),
        F.count(F.when(F.col("times") > 1, 1)).alias("repeated_misses"),
    )
