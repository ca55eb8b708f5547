"""Joins beside equality that users of large outer joins ask for, as compositions of Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.operators.replicate import checked
from skewjoin.plans.spec import JoinSpec, check_names


def where(df: DataFrame, *predicates: Column | str) -> DataFrame:
    """Rows for which all predicates hold; they reach the scan where the source can filter."""
    for p in predicates:
        df = df.where(p)
    return df


def theta_join(left: DataFrame, right: DataFrame, condition: str | Column, how: str = "inner") -> DataFrame:
    """Any condition at all: every row of ``left`` meets copies of ``right``, whose size is checked first. Inner and left kinds."""
    if how not in ("inner", "left", "left_semi", "left_anti"):
        raise ValueError("theta joins are inner, left, left_semi or left_anti")
    check_names(left, right)
    return left.join(checked(right), F.expr(condition) if isinstance(condition, str) else condition, how)


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float, how: str = "inner") -> DataFrame:
    """Points with the closed ranges they lie in. Ranges are listed under every bin of ``width`` that they touch, so the
    join is an equality; choose ``width`` near the usual length. Ranges with a null end match nothing."""
    check_names(points, ranges)
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))).alias("__bin")
    binned = ranges.where(F.col(low) <= F.col(high)).select("*", bins)
    cond = (F.floor(F.col(point) / width) == F.col("__bin")) & F.col(point).between(F.col(low), F.col(high))
    return points.join(binned, cond, how).drop("__bin")


def as_of_join(left: DataFrame, right: DataFrame, left_on: str, right_on: str, left_ts: str, right_ts: str, tie: str) -> DataFrame:
    """Each left row with the latest right row of the same key at or before it; the greatest ``tie`` of equal times.

    Both sides are laid in one line per key and the last right row is carried forward: one shuffle, one sort, no
    product. Left rows without a key or time keep nulls.
    """
    check_names(left, right)
    a = left.select(F.col(left_on).alias("__k"), F.col(left_ts).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(right.schema[tie].dataType).alias("__tie"), F.struct(*left.columns).alias("l"), F.lit(None).cast(right.select(F.struct(*right.columns).alias("r")).schema["r"].dataType).alias("r"))
    b = right.where(F.col(right_on).isNotNull() & F.col(right_ts).isNotNull()).select(F.col(right_on).alias("__k"), F.col(right_ts).alias("__t"), F.lit(0).alias("__side"), F.col(tie).alias("__tie"), F.lit(None).cast(a.schema["l"].dataType).alias("l"), F.struct(*right.columns).alias("r"))
    line = W.partitionBy("__k").orderBy("__t", "__side", "__tie").rowsBetween(W.unboundedPreceding, W.currentRow)
    seen = a.unionByName(b).withColumn("last", F.last("r", ignorenulls=True).over(line))
    kept = seen.where("__side = 1").withColumn("last", F.when(F.col("__k").isNotNull() & F.col("__t").isNotNull(), F.col("last")))
    return kept.select("l.*", "last.*")


def interval_join(a: DataFrame, b: DataFrame, a_ts: str, b_ts: str, seconds: int) -> DataFrame:
    """Pairs of rows at most ``seconds`` apart: b's rows are listed under their own bin and both neighbours."""
    check_names(a, b)
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    slot = lambda c: F.expr(f"unix_micros(cast({c} as timestamp)) div {seconds * 1_000_000}")
    listed = b.select("*", F.explode(F.array(*(slot(b_ts) + k for k in (-1, 0, 1)))).alias("__bin"))
    near = F.abs(micros(a_ts) - micros(b_ts)) <= seconds * 1_000_000
    return a.join(listed, (slot(a_ts) == F.col("__bin")) & near).drop("__bin")


def outer_chain(first: DataFrame, steps: list[tuple[DataFrame, str, str]], strategy) -> DataFrame:
    """A fold of left outer joins: each step is (table, key in what is joined so far, key in the table)."""
    out = first
    for table, left_on, right_on in steps:
        out = strategy(out, table, JoinSpec(left_on, right_on))
    return out


def grouped_totals(rows: DataFrame, keys: list[str], measure: str, kind: str = "cube") -> DataFrame:
    """Count and integer total of ``measure`` over grouping sets of ``keys``."""
    grouped = rows.cube(*keys) if kind == "cube" else rows.rollup(*keys) if kind == "rollup" else rows.groupBy(*keys)
    return grouped.agg(F.count("*").alias("n_rows"), F.sum(measure).alias("total"))
