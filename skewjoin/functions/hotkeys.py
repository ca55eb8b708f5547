"""Finding the hot keys of S: by a sample and a counter, or by sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Sampling as in the experiments: a tenth of S, hot above a hundred sampled rows (fixed values).
RATE, MIN_COUNT = 0.1, 100


def hot_keys(s: DataFrame, key: str, rate: float = RATE, min_count: int = MIN_COUNT, mode: str = "bernoulli", seed: int = 42, row_number: Column | None = None) -> DataFrame:
    """(key, sample_count) of keys that occur more than ``min_count`` times in the sample.

    ``bernoulli``: a random sample. ``modular``: rows whose ``row_number`` (any integer expression over S) is a multiple
    of 1/rate: the same rows in any engine.
    """
    if mode == "modular":
        if row_number is None:
            raise ValueError("modular sampling needs row_number")
        sample = s.where(F.pmod(row_number, F.lit(round(1 / rate))) == 0)
    else:
        sample = s if rate >= 1 else s.sample(rate, seed)
    counted = sample.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.count("*").alias("sample_count"))
    return counted.where(F.col("sample_count") > min_count)


def sketched_hot_keys(s: DataFrame, key: str, k: int = 100) -> DataFrame:
    """(key, count) of about the ``k`` most frequent keys, from a sketch of fixed size in one pass."""
    top = s.where(F.col(key).isNotNull()).agg(F.expr(f"approx_top_k(`{key}`, {k})").alias("top"))
    return top.select(F.inline("top")).toDF("key", "sample_count")


def freeze(hot: DataFrame, most: int = 100_000) -> DataFrame:
    """The hot list as a local table, the same for every split that uses it; refused beyond ``most`` keys.

    Hot keys are few by definition: above a share t of the rows there are at most 1/t of them.
    """
    spark: SparkSession = hot.sparkSession
    rows = hot.select("key").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} hot keys; raise min_count")
    return spark.createDataFrame([(r.key,) for r in rows], hot.select("key").schema)
