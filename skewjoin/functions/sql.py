"""The SQL face: strategies by name over registered views, and functions for SQL texts."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.operators import histogram, replicate, request_reply, shuffle, split
from skewjoin.functions.hotkeys import freeze, hot_keys
from skewjoin.plans.chooser import auto_join
from skewjoin.plans.spec import FRAG, SKEY, JoinSpec, key_of
from skewjoin.sources.fragments import allow_subset_copartition

NAMES = ("auto", "shuffle", "aqe", "salted", "replicate", "replicate_ids", "semijoin", "split_hot_inner", "split_ids", "split_replicate", "request_reply", "histogram")


def outer_join(spark: SparkSession, left: str, right: str, on: tuple[str, str], how: str = "left", strategy: str = "auto", n: int = 8, min_count: int = 100) -> DataFrame:
    """A join of two views or tables by a named strategy. A pinned right side is used where it is."""
    if strategy not in NAMES:
        raise ValueError(f"strategy must be one of {NAMES}")
    r, s = spark.table(left), spark.table(right)
    spec = JoinSpec(on[0], on[1], how)
    pinned = FRAG in s.columns
    fragment = None if pinned else split.fragment_of(s, n)
    base = s.drop(FRAG) if pinned else s
    if strategy == "auto":
        return auto_join(r, s, spec, fragment, n)
    if strategy == "request_reply":
        return request_reply.request_reply(r, s, spec, fragment, n)
    fragment_base = split.fragment_of(base, n)
    if strategy in ("split_ids", "split_replicate", "split_hot_inner"):
        hot = freeze(hot_keys(base.withColumn(SKEY, key_of(on[1], False)), SKEY, min_count=min_count))
        return split.split_outer(r, base, spec, hot, {"split_ids": "ids", "split_replicate": "replicate", "split_hot_inner": "inner"}[strategy], fragment_base, n)
    if strategy == "histogram":
        return histogram.histogram_outer(r, base, spec, n, fragment_base)
    if strategy == "replicate_ids":
        return replicate.replicate_outer_ids(r, base, spec, fragment_base, n)
    simple = {"shuffle": shuffle.shuffle_outer, "aqe": shuffle.aqe_outer, "salted": shuffle.salted_outer, "replicate": replicate.replicate_outer, "semijoin": replicate.semijoin_outer}
    return simple[strategy](r, base, spec)


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Functions ``imbalance(values)`` and ``zipf_ranks(n, s)`` for SQL, and the given tables as views."""

    @F.pandas_udf("double")
    def imbalance(values: pd.Series) -> float:
        mean = values.mean()
        return float(values.max() / mean) if mean else 1.0

    @F.udtf(returnType="key bigint, share double")
    class ZipfRanks:
        def eval(self, n: int, s: float):
            weights = [r**-s for r in range(1, n + 1)]
            total = sum(weights)
            for k, w in enumerate(weights):
                yield k, w / total

    spark.udf.register("imbalance", imbalance)
    spark.udtf.register("zipf_ranks", ZipfRanks)
    if sf_dir:
        for t in "region nation customer supplier part orders lineitem events documents labels conversations".split():
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def configure(spark: SparkSession) -> None:
    """The one setting that pinned tables need; it changes how other joins may be planned too."""
    allow_subset_copartition(spark)
