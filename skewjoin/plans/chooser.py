"""Choosing a strategy from measured skew and sizes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewjoin.functions.hotkeys import freeze, hot_keys
from skewjoin.operators.request_reply import request_reply
from skewjoin.operators.replicate import MOST_ROWS, replicate_outer_ids
from skewjoin.operators.shuffle import shuffle_outer
from skewjoin.operators.split import split_outer, split_request_reply
from skewjoin.plans.spec import FRAG, SKEY, JoinSpec, key_of, plain

#: S side small enough to be broadcast as it is (rows).
SMALL_S = 100_000
#: Share of the top key below which S counts as even, and of distinct requests above which asking does not pay.
EVEN, MANY = 0.01, 0.5


def measure(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column | None, rate: float = 0.1) -> dict[str, float]:
    """Sizes, the top key's share and the share of distinct requests, from one sampled pass over the key column."""
    n_r, n_s = r.count(), s.count()
    frag = F.col(FRAG) if fragment is None else fragment
    keys = s.select(key_of(spec.right_on, spec.null_safe).alias(SKEY), frag.alias("f")).where(F.col(SKEY).isNotNull())
    sample = keys if n_s < 1_000_000 else keys.sample(rate, 42)
    per = sample.groupBy(SKEY, "f").agg(F.count("*").alias("c")).groupBy(SKEY).agg(F.sum("c").alias("c"), F.count("*").alias("frags"))
    got = per.agg(F.max("c").alias("top"), F.sum("c").alias("total"), F.sum("frags").alias("requests")).first()
    total = got.total or 0
    return {"n_r": n_r, "n_s": n_s, "top_share": (got.top or 0) / total if total else 0.0, "request_share": (got.requests or 0) / total if total else 0.0}


def choose(m: dict[str, float], n: int, pinned: bool) -> str:
    """The strategy's name for measured sizes and skew."""
    if m["n_s"] <= SMALL_S and m["n_s"] * 10 <= m["n_r"]:
        return "broadcast"
    if m["n_r"] <= MOST_ROWS and n * m["n_r"] * 20 <= m["n_s"]:
        return "replicate_ids"
    if m["top_share"] < EVEN or m["request_share"] > MANY:
        return "shuffle"
    if pinned:
        return "request_reply"
    return "split_request_reply" if m["request_share"] > MANY / 2 else "split_ids"


def auto_join(r: DataFrame, s: DataFrame, spec: JoinSpec, fragment: Column | None = None, n: int = 8) -> DataFrame:
    """The join by whichever strategy the measures speak for; the rows are the same whichever it is."""
    pinned = fragment is None and FRAG in s.columns
    frag = fragment if fragment is not None else (None if pinned else F.pmod(F.xxhash64(*s.columns), F.lit(n)).cast("int"))
    name = choose(measure(r, s, spec, frag, 0.1), n, pinned)
    base = s.drop(FRAG) if pinned else s
    if name == "broadcast":
        return plain(r, base, spec, "broadcast")
    if spec.how != "left" or spec.residual:
        return request_reply(r, s, spec, frag, n) if name != "shuffle" else shuffle_outer(r, base, spec)
    if name == "shuffle":
        return shuffle_outer(r, base, spec)
    if name == "request_reply":
        return request_reply(r, s, spec, frag, n)
    if name == "replicate_ids":
        return replicate_outer_ids(r, base, spec, F.col(FRAG) if pinned else frag, n, report="hits") if not pinned else request_reply(r, s, spec, frag, n)
    keyed = base.withColumn(SKEY, key_of(spec.right_on, spec.null_safe))
    hot = freeze(hot_keys(keyed, SKEY))
    if name == "split_ids":
        return split_outer(r, base, spec, hot, "inner")
    return split_request_reply(r, base, spec, hot, frag, n)
