"""Joins by redistribution: both sides by the key's hash; with salts for S; and as Spark plans them by itself."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.operators.local import local_outer
from skewjoin.plans.spec import RID, RKEY, SKEY, JoinSpec, null_extended, outputs, plain, with_keys
from skewjoin.sources.store import with_rid


def shuffle_outer(r: DataFrame, s: DataFrame, spec: JoinSpec, local_join: str = "merge") -> DataFrame:
    """Both sides redistributed by key, then joined where they meet; a hot key lands in one task.

    The sort-merge hint keeps Spark from broadcasting a small side instead.
    """
    return local_outer(r, s, spec, local_join)


def aqe_outer(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """The join as Spark plans it, adaptive execution and all."""
    return plain(r, s, spec)


def salted_outer(r: DataFrame, s: DataFrame, spec: JoinSpec, salts: int = 8) -> DataFrame:
    """S's key split over ``salts``, R copied to each: a hot key's rows spread, R moves ``salts`` times.

    The salt is a hash of the row's columns, not a random number, so a task that runs again salts alike. A copy of an
    R row that meets nothing is no miss unless all copies meet nothing, which the row id settles.
    """
    if spec.how not in ("left", "inner"):
        raise ValueError("salted joins are left or inner")
    rr = with_rid(r, spec.rid)
    rk, sk = with_keys(rr, s, spec)
    simple = [f.name for f in s.schema.fields if f.dataType.typeName() != "map"]
    copies = rk.where(F.col(RKEY).isNotNull()).withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    dealt = sk.where(F.col(SKEY).isNotNull()).withColumn("__salt_s", F.pmod(F.xxhash64(*simple), F.lit(salts)).cast("int"))
    cond = (F.col(RKEY) == F.col(SKEY)) & (F.col("__salt") == F.col("__salt_s"))
    if spec.residual:
        cond = cond & F.expr(spec.residual)
    hits = copies.join(dealt.hint("merge"), cond, "inner").select(*outputs(r, s, spec), RID)
    if spec.how == "inner":
        return hits.drop(RID)
    missed = rr.join(hits.select(RID).distinct(), RID, "left_anti")
    return hits.drop(RID).unionByName(null_extended(missed, r, s))
