"""How two co-located sides are joined: hash build and probe, sort-merge, or one map of lists per key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.plans.spec import RKEY, SKEY, JoinSpec, outputs, plain, with_keys

HINTS = {"hash": "shuffle_hash", "merge": "merge", "default": None, "broadcast": "broadcast"}


def local_outer(r: DataFrame, s: DataFrame, spec: JoinSpec, local_join: str = "default") -> DataFrame:
    """R and S joined with the local algorithm asked for; the same rows whichever it is."""
    return cogroup_outer(r, s, spec) if local_join == "cogroup" else plain(r, s, spec, HINTS[local_join])


def cogroup_outer(r: DataFrame, s: DataFrame, spec: JoinSpec) -> DataFrame:
    """Both sides' values listed per key in one map; an empty list of S gives a row of nulls, else all combinations.

    A key's lists must fit in a task: kept to be compared with, not for hot keys. Left and inner joins only.
    """
    if spec.how not in ("left", "inner") or spec.residual:
        raise ValueError("cogroup joins are left or inner, without residual")
    rk, sk = with_keys(r, s, spec)
    lists_r = rk.where(F.col(RKEY).isNotNull()).groupBy(RKEY).agg(F.collect_list(F.struct(*r.columns)).alias("vr"))
    lists_s = sk.where(F.col(SKEY).isNotNull()).groupBy(SKEY).agg(F.collect_list(F.struct(*s.columns)).alias("vs"))
    both = lists_r.join(lists_s, F.col(RKEY) == F.col(SKEY), spec.how)
    rows = both.select(F.explode("vr").alias("r"), "vs").select("r", F.explode_outer("vs").alias("s")).select("r.*", "s.*")
    if spec.how == "left":  # rows without a key have no list to be in
        from skewjoin.plans.spec import null_extended

        rows = rows.unionByName(null_extended(rk.where(F.col(RKEY).isNull()), r, s))
    return rows.select(*outputs(r, s, spec))
