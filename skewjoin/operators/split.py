"""Joins that treat hot and cold keys apart.

S's hot rows stay where they are and meet a copy of R's few rows with those keys; everything else is redistributed.
The two legs have no key in common, so their union is exact whichever keys are called hot: sampling moves cost, never
rows. The hot list is frozen first, because all four splits must see the same one. Null keys are cold.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewjoin.operators.replicate import checked, replicate_outer, replicate_outer_ids
from skewjoin.operators.request_reply import request_reply
from skewjoin.operators.shuffle import shuffle_outer
from skewjoin.plans.spec import RKEY, SKEY, JoinSpec, outputs, plain, with_keys
from skewjoin.sources.store import frozen


def parts(r: DataFrame, s: DataFrame, spec: JoinSpec, hot: DataFrame) -> dict[str, DataFrame]:
    """s_loc, s_redis, r_dup, r_redis: hot and cold rows of both sides, by a broadcast of the frozen list."""
    rk, sk = with_keys(r, s, spec)
    keys = F.broadcast(hot.select(F.col("key").alias("__hot")))
    out = {}
    for name, side, key, columns in (("s", sk, SKEY, s.columns), ("r", rk, RKEY, r.columns)):
        cond = F.col(key) == F.col("__hot")
        out["s_loc" if name == "s" else "r_dup"] = side.join(keys, cond, "left_semi").select(*columns)
        out[f"{name}_redis"] = side.join(keys, cond, "left_anti").select(*columns)
    return out


def split_inner(r: DataFrame, s: DataFrame, spec: JoinSpec, hot: DataFrame) -> DataFrame:
    """The inner form: a redistributed leg and a broadcast leg."""
    inner = JoinSpec(spec.left_on, spec.right_on, "inner", spec.null_safe, spec.rid, spec.residual)
    p = parts(r, s, spec, hot)
    return plain(p["r_redis"], p["s_redis"], inner, "merge").unionByName(hot_inner(p, inner))


def hot_inner(p: dict[str, DataFrame], inner: JoinSpec) -> DataFrame:
    """S's hot rows with R's copies: R is the broadcast side, so it is S that streams. R's copies are checked first: a key
    that is hot in S may be so in R."""
    rk, sk = with_keys(p["r_dup"], p["s_loc"], inner)
    cond = F.col(SKEY) == F.col(RKEY)
    if inner.residual:
        cond = cond & F.expr(inner.residual)
    return sk.join(checked(rk), cond).select(*outputs(p["r_dup"], p["s_loc"], inner))


def fragment_of(s: DataFrame, n: int) -> Column:
    """A fragment for rows that name none: an even deal by the row's values, the same whatever task reads it."""
    simple = [f"`{f.name}`" for f in s.schema.fields if f.dataType.typeName() != "map"]
    return F.pmod(F.xxhash64(*simple), F.lit(n)).cast("int")


def split_outer(r: DataFrame, s: DataFrame, spec: JoinSpec, hot: DataFrame, hot_leg: str = "ids", fragment: Column | None = None, n: int = 8) -> DataFrame:
    """The outer form, by what the hot leg does.

    ``replicate``: T in place, then R's hot rows joined with T: the hot intermediate is moved once more. ``ids``: only
    ids of unmatched rows are moved. ``inner``: every hot key was seen in S, so with a frozen list no hot row of R can
    be unmatched, and the inner join is enough (left joins without residual).
    """
    p = parts(r, s, spec, hot)
    cold = shuffle_outer(p["r_redis"], p["s_redis"], spec)
    if hot_leg in ("ids", "replicate"):  # few rows of R that are needed several times
        p["r_dup"] = frozen(p["r_dup"], "hot-r")
    if hot_leg == "replicate":
        leg = replicate_outer(p["r_dup"], p["s_loc"], spec)
    elif hot_leg == "ids":
        leg = replicate_outer_ids(p["r_dup"], p["s_loc"], spec, fragment_of(p["s_loc"], n) if fragment is None else fragment, n)
    elif hot_leg == "inner":
        if spec.residual:
            raise ValueError("with a residual a hot row of R may be unmatched: use ids")
        leg = hot_inner(p, JoinSpec(spec.left_on, spec.right_on, "inner", spec.null_safe, spec.rid))
    else:
        raise ValueError(f"hot_leg {hot_leg!r}")
    return cold.unionByName(leg)


def split_request_reply(r: DataFrame, s: DataFrame, spec: JoinSpec, hot: DataFrame, fragment: Column, n: int = 8) -> DataFrame:
    """Requests and replies for hot keys only, redistribution for the rest."""
    p = parts(r, s, spec, hot)
    return shuffle_outer(p["r_redis"], p["s_redis"], spec).unionByName(request_reply(p["r_dup"], p["s_loc"], spec, fragment, n))
