"""What a join is: keys, kind, and the helper columns that strategies add and take away again."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = ("inner", "left", "right", "full", "left_semi", "left_anti")

#: Helper columns; callers' columns must not be named so.
RKEY, SKEY, RID, FRAG, ASKED = "__r_key", "__s_key", "__rid", "__frag", "__asked"


@dataclass(frozen=True)
class JoinSpec:
    """Equality of ``left_on`` and ``right_on`` (several: all of them), the kind, and optional extras.

    ``null_safe``: null equals null. ``rid``: columns that identify a row of the left side; without them ids are
    generated and frozen in a table. ``residual``: SQL text over both sides' columns that must hold as well.
    """

    left_on: str | tuple[str, ...]
    right_on: str | tuple[str, ...]
    how: str = "left"
    null_safe: bool = False
    rid: tuple[str, ...] = ()
    residual: str | None = None

    def __post_init__(self):
        if self.how not in KINDS:
            raise ValueError(f"how must be one of {KINDS}, not {self.how!r}")
        if len(names(self.left_on)) != len(names(self.right_on)):
            raise ValueError("left_on and right_on differ in length")


def names(on: str | tuple[str, ...]) -> tuple[str, ...]:
    return (on,) if isinstance(on, str) else tuple(on)


def check_names(r: DataFrame, s: DataFrame) -> None:
    """Refuses columns that exist on both sides, or twice on one."""
    every = [c.lower() for c in r.columns + s.columns]
    twice = sorted({c for c in every if every.count(c) > 1})
    if twice:
        raise ValueError(f"columns on both sides: {', '.join(twice)}; rename them first")


def key_of(on: str | tuple[str, ...], null_safe: bool) -> Column:
    """One column for the key: null if any part is null, or never null where nulls compare as equal."""
    cols = names(on)
    whole = F.struct(*(F.col(c).alias(f"k{i}") for i, c in enumerate(cols)))
    if null_safe:
        return whole
    if len(cols) == 1:
        return F.col(cols[0])
    known = F.lit(True)
    for c in cols:
        known = known & F.col(c).isNotNull()
    return F.when(known, whole)


def with_keys(r: DataFrame, s: DataFrame, spec: JoinSpec) -> tuple[DataFrame, DataFrame]:
    """Both sides with their key columns added."""
    check_names(r, s)
    return r.withColumn(RKEY, key_of(spec.left_on, spec.null_safe)), s.withColumn(SKEY, key_of(spec.right_on, spec.null_safe))


def outputs(r: DataFrame, s: DataFrame, spec: JoinSpec) -> list[str]:
    """Columns of the result: all of R, then all of S where the kind has them."""
    return r.columns if spec.how in ("left_semi", "left_anti") else r.columns + s.columns


def null_extended(rows: DataFrame, r: DataFrame, s: DataFrame) -> DataFrame:
    """Rows of R as result rows without a partner."""
    blank = [F.lit(None).cast(f.dataType).alias(f.name) for f in s.schema.fields if f.name in s.columns]
    return rows.select(*r.columns, *blank)


def plain(r: DataFrame, s: DataFrame, spec: JoinSpec, hint: str | None = None) -> DataFrame:
    """The ordinary join, as Spark plans it or with a hint for the right side; what all strategies must equal."""
    rk, sk = with_keys(r, s, spec)
    cond = F.col(RKEY) == F.col(SKEY)
    if spec.residual:
        cond = cond & F.expr(spec.residual)
    return rk.join(sk.hint(hint) if hint else sk, cond, spec.how).select(*outputs(r, s, spec))
