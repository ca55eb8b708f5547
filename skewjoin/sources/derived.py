"""Keys with known skew and known share of partners, derived from the given tables by integer arithmetic."""

from __future__ import annotations

from bisect import bisect_right
from functools import lru_cache
from itertools import accumulate

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SLOTS = 4096
DOMAIN = 2000
#: The skews of the experiments (fixed values); 0 is uniform.
SKEWS = (0.0, 1.0, 1.1, 1.2, 1.3)


@lru_cache
def zipf_slots(s: float, domain: int = DOMAIN, slots: int = SLOTS) -> tuple[int, ...]:
    """Key of each slot: the first rank whose cumulative share of 1/rank^s exceeds the slot's middle; rank r is key r-1."""
    weights = list(accumulate(r**-s for r in range(1, domain + 1)))
    return tuple(min(domain - 1, bisect_right(weights, (j + 0.5) / slots * weights[-1])) for j in range(slots))


def zipf_key(slot: Column, s: float, domain: int = DOMAIN, slots: int = SLOTS) -> Column:
    """The key of a slot number; the lookup is one folded constant."""
    table = F.split(F.lit(",".join(map(str, zipf_slots(s, domain, slots)))), ",").cast("array<bigint>")
    return F.element_at(table, (F.lit(1) + F.pmod(slot, F.lit(slots))).cast("int"))


def lineitem_slot() -> Column:
    return F.col("l_orderkey") * 7919 + F.col("l_linenumber") * 104729 + F.col("l_partkey") * 31


def zipf_lineitem(lineitem: DataFrame, s: float) -> DataFrame:
    """S of the experiments: lineitem rows under a skewed key ``b``."""
    return lineitem.select(zipf_key(lineitem_slot(), s).alias("b"), "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


def zipf_rank(u: Column, s: float, n: int) -> Column:
    """Closed-form rank for a uniform u in [0, 1): the continuous law, for domains too large for a table."""
    if s == 1.0:
        return F.floor(F.pow(F.lit(float(n)), u)).cast("bigint")
    top = float(n) ** (1 - s) - 1
    return F.greatest(F.lit(1), F.floor(F.pow(u * top + 1, F.lit(1 / (1 - s))))).cast("bigint")


def with_selectivity(key: Column, percent: int) -> Column:
    """The key, or a negative one that has no partner, so that about ``percent`` of the keys stay."""
    return F.when(F.pmod(key * 37 + 11, F.lit(100)) < percent, key).otherwise(-(key + 1))


def part_side(part: DataFrame, percent: int) -> DataFrame:
    """R of the experiments: parts under a key ``a`` of which ``percent`` percent are kept."""
    return part.select(with_selectivity(F.col("p_partkey"), percent).alias("a"), "p_partkey", "p_name", "p_retailprice")


def theoretical_counts(n: int, s: float, top: int = 10) -> tuple[int, list[float]]:
    """Distinct keys of a floor-rounded Zipf law over n rows, and the cumulative shares of its most frequent keys."""
    if s == 0:
        return n, [k / n for k in range(1, top + 1)]
    exact = min(n, 100_000)
    h = sum(r**-s for r in range(1, exact + 1))
    if n > exact:  # midpoint integral for the tail
        import math

        lo, hi = exact + 0.5, n + 0.5
        h += math.log(hi / lo) if s == 1 else (hi ** (1 - s) - lo ** (1 - s)) / (1 - s)
    return int((n / h) ** (1 / s)), list(accumulate(r**-s / h for r in range(1, top + 1)))
