"""Connected components of a distributed edge table, by alternating star contractions.

Each round rewires every node to the smallest node around it; the number of rounds grows with the logarithm of the
graph's diameter. Edges never reach the driver; rounds are cut by tables in the shared folder. A node with very many
neighbours is a join key whose partitions Spark may split; nothing gathers a node's neighbours in one place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import drop_stored, stored


def _rewired(pairs: DataFrame) -> DataFrame:
    """(u, v) with v's to be tied to the smallest of u and its v's."""
    least = pairs.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("u2"), F.least("u", "m").alias("m"))
    return pairs.join(least, F.col("u") == F.col("u2"))


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node of ``edges``; a component is named by its smallest node.

    Self-loops and repeated edges change nothing; edges with a null end are ignored; an empty table gives an empty one.
    """
    ends = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    now = stored(ends.distinct(), "edges")
    state = _state(now)
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _rewired(both).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = _rewired(large).select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e"))
        after = stored(small.select("e.*").where("u != v").distinct(), "edges")
        before, state = state, _state(after)
        drop_stored(now)
        now = after
        if before == state:
            break
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)


def _state(edges: DataFrame) -> tuple:
    """Count and hash sum of an edge table: equal before and after a round only if the round changed nothing."""
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
