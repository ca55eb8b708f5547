"""The whole corpus's suffix array by the difference-cover algorithm over Spark's range sorts.

Suffixes at places that are no multiples of three are named by their first three characters; where names repeat, their
text is sorted by recursion. The others follow from one character and the rank after it, and both lists are merged by two
sorts, one for each kind of sampled place. Everything is a sort, a join or a sum of counts; a string short enough for one
task is sorted there.

``repeats.digest`` gives the same bytes and sorts only what hashing leaves open; this is the plain form, which moves every
suffix many times (see the README for figures). Defined results are those of ``repeats``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skewjoin.llm.common import map_rows, stored, tidy
from skewjoin.llm.repeats import LAST, LENGTH, suffix_array

#: Strings up to this length are sorted in one task.
BASE = 200_000


def in_order(df: DataFrame, *keys: str) -> DataFrame:
    """``df`` sorted over the cluster and frozen, with its place: ``part`` and, rising within it, ``at``. Equal keys share a part."""
    n = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ordered = df.repartitionByRange(n, *keys).sortWithinPartitions(*keys)
    return stored(ordered.select("*", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("at")), "order")


def before(placed: DataFrame, **counted) -> DataFrame:
    """``placed`` (see ``in_order``) with the sums of columns over all rows before each: within its part, and over parts."""
    sums = placed.groupBy("part").agg(*(F.sum(c).alias(f"all_{k}") for k, c in counted.items()))
    line = W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)  # one row a part
    offsets = sums.select(F.col("part").alias("p"), *(F.coalesce(F.sum(f"all_{k}").over(line), F.lit(0)).alias(f"off_{k}") for k in counted))
    own = W.partitionBy("part").orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    inside = placed.select("*", *(F.coalesce(F.sum(c).over(own), F.lit(0)).alias(f"in_{k}") for k, c in counted.items()))
    both = inside.join(F.broadcast(offsets), F.col("part") == F.col("p"))
    return both.select(*placed.columns, *((F.col(f"in_{k}") + F.col(f"off_{k}")).alias(k) for k in counted))


def small_order(text: DataFrame) -> DataFrame:
    """(i, rank) of a string (i, c) of at most ``BASE`` characters, in one task."""
    schema = pa.schema([("i", pa.int64()), ("rank", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(batches), schema=pa.schema([("i", pa.int64()), ("c", pa.int64())]))
        i, c = (held.column(k).to_numpy() for k in ("i", "c"))
        if len(i):
            order = suffix_array(c[np.argsort(i)])
            yield pa.RecordBatch.from_arrays([pa.array(order), pa.array(np.arange(len(order)))], schema=schema)

    return text.select("i", "c").repartition(1).mapInArrow(tidy(run), "i long, rank long")


def suffix_order(text: DataFrame, n: int, base: int = BASE) -> DataFrame:
    """(i, rank) for a string (i, c): places 0..n-1 and characters above 0; ranks from 0."""
    if n <= base:
        return small_order(text)
    ones, twos = (n + (n % 3 == 1) + 1) // 3, n // 3  # sampled places 1, 4, ... and 2, 5, ...; one past the end keeps them apart
    given = text.select("i", F.inline(F.array(*(F.struct((F.col("i") - k).alias("at"), F.lit(k).alias("k"), F.col("c").alias("v")) for k in range(3)))))
    triples = given.where("at >= 0 and at % 3 != 0").groupBy(F.col("at").alias("i")).agg(*(F.coalesce(F.max(F.when(F.col("k") == k, F.col("v"))), F.lit(0)).alias(f"c{k}") for k in range(3)))
    if n % 3 == 1:
        triples = triples.unionByName(text.sparkSession.createDataFrame([(n, 0, 0, 0)], "i long, c0 long, c1 long, c2 long"))
    placed = in_order(triples, "c0", "c1", "c2")
    last = W.partitionBy("part").orderBy("at")
    fresh = placed.withColumn("new", F.when(F.lag("c0").over(last).isNotNull() & (F.lag("c0").over(last) == F.col("c0")) & (F.lag("c1").over(last) == F.col("c1")) & (F.lag("c2").over(last) == F.col("c2")), 0).otherwise(1))
    named = stored(before(fresh, names=F.col("new")).select("i", (F.col("names") + F.col("new")).alias("name")), "names")
    if named.agg(F.max("name")).first()[0] < ones + twos:
        shorter = named.select(F.expr(f"i div 3 + if(i % 3 = 2, {ones}, 0)").alias("i"), F.col("name").alias("c"))
        found = suffix_order(stored(shorter, "shorter"), ones + twos, base)
        rank = found.select(F.expr(f"if(i < {ones}, 3 * i + 1, 3 * (i - {ones}) + 2)").alias("i"), (F.col("rank") + 1).alias("r"))
    else:
        rank = named.select("i", F.col("name").alias("r"))
    rank = stored(rank, "ranks")
    after = lambda k: rank.select((F.col("i") - k).alias("i"), F.col("r").alias(f"r{k}"))
    chars = text.select("i", "c")
    told = chars.join(after(1), "i", "left").join(after(2), "i", "left").join(chars.select((F.col("i") - 1).alias("i"), F.col("c").alias("d")), "i", "left")
    told = stored(told.select("i", "c", F.expr("i % 3").alias("kind"), *(F.coalesce(x, F.lit(0)).alias(x) for x in ("d", "r1", "r2"))), "told")
    is_kind = lambda k: (F.col("kind") == k).cast("long")
    first = before(in_order(told.where("kind != 2").select("i", "kind", "c", "r1"), "c", "r1"), zeros=is_kind(0), ones=is_kind(1))
    second = before(in_order(told.where("kind != 1").select("i", "kind", "c", "d", "r2"), "c", "d", "r2"), zeros=is_kind(0), twos=is_kind(2))
    first, second = stored(first.select("i", "kind", "zeros", "ones"), "first"), stored(second.select("i", "kind", "zeros", "twos"), "second")
    plain = first.where("kind = 0").join(second.where("kind = 0").select("i", "twos"), "i").select("i", (F.col("zeros") + F.col("ones") + F.col("twos")).alias("rank"))
    sampled = first.where("kind = 1").select("i", "zeros").unionByName(second.where("kind = 2").select("i", "zeros"))
    own = F.col("r") - 1 - int(n % 3 == 1)  # the place past the end ranks first
    return plain.unionByName(sampled.join(rank, "i").select("i", (F.col("zeros") + own).alias("rank")))


def repeated_ranges(docs: DataFrame, length: int = LENGTH, base: int = BASE) -> DataFrame:
    """(doc, key, start, end): byte ranges that repeat earlier ones, from the suffix array of all texts."""
    rows = docs.where("text is not null and octet_length(text) > 0").select(F.coalesce("doc_id", F.lit(LAST)).alias("doc"), F.xxhash64("text").alias("key"), "text").dropDuplicates(["doc", "key"])
    placed = before(in_order(rows.select("doc", "key", F.octet_length("text").cast("long").alias("size")), "doc", "key"), offset=F.col("size") + 1, number=F.lit(1))
    laid = stored(rows.join(placed.select("doc", "key", "offset", "number"), ["doc", "key"]), "laid")
    n = laid.agg(F.max(F.col("offset") + F.octet_length("text") + 1)).first()[0] or 0
    if not n:
        return placed.select("doc", "key", F.lit(0).alias("start"), F.lit(0).alias("end")).where("false")

    def spelled(texts: list, offset: list, number: list) -> dict:
        i, c = [], []
        for t, o, k in zip(texts, offset, number):
            raw = t.encode("utf-8", "surrogatepass")
            i += range(o, o + len(raw) + 1)
            c += [*(b + 1 for b in raw), 257 + k]  # each text ends in a mark of its own
        return {"i": i, "c": c}

    def windows(doc: list, key: list, texts: list, offset: list) -> dict:
        out: dict[str, list] = {x: [] for x in ("i", "doc", "key", "start", "bytes")}
        for d, k, t, o in zip(doc, key, texts, offset):
            raw = t.encode("utf-8", "surrogatepass")
            for s in range(len(raw) - length + 1):
                for x, v in zip(out, (o + s, d, k, s, raw[s : s + length])):
                    out[x].append(v)
        return out

    text = stored(map_rows(laid.select("text", "offset", "number"), spelled, "i long, c long", 0), "text")
    order = stored(suffix_order(text, n, base), "suffixes")
    every = map_rows(laid.select("doc", "key", "text", "offset"), windows, "i long, doc long, key long, start int, bytes binary", 2)
    lined = in_order(every.join(order, "i"), "rank")
    # neighbours of the order over the parts' borders: the last row of each part, carried on
    ends = lined.groupBy("part").agg(F.max_by("bytes", "at").alias("end_bytes"))
    ends = ends.select(F.lead("part").over(W.orderBy("part")).alias("p"), "end_bytes").where("p is not null")
    near = lined.join(F.broadcast(ends), F.col("part") == F.col("p"), "left")
    held = F.coalesce(F.lag("bytes").over(W.partitionBy("part").orderBy("at")), F.col("end_bytes"))
    classed = before(near.withColumn("new", F.coalesce((held != F.col("bytes")).cast("long"), F.lit(1))).drop("p", "end_bytes", "bytes"), classes=F.col("new"))
    classed = stored(classed.select("doc", "key", "start", (F.col("classes") + F.col("new")).alias("class")), "classes")
    first = classed.groupBy("class").agg(F.min(F.struct("doc", "key", "start")).alias("first"))
    again = classed.join(first, "class").where(F.struct("doc", "key", "start") != F.col("first"))
    return again.select("doc", "key", "start", (F.col("start") + length).alias("end"))
