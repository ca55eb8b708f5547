"""Benchmark decontamination: spaced seeds, with DataFrame functions only.

A seed is a fixed mask over a run of words; the words at its zeros are ignored, so a passage is found even where words
were replaced. The hashes of all masks at all places of the documents are joined with those of the benchmark; hits on
one diagonal (document place less item place) that lie close together form a window, and a window counts if enough of
its words are equal, compared word by word. Of a window in which too few are, those disjoint stretches from one hit to
another count that have enough themselves and the most equal words together, so a further hit never takes away what
counts without it. Windows of one document and item add up, so a word put in or left out between two windows costs only
itself.

Defined results: null and empty texts and items have no words and are clean. Items shorter than a mask cannot be
searched and match nothing. Rows are told apart by doc_id and text; rows that repeat are each answered alike. The
benchmark's seeds are broadcast after a check of their number; a larger benchmark is joined by shuffle instead.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Masks over a run of words (fixed values): 1 compares, 0 ignores. The first covers what the second misses.
MASKS = ("11101011", "11011101")
#: A window counts if at least this share of its words is equal.
EQUAL_SHARE = 0.75
#: A document is contaminated by an item with which it shares so many words in windows, or this share of the item.
MIN_WORDS = 10
ITEM_SHARE = 0.6
#: Hits on one diagonal further apart than this many words open a new window.
GAP = 16
#: Benchmark seeds up to this number are broadcast (16 bytes each and overhead).
BROADCAST_SEEDS = 2_000_000


def words_of(text):
    """Lower-cased runs of letters and digits, as an array."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def seeds(rows: DataFrame, keys: list[str], masks=MASKS) -> DataFrame:
    """(keys, pos, mask, h) for every place of every mask in the array ``hw`` of word hashes."""
    span = len(masks[0])
    shifted = [F.expr(f"slice(hw, {k + 1}, greatest(size(hw) - {span - 1}, 0))").alias(f"w{k}") for k in range(span)]
    places = F.expr(f"sequence(0, size(hw) - {span})").alias("pos")
    long_enough = rows.where(F.size("hw") >= span)
    each = long_enough.select(*keys, F.inline(F.arrays_zip(places, *shifted)))
    hashed = F.array(*(F.struct(F.lit(m).alias("mask"), F.xxhash64(F.lit(m), *(f"w{k}" for k in range(span) if mask[k] == "1")).alias("h")) for m, mask in enumerate(masks)))
    return each.select(*keys, "pos", F.inline(hashed))


def hashed_words(df: DataFrame, *keys: str) -> DataFrame:
    return df.select(*keys, F.transform(words_of(F.col("text")), lambda w: F.xxhash64(w)).alias("hw"))


def best_stretches(span: int, equal_share: float) -> str:
    """SQL for struct(same, less, first, last) of the best disjoint stretches of a window; ``less`` is minus their length.

    ``hits`` are the places of the hits from the window's start on, rising; ``upto`` counts the equal words before each
    place. Walks the ends of the hits; ``before`` holds what is best until each hit begins, ``best`` until it ends.
    """
    nothing = "named_struct('same', 0, 'less', 0, 'first', cast(null as int), 'last', cast(null as int))"
    end = f"(hits[j] + {span})"
    more = f"(upto[{end}] - upto[hits[i]])"
    grown = f"named_struct('same', v.same + {more}, 'less', v.less - ({end} - hits[i]), 'first', coalesce(v.first, hits[i]), 'last', {end} - 1)"
    before = f"concat(a.before, array(coalesce(array_max(transform(a.best, (v, k) -> if(hits[k] + {span} <= hits[j], v, {nothing}))), {nothing})))"
    ends_here = f"transform(b, (v, i) -> if({more} >= {equal_share} * ({end} - hits[i]), {grown}, {nothing}))"
    best = f"concat(a.best, array(array_max(concat(slice(a.best, -1, 1), {ends_here}))))"
    empty = f"filter(array({nothing}), x -> false)"
    step = f"transform(array({before}), b -> named_struct('before', b, 'best', {best}))[0]"
    return f"aggregate(sequence(0, size(hits) - 1), named_struct('before', {empty}, 'best', {empty}), (a, j) -> {step}, a -> element_at(a.best, -1))"


def overlaps(docs: DataFrame, benchmark: DataFrame, masks=MASKS, gap: int = GAP, equal_share: float = EQUAL_SHARE) -> DataFrame:
    """(doc_id, text_key, item_id, item_words, equal_words, window_words, first_word, last_word) for each pair with windows that count."""
    span = len(masks[0])
    docs = docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text")
    items = benchmark.select("item_id", "text").dropDuplicates()
    item_words = hashed_words(items, "item_id").withColumn("item_key", F.xxhash64("hw"))
    known = seeds(item_words, ["item_id", "item_key"], masks).withColumnRenamed("pos", "item_pos")
    n_seeds = item_words.agg(F.sum(F.greatest(F.size("hw") - span + 1, F.lit(0)) * len(masks))).first()[0] or 0
    if n_seeds <= BROADCAST_SEEDS:
        known = F.broadcast(known)
    found = seeds(hashed_words(docs, "doc_id", "text_key"), ["doc_id", "text_key"], masks).join(known, ["mask", "h"])
    pair = ["doc_id", "text_key", "item_id", "item_key"]
    hits = found.groupBy(*pair, (F.col("pos") - F.col("item_pos")).alias("diag"), "pos").agg(F.lit(1).alias("one")).drop("one")
    line = W.partitionBy(*pair, "diag").orderBy("pos")
    parted = hits.withColumn("new", (F.col("pos") - F.lag("pos").over(line) > gap + span).cast("int"))
    parted = parted.withColumn("window", F.sum(F.coalesce("new", F.lit(0))).over(line))
    windows = parted.groupBy(*pair, "diag", "window").agg(F.min("pos").alias("first_word"), (F.max("pos") + span - 1).alias("last_word"), F.array_sort(F.collect_list("pos")).alias("hits"))
    # the words themselves: only documents with windows meet their text again, items are as few as the benchmark
    texts = docs.withColumnsRenamed({"doc_id": "d_id", "text_key": "d_key"})
    per_doc = windows.groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("item_id", "item_key", "diag", "first_word", "last_word", "hits")).alias("ws"))
    again = per_doc.join(texts, F.col("doc_id").eqNullSafe(F.col("d_id")) & (F.col("text_key") == F.col("d_key"))).dropDuplicates(["doc_id", "text_key"])
    again = again.select("doc_id", "text_key", words_of(F.col("text")).alias("dw"), F.explode("ws").alias("w")).select(
        "doc_id", "text_key", "w.*", F.expr("slice(dw, w.first_word + 1, w.last_word - w.first_word + 1)").alias("dw")
    )
    spelled = items.select("item_id", words_of(F.col("text")).alias("iw")).withColumn("item_key", F.xxhash64(F.transform("iw", lambda w: F.xxhash64(w)))).withColumnRenamed("item_id", "i_id").withColumnRenamed("item_key", "i_key")
    both = again.join(spelled, F.col("item_id").eqNullSafe(F.col("i_id")) & (F.col("item_key") == F.col("i_key")))
    same = F.expr("zip_with(dw, slice(iw, first_word - diag + 1, size(dw)), (a, b) -> int(a = b))")
    judged = both.select(*pair, F.size("iw").alias("item_words"), "first_word", "last_word", "hits", same.alias("eq"))
    judged = judged.withColumn("n", F.size("eq")).withColumn("same", F.aggregate("eq", F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))))
    whole = F.col("same") >= equal_share * F.col("n")
    upto = F.expr("transform(sequence(0, n), i -> aggregate(slice(eq, 1, i), 0, (a, x) -> a + coalesce(x, 0)))")
    judged = judged.withColumn("upto", F.when(~whole, upto)).withColumn("hits", F.when(~whole, F.transform("hits", lambda p: p - F.col("first_word"))))
    all_of_it = F.struct(F.col("same").alias("same"), (-F.col("n")).alias("less"), F.lit(0).alias("first"), (F.col("n") - 1).alias("last"))
    judged = judged.withColumn("p", F.when(whole, all_of_it).otherwise(F.expr(best_stretches(span, equal_share))))
    counted = judged.select(*pair, "item_words", (F.col("first_word") + F.col("p.first")).alias("first_word"), (F.col("first_word") + F.col("p.last")).alias("last_word"), (-F.col("p.less")).alias("n"), F.col("p.same").alias("same"))
    return (
        counted.where("same > 0")
        .groupBy(*pair)
        .agg(
            F.max("item_words").alias("item_words"),
            F.sum("same").alias("equal_words"),
            F.sum("n").alias("window_words"),
            F.min("first_word").alias("first_word"),
            F.max("last_word").alias("last_word"),
        )
        .drop("item_key")
    )


def contaminated(docs: DataFrame, benchmark: DataFrame, min_words: int = MIN_WORDS, item_share: float = ITEM_SHARE, masks=MASKS) -> DataFrame:
    """``overlaps`` that count as contamination: many equal words, or most of an item."""
    enough = (F.col("equal_words") >= min_words) | (F.col("equal_words") >= item_share * F.col("item_words"))
    return overlaps(docs, benchmark, masks).where(enough)


def report(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """Per row of ``docs``: doc_id, contaminated, n_items, item_id (most equal words, then smallest) and its equal_words."""
    best = F.max(F.struct("equal_words", (-F.col("item_id")).alias("minus")))
    per = contaminated(docs, benchmark, **options).groupBy("doc_id", "text_key").agg(F.countDistinct("item_id").alias("n_items"), best.alias("best"))
    per = per.withColumnsRenamed({"doc_id": "m_id", "text_key": "m_key"})
    rows = docs.select("doc_id", F.xxhash64("text").alias("text_key"))
    both = rows.join(per, F.col("doc_id").eqNullSafe(F.col("m_id")) & (F.col("text_key") == F.col("m_key")), "left")
    return both.select(
        "doc_id",
        F.col("n_items").isNotNull().alias("contaminated"),
        F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        (-F.col("best.minus")).cast("long").alias("item_id"),
        F.coalesce("best.equal_words", F.lit(0)).cast("long").alias("equal_words"),
    )


def cleaned(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that no item contaminates, with all their columns."""
    bad = contaminated(docs, benchmark, **options).select("doc_id", "text_key").distinct()
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    keyed = docs.select(F.col("doc_id").alias("d_id"), F.xxhash64("text").alias("d_key"), row)
    kept = keyed.join(bad, F.col("d_id").eqNullSafe(F.col("doc_id")) & (F.col("d_key") == F.col("text_key")), "left_anti")
    return kept.select("row.*")
