"""License scans: voting by diagonals.

Every rolling word k-gram hash of every document is joined, in Spark, to the positions where templates of license
notices hold it. A hit votes for its diagonal (template position less document position); votes are counted per
diagonal before any row is shuffled to a document, neighbouring diagonals are merged (a word put in or left out moves
the diagonal by one), and a merged span counts if the words it really matched cover enough of the template.

Defined results: null and empty texts have no words, no labels and score 0. Rows are told apart by doc_id and text,
so rows that repeat are each answered alike. The template table is fixed and small; its size is checked before it is
broadcast.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import emptied_after_task, map_rows, window_hash

K = 4
#: Diagonals this close belong to one span.
NEAR = 3
#: A span counts if its matched words cover at least this share of the template.
COVER = 0.6
MAX_TEMPLATE_WORDS = 20_000

#: Phrases that label a text by themselves (fixed values).
PHRASES = {b"gnu general public license": "gpl", b"apache license": "apache", b"cc by": "cc-by", b"mit license": "mit"}

#: Notices as they are commonly printed (fixed values): label and words.
TEMPLATES = (
    ("mit", "Released under the MIT License."),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction"),
    ("apache", "Licensed under the Apache License, Version 2.0."),
    ("apache", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("lgpl", "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0."),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0."),
    ("cc-by-sa", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"),
    ("cc-by-nc", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
)

_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) runs of ASCII letters, digits and characters beyond ASCII."""
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split() if text else []


class _Hashes(dict):
    """Word to 64-bit hash; forgets all when it grows past a bound."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


_hash_of = emptied_after_task(_Hashes())


def gram_hashes(ws: list[bytes], k: int = K) -> np.ndarray:
    """Signed 64-bit hashes of all runs of k words."""
    return window_hash(np.fromiter(map(_hash_of.__getitem__, ws), np.uint64, len(ws)), k).view(np.int64)


def template_positions(spark: SparkSession, templates=TEMPLATES, k: int = K) -> DataFrame:
    """(h, template, t_pos) of every k-gram of every template."""
    rows = [(int(h), t, p) for t, (_, text) in enumerate(templates) for p, h in enumerate(gram_hashes(words(text), k))]
    if len(rows) > MAX_TEMPLATE_WORDS:
        raise ValueError(f"{len(rows)} template positions; at most {MAX_TEMPLATE_WORDS} are broadcast")
    return spark.createDataFrame(rows, "h long, template int, t_pos int")


def base_places(ws: list[bytes]) -> list[tuple[int, str]]:
    """(first word, label) of every place where a phrase's words stand one after another."""
    line = b" " + b" ".join(ws) + b" "
    out = []
    for phrase, label in PHRASES.items():
        want = b" " + phrase + b" "
        at = line.find(want)
        word, seen = 0, 0
        while at >= 0:
            word += line.count(b" ", seen, at)
            seen = at
            out.append((word, label))
            at = line.find(want, at + 1)
    return sorted(out)


def row_key(text: str | None) -> int | None:
    return None if text is None else xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def merged_spans(hits: list[tuple[int, int]], n_template: int, k: int = K, near: int = NEAR) -> list[tuple[int, int, float]]:
    """(first word, end, share of the template covered) from (diagonal, document position) hits of one template.

    Hits are put in order of diagonal; those of diagonals at most ``near`` apart whose document ranges lie within a
    template's length of each other form a span.
    """
    spans: list[list] = []
    last_by: list[list] = []
    for diag, pos in sorted(hits, key=lambda x: (x[1], x[0])):
        mine = next((s for s in last_by if abs(s[0] - diag) <= near and pos - s[2] <= n_template), None)
        if mine is None:
            mine = [diag, pos, pos, set()]
            spans.append(mine)
            last_by.append(mine)
        last_by = [s for s in last_by if pos - s[2] <= n_template]
        mine[0], mine[2] = diag, pos
        mine[3].update(range(pos + diag, pos + diag + k))
    return [(first, end + k, len(covered) / n_template) for _, first, end, covered in spans]


def spans(docs: DataFrame, templates=TEMPLATES, cover: float = COVER, k: int = K) -> DataFrame:
    """(doc_id, text_key, label, first_word, end_word, score) of every verified span."""
    spark = docs.sparkSession
    lengths = [len(words(t)) for _, t in templates]
    labels = [x for x, _ in templates]

    def grams(ids: list, texts: list) -> dict:
        return {"doc_id": ids, "text_key": [row_key(t) for t in texts], "hs": [gram_hashes(words(t), k) for t in texts]}

    every = map_rows(docs.select("doc_id", "text"), grams, "doc_id long, text_key long, hs array<long>")
    hits = every.select("doc_id", "text_key", F.posexplode("hs").alias("pos", "h")).join(F.broadcast(template_positions(spark, templates, k)), "h")
    votes = (
        hits.groupBy("doc_id", "text_key", "template", (F.col("t_pos") - F.col("pos")).alias("diag"))
        .agg(F.collect_set("pos").alias("at"))
        .groupBy("doc_id", "text_key", "template")
        .agg(F.collect_list(F.struct("diag", "at")).alias("diags"))
    )

    def verify(ids: list, keys: list, templates_hit: list, diags: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("doc_id", "text_key", "label", "first_word", "end_word", "score")}
        for i, key, t, ds in zip(ids, keys, templates_hit, diags):
            found = merged_spans([(d["diag"], p) for d in ds for p in d["at"]], lengths[t], k)
            for first, end, share in found:
                if share >= cover:
                    for c, v in zip(out, (i, key, labels[t], first, end, min(1.0, share))):
                        out[c].append(v)
        return out

    return map_rows(votes, verify, "doc_id long, text_key long, label string, first_word long, end_word long, score double", None)


def digest(docs: DataFrame, templates=TEMPLATES, cover: float = COVER) -> DataFrame:
    """Per row: words, base places, base labels, all labels, and a score: 1 with a base label, else the best cover."""

    def base(ids: list, texts: list) -> dict:
        out: dict[str, list] = {c: [] for c in ("doc_id", "text_key", "n_words", "n_base", "first_word", "last_word", "base")}
        for i, t in zip(ids, texts):
            ws = words(t)
            places = base_places(ws)
            row = (i, row_key(t), len(ws), len(places), places[0][0] if places else None, places[-1][0] if places else None, sorted({x for _, x in places}))
            for c, v in zip(out, row):
                out[c].append(v)
        return out

    rows = map_rows(docs.select("doc_id", "text"), base, "doc_id long, text_key long, n_words long, n_base long, first_word long, last_word long, base array<string>")
    more = spans(docs, templates, cover).groupBy("doc_id", "text_key").agg(F.collect_set("label").alias("more"), F.max("score").alias("best"))
    more = more.withColumnsRenamed({"doc_id": "m_id", "text_key": "m_key"})
    both = rows.join(more, F.col("doc_id").eqNullSafe(F.col("m_id")) & F.col("text_key").eqNullSafe(F.col("m_key")), "left")
    none = F.array().cast("array<string>")
    return both.select(
        "doc_id",
        "n_words",
        "n_base",
        "first_word",
        "last_word",
        F.array_join("base", ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_union("base", F.coalesce("more", none))), ",").alias("labels"),
        F.when(F.size("base") > 0, 1.0).otherwise(F.coalesce("best", F.lit(0.0))).alias("score"),
    )
