"""The corpus operators against brute force, and their defined results for odd rows."""

import hashlib
import json
import random
import re
import string
import time
import zlib

import numpy as np
import pytest
from skewjoin import _tokenizer_assets
from pyspark.sql import functions as F

from skewjoin.llm import components, decontaminate, html, jaccard, licenses, packing, quality, repeats, secrets, shards, suffixes, token_counts
from skewjoin.llm.common import window_hash, window_min

WORDS = [f"{a}{b}{c}" for a in "bcdfgh" for b in "aeiou" for c in ("n", "r", "st", "l")]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def corpus():
    """Documents with copies, near copies, shared passages, junk, and rows that are odd in every way."""
    rng = random.Random(7)
    texts = [prose(rng, rng.randint(20, 160)) for _ in range(30)]
    passage = prose(rng, 60)
    for k in range(25):
        words = texts[k % 6].split()
        for _ in range(rng.randint(0, 4)):
            words[rng.randrange(len(words))] = rng.choice(WORDS)
        texts.append(" ".join(words))
    texts += [f"{prose(rng, 10)} {passage} {prose(rng, 20)}" for _ in range(12)]
    texts += ["", None, "one", "one two three", "ONE two THREE", " \n\t ", "a" * 700, "ab" * 300, "é" * 150 + " x", prose(rng, 3000), "x y z " * 60]
    rows = [(k * 3, t) for k, t in enumerate(texts)]
    rows += [(0, texts[0]), (3, "another text of the same id " + passage), (None, texts[1]), (None, None), (None, passage)]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", f"s{k % 3}", len(t) if t else None, f"extra{k}", 1) for k, (i, t) in enumerate(corpus())]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, node string, n long").repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def set_of(text):
    ws = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    return {tuple(ws[i : i + 5]) for i in range(len(ws) - 4)} if len(ws) >= 5 else {tuple(ws)} if ws else set()


def brute_classes(rows):
    """(doc_id, n) and component per row, from all pairs."""
    sets = [set_of(t) for _, t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                parent[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return sorted(((d, len(s), least.get(find(i)) if s else d) for i, ((d, _), s) in enumerate(zip(rows, sets))), key=str)


def test_classes_equal_brute_force(docs):
    got = sorted((tuple(r) for r in jaccard.classes(docs).collect()), key=str)
    assert got == brute_classes(corpus())


@pytest.mark.parametrize("tile", [1, 3])
def test_tiled_blocks_and_hot_shingles_lose_no_link(docs, monkeypatch, tile):
    monkeypatch.setattr(jaccard.links, "__defaults__", (tile,))
    monkeypatch.setattr(jaccard.prefixes, "__defaults__", (-1_000_000,))  # every cell counts as hot
    got = sorted((tuple(r) for r in jaccard.classes(docs).collect()), key=str)
    assert got == sorted(brute_classes(corpus()), key=str)


def test_large_groups_of_near_copies_lose_no_link(spark, monkeypatch):
    """Chains, outliers and one large component, beyond a tile and within."""
    rng = random.Random(3)
    base = prose(rng, 80).split()
    rows = []
    for k in range(150):
        words = list(base)
        for _ in range(rng.choice((0, 1, 2, 3, 6))):
            words[rng.randrange(80)] = rng.choice(WORDS)
        rows.append((k * 2, " ".join(words[: rng.choice((80, 80, 70, 64))])))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = sorted(brute_classes(rows), key=str)
    assert 2 < len({c for *_, c in want}) < 150
    for tile in (jaccard.TILE, 16):
        monkeypatch.setattr(jaccard.links, "__defaults__", (tile,))
        assert sorted((tuple(r) for r in jaccard.classes(df).collect()), key=str) == want


def test_one_of_each_keeps_columns_of_any_name(spark):
    rows = [(1, "a b c d e f", 7, 8, 9, 1), (2, "a b c d e f", 7, 8, 9, 2), (None, "a b c d e f", 1, 1, 1, 3), (4, None, 1, 1, 1, 4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, kept_id long, component long, n int, node long")
    got = jaccard.one_of_each(df)
    assert got.columns == df.columns
    assert sorted(r.node for r in got.collect()) == [1, 3, 4]


def test_classes_of_no_rows(empty):
    assert jaccard.classes(empty).count() == 0


def test_rtree_keeps_every_link():
    rng = np.random.default_rng(1)
    base = [np.unique(rng.integers(0, 2**63, 120).astype(np.uint64)) for _ in range(10)]
    sets = []
    for k in range(300):
        b = base[k % 10].copy()
        b[rng.choice(len(b), rng.integers(0, 30), replace=False)] = rng.integers(0, 2**63, 1)[0]
        sets.append(np.unique(b))
    sets += [base[0][:60], base[0][:95], np.unique(np.concatenate([base[1], base[2]]))]
    n = np.array([len(s) for s in sets])
    group = np.arange(len(sets)) % 3 // 2  # two groups of different size
    tree = jaccard.RTree(group, n, [jaccard.point(s) for s in sets], leaf=4, fan=3)
    hits, near = set(), set()
    for p, q in tree.joined():
        assert (p < q).all()
        hits |= {tuple(sorted(r)) for r in zip(tree.order[p].tolist(), tree.order[q].tolist())}
        ok = tree.allowed(p, q)
        near |= {tuple(sorted(r)) for r in zip(tree.order[p[ok]].tolist(), tree.order[q[ok]].tolist())}
    pairs = [(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if group[i] == group[j]]
    real = {(i, j) for i, j in pairs if jaccard.enough(len(np.intersect1d(sets[i], sets[j])), n[i], n[j])}
    assert real and real <= near <= hits and len(hits) < len(pairs) / 2 and len(near) < 2 * len(real)


@pytest.mark.parametrize("shape", ["path", "star", "random"])
def test_components(spark, shape):
    rng = random.Random(3)
    edges = {"path": [(i, i + 1) for i in range(40)], "star": [(0, i) for i in range(1, 50)], "random": [(rng.randrange(60), rng.randrange(60)) for _ in range(45)]}[shape]
    parent = list(range(61))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        parent[max(x, y)] = min(x, y)
    want = {(x, find(x)) for a, b in edges if a != b for x in (a, b)}
    got = {tuple(r) for r in components.components(spark.createDataFrame([*edges, (5, None)], "a long, b long")).collect()}
    assert got == want


def brute_repeats(rows):
    """Per (doc_id, text) what stays, by scanning windows in order; ids null last, one id's texts by checksum."""
    keyed = sorted({(d is None, d or 0, zlib.crc32((t or "").encode()), t or "") for d, t in rows})
    seen, out = set(), {}
    for none, d, _, t in keyed:
        b = t.encode()
        covered = np.zeros(len(b), bool)
        for p in range(len(b) - 99):
            if b[p : p + 100] in seen:
                covered[p : p + 100] = True
            seen.add(b[p : p + 100])
        runs = int((np.diff(np.r_[0, covered.astype(int)]) == 1).sum())
        out[None if none else d, t] = (len(b), int(covered.sum()), runs, hashlib.sha256(np.frombuffer(b, np.uint8)[~covered].tobytes()).hexdigest())
    return sorted(((d, *out[d, t or ""]) for d, t in rows), key=str)


@pytest.mark.parametrize("most", [512, 1])
def test_repeats_equal_brute_force(docs, monkeypatch, most):
    monkeypatch.setattr(repeats, "MOST_CONTEXTS", most)
    got = sorted((tuple(r) for r in repeats.digest(docs).collect()), key=str)
    assert got == brute_repeats(corpus())


def test_repeats_free_what_they_shuffled_for_stored_tables(spark, docs, tmp_path):
    frozen = str(tmp_path / "docs")  # the documents are dealt by a shuffle of their own
    docs.write.parquet(frozen)
    docs = spark.read.schema(docs.schema).parquet(frozen)

    def shuffled():
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {f.getName(): f.length() for f in (files.apply(k) for k in range(files.size())) if f.getName().startswith("shuffle_")}

    before, ranges = shuffled(), repeats.repeated_ranges(docs)
    for _ in range(50):  # executors are only told
        left = sum(n for f, n in shuffled().items() if f not in before)
        if left < 10_000:
            break
        time.sleep(0.1)
    assert left < 10_000 and ranges.count() > 0  # the count of the bytes leaves a few


def test_repeats_of_no_rows(empty):
    assert repeats.digest(empty).count() == 0


def test_suffix_arrays():
    rng = random.Random(5)
    for _ in range(300):
        t = np.array([rng.randint(1, rng.choice([1, 2, 4, 300])) for _ in range(rng.randint(0, 70))], np.int64)
        assert repeats.suffix_array(t).tolist() == sorted(range(len(t)), key=lambda i: t[i:].tolist())


@pytest.mark.parametrize("text", ["mississippi", "aaaaaaa", "abcabcabca", "ba" * 20, "abracadabra" * 3])
def test_distributed_suffix_order(spark, text):
    df = spark.createDataFrame([(i, ord(c)) for i, c in enumerate(text)], "i long, c long").repartition(3)
    got = [r.i for r in suffixes.suffix_order(df, len(text), base=5).orderBy("rank").collect()]
    assert got == sorted(range(len(text)), key=lambda i: text[i:])


def test_suffix_array_of_the_corpus_gives_the_same_repeats(spark):
    rng = random.Random(6)
    passage = prose(rng, 30)
    rows = [(k, f"{prose(rng, 5)} {passage if k % 2 else ''} {prose(rng, 3)}") for k in range(6)] + [(None, passage), (3, "a" * 130), (9, None), (9, ""), (0, "short")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(2)

    def covered(ranges):
        out = {}
        for r in ranges.collect():
            out.setdefault((r.doc, r.key), set()).update(range(r.start, r.end))
        return out

    assert covered(suffixes.repeated_ranges(df, base=500)) == covered(repeats.repeated_ranges(df)) != {}


def test_rolling_windows():
    rng = np.random.default_rng(2)
    x = rng.integers(0, 5, 200).astype(np.uint64)
    for n in (1, 2, 7, 36):
        h = window_hash(x, n)
        assert len(h) == 201 - n
        groups = {}
        for i in range(len(h)):
            assert groups.setdefault(bytes(x[i : i + n].tobytes()), h[i]) == h[i]
        assert len(set(groups.values())) == len(groups)
        assert window_min(h, 9).tolist() == [h[i : i + 9].min() for i in range(len(h) - 8)]
    assert len(window_hash(x, 201)) == 0


def check_packing(rows, window=packing.WINDOW):
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append(r)
    for parts in by.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= window
    return by


def test_packing(docs):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = packing.pack(docs).collect()
    by = check_packing(rows)
    want = []
    for d, t in corpus():
        ids = [*tk.encode(t or "", add_special_tokens=False).ids, 1]
        want += [(d, s, len(ids[s : s + 2048]), zlib.crc32(np.array(ids[s : s + 2048], "<u4").tobytes()), len(ids)) for s in range(0, len(ids), 2048)]
    assert sorted(((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows), key=str) == sorted(want, key=str)
    assert len(by) <= sum(r.length for r in rows) / 2048 + 2
    whole = packing.sequences(packing.pack(docs, with_ids=True)).collect()
    assert sum(len(r.ids) // 4 for r in whole) == sum(r.length for r in rows)


def test_packing_of_no_rows(empty):
    assert packing.pack(empty).count() == 0


def test_encoder_equals_tokenizer():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tk, enc, rng = Tokenizer.from_file(path), packing.encoder(path, _tokenizer_assets.PATTERN), random.Random(1)
    signs = [*"ab cdéßñ日本🙂\n\t\r\x00\x1c\x85'’.,!?0123456789 sSt\xa0\u2003\u3000\ufeff\u200b", "'re", "  ", "\n\n", "tion", " ", " ", " "]
    for _ in range(2000):
        t = "".join(rng.choice(signs) for _ in range(rng.randint(0, 40)))
        assert enc.encode(t) == np.array(tk.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


def test_encoder_spells_texts_in_few_large_parts(monkeypatch):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tk, enc, rng = Tokenizer.from_file(path), packing.Encoder(path, _tokenizer_assets.PATTERN), random.Random(3)
    spell, calls = enc.spell, []
    enc.spell = lambda t: calls.append(t) or spell(t)
    words = " ".join(f"w{k}{k % 7}x" for k in range(20_000))
    assert enc.encode(words) == np.array(tk.encode(words, add_special_tokens=False).ids, "<u4").tobytes()
    assert len(calls) < 10  # not one for every word that is new
    monkeypatch.setattr(packing, "SPELLED", 5)
    signs = [*"ab cdé日🙂\n\t\x1c\x85'.0 sS\xa0\u3000\u200b", "'re", "  ", "tion", "<|endoftext|>", " ", " ", " "]
    for _ in range(2000):
        t = "".join(rng.choice(signs) for _ in range(rng.randint(0, 40)))
        assert enc.encode(t) == np.array(tk.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t
    assert len(calls) > 4000


def test_encoder_keeps_added_tokens():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tk, enc, rng = Tokenizer.from_file(path), packing.encoder(path, _tokenizer_assets.PATTERN), random.Random(2)
    signs = ["<|endoftext|>", "<|endoftext", "|>", " ", "  ", "\n", "a", "tion", "é"]
    texts = ["a <|endoftext|> b", "<|endoftext|>", "<|endoftext|><|endoftext|>", *("".join(rng.choice(signs) for _ in range(rng.randint(0, 12))) for _ in range(500))]
    for t in texts:
        assert enc.encode(t) == np.array(tk.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


def test_best_fit_is_best_fit():
    rng = random.Random(2)
    for _ in range(50):
        lengths = sorted((rng.randint(1, 64) for _ in range(rng.randint(0, 80))), reverse=True)
        where, offset = packing.best_fit(lengths, 64)
        free = []
        for n, w, o in zip(lengths, where, offset):
            fits = [f for f in free if f >= n]
            if fits:
                assert 64 - o == min(fits) == free[w]
            else:
                assert w == len(free) and o == 0
                free.append(64)
            free[w] -= n


def test_licenses(spark, docs):
    rows = [
        (1, "Foo. Licensed under the Apache License, Version 2.0. bar"),
        (2, "this work is licensed under the gnu general public license, version 3"),
        (3, "Permission is hereby granted, free of charge, to any individual obtaining a copy of this software and associated documentation, to deal in the Software without restriction"),
        (4, "cc by cc by-nc 4.0"),
        (5, "Redistribution and use are permitted"),
        (6, None),
        (7, "MIT\tLICENSE mit.license"),
        (7, "nothing"),
        (None, "Licensed under CC BY-SA 4.0."),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.n_words == 1): r for r in licenses.digest(df).collect()}
    r = got[1, False]
    assert r.base_labels == r.labels == "apache" and r.score == 1.0 and (r.first_word, r.n_base, r.n_words) == (4, 1, 10)
    assert got[2, False].labels == "gpl"
    r = got[3, False]
    assert r.base_labels == "" and r.labels == "mit" and 0.6 <= r.score < 1
    r = got[4, False]
    assert (r.n_base, r.first_word, r.last_word, r.base_labels) == (2, 0, 2, "cc-by")
    assert got[5, False].labels == "" and got[6, False].score == 0 and got[6, False].first_word is None
    assert (got[7, False].n_base, got[7, True].n_base) == (2, 0)
    assert got[None, False].labels == "cc-by,cc-by-sa"
    assert licenses.digest(docs).count() == len(corpus()) and licenses.digest(docs.where("false")).count() == 0


def brute_license(text):
    """n_words, places and labels from the words themselves, each template compared with each place."""
    ws = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    phrases = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
    places = sorted((i, label) for p, label in phrases.items() for i in range(len(ws)) if ws[i : i + len(p.split())] == p.split())
    labels = {x for _, x in places}
    for label, template in licenses.TEMPLATES:
        tw = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", template.lower())
        hits = [(p, t - p) for p in range(len(ws) - 3) for t in range(len(tw) - 3) if ws[p : p + 4] == tw[t : t + 4]]
        spans = []  # [last diagonal, last place, template words met]
        for p, diag in sorted(hits):
            mine = next((s for s in spans if abs(s[0] - diag) <= licenses.NEAR and p - s[1] <= len(tw)), None)
            if mine is None:
                spans.append(mine := [diag, p, set()])
            mine[0], mine[1] = diag, p
            mine[2].update(range(p + diag, p + diag + 4))
        labels |= {label for s in spans if len(s[2]) >= licenses.COVER * len(tw)}
    return len(ws), len(places), places[0][0] if places else None, places[-1][0] if places else None, ",".join(sorted({x for _, x in places})), ",".join(sorted(labels))


def test_licenses_equal_brute_force(spark):
    rng = random.Random(12)
    rows = [(1, None), (2, ""), (3, "É cc  BY, ﬁn apache\u00a0license")]
    for k in range(120):
        words = prose(rng, rng.randint(0, 40)).split()
        for _ in range(rng.randint(0, 3)):
            notice = rng.choice(licenses.TEMPLATES)[1].split()
            for _ in range(rng.randint(0, 4)):
                at = rng.randrange(len(notice))
                notice[at : at + rng.randint(0, 1)] = [rng.choice(WORDS)] * rng.randint(0, 1)
            at = rng.randint(0, len(words))
            words[at:at] = notice
        rows.append((10 + k, rng.choice([" ", "\n", ", "]).join(words)))
    got = {r.doc_id: r for r in licenses.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = {i: brute_license(t) for i, t in rows}
    assert {i: (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels, r.labels) for i, r in got.items()} == want
    assert len({w[5] for w in want.values()}) > 10 and all((r.score > 0) == bool(r.labels) and r.score <= 1 for r in got.values())


def test_license_spans_merge_diagonals():
    hits = [(0, p) for p in range(5)] + [(1, p) for p in range(6, 12)]
    assert len(licenses.merged_spans(hits, 20)) == 1
    far = hits + [(-500, p + 500) for p in range(5)]
    assert len(licenses.merged_spans(far, 20)) == 2


def test_html_lines():
    page = """<!doctype html><html><head><title>no</title><style>p{}</style><script>var a="</p><p>no";</script></head><body class=page>
    <header>no</header><div id="nav-bar">no</div><main><article><h1>Head &amp; more</h1><p>one\n two<p>three<br>four &lt;b&gt;<!-- no <p>no -->
    <div class='cookie-notice'><p>no</div><aside>no</aside><form><p>no</form><ul><li>five<li>six</ul><div hidden>no</div></article>
    <section id=comments><article><p>no</article></section></main><footer>no</footer></body>"""
    lines, homes = html.lines_of(page)
    assert html.own_lines(lines, homes, None) == ["Head & more", "one two", "three four <b>", "five", "six"]
    assert html.lines_of(None) == html.lines_of("") == ([], [])
    assert html.lines_of("<p>unclosed <b>text <div class=ad>x")[0] == ["unclosed text"]


def test_html_shared_lines():
    rng = random.Random(1)
    for _ in range(200):
        a, b = ([rng.choice("abcdefg") for _ in range(rng.randint(0, 14))] for _ in range(2))
        best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i in range(len(a)):
            for j in range(len(b)):
                best[i + 1][j + 1] = best[i][j] + 1 if a[i] == b[j] else max(best[i][j + 1], best[i + 1][j])
        got = html.shared_lines(a, b)
        rest = iter(b)
        assert sum(got) == best[-1][-1] and all(any(x == y for y in rest) for x, s in zip(a, got) if s)


def test_html_differencing(spark):
    page = lambda *own: "<body><div>Site menu</div><div>Welcome</div>" + "".join(f"<div>{x}</div>" for x in own) + "<div>All rights reserved</div></body>"
    rows = [
        (1, "http://a.example/x/1", page("first text")),
        (2, "http://a.example/x/2", page("second text", "more")),
        (3, "http://a.example/y/9?q", page("third")),
        (4, "http://b.example/x/1", page("alone")),
        (5, "http://c.example/1", page("copy", "of", "text")),
        (6, "http://c.example/2", page("copy", "of", "text")),
        (7, None, None),
        (8, "http://[bad", ""),
        (8, "http://d.example/x/1", "<article><p>Welcome</p></article>"),
    ]
    df = spark.createDataFrame([(*r, "z") for r in rows], "page_id long, url string, html string, lines string")
    got = {(r.page_id, r.url): r.text for r in html.extract(df).collect()}
    assert got[1, rows[0][1]] == "first text" and got[2, rows[1][1]] == "second text\nmore" and got[3, rows[2][1]] == "third"
    assert got[4, rows[3][1]].startswith("Site menu") and "copy" in got[5, rows[4][1]] and got[5, rows[4][1]] == got[6, rows[5][1]]
    assert got[7, None] == "" and got[8, "http://[bad"] == "" and got[8, rows[8][1]] == "Welcome"
    assert html.extract(df.where("false")).count() == 0


def test_html_differencing_decides_beside_markup(spark):
    """Text in main beside a small article stays, and what both pages show goes."""
    page = lambda *own: "<body><nav>Menu</nav><main><div>Our site</div>" + "".join(f"<p>{x}</p>" for x in own) + "<article>Same teaser</article></main><div>Contact</div></body>"
    rows = [(1, "http://a.example/x/1", page("first", "text")), (2, "http://a.example/x/2", page("second", "and", "more")), (3, "http://b.example/1", page("alone"))]
    got = {r.page_id: r.text for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {1: "first\ntext\nSame teaser", 2: "second\nand\nmore\nSame teaser", 3: "Our site\nalone\nSame teaser\nContact"}
    lines, homes = html.lines_of(rows[0][2], chrome=True)
    assert lines[0] == "Menu" and homes[0] == -1 and [x for x, h in zip(lines, homes) if h >= 0] == html.lines_of(rows[0][2])[0]


def test_html_differencing_of_copies_and_large_templates(spark):
    page = lambda *own: "<body>" + "".join(f"<div>Template {k}</div>" for k in range(10)) + "".join(f"<div>{x}</div>" for x in own) + "</body>"
    long = [f"line {k}" for k in range(60)]
    rows = [
        *((k, f"http://a.example/x/{k}", page("copied")) for k in range(3)),
        (3, "http://a.example/y", page("another")),
        (4, "http://b.example/1", page(*long, "edited")),
        (5, "http://b.example/2", page(*long, "edited again")),
        (6, "http://b.example/x", page("third")),
    ]
    got = {r.page_id: r.text for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert [got[k] for k in range(4)] == ["copied"] * 3 + ["another"] and got[6] == "third"
    assert got[4] == "\n".join([*long, "edited"]) and got[5] == "\n".join([*long, "edited again"])


def brute_shared(a, b):
    """Lines of ``a`` on a longest common subsequence with ``b``, by the full table; equal starts and ends go first."""
    start = 0
    while start < min(len(a), len(b)) and a[start] == b[start]:
        start += 1
    end = 0
    while end < min(len(a), len(b)) - start and a[-1 - end] == b[-1 - end]:
        end += 1
    x, y = a[start : len(a) - end], b[start : len(b) - end]
    best = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
    for i in range(len(x) - 1, -1, -1):
        for j in range(len(y) - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if x[i] == y[j] else max(best[i + 1][j], best[i][j + 1])
    return start + end + best[0][0]


def test_html_equals_brute_force(spark):
    """Partners from all pairs of the host's different pages, in plain Python; the lines that go are as many as the full
    table says, and lie on a common subsequence."""
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("page_id", "url", "html")
    rng = random.Random(2)
    extra = [(900 + k, f"http://x.example/{'ab'[k % 2]}/{k}", "".join(f"<div>{rng.choice(['menu', 'login', 'about'])} {rng.randint(0, 1)}</div>" for _ in range(4)) + f"<p>own {k}</p><div>foot</div>") for k in range(9)]
    extra += [(950, None, "<p>a</p>"), (951, "http://x.example/a/0", extra[0][2]), (None, "http://y.example/", None), (952, "::", "<main>t</main>")]
    df = pages.unionByName(spark.createDataFrame(extra, pages.schema))
    rows = [(r.page_id, r.url, *html.lines_of(r.html, chrome=True)) for r in df.collect()]
    groups = {}
    for i, u, lines, _ in rows:
        host, path = html.place_of(u)
        key, row = (host, tuple(lines)), (path, html.row_id(i, u, html.line_hashes(lines)))
        groups[key] = min(groups.get(key, row), row)
    by_host = {}
    for (host, lines), (path, row) in groups.items():
        by_host.setdefault(host, []).append((path, row, list(lines)))
    common = lambda p, q: next((k for k in range(min(len(p), len(q))) if p[k] != q[k]), min(len(p), len(q)))
    want = {}
    for i, u, lines, homes in rows:
        host, _ = html.place_of(u)
        line = sorted(by_host[host])
        at = next(k for k, x in enumerate(line) if x[2] == lines)
        near = [k for k in (at - 1, at + 1) if 0 <= k < len(line)]
        near.sort(key=lambda k: (-common(line[at][0], line[k][0]), k))
        partner = line[near[0]][2] if near else None
        other = line[near[1]][2] if len(near) > 1 else None
        if near and other is None:
            beyond = [k for k in (near[0] - 1, near[0] + 1) if 0 <= k < len(line) and k != at]
            other = line[beyond[0]][2] if beyond else None
        named = html.line_hashes
        if partner:
            shared = html.shared_lines(lines, partner)
            assert sum(shared) == brute_shared(lines, partner)
            it = iter(partner)
            assert all(x in it for x, s in zip(lines, shared) if s)
        want[i, u] = "\n".join(html.own_lines(lines, homes, named(partner) if partner else None, named(other) if other else None))
    got = {(r.page_id, r.url): r.text for r in html.extract(df).collect()}
    assert got == want and all(r.n_chars == len(r.text) for r in html.extract(df).collect())


def test_html_takes_time_in_proportion():
    import time

    for text in ("<a ", '<a "', "<!", "<div>", "<p><b>", "<!--", "<li><div><b>", "</q><i>"):
        took = []
        for n in (2_000, 20_000):
            began = time.perf_counter()
            html.lines_of(text * n, chrome=True)
            took.append(time.perf_counter() - began)
        assert took[1] < 60 * took[0] + 0.5, text


@pytest.fixture(scope="module")
def benchmark(spark):
    rng = random.Random(11)
    return spark.createDataFrame([(k, prose(rng, 20 + k)) for k in range(6)] + [(6, None), (7, ""), (8, "too short")], "item_id long, text string")


def test_decontamination(spark, docs, benchmark):
    items = {r.item_id: r.text for r in benchmark.collect()}
    rng = random.Random(12)

    def planted(k, changes):
        ws = items[k].split()
        for c in changes:
            ws[c] = "changed"
        return f"{prose(rng, 40)} {' '.join(ws)} {prose(rng, 30)}"

    rows = [(1, planted(0, [])), (2, planted(1, [6, 13])), (3, prose(rng, 100)), (4, planted(2, [5]).upper()), (5, " ".join(items[3].split()[:6])), (6, None), (6, planted(4, [])), (None, planted(5, []))]
    df = spark.createDataFrame([(*r, k) for k, r in enumerate(rows)], "doc_id long, text string, item_id long")
    got = sorted(((r.doc_id, r.contaminated, r.item_id) for r in decontaminate.report(df, benchmark).collect()), key=str)
    assert got == sorted([(1, True, 0), (2, True, 1), (3, False, None), (4, True, 2), (5, False, None), (6, False, None), (6, True, 4), (None, True, 5)], key=str)
    assert sorted((r.doc_id for r in decontaminate.cleaned(df, benchmark).collect())) == [3, 5, 6]
    assert not any(r.contaminated for r in decontaminate.report(docs, benchmark).collect())
    assert decontaminate.report(df, benchmark.where("false")).where("contaminated").count() == 0
    assert decontaminate.report(df.where("false"), benchmark).count() == 0


def test_decontamination_keeps_passages_beside_further_hits(spark):
    """Long replaced stretches between passages that count alone; and the best stretches equal brute force."""
    item = [f"w{k}" for k in range(60)]
    other = lambda n: [f"x{k}" for k in range(n)]
    rows = {1: item[:20], 2: [*item[:20], *other(16), *item[36:56]], 3: [*item[:12], *other(10), *item[22:34]], 4: [*item[:5], *other(50)]}
    items = spark.createDataFrame([(0, " ".join(item))], "item_id long, text string")
    df = spark.createDataFrame([(k, " ".join(ws)) for k, ws in rows.items()], "doc_id long, text string")
    got = {r.doc_id: (r.contaminated, r.equal_words) for r in decontaminate.report(df, items).collect()}
    assert got == {1: (True, 20), 2: (True, 40), 3: (True, 24), 4: (False, 0)}
    rng, span = random.Random(3), len(decontaminate.MASKS[0])
    cases = []
    for k in range(150):
        eq = [int(rng.random() < rng.choice((0.4, 0.7))) for _ in range(rng.randint(span, 40))]
        hits = sorted(rng.sample(range(len(eq) - span + 1), min(len(eq) - span + 1, rng.randint(1, 5))))
        cases.append((k, hits, [sum(eq[:i]) for i in range(len(eq) + 1)]))

    def best(hits, upto, at=0):
        out = 0
        for i, a in enumerate(hits):
            for z in (h + span for h in hits[i:]):
                if a >= at and upto[z] - upto[a] >= 0.75 * (z - a):
                    out = max(out, upto[z] - upto[a] + best(hits, upto, z))
        return out

    df = spark.createDataFrame(cases, "k long, hits array<int>, upto array<int>").select("k", F.expr(decontaminate.best_stretches(span, 0.75)).alias("p"))
    assert {r.k: r.p.same for r in df.collect()} == {k: best(h, u) for k, h, u in cases}


def test_decontamination_is_native(docs, benchmark):
    text = decontaminate.report(docs, benchmark)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", text)


def test_decontamination_by_shuffle(docs, spark, benchmark, monkeypatch):
    monkeypatch.setattr(decontaminate, "BROADCAST_SEEDS", 0)
    text = benchmark.where("item_id = 3").select(F.lit(9).cast("long").alias("doc_id"), "text")
    assert decontaminate.report(text, benchmark).first().item_id == 3


def brute_spans(text):
    text = text or ""
    out = []
    pattern = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    for k, (kind, p, ok) in enumerate((("assign", pattern, lambda m: len(m[2]) >= 6), ("access", re.compile(r"AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 20), ("hex", re.compile(r"[0-9a-f]+"), lambda m: len(m[0]) >= 24))):
        out += [(m.start(), k, f"{kind}:{m.start()}:{m.end()}") for m in p.finditer(text) if ok(m)]
    return [x for _, _, x in sorted(out)]


def test_secrets_equal_brute_force(spark, docs):
    rng = random.Random(4)
    bits = ["password", "PassWd", "secret", "token", "api_key", "APIKEY", "=", ":", " = ", "\"", "'", "abc", "abcdef", "AKIA", "ABCDEFGH12345678", "é", " ", "\n", "deadbeefdeadbeefdeadbeef0123", "0f" * 12, "x.y-z/w+", "ſecret", "toKen"]
    rows = [(k, "".join(rng.choice(bits) for _ in range(rng.randint(0, 25)))) for k in range(300)] + [(None, None), (5, "")]
    df = spark.createDataFrame([(*r, "q") for r in rows], "doc_id long, text string, spans string")
    want = sorted(((d, ",".join(brute_spans(t))) for d, t in rows), key=str)
    got = secrets.digest(df).collect()
    base = sorted(((r.doc_id, r.base_sha256) for r in got), key=str)
    assert base == sorted(((d, hashlib.sha256(s.encode()).hexdigest()) for d, s in want), key=str)
    for r in got:
        spans = r.spans.split(",") if r.spans else []
        assert spans == sorted(spans, key=lambda x: (int(x.split(":")[1]), secrets.KINDS.index(x.split(":")[0])))
        assert [x for x in spans if not x.startswith("random")].__len__() == r.n_assign + r.n_access + r.n_hex
    assert secrets.scan(docs).count() == len(corpus()) and secrets.digest(docs.where("false")).count() == 0


def test_random_tokens():
    import base64

    rng = random.Random(9)
    keys = [base64.b64encode(rng.randbytes(30)).decode() for _ in range(200)]
    assert sum(len(secrets.spans_of(f"see {k} here")) == 1 for k in keys) >= 190
    for plain in ("https://www.example.com/path/2023/some-long-article-name", "file_name_version_2024_final_draft", "4785380592391139", "abcdefghijklmnopqrstuvwxyz0123456789", "internationalisation2internationalisation"):
        assert not secrets.spans_of(plain), plain


def test_random_tokens_joined_by_marks():
    """Secrets behind a name and =, in a path, and with - and _ inside; words joined by the same marks are none."""
    rng = random.Random(8)
    url = string.ascii_letters + string.digits + "-_"
    make = lambda alphabet, n: "".join(rng.choice(alphabet) for _ in range(n - 2)) + "a7"
    cases = []
    for _ in range(100):
        key = make(string.ascii_letters + string.digits + "+/", 40)
        cases += [(f"AWS_SECRET_ACCESS_KEY={key}", key), (f"sig={key[:30]}x1", key[:30] + "x1")]
        key = make(string.ascii_letters + string.digits, 40)
        cases.append((f"my-path/{key}", key))
        key = make(url, 40)
        cases.append((key, key))
    caught = sum(any(key in text[s:e] and (text[s:e] == key or "/" + key in text) for s, k, e in secrets.spans_of(text) if k == 3) for text, key in cases)
    assert caught >= 0.95 * len(cases)
    plain = ["the-quick-brown-fox-jumps-over-2024", "release_notes_for_version_12_final", "page=about-the-company-2019", "docs/user-guide/getting-started/chapter-12-part", "2024-05-06-backup-of-the-server"]
    assert not any(secrets.spans_of(x) for x in plain)


def test_redaction(spark):
    df = spark.createDataFrame([(1, "a password=hunter22 b", "en"), (2, None, None)], "doc_id long, text string, lang string")
    assert [r.text for r in secrets.redacted(df).orderBy("doc_id").collect()] == ["a [secret] b", None]


def brute_counts(text):
    text = text or ""
    ws = re.findall(r"[^\x20\x09-\x0D]+", text)
    grams = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
    covered = {j for i, g in enumerate(grams) if grams.count(g) > 1 for j in range(i, i + 3)} if len(ws) < 400 else None
    lines, dup = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in lines
            lines.add(line)
    return [len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered) if covered is not None else None]


def test_quality_counts():
    rng = random.Random(6)
    for _ in range(200):
        t = "".join(rng.choice(["a", "bb", "c#", " ", " ", "\n", "é", " ", "\x1c", "x y z ", "\t"]) for _ in range(rng.randint(0, 120)))
        assert quality.text_counts(t)[0] == brute_counts(t)
    assert quality.text_counts(None)[0] == quality.text_counts("")[0] == [0] * 5
    assert quality.repeated_words(np.array([10**6, 1, 2, 10**6, 1, 2]), 2**40) == 6


def test_trees_hold_out_and_are_monotonic():
    rng = np.random.default_rng(0)
    x = rng.random((4000, 3))
    y = ((x[:, 0] < 0.4) & (x[:, 1] > 0.2)).astype(float)
    flip = rng.random(4000) < 0.05
    y[flip] = 1 - y[flip]
    trees = quality.fit(x[:2000], y[:2000], [-1, 1, 0])
    assert ((trees.score(x[2000:]) > 0.5) == (y[2000:] > 0.5)).mean() > 0.9
    probe = rng.random((200, 3))
    line = np.linspace(0, 1, 50)
    for f, sign in ((0, -1), (1, 1)):
        for row in probe:
            many = np.repeat(row[None], 50, 0)
            many[:, f] = line
            assert (np.diff(trees.score(many)) * sign >= -1e-12).all()
    assert len(quality.fit(x[:30], np.ones(30), [0, 0, 0]).roots) == 0


def test_quality_verdicts(spark, docs):
    rng = random.Random(8)
    rows, labels = [], []
    for k in range(200):
        good = k % 2
        t = prose(rng, 80) if good else " ".join(w + rng.choice(["###", "***", "$$$"]) for w in prose(rng, 80).split())
        rows.append((k, t))
        labels.append((k, good, 0))
    df = spark.createDataFrame([(*r, 1) for r in rows] + [(None, None, 1)], "doc_id long, text string, quality int")
    lab = spark.createDataFrame([*labels, (None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r.kept for r in quality.quality_rules(df, lab).collect()}
    assert all(got[k] == bool(k % 2) for k in range(200)) and got[None] is False
    trees = quality.train(df, lab)
    assert {r.doc_id for r in quality.keep(df, trees).collect()} == {k for k in range(200) if k % 2}
    assert quality.quality_rules(docs, lab.where("false")).count() == len(corpus())
    assert quality.quality_rules(docs.where("false"), lab).count() == 0


def test_feistel_is_a_permutation():
    for n in (1, 2, 3, 10, 1000, 4097):
        f = shards.Feistel(n, "k")
        slots = f.slots(np.arange(n))
        assert sorted(slots.tolist()) == list(range(n)) and f.numbers(slots).tolist() == list(range(n))
    assert shards.Feistel(1000, "a").slots(np.arange(9)).tolist() != shards.Feistel(1000, "b").slots(np.arange(9)).tolist()


def test_shards(spark, docs, tmp_path, monkeypatch):
    frozen = str(tmp_path / "docs")
    docs.write.parquet(frozen)
    docs = spark.read.schema(docs.schema).parquet(frozen)
    monkeypatch.setattr(shards.sequences, "__defaults__", (packing.WINDOW, packing.END_ID, 20))
    made = shards.materialised(docs, "epoch", shard_rows=4)
    rows = {r.slot: r for r in shards.digest(made).collect()}
    # slots and rows anew: sequences counted by task, permuted by the key, padded
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    packed = sorted(shards.sequences(docs, path, _tokenizer_assets.PATTERN).collect())
    slots = shards.Feistel(len(packed), "epoch").slots(np.arange(len(packed)))
    want = {int(s): bytes(r.ids) for s, r in zip(slots, packed)}
    assert sorted(rows) == list(range(len(want)))
    assert all(rows[s].n_tokens == len(b) // 2 and rows[s].row_crc32 == zlib.crc32(b.ljust(4096, b"\0")) and rows[s].shard == s // 4 for s, b in want.items())
    tokens = [t for _, text in corpus() for t in [*packing.encoder(path, _tokenizer_assets.PATTERN).encode(text or "")]]
    assert sum(r.n_tokens for r in rows.values()) == len(tokens) // 4 + len(corpus())
    every = np.concatenate([np.frombuffer(b, "<u2") for b in want.values()])
    ids = np.frombuffer(bytes(tokens), "<u4")
    assert np.array_equal(np.bincount(every, minlength=60_000), np.bincount(np.r_[ids, [1] * len(corpus())], minlength=60_000))
    shards.write_raw(made, str(tmp_path / "raw")).collect()
    whole = b"".join(f.read_bytes() for f in sorted((tmp_path / "raw").glob("*.bin")))
    assert len(whole) == len(rows) * 4096
    assert shards.range_shards(1000, 12) == 64 and shards.range_shards(30, 12) == 3 and shards.range_shards(0, 12) == 1
    monkeypatch.setattr(shards, "RANGE_SHARDS", 2)
    shards.write(made, str(tmp_path / "ranges"))
    for start in (0, 3, len(rows) - 1, len(rows) + 9):
        for reader in (shards.read(spark, str(tmp_path / "ranges"), start, shard_rows=4), shards.read_raw(str(tmp_path / "raw"), start, shard_rows=4)):
            assert b"".join(r.tobytes() for r in reader) == whole[start * 4096 :]
    assert shards.materialised(docs.where("false"), "epoch").count() == 0


def test_packing_keeps_any_ids_and_splits_copies(spark):
    ids = [None, 2**60 + 1, 2**60 + 3, 2**63 - 1, -5]
    df = spark.createDataFrame([(i, "a few words") for i in ids] + [(7, "the same row")] * 2000, "doc_id long, text string")
    cut = packing.numbered_pieces(df, None, None, 2048, 1, False)
    placed = packing.place(cut, 2005, group_pieces=100)
    got = placed.collect()
    assert sorted((r.doc_id for r in got if r.doc_id != 7), key=str) == sorted(ids, key=str)
    per = placed.groupBy((F.col("sequence_id") / 2**32).cast("long").alias("g")).count().collect()
    assert len(per) > 15 and max(r["count"] for r in per) < 200


def test_ledger_counts_a_batch_once_beside_compaction(spark, tmp_path, monkeypatch):
    ledger = token_counts.Ledger(spark, str(tmp_path / "ledger"))
    rows = spark.createDataFrame([("s", "en", "v", 1, 10, 20)], "source string, lang string, tokenizer_version string, n_docs long, n_tokens long, n_bytes long")
    assert ledger.commit("a", rows)
    sums = ledger._sums

    def meanwhile(*args):
        out = sums(*args)
        assert token_counts.Ledger(spark, str(tmp_path / "ledger")).commit("b", rows)
        return out

    monkeypatch.setattr(ledger, "_sums", meanwhile)
    assert ledger.compact()
    monkeypatch.undo()
    assert ledger.totals().first().n_tokens == 20 and ledger.committed("a") and ledger.committed("b") and not ledger.committed("c")
    assert not ledger.commit("b", rows)
    assert ledger.compact() and ledger.totals().first().n_tokens == 20 and not ledger.commit("a", rows)


def test_cleaned_keeps_columns_of_any_name(spark, benchmark):
    item = benchmark.where("length(text) > 100").first()
    rows = [(1, item.text, 2, 3, 4, 5), (2, "clean words of no item", 6, 7, 8, 9), (None, None, 1, 1, 1, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, m_id long, text_key long, row int, d_key int")
    got = decontaminate.cleaned(df, benchmark)
    assert got.columns == df.columns and sorted(r.m_id for r in got.collect()) == [1, 6]


def test_repeats_of_rows_with_one_id(spark):
    """Texts whose 32-bit checksums are equal, under no id or one and the same."""
    rng = random.Random(5)
    seen, pair = {}, None
    passage = "".join(rng.choice(string.ascii_lowercase) for _ in range(300))
    while pair is None:
        t = passage + "".join(rng.choice(string.ascii_lowercase) for _ in range(8))
        c = zlib.crc32(t.encode())
        pair = (seen[c], t) if c in seen and seen[c] != t else None
        seen[c] = t
    rows = [(None, pair[0]), (None, pair[1])]
    got = sorted(r.n_removed for r in repeats.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got[0] == 0 and 300 <= got[1] < 308


def test_token_ledger(spark, docs, tmp_path):
    counted = token_counts.counted(docs, "v1").cache()
    ledger = token_counts.Ledger(spark, str(tmp_path / "ledger"))
    assert ledger.totals().count() == 0
    assert ledger.commit("a", token_counts.signed(None, counted)) and not ledger.commit("a", token_counts.signed(None, counted))
    total = lambda: {(r.source, r.lang): (r.n_docs, r.n_tokens, r.n_bytes) for r in ledger.totals().collect()}
    want = {(r.source, r.lang): (r.n, r.t, r.b) for r in counted.groupBy("source", "lang").agg(F.count("*").alias("n"), F.sum("n_tokens").alias("t"), F.sum("n_bytes").alias("b")).collect()}
    assert total() == want
    gone = counted.where("source = 's1'")
    revised = token_counts.counted(docs.where("source = 's2'").withColumn("text", F.lit("new words")), "v1")
    ledger.commit("b", token_counts.signed(gone, None))
    ledger.commit("c", token_counts.signed(counted.where("source = 's2'"), revised))
    after = total()
    assert ("s1", "en") not in after and after["s0", "en"] == want["s0", "en"] and after["s2", "en"][0] == want["s2", "en"][0]
    ledger.compact()
    assert total() == after and not ledger.commit("b", token_counts.signed(gone, None)) and all(map(ledger.committed, "abc")) and not ledger.committed("d")
    assert token_counts.rollup(ledger.totals()).where("level = 0").first().n_docs == sum(v[0] for v in after.values())
    with pytest.raises(ValueError):
        token_counts.signed(None, None)


def test_token_counts_equal_brute_force(spark):
    from tokenizers import Tokenizer

    from skewjoin.llm import queries

    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = {}
    for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect():
        n = len(tokenizer.encode(r.text or "", add_special_tokens=False).ids)
        v = "byte_bpe_50k-1"
        for key in {(r.source, r.lang, v, 3), (r.source, r.lang, None, 2), (r.source, None, None, 1), (None, None, None, 0)}:
            have = want.get(key, (0, 0, 0))
            want[key] = tuple(a + b for a, b in zip(have, (1, n, len((r.text or "").encode()))))
    got = {(r.source, r.lang, r.tokenizer_version, r.level): (r.n_docs, r.n_tokens, r.n_bytes) for r in queries.op8_token_counts(spark, "/root/testdata/sf0.001").collect()}
    assert got == want


def test_secret_control_over_documents():
    """Many ordinary tokens raise the bar for all; a few secrets among them are found, and hardly anything else."""
    rng = random.Random(10)
    key = lambda n: "".join(rng.choice(string.ascii_letters + string.digits + "+/") for _ in range(n - 2)) + "a7"
    ordinary = lambda: rng.choice(["", "_", "-"]).join(rng.choice(WORDS) + rng.choice(["", "", "7", "2024"]) for _ in range(8)) + "x1"
    texts = [ordinary() for _ in range(4000)]
    secret = [key(64) for _ in range(60)]
    bins = {}
    for t in texts + secret:
        for b, (k, n) in secrets.binned(secrets.weighed(secrets.found_in(t))).items():
            bins[b] = tuple(p + q for p, q in zip(bins.get(b, (0, 0)), (k, n)))
    cut = secrets.step_up(bins)
    assert sum(bool(secrets.spans_of(t, cut)) for t in secret) >= 50
    assert sum(bool(secrets.spans_of(t, cut)) for t in texts) <= 5
    assert secrets.step_up({}) == 0.0
    many = [(s, s + 3) for s in range(0, 120_000, 4)]
    assert secrets.apart(many, [(s + 2, s + 3) for s, _ in many[::2]]) == many[1::2]


def test_very_long_texts(spark, benchmark):
    """Half a megabyte and more in one row, beside rows that are short; extra columns named as the operators' own."""
    rng = random.Random(20)
    long = prose(rng, 120_000)
    near = " ".join("changed" if k % 500 == 0 else w for k, w in enumerate(long.split()))
    item = benchmark.where("length(text) > 100").first().text
    rows = [(1, long), (2, long), (3, near), (4, "short"), (5, f"{long[:300_000]} {item} password=hunter2222")]
    df = spark.createDataFrame([(*r, 0, "x", 0, 0) for r in rows], "doc_id long, text string, node long, item_id string, key long, component_id long")
    assert {r.doc_id: r.component_id for r in jaccard.classes(df).collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 5}
    removed = {r.doc_id: (r.n_bytes, r.n_removed) for r in repeats.digest(df).collect()}
    assert removed[1][1] == 0 and removed[2][0] == removed[2][1] and 0.8 * removed[3][0] < removed[3][1] < removed[3][0] and removed[4][1] == 0
    assert {r.doc_id for r in decontaminate.report(df, benchmark).where("contaminated").collect()} == {5}
    assert {r.doc_id: r.n_assign for r in secrets.digest(df).collect()} == {1: 0, 2: 0, 3: 0, 4: 0, 5: 1}
    assert {r.doc_id: r.n_words for r in licenses.digest(df).collect()}[1] == 120_000
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert {r.doc_id: r.n_words for r in quality.quality_rules(df, labels).collect()}[1] == 120_000
    packed = packing.pack(df).where("doc_id = 1").collect()
    assert len(packed) > 50 and sum(r.length for r in packed) == packed[0].doc_tokens


def test_operators_do_not_reach_into_the_library():
    import pathlib

    root = pathlib.Path(quality.__file__).parent.parent
    for f in root.rglob("*.py"):
        if "llm" not in f.parts:
            assert "skewjoin.llm" not in f.read_text(), f
    assert json.dumps(sorted(p.name for p in (root / "llm").glob("*.py")))
