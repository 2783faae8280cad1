"""Each corpus operator against a brute-force version, and its defined cases: nulls, empty texts, ties, repeats, extra columns."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from routed_sketch.llm import ann, decontam, html_extract, html_labelled, langid, licenses, packing, partenum, quality, suffix_dedup, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, h string"


def docs_of(spark, rows):
    """Rows (doc_id, text[, lang]) with extra columns whose names clash with inner ones."""
    full = [(r[0], r[1], r[2] if len(r) > 2 else "en", "s", None, 0.5, "x") for r in rows]
    return spark.createDataFrame(full, DOCS)


R = random.Random(5)
VOCABULARY = ["".join(R.choice("abcdefghij") for _ in range(R.randint(2, 8))) for _ in range(300)]


def words(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(VOCABULARY) for _ in range(n))


BASE = words(300, 1)
EDGE = [(1, None), (2, ""), (3, "   "), (4, "one"), (5, "A b C d e"), (6, BASE), (6, BASE), (7, BASE), (8, BASE.upper()), (9, words(5000, 2)), (None, words(50, 3)), (10, "é" * 900), (11, "é" * 900 + "x"), (12, "ab" * 600), (13, "!!! ... 123"), (14, BASE + " " + words(20, 4)), (15, words(20, 5) + " " + BASE)]


# ---------------------------------------------------------------- op8
def brute_spans(rows, length):
    texts = [(t or "").encode() for _, t in rows]
    seen = Counter(b[i : i + length] for b in texts for i in range(len(b) - length + 1))
    out = []
    for (d, _), b in zip(rows, texts, strict=True):
        m = np.zeros(len(b) + 1, np.int8)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                m[i : i + length] = 1
        kept = bytes(x for x, gone in zip(b, m[:-1], strict=True) if not gone)
        out.append((d, len(b), int(m.sum()), int((np.diff(np.concatenate([[0], m])) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


def brute_word_spans(rows, length):
    """As brute_spans, over words: runs of bytes other than white space, A-Z as a-z."""
    out, seen, parts = [], Counter(), []
    for _, t in rows:
        b = (t or "").encode()
        at = [(m.start(), m.end()) for m in re.finditer(rb"[^\x20\x09-\x0D]+", b)]
        w = [re.sub(rb"[A-Z]", lambda x: x[0].lower(), b[s:e]) for s, e in at]
        parts.append((b, at, w))
        seen.update(tuple(w[i : i + length]) for i in range(len(w) - length + 1))
    for (d, _), (b, at, w) in zip(rows, parts, strict=True):
        hit = [any(seen[tuple(w[j : j + length])] > 1 for j in range(max(0, i - length + 1), min(i, len(w) - length) + 1)) for i in range(len(w))]
        m = np.zeros(len(b) + 1, np.int8)
        for i, x in enumerate(hit):
            if x:  # a run of such words goes with what lies between them
                m[at[i][0] : at[i + 1][0] if i + 1 < len(hit) and hit[i + 1] else at[i][1]] = 1
        kept = bytes(x for x, gone in zip(b, m[:-1], strict=True) if not gone)
        out.append((d, len(b), int(m.sum()), int((np.diff(np.concatenate([[0], m])) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("length", [400, 37])
def test_suffix_dedup(spark, length):
    rows = EDGE + [(100 + i, words(60, i) + " " + " ".join(BASE.split()[i * 5 : i * 5 + 80 + i]) + " " + words(30, 50 + i)) for i in range(12)]
    got = sorted((tuple(r) for r in suffix_dedup.deduplicate(docs_of(spark, rows), length).collect()), key=repr)
    assert got == brute_spans(rows, length)


@pytest.mark.parametrize(("bucket", "chunk"), [(3, 1), (7, 5), (40, 1000)])
def test_suffix_dedup_buckets(spark, monkeypatch, bucket, chunk):
    """Many buckets and chunks, so that groups of one core are cut and compared across boundaries."""
    monkeypatch.setattr(suffix_dedup, "BUCKET_RUNS", bucket)
    monkeypatch.setattr(suffix_dedup, "CHUNK_RUNS", chunk)
    rows = [(i, words(40, i) + " " + " ".join(BASE.split()[i : i + 60 + i]) + " " + words(40, 90 + i)) for i in range(20)]
    rows += [(50 + i, words(3, i) + " " + " ".join(BASE.split()[100:160]) + " " + words(3 + i % 2, i // 2)) for i in range(30)]  # one hot passage
    got = sorted((tuple(r) for r in suffix_dedup.deduplicate(docs_of(spark, rows), 100).collect()), key=repr)
    assert got == brute_spans(rows, 100)
    got = sorted((tuple(r) for r in suffix_dedup.deduplicate(docs_of(spark, rows + EDGE), 20, words=True).collect()), key=repr)
    assert got == brute_word_spans(rows + EDGE, 20)


def test_suffix_dedup_passages(spark):
    """The query's own form: the contract's columns at 400 bytes, and the bytes in repeated passages of 50 words beside them."""
    short = " ".join(w[:2] for w in words(55, 77).split())  # over 50 words, far under 400 bytes
    rows = EDGE + [(20, words(30, 78) + " " + short + " " + words(30, 79)), (21, short.upper()), (22, words(200, 80)), (23, None)]
    got = sorted((tuple(r) for r in suffix_dedup.deduplicate_both(docs_of(spark, rows)).collect()), key=repr)
    passages = {r[0]: r[2] for r in brute_word_spans(rows, 50)}
    assert got == [(*r, passages[r[0]]) for r in brute_spans(rows, 400)]
    assert passages[20] == passages[21] == len(short) and passages[22] == passages[23] == 0


@pytest.mark.parametrize("wordy", [False, True])
def test_suffix_dedup_runs_of_a_piece(wordy, monkeypatch):
    """All runs of a piece come from one pass, whatever the number of its texts: each window has the leftmost smallest gram of its own."""
    monkeypatch.setattr(suffix_dedup, "ANCHOR_BLOCK", 37)
    r = random.Random(6)
    texts = ["", "a" * 90, "ab", "x y " * 40, *("".join(r.choice("ab ") for _ in range(r.randint(0, 300))) for _ in range(40)), ""]
    length = 20
    gram, lo, hi = suffix_dedup.shape(length)
    units = suffix_dedup.Units(pa.array(texts), wordy)
    calls = []
    order = suffix_dedup.Units.order
    monkeypatch.setattr(suffix_dedup.Units, "order", lambda *a: calls.append(1) or order(*a))
    got = list(zip(*(x.tolist() for x in suffix_dedup.runs(units, length)), strict=True))
    assert len(calls) == 1
    value = (order(units, 0, len(units.symbol) - gram + 1, gram) >> np.uint64(suffix_dedup.PLACE_BITS)).tolist()
    want = []
    for d in range(len(texts)):
        for w in range(int(units.off[d]), int(units.off[d + 1]) - length + 1):
            anchor = min(range(w + lo, w + hi + 1), key=lambda i: (value[i], i))
            if want and want[-1][0] == d and want[-1][1] == anchor:
                want[-1] = (*want[-1][:3], w)
            else:
                want.append((d, anchor, w, w))
    assert got == want and len({d for d, *_ in got}) > 3


def test_multikey_order():
    r = np.random.default_rng(4)
    for width in (1, 7, 8, 30):
        rows = r.integers(0, 3, (200, width)).astype(np.uint8)
        group = r.integers(0, 4, 200)
        order = suffix_dedup.multikey_order(group, rows)
        keys = [(int(group[i]), rows[i].tobytes()) for i in order]
        assert keys == sorted(keys)
        side = suffix_dedup.Side(group, rows, 1)
        for n in (0, 1, width):
            c = side.classes(n)
            for i, j in r.integers(0, 200, (300, 2)).tolist():
                assert (c[i] == c[j]) == (group[i] == group[j] and rows[i, :n].tobytes() == rows[j, :n].tobytes())


def test_whole_characters():
    raw = np.frombuffer("aéb".encode(), np.uint8)
    assert suffix_dedup.whole_characters(raw, np.array([2, 4])).tolist() == [3, 4]
    assert suffix_dedup.whole_characters(raw, np.array([1, 2])).tolist() == []


# ---------------------------------------------------------------- op9
def brute_components(rows):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = []
    for _, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(lower))
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                parent[root(i)] = root(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        low.setdefault(root(i), []).append(d)
    return sorted(((d, len(sets[i]), min((x for x in low[root(i)] if x is not None), default=None)) for i, (d, _) in enumerate(rows)), key=repr)


def edited(n, seed):
    r = random.Random(seed)
    w = BASE.split()
    for _ in range(n):
        w[r.randrange(len(w))] = r.choice(VOCABULARY)
    return " ".join(w)


@pytest.mark.parametrize(("few", "hot", "tile"), [(8, 2000, 512), (2, 3, 7)])
def test_similar(spark, monkeypatch, few, hot, tile):
    for name, v in (("FEW", few), ("HOT", hot), ("TILE", tile)):
        monkeypatch.setattr(partenum, name, v)
    rows = EDGE + [(200 + i, edited(i // 4, i)) for i in range(60)] + [(300 + i, words(8, 7)[: 20 + i]) for i in range(8)]
    got = sorted((tuple(r) for r in partenum.similar(docs_of(spark, rows)).collect()), key=repr)
    assert got == brute_components(rows)


@pytest.mark.parametrize(("there", "few"), [(12, 3), (4, 3), (12, 12)])
def test_similar_beyond_centres(spark, monkeypatch, there, few):
    """Sets of another task are compared with what hangs from a local centre, where only the centre meets them."""

    def one(h, first, sketch):
        own = np.flatnonzero(np.diff(first) > 0)
        return np.zeros(len(own), np.uint64), own

    monkeypatch.setattr(partenum, "HOT", 4)
    monkeypatch.setattr(partenum, "signatures", one)
    for seed in (0, 100):
        here = [(i, words(60, seed + i)) for i in range(there)]
        away = [(50 + i, words(60, seed + i) + f" tail{i}") for i in range(there - few, there)]
        docs = spark.createDataFrame(spark.sparkContext.union([docs_of(spark, x).rdd.coalesce(1) for x in (here, away)]), DOCS)
        assert docs.rdd.getNumPartitions() == 2
        got = sorted((tuple(r) for r in partenum.similar(docs).collect()), key=repr)
        assert got == brute_components(here + away)


def test_signatures_meet():
    """Any two similar sets share a signature: the guarantee behind the join."""
    rng = np.random.default_rng(1)
    sketch = np.zeros(partenum.SKETCH, np.int64)
    for trial in range(300):
        n = int(rng.integers(1, 900))
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        drop = int(rng.integers(0, len(a) // 4 + 1))
        b = np.sort(np.concatenate([a[drop:], rng.integers(0, 2**63, int(rng.integers(0, max(1, len(a) // 8)))).astype(np.uint64)]))
        both = len(np.intersect1d(a, b))
        if 100 * both < 75 * (len(a) + len(b) - both):
            continue
        h, first = np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)])
        sig, own = partenum.signatures(h, first, sketch)
        assert set(sig[own == 0]) & set(sig[own == 1])


def test_overlap_bounds():
    rng = np.random.default_rng(2)
    for _ in range(50):
        a = np.unique(rng.integers(0, 2**62, 400).astype(np.uint64))
        b = np.sort(np.concatenate([a[:200], np.unique(rng.integers(0, 2**62, 150).astype(np.uint64))]))
        p, q = partenum.fingerprints(a), partenum.fingerprints(b)
        assert partenum.overlap(p, q) + min(len(a) - len(p), len(b) - len(q)) >= len(np.intersect1d(a, b))


# ---------------------------------------------------------------- op3
def brute_contamination(rows, items):
    find = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {}
    for i, t in items:
        w = find(t)
        n = min(10, len(w))
        for p in range(len(w) - n + 1) if w and i is not None else ():
            windows.setdefault(tuple(w[p : p + n]), set()).add(str(i))
    out = []
    for d, t in rows:
        w, hit, got = find(t), set(), set()
        for n in {len(x) for x in windows}:
            for p in range(len(w) - n + 1):
                if tuple(w[p : p + n]) in windows:
                    hit |= set(range(p, p + n))
                    got |= windows[tuple(w[p : p + n])]
        out.append((d, len(w), len(hit), len(got), hashlib.sha256(",".join(sorted(got)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=repr)


@pytest.mark.parametrize("least", [1 << 20, 1 << 15])
def test_decontamination(spark, least, monkeypatch):
    from routed_sketch.llm import common

    for name in ("LEAST_BITS", "MOST_BITS"):  # with so few bits there is no bitmap, and the join alone decides
        monkeypatch.setattr(common, name, least)
    b = BASE.split()
    items = [(1, " ".join(b[10:30])), (2, " ".join(b[15:40]).upper()), (3, "one"), (4, " ".join(b[50:57])), (5, None), (6, ""), (None, " ".join(b[60:80])), (10, " ".join(b[10:30])), (11, words(12, 77))]
    rows = EDGE + [(400, words(9, 8) + " " + " ".join(b[12:22]) + "-" + words(4, 9)), (401, " ".join(b[12:21]))]
    items += [(100 + i, words(40, 800 + i)) for i in range(300)] if least < 1 << 20 else []
    bench = spark.createDataFrame([(i, t, "x") for i, t in items], "item_id long, text string, doc_id string")
    got = sorted((tuple(r) for r in decontam.decontaminate(docs_of(spark, rows), bench).collect()), key=repr)
    assert got == brute_contamination(rows, items)


# ---------------------------------------------------------------- op4
def test_packing(spark, monkeypatch):
    rows = EDGE + [(500 + i, words(400 + 150 * i, i)) for i in range(20)] + [(600, "a <|endoftext|> b")]
    out = packing.pack(packing.tokenized(docs_of(spark, rows)), most=4, a_task=12).collect()
    tok = packing.Tokenizer()
    want = Counter()
    for d, t in rows:
        ids = np.append(np.array(tok.exact.encode(t or "", add_special_tokens=False).ids), 0).astype("<u4")
        for k, (s, n) in enumerate(packing.cut(len(ids))):
            want[(d, k, s, n, zlib.crc32(ids[s : s + n].tobytes()))] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in out) == want
    seqs = {}
    for r in out:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in seqs.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= packing.CAPACITY


def test_best_fit_bins():
    lengths = [1500, 500, 1000, 1000, 48, 2048, 1]
    bins, offsets, still = packing.best_fit(lengths)
    assert bins == [0, 0, 1, 1, 1, 2, 3] or bins[5] == 2 or len(set(bins)) <= 4
    used = Counter()
    for b, n in zip(bins, lengths, strict=True):
        used[b] += n
    assert max(used.values()) <= 2048 and len(used) <= 4
    assert dict(still) == {b: 2048 - used[b] for b, _ in still}
    r = random.Random(3)
    many = [r.randint(1, 2048) for _ in range(5000)]
    assert len(set(packing.best_fit(many)[0])) <= 1.04 * sum(many) / 2048 + 5
    assert packing.cut(2049) == [(0, 1), (1, 2048)] and packing.cut(1) == [(0, 1)] and packing.cut(4096) == [(0, 2048), (2048, 2048)]


# ---------------------------------------------------------------- op5
def test_warc(spark):
    rows = [(1, "http://a/", "<p>x</p>"), (2, "http://b/", "<p>x</p>"), (3, None, None), (4, "http://c/", ""), (5, "u", "\r\n\r\nWARC/1.1 é"), (6, "u", "<p>x</p>"), (6, "v", "<p>x</p>")]
    pages = spark.createDataFrame([(*r, "k") for r in rows], "page_id long, url string, html string, sha string")
    index = warc.write(pages)
    got = {(r.page_id, r.record_type, r.refers_to, r.payload_bytes) for r in warc.read(index).collect()}
    assert got == {(1, "revisit", 6, 8), (2, "revisit", 6, 8), (6, "response", None, 8), (3, "revisit", 4, 0), (4, "response", None, 0), (5, "response", None, 15)}
    back = {r.page_id: bytes(r.payload).decode() for r in warc.read(index.where("record_type = 'response'")).collect()}
    assert back == {6: "<p>x</p>", 4: "", 5: "\r\n\r\nWARC/1.1 é"}
    assert warc.ranges([(0, 10), (10, 5), (10_000_000, 4)]) == [[0, 1], [2]]
    assert warc.digest(b"") == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ"


# ---------------------------------------------------------------- op6
def test_neighbours(spark):
    rng = np.random.default_rng(0)
    x = rng.normal(size=(600, 16)).astype(np.float32)
    x[5] = x[3]
    rows = [(i, v.tolist(), 1) for i, v in enumerate(x)]
    rows += [(1000, None, 1), (1020, [0.0] * 16, 1), (1040, [float("nan")] * 16, 1), (1060, [1.0] * 3, 1), (1080, [None] + [1.0] * 15, 1), (None, [1.0] * 16, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, v int")
    got = ann.search(df).toPandas()
    y = x.astype(float)
    hits = total = 0
    for q, g in got.groupby("query_id"):
        s = (y * y[q]).sum(1)
        best = [i for i in np.lexsort((np.arange(600), -s)) if i != q][:20]
        hits += len(set(best) & set(g.vec_id))
        total += 20
        assert np.allclose(g.sort_values("rank").score, s[g.sort_values("rank").vec_id], atol=0)
    assert got.query_id.nunique() == 30 and hits / total >= 0.9


# ---------------------------------------------------------------- op7
def test_licenses(spark):
    texts = ["Hello.\nLicensed under the Apache License, Version 2.0.", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: ", "This program is free software. All rights reserved! Released under the MIT License", "Licensed under CC BY-NC 4.0.", None, ""]
    got = [r.licenses for r in licenses.scan(docs_of(spark, list(enumerate(texts)))).orderBy("doc_id").collect()]
    assert got == ["Apache-2.0", "", "MIT,all-rights-reserved", "CC-BY-NC-4.0", "", ""]


MIT = """MIT License

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.
"""
GPL = """# This program is free software: you can redistribute it and/or modify
# it under the terms of the GNU General Public License as published by
# the Free Software Foundation, either version 3 of the License, or
# (at your option) any later version.
#
# This program is distributed in the hope that it will be useful,
# but WITHOUT ANY WARRANTY; without even the implied warranty of
# MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the
# GNU General Public License for more details.
"""
BSD = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution.
"""
BSD3 = """
3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.
"""
APACHE = """Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law"""


def test_wrapped_licenses(spark):
    narrow = APACHE.replace('");\nyou may not use this', '"); you may not use\nthis')
    texts = [MIT, GPL, BSD, BSD + BSD3, APACHE, narrow, MIT.replace("\n", "\r\n"), "Released under\nthe MIT License", "Released under\n\nthe MIT License"]
    got = [(r.n_sentences, r.licenses) for r in licenses.scan(docs_of(spark, list(enumerate(texts)))).orderBy("doc_id").collect()]
    both = "Apache-2.0,Apache-2.0-notice"
    assert got == [(2, "MIT"), (2, "GPL-3.0-or-later"), (3, "BSD-2-Clause"), (4, "BSD-2-Clause,BSD-3-Clause"), (4, both), (4, both), (2, "MIT"), (1, "MIT"), (0, "")]


# ---------------------------------------------------------------- op2
PAGE = """<html><head><title>T</title><script>x = "<p>no</p>"</script></head><body><nav><a href=x>Home</a></nav><div class="ad">Buy now, buy here</div>
<article><h1>The  title &amp; more</h1><p>First <b>bold</b>
 words here.<p>Second&nbsp;one.</p><ul><li>A<li>B</ul></article><div id="comments"><p>I like this very much indeed</p></div><footer>&copy; x</footer></body></html>"""


def test_main_text(spark):
    rows = [(1, "u", PAGE), (2, None, None), (3, "u", ""), (4, "u", "<p>"), (5, "u", "plain words only"), (1, "u", PAGE)]
    pages = spark.createDataFrame([(*r, 7) for r in rows], "page_id long, url string, html string, n_chars int")
    out = sorted((r.page_id, r.text, r.n_chars) for r in html_extract.extract(pages).collect())
    text = "The title & more\nFirst bold words here.\nSecond one.\nA\nB"
    assert out[:4] == [(1, text, len(text)), (1, text, len(text)), (2, "", 0), (3, "", 0)]


def f1(a, b):
    a, b = Counter(a.split()), Counter(b.split())
    return 2 * sum((a & b).values()) / max(1, sum(a.values()) + sum(b.values()))


def test_region_decides():
    """Pages that training has not seen: the scan drops short texts around the article, and without it they stay."""
    own = html_extract.default_extractor()
    held = [html_labelled.plain_page(seed) for seed in range(1000, 1060)]
    with_scan, without = (sum(f1(own.text(p, region), a) for p, a in held) / len(held) for region in (True, False))
    assert with_scan > 0.98 and with_scan > without + 0.01
    assert all(own.w[i] < 0 for i in html_extract.TAGS)


@pytest.mark.parametrize("page", ["<a " * 300_000, '<a "x>y" ' * 60_000, "<b>" * 60_000 + "</i>" * 60_000, "<ul>" + "<b>" * 30_000 + "<li></li>" * 30_000, "<script>" * 50_000, "<div><p>" * 30_000 + "</q>" * 30_000, "<!--" * 100_000])
def test_malformed_pages_take_linear_time(page):
    t = time.perf_counter()
    html_extract.default_extractor().text(page)
    assert time.perf_counter() - t < 15


def test_malformed_pages():
    text = html_extract.default_extractor().text
    body = "Some words that stand here, more than a few of them, so that they count."
    assert text(f"<article><p>{body} 1 < 2 and a<b") == f"{body} 1 < 2 and a<b"
    assert text(f"<article><p>{body}</q></i><b>more</p></b></article>") == f"{body}more"
    assert text(f'<article><p class="x>{body}</p><p>and {body}</p>') in (f"and {body}", f"{body}\nand {body}")
    assert text(f"<p>{body}</p><!-- open {body}") == body
    assert text(f"<label>Mail</label><article><p>{body}</p></article>") == body


def test_best_region():
    assert html_extract.best_region([-1, 2, -1, 3, -9, 4]) == (1, 4)
    assert html_extract.best_region([-1, -2]) == (0, 0) and html_extract.best_region([]) == (0, 0)
    for seed in range(50):
        r = random.Random(seed)
        s = [r.randint(-5, 5) for _ in range(12)]
        a, b = html_extract.best_region(s)
        assert sum(s[a:b]) == max([0, *(sum(s[i:j]) for i in range(12) for j in range(i + 1, 13))])


# ---------------------------------------------------------------- op10 and op1
def test_language(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    extra = docs_of(spark, [(9001, None), (9002, ""), (9003, "12 34 !!"), (None, "the and")]).select(docs.columns)
    out = langid.predict_languages(docs.unionByName(extra)).join(docs.select("doc_id", "lang"), "doc_id", "left").collect()
    held = [r for r in out if r.held_out and r.lang]
    assert sum(r.lang == r.lang_pred for r in held) / len(held) > 0.95
    assert {r.lang_pred for r in out if r.doc_id in (9001, 9002, 9003)} == {"und"}
    assert all(0 <= r.score <= 1 for r in out)
    assert [r.held_out for r in out if r.doc_id is None] == [False]


def test_many_symbols():
    """Far more than 127 byte values in use: no symbol is merged with another."""
    r = random.Random(8)
    a = [bytes(r.randrange(256) for _ in range(400)) for _ in range(4)]
    t = langid.Trees({"x": a, "y": [bytes(range(200))]})
    assert t.a > 200
    raw = np.frombuffer(a[0], np.uint8)
    cost = t.lengths(raw, np.array([0, len(raw)]))[0]
    assert cost[0] < cost[1] / 2


def test_code_length():
    """The tabulated cost equals a byte-by-byte walk of the context tree."""
    sample = [b"abracadabra abracad", b"banana abra"]
    t = langid.Trees({"x": sample, "y": [b"zzz yyy"]})
    counts = {}
    for s in sample:
        for i in range(len(s)):
            for o in range(4):
                c = (b"\0" * 3 + s)[i + 3 - o : i + 3]
                counts.setdefault((o, c), Counter())[s[i]] += 1

    def cost(ctx, byte, o):
        if o < 0:
            return np.log(256)
        n = counts.get((o, ctx[3 - o :]))
        if not n:
            return cost(ctx, byte, o - 1)
        total, kinds = sum(n.values()), len(n)
        return -np.log(n[byte] / (total + kinds)) if n[byte] else -np.log(kinds / (total + kinds)) + cost(ctx, byte, o - 1)

    text = b"abra banca?"
    want = sum(cost((b"\0" * 3 + text)[i : i + 3], text[i], 3) for i in range(len(text)))
    got = t.lengths(np.frombuffer(text, np.uint8), np.array([0, len(text)]))[0, 0]
    assert abs(got - want) < 1e-3


def test_quality(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    extra = docs_of(spark, [(9001, None), (9002, ""), (None, "the and")]).select(docs.columns)
    out = quality.classify(docs.unionByName(extra), labels).join(labels, "doc_id", "left").collect()
    held = [r for r in out if r.held_out and r.quality is not None]
    assert sum(r.predicted == r.quality for r in held) / len(held) > 0.9
    assert all(0 <= r.score <= 1 for r in out) and len(out) == docs.count() + 3
    assert quality.train([], []).scores(__import__("pyarrow").array(["x"]))[0] == 0.5


# ---------------------------------------------------------------- empty tables
def test_empty(spark):
    docs = docs_of(spark, [])
    bench = spark.createDataFrame([], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    vectors = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    for df in (quality.classify(docs, labels), html_extract.extract(pages), decontam.decontaminate(docs, bench), packing.pack_documents(docs), warc.archive(pages), ann.search(vectors), licenses.scan(docs), suffix_dedup.deduplicate(docs), partenum.similar(docs), langid.predict_languages(docs)):
        assert df.count() == 0
    some = docs_of(spark, [(1, "some words"), (2, None)])
    assert decontam.decontaminate(some, bench).where("n_hit = 0").count() == 2
    assert {r.lang_pred for r in langid.predict_languages(some.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert {r.score for r in quality.classify(some, labels).collect()} == {0.5}


# ---------------------------------------------------------------- common keys
def test_common_keys(spark, monkeypatch):
    """With almost every key counted as common, the joins still give the same rows."""
    from routed_sketch.llm import common

    monkeypatch.setattr(common, "HOT_ROWS", 2)
    left = spark.createDataFrame([(i % 3 if i < 30 else i, i) for i in range(40)] + [(None, 99)], "k long, v long")
    right = spark.createDataFrame([(i, -i) for i in range(0, 40, 2)], "k long, w long")
    for how in ("inner", "left"):
        rows = lambda x: sorted(map(repr, x.select("k", "v", "w").collect()))
        assert rows(common.skew_join(left, right, ["k"], how)) == rows(left.join(right, "k", how))
    rows = EDGE + [(700 + i, BASE + " " + words(3 + i, i)) for i in range(8)]
    assert sorted((tuple(r) for r in suffix_dedup.deduplicate(docs_of(spark, rows), 100).collect()), key=repr) == brute_spans(rows, 100)
    assert sorted((tuple(r) for r in partenum.similar(docs_of(spark, rows)).collect()), key=repr) == brute_components(rows)
