"""Benchmark decontamination by winnowing.

Words are hashed in numpy. Of every six successive 5-word hashes the smallest is kept as a fingerprint, in the
items and in the documents, so any shared span of ten words shares a fingerprint. Fingerprints that both sides
have are extended: the hashes of the ten-word windows around them are joined with those of the items. An item of
fewer than ten words is one window of its own length; those are looked up at every place.

Both sides stay distributed: what the executors are sent are two bitmaps of at most 16 MB each (KeyFilter), which keep the
other windows out of the join. Windows count as equal where their 64-bit hashes and lengths are.

Defined cases: a null text has no words; an item that is null, wordless or without id has no windows; repeated
items count once; the same window in several items reports them all; each input row gives one output row.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CHUNK_BYTES, KeyFilter, Words, bit_mask, gram_hash, is_word_table, pieces, places_of, skew_join, written

WINDOW = 10  # words of a window
GRAM = 5  # words of a fingerprint
SPAN = WINDOW - GRAM + 1  # successive grams of which one is kept
LEFT_OUT = -(2**63)  # stands for a null id in joins
WORDS = is_word_table([*range(0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)])
WORDS[65:91] = True  # A-Z are lower-cased first


def winnow(grams: np.ndarray, whole: np.ndarray) -> np.ndarray:
    """Places of the kept grams: those that are the smallest of some window of SPAN grams inside one text."""
    n = len(grams) - SPAN + 1
    keep = np.zeros(len(grams), bool)
    if n <= 0:
        return np.flatnonzero(keep)
    low = grams[:n].copy()
    inside = whole[:n].copy()
    for j in range(1, SPAN):
        np.minimum(low, grams[j : j + n], out=low)
        inside &= whole[j : j + n]
    for j in range(SPAN):
        keep[j : j + n] |= inside & (grams[j : j + n] == low)
    return np.flatnonzero(keep)


PRINTS = "kind int, n int, h long, item_id string"
HASHES = "doc_id long, h long, n_words long, at array<int>, n array<int>, w array<long>"


def item_hashes(benchmark: DataFrame) -> DataFrame:
    """Rows (kind, n, h, item_id): kind 0 the fingerprints of the items (n and item_id null), kind 1 their windows of n words."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            w = Words(part.column(1), WORDS)
            counts, ids = np.diff(w.first), part.column(0)
            grams, whole = w.grams(GRAM)
            kept = grams[winnow(grams, whole)]
            windows, inside = w.grams(WINDOW)
            doc, h, n = w.doc[: len(windows)][inside], windows[inside], np.full(int(inside.sum()), WINDOW)
            short = np.flatnonzero((counts > 0) & (counts < WINDOW))
            if len(short):
                own = np.array([gram_hash(w.hash[w.first[d] : w.first[d + 1]]) for d in short], np.uint64)
                doc, h, n = np.concatenate([doc, short]), np.concatenate([h, own]), np.concatenate([n, counts[short]])
            for kind, hashes, lengths, items in ((0, kept, pa.nulls(len(kept), pa.int32()), pa.nulls(len(kept), pa.string())), (1, h, pa.array(n, pa.int32()), ids.take(pa.array(doc)))):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hashes), kind), pa.int32()), lengths, pa.array(hashes.view(np.int64)), items], names=["kind", "n", "h", "item_id"])

    items = benchmark.where("item_id IS NOT NULL AND text IS NOT NULL").select(F.col("item_id").cast("string").alias("item_id"), "text")
    return written(items.mapInArrow(emit, PRINTS).distinct(), "items")


def candidates(docs: DataFrame, prints: DataFrame, windows: DataFrame) -> DataFrame:
    """HASHES, one row a document row: its windows around fingerprints that the items may have too.

    Two bitmaps, of fingerprints and of windows, keep nearly all other windows at home; the join of hashes decides.
    """
    spark = docs.sparkSession
    few, some = KeyFilter(prints, "h", hashed=True), KeyFilter(windows, "w", hashed=True)
    short = sorted(r["n"] for r in windows.select("n").distinct().collect() if r["n"] < WINDOW)  # WINDOW - 1 values at most
    shared = spark.sparkContext.broadcast((few.bits, few.n_bits, short, prints.isEmpty()))
    more = spark.sparkContext.broadcast((some.bits, some.n_bits))

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, n_bits, short, no_prints = shared.value
        bits_of_windows, n_window_bits = more.value
        for part in pieces(batches, limit=CHUNK_BYTES // 2):
            w = Words(part.column(2), WORDS)
            grams, whole = w.grams(GRAM)
            found = []
            if not no_prints:
                kept = winnow(grams, whole)
                near = kept[bit_mask(bits, places_of(grams[kept], n_bits))]
                starts = np.unique((near[:, None] - np.arange(SPAN)[None, :]).ravel())
                found.append((WINDOW, starts))
            found += [(n, np.arange(len(w.hash))) for n in short]
            rows = []
            for n, starts in found:
                h, inside = w.grams(n)
                starts = starts[(starts >= 0) & (starts < len(h))]
                starts = starts[inside[starts]]
                ok = bit_mask(bits_of_windows, places_of(h[starts], n_window_bits))
                rows.append((starts[ok], np.full(int(ok.sum()), n), h[starts[ok]].view(np.int64)))
            at, n, own = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (zip(*rows, strict=True) if rows else ([], [], [])))
            doc = w.doc[at.astype(np.int64)] if len(at) else np.zeros(0, np.int64)
            order = np.argsort(doc, kind="stable")
            at, n, own, doc = at[order], n[order], own[order], doc[order]
            cuts = np.searchsorted(doc, np.arange(part.num_rows + 1)).astype(np.int32)
            at = at - w.first[doc] if len(at) else at
            lists = [pa.ListArray.from_arrays(pa.array(cuts), pa.array(x, t)) for x, t in ((at, pa.int32()), (n, pa.int32()), (own, pa.int64()))]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(w.first), pa.int64()), *lists], names=[x.split()[0] for x in HASHES.split(", ")])

    return docs.mapInArrow(emit, HASHES)


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Per document row: doc_id, n_words, spans (pairs of word places, end exclusive, flattened; they may overlap), items."""
    base = docs.select(F.coalesce("doc_id", F.lit(LEFT_OUT)).alias("doc_id"), F.xxhash64("text").alias("h"), "text")
    items = item_hashes(benchmark)
    windows = written(items.where("kind = 1").groupBy("n", F.col("h").alias("w")).agg(F.sort_array(F.collect_set("item_id")).alias("items")), "windows")
    rows = written(candidates(base, items.where("kind = 0").select("h"), windows.select("n", "w")), "candidates")
    some = rows.where(F.size("at") > 0)
    each = some.dropDuplicates(["doc_id", "h"]).select("doc_id", "h", F.explode(F.arrays_zip("at", "n", "w")).alias("c")).select("doc_id", "h", "c.at", "c.n", "c.w")
    met = skew_join(written(each, "each"), windows, ["n", "w"])
    span = F.flatten(F.collect_list(F.array(F.col("at").cast("long"), (F.col("at") + F.col("n")).cast("long")))).alias("spans")
    found = met.groupBy("doc_id", "h").agg(span, F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"))
    out = skew_join(some.select("doc_id", "h", "n_words"), found, ["doc_id", "h"], "left").select("doc_id", "n_words", "spans", "items")
    rest = rows.where(F.size("at") <= 0).select("doc_id", "n_words", F.lit(None).cast("array<long>").alias("spans"), F.lit(None).cast("array<string>").alias("items"))
    real = F.when(F.col("doc_id") != LEFT_OUT, F.col("doc_id")).alias("doc_id")
    none = lambda c, t: F.coalesce(c, F.array().cast(t)).alias(c)
    return out.unionByName(rest).select(real, "n_words", none("spans", "array<long>"), none("items", "array<string>"))


def union_length(spans: list[int]) -> int:
    """Words covered by flattened (start, end) pairs that may overlap."""
    total, reach = 0, 0
    for s, e in sorted(zip(spans[::2], spans[1::2], strict=True)):
        total += max(0, e - max(s, reach))
        reach = max(reach, e)
    return total


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The op3 contract: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            spans, items = b.column(2).to_pylist(), b.column(3).to_pylist()
            n_hit = pa.array([union_length(x) for x in spans], pa.int64())
            sha = pa.array([hashlib.sha256(",".join(sorted(x)).encode()).hexdigest() for x in items], pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), n_hit, pa.array([len(x) for x in items], pa.int64()), sha], names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256"])

    out = contamination(docs, benchmark).mapInArrow(digest, "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string")
    return out.withColumn("contaminated", F.col("n_hit") > 0)
