"""Removal of repeated strings by a distributed, sparse suffix sort, over bytes or over words.

A unit (byte or word) goes if it lies in a string of `length` units that starts at another place of the corpus too.
Shipping every suffix costs `length` times the corpus, so suffixes are sorted only where that is needed:

1. Anchors. Every window of `length` units has an anchor, the place of the smallest gram hash in its middle; equal
   windows have equal anchors at equal offsets. Successive windows with one anchor form a run. All windows of a run
   contain the same core (a fixed stretch around the anchor) and lie in one hull (all units of the run). A core
   that occurs once rules its run out; a hull that occurs twice settles it: every window repeats. Both are counted
   by aggregation with map-side combining, and joined back, where skewed keys can be split.
2. Suffixes. Only runs with a repeated core and a unique hull are left: those near the ends of a repeated passage. Each
   ships once, as the suffix that starts at its core, with what stands before the core: its real symbols. They are
   range-partitioned by core and following symbols (then by preceding ones, so that no common passage fills a bucket) at splitters
   taken from a sample. A bucket is sorted by multikey quicksort, once by what follows the core and once by what precedes it;
   two windows are equal where the common stretches with their neighbours in both orders are long enough.
3. Boundaries. Windows that could go on across a splitter (their part after the core is shared with it) are named by a
   hash, once a bucket, and the names of all buckets are compared.
4. Marked windows are joined with their documents.

Words are runs of bytes other than ASCII white space, with A-Z taken as a-z; a run of such words goes with the
white space between them.

Defined cases: a null text is empty; texts shorter than the length lose nothing; each input row gives one output row,
repeated rows and repeated ids included (rows are told apart by id and text).
"""

from __future__ import annotations

import bisect
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BYTE_CODE, U64, KeyFilter, Words, bit_mask, byte_view, drop, is_word_table, mix, pieces, powers, skew_join, written

LENGTH = 400  # bytes
WORD_LENGTH = 50  # words
GRAM = 32  # units of an anchor's hash
PLACE_BITS = 16  # bits of a gram hash that give way to its place; windows hold fewer grams than 2**16
ANCHOR_BLOCK = 1 << 14  # windows whose anchors are found at a time
BUCKET_RUNS = 20_000  # open runs of a bucket
MOST_BUCKETS = 20_000  # splitters are sent to all executors
SAMPLE_KEYS = 10_000  # keys read for the splitters
CHUNK_RUNS = 20_000  # open runs that are sorted at a time, unless one core has more
LEFT_OUT = -(2**63)  # stands for a null id in joins
NOT_WHITE = is_word_table([9, 10, 11, 12, 13, 32])
_PLACES = np.arange(1 << PLACE_BITS, dtype=np.uint64)


class Units:
    """The symbols of a piece of texts, and hashes of any stretch of them by prefix sums of a polynomial modulo 2**64.

    off[d] .. off[d + 1] are the symbols of text d.
    """

    def __init__(self, column: pa.Array, words: bool):
        self.words = words
        if words:
            w = Words(column, NOT_WHITE)
            self.raw, self.at, self.symbol, self.off, self.start, self.end = w.raw, w.offsets, w.hash, w.first, w.start, w.end
            code = w.hash
        else:
            self.raw, self.off = byte_view(column)
            self.at, self.symbol = self.off, self.raw
            code = BYTE_CODE[self.raw]
        up, self.down = powers(len(code) + 1)
        self.total = np.zeros(len(code) + 1, np.uint64)
        np.cumsum(code * up[: len(code)], out=self.total[1:])

    def order(self, start: int, stop: int, length: int) -> np.ndarray:
        """Values of the stretches of one length that start at start .. stop - 1, which only set their order: their high bits
        need no further mixing."""
        return (self.total[start + length : stop + length] - self.total[start:stop]) * self.down[start:stop]

    def of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((self.total[ends] - self.total[starts]) * self.down[starts] + (ends - starts).astype(np.uint64) * U64(0x9E3779B97F4A7C15))

    def text(self, d: int) -> np.ndarray:
        return self.raw[self.at[d] : self.at[d + 1]]

    def byte_places(self, d: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Stretches of units begin .. end of their texts d as byte places in them."""
        if not self.words:
            return begin, end
        return self.start[self.off[d] + begin] - self.at[d], self.end[self.off[d] + end - 1] - self.at[d]


def shape(length: int) -> tuple[int, int, int]:
    """(gram, first and last place of an anchor in its window)."""
    gram = min(GRAM, max(1, length // 4))
    room = length - gram + 1
    first = room // 6
    return gram, first, first + max(1, room * 2 // 3) - 1


def sliding_argmin(h: np.ndarray, width: int) -> np.ndarray:
    """Place of the smallest of each `width` successive values, compared without their last PLACE_BITS bits; the leftmost
    of equals.

    Those bits hold the place in a block of values, so that one minimum gives both, and a block stays in the cache.
    """
    n = len(h) - width + 1
    out = np.empty(max(n, 0), np.int64)
    room = 1 << PLACE_BITS
    block = max(1, min(ANCHOR_BLOCK, room - width + 1))
    for a in range(0, n, block):
        part = h[a : min(a + block, n) + width - 1]
        value = (part & ~U64(room - 1)) | _PLACES[: len(part)]
        have = 1
        while have < width:
            step = min(have, width - have)
            value = np.minimum(value[:-step], value[step:])
            have += step
        out[a : a + len(value)] = (value & U64(room - 1)).astype(np.int64) + a
    return out


def runs(units: Units, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document, anchor, first window, last window) of each run of the piece, in order; places are those of the piece.

    Windows across documents are computed with the others and left out.
    """
    gram, lo, hi = shape(length)
    n = len(units.symbol) - length + 1
    none = np.zeros(0, np.int64)
    if n <= 0:
        return none, none, none, none
    anchor = sliding_argmin(units.order(lo, hi + n, gram), hi - lo + 1) + lo
    begin, size = units.off[:-1], np.diff(units.off)
    long = np.flatnonzero(size >= length)
    change = np.empty(n, bool)
    change[0] = True
    np.not_equal(anchor[1:], anchor[:-1], out=change[1:])
    change[begin[long]] = True
    s = np.flatnonzero(change)
    d = np.searchsorted(units.off, s, side="right") - 1
    inside = s + length <= units.off[d + 1]
    s, d = s[inside], d[inside]
    e = np.minimum(np.append(s[1:], n) - 1, units.off[d + 1] - length)
    return d, anchor[s], s, e


RUNS = "doc_id long, h long, core long, hull long, first int, last int"


def run_rows(docs: DataFrame, length: int, words: bool) -> DataFrame:
    """The runs of all documents; places are counted from the start of their document."""
    gram, lo, hi = shape(length)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            units = Units(part.column(2), words)
            d, anchor, s, e = runs(units, length)
            if len(d):
                core, hull = units.of(anchor - lo, anchor - hi + length), units.of(s, e + length)
                s, e, take = s - units.off[d], e - units.off[d], pa.array(d)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).take(take), part.column(1).take(take), pa.array(core.view(np.int64)), pa.array(hull.view(np.int64)), pa.array(s.astype(np.int32)), pa.array(e.astype(np.int32))],
                    names=["doc_id", "h", "core", "hull", "first", "last"],
                )

    return docs.mapInArrow(emit, RUNS)


def settle(rows: DataFrame) -> DataFrame:
    """Per document with repeated cores: its runs as (first, last, kind); OPEN, SETTLED, or SHOWN, the one settled
    run of its hull whose suffixes stand for the others where the core has further hulls."""
    every = written(rows, "runs")
    twice = written(every.groupBy("core").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("core"), "cores")
    known = KeyFilter(twice, "core")
    shared = rows.sparkSession.sparkContext.broadcast(known.bits)

    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            b = b.filter(pa.array(bit_mask(shared.value, b.column(6))))
            yield pa.RecordBatch.from_arrays(b.columns[:6], names=b.schema.names[:6])

    # most runs go here, before anything wide is shuffled; the joins below decide
    rows = written(every.withColumn("p", known.place()).mapInArrow(likely, RUNS), "likely")
    drop(every, twice)
    here = F.struct("doc_id", "h", "first")
    hulls = written(rows.groupBy("core", "hull").agg(F.count(F.lit(1)).alias("n"), F.min(here).alias("shown")), "hulls")
    cores = written(hulls.groupBy("core").agg(F.sum("n").alias("all"), F.count(F.lit(1)).alias("kinds")).where("all > 1").select("core", "kinds"), "cores")
    shown = F.when(F.col("n") > 1, F.col("shown")).alias("shown")
    info = written(skew_join(hulls, cores, ["core"]).select("core", "hull", shown, "kinds"), "info")
    kept = skew_join(rows, info, ["core", "hull"])
    kind = F.when(F.col("shown").isNull(), OPEN).when((F.col("kinds") > 1) & (F.col("shown") == here), SHOWN).otherwise(SETTLED)
    found = written(kept.groupBy("doc_id", "h").agg(F.collect_list(F.struct("first", "last", kind.alias("kind"))).alias("runs")), "found")
    drop(rows, hulls, cores, info)
    return found


OPEN, SETTLED, SHOWN = 0, 1, 2
DONE = "doc_id long, h long, n_bytes long, spans array<int>, open array<int>, text binary, sha string, kept binary"


def merged(doc: np.ndarray, begin: np.ndarray, end: np.ndarray, units: Units) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, start, end) of the unions of the stretches begin[i] .. end[i] of their documents, in order; stretches
    that touch are one, those of two documents never."""
    base = units.off[doc] + doc  # a free place between documents
    order = np.argsort(base + begin, kind="stable")
    doc, begin, end = doc[order], (base + begin)[order], np.maximum.accumulate((base + end)[order])
    if not len(doc):
        return doc, begin, end
    first = np.flatnonzero(np.append(True, begin[1:] > end[:-1]))
    doc, begin, end = doc[first], begin[first], end[np.append(first[1:], len(end)) - 1]
    base = units.off[doc] + doc
    return doc, begin - base, end - base


def pair_lists(row: np.ndarray, first: np.ndarray, second: np.ndarray, n: int) -> pa.ListArray:
    """Flattened (first, second) pairs of each of n rows; row is in order."""
    flat = np.stack([first, second], axis=1).astype(np.int32).ravel()
    off = np.append(0, np.cumsum(2 * np.bincount(row, minlength=n)))
    return pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(flat, pa.int32()))


def arrays(column: pa.ListArray) -> Iterator[np.ndarray]:
    """The values of each row of a column that pair_lists made."""
    off, flat = column.offsets.to_numpy().tolist(), column.values.to_numpy()
    return (flat[a:b] for a, b in zip(off[:-1], off[1:], strict=True))


def list_rows(column: pa.ListArray) -> tuple[np.ndarray, pa.Array]:
    """(row, value) of all values of a list column; a null list is empty."""
    size = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(size)), size), column.flatten()


def whole_characters(raw: np.ndarray, spans: np.ndarray) -> np.ndarray:
    """Spans shrunk to whole UTF-8 characters; those that vanish are left out."""
    out = []
    for s, e in zip(spans[::2].tolist(), spans[1::2].tolist(), strict=True):
        while s < e and raw[s] & 0xC0 == 0x80:
            s += 1
        while e > s and e < len(raw) and raw[e] & 0xC0 == 0x80:
            e -= 1
        if e > s:
            out += [s, e]
    return np.array(out, np.int64)


def without(raw: np.ndarray, spans: np.ndarray) -> bytes:
    keep = np.ones(len(raw), bool)
    for s, e in zip(spans[::2].tolist(), spans[1::2].tolist(), strict=True):
        keep[s:e] = False
    return raw[keep].tobytes() if len(spans) else raw.tobytes()


def outcome(raw: np.ndarray, spans: np.ndarray, keep_text: bool | None) -> tuple[str | None, bytes | None]:
    """(digest of the kept bytes, None) or, where the text is wanted, (None, kept whole characters); neither for None."""
    if keep_text is None:
        return None, None
    if keep_text:
        return None, without(raw, whole_characters(raw, spans))
    return hashlib.sha256(without(raw, spans)).hexdigest(), None


def marked(docs: DataFrame, found: DataFrame, length: int, words: bool, keep_text: bool | None) -> DataFrame:
    """All documents: those without open runs are finished (spans in bytes), the others keep their text, their open
    runs and the spans found so far (in units).

    Texts that no run was found in are finished where they are read, and left out if only spans are wanted (keep_text
    None); only the others are shuffled to the join.
    """
    extra = docs.schema["extra"].dataType.simpleString()
    known = KeyFilter(found, "doc_id", "h")
    shared = docs.sparkSession.sparkContext.broadcast(known.bits)
    columns = ["doc_id", "h", "text", "extra"]

    def keep(batches: Iterator[pa.RecordBatch], with_runs: bool) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(bit_mask(shared.value, b.column(5)) == with_runs))

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in keep(batches, True):
            yield pa.RecordBatch.from_arrays([b.column(i) for i in (0, 1, 2, 4)], names=columns)

    def far(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from emit(keep(batches, False))

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            raw, off = byte_view(part.column(2))
            n = part.num_rows
            row, each = list_rows(part.column(3))
            first, last, kind = (each.field(c).to_numpy().astype(np.int64) for c in ("first", "last", "kind"))
            order = np.lexsort((kind, last, first, row))
            row, first, last, kind = (x[order] for x in (row, first, last, kind))
            # rows that are repeated list each run as often
            fresh = np.ones(len(row), bool)
            fresh[1:] = (row[1:] != row[:-1]) | (first[1:] != first[:-1]) | (last[1:] != last[:-1]) | (kind[1:] != kind[:-1])
            row, first, last, kind = (x[fresh] for x in (row, first, last, kind))
            with_runs = np.bincount(row, minlength=n) > 0
            sure, wait = kind != OPEN, kind != SETTLED
            later = np.bincount(row[wait], minlength=n) > 0
            if with_runs.any():
                units = Units(part.column(2).filter(pa.array(with_runs)), words)
                place, rows_of = np.cumsum(with_runs) - 1, np.flatnonzero(with_runs)
                u, begin, end = merged(place[row[sure]], first[sure], last[sure] + length, units)
                done = ~later[rows_of[u]]
                begin[done], end[done] = units.byte_places(u[done], begin[done], end[done])
                spans = pair_lists(rows_of[u], begin, end, n)
            else:
                spans = pair_lists(row, first, last, n)
            results = [(None, None) if late else outcome(raw[a:b], span, keep_text) for a, b, late, span in zip(off[:-1].tolist(), off[1:].tolist(), later.tolist(), arrays(spans), strict=True)] if keep_text is not None else [(None, None)] * n
            shas, kept = ([x[i] for x in results] for i in (0, 1))
            texts = pa.array([raw[a:b].tobytes() if late else None for a, b, late in zip(off[:-1].tolist(), off[1:].tolist(), later.tolist(), strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays(
                [part.column(0), part.column(1), pa.array(np.diff(off), pa.int64()), spans, pair_lists(row[wait], first[wait], last[wait], n), texts, pa.array(shas, pa.string()), pa.array(kept, pa.binary()), part.column(4)],
                names=["doc_id", "h", "n_bytes", "spans", "open", "text", "sha", "kept", "extra"],
            )

    empty = F.lit(None).cast(found.schema["runs"].dataType).alias("runs")
    rows = docs.select("doc_id", "h", "text", empty, "extra", known.place().alias("p"))
    out = f"{DONE}, extra {extra}"
    # never a broadcast join: it would put near and emit, two Python workers, into one task
    met = rows.mapInArrow(near, f"doc_id long, h long, text string, extra {extra}").join(found.hint("merge"), ["doc_id", "h"], "left")
    met = met.select("doc_id", "h", "text", "runs", "extra").mapInArrow(emit, out)
    return met if keep_text is None else rows.mapInArrow(far, out).unionByName(met)


def finished(opened: DataFrame, places: DataFrame, length: int, words: bool, keep_text: bool | None) -> DataFrame:
    """Documents with open runs, finished by the places that the suffix sort marked."""
    extra = opened.schema["extra"].dataType.simpleString()

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            units = Units(part.column(2), words)
            n = part.num_rows
            row, old = list_rows(part.column(3))
            old = old.to_numpy().astype(np.int64).reshape(-1, 2)
            at_row, blobs = list_rows(part.column(4))
            data, ends = byte_view(blobs)
            at, at_row = np.frombuffer(data.tobytes(), np.int32).astype(np.int64), np.repeat(at_row, np.diff(ends) // 4)
            d, begin, end = merged(np.concatenate([row[::2], at_row]), np.concatenate([old[:, 0], at]), np.concatenate([old[:, 1], at + length]), units)
            spans = pair_lists(d, *units.byte_places(d, begin, end), n)
            results = [outcome(units.text(d), span, keep_text) for d, span in enumerate(arrays(spans))]
            shas, kept = ([x[i] for x in results] for i in (0, 1))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(units.at), pa.int64()), spans, pa.array(shas, pa.string()), pa.array(kept, pa.binary()), part.column(5)], names=["doc_id", "h", "n_bytes", "spans", "sha", "kept", "extra"])

    rows = opened.join(places, ["doc_id", "h"], "left").select("doc_id", "h", "text", "spans", "places", "extra")
    return rows.mapInArrow(emit, f"doc_id long, h long, n_bytes long, spans array<int>, sha string, kept binary, extra {extra}")


def repeated_spans(docs: DataFrame, length: int = LENGTH, words: bool = False, extra: tuple[str, ...] = (), keep_text: bool | None = False) -> DataFrame:
    """doc_id, h (xxhash64 of the text), n_bytes, spans (flattened start, end of the bytes that go), sha or kept (see
    outcome), extra columns.

    length counts bytes, or words with `words`. keep_text None: neither sha nor kept, and documents without repeated cores
    may be missing.
    """
    base = docs.select(F.coalesce("doc_id", F.lit(LEFT_OUT)).alias("doc_id"), F.xxhash64("text").alias("h"), F.coalesce("text", F.lit("")).alias("text"), F.struct(*extra or [F.lit(0).alias("none")]).alias("extra"))
    found = settle(run_rows(base.select("doc_id", "h", "text"), length, words))
    done = written(marked(base, found, length, words, keep_text), "marked")
    drop(found)
    opened = done.where("text IS NOT NULL")
    places = suffix_repeats(opened, length, words).groupBy("doc_id", "h").agg(F.collect_list("places").alias("places"))
    late = finished(opened, places, length, words, keep_text)
    out = done.where("text IS NULL").select(late.columns).unionByName(late)
    return out.select(F.when(F.col("doc_id") != LEFT_OUT, F.col("doc_id")).alias("doc_id"), "h", "n_bytes", "spans", "sha", "kept", *[F.col(f"extra.{c}").alias(c) for c in extra])


def bytes_of(spans: str) -> Column:
    """Bytes in flattened (start, end) pairs."""
    total = F.expr(f"aggregate(sequence(0, cast(size({spans}) / 2 as int) - 1), 0L, (a, i) -> a + {spans}[2 * i + 1] - {spans}[2 * i])")
    return F.when(F.size(spans) > 0, total).otherwise(F.lit(0).cast("long"))


def deduplicate(docs: DataFrame, length: int = LENGTH, words: bool = False) -> DataFrame:
    """The op8 contract: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    return repeated_spans(docs, length, words).select("doc_id", "n_bytes", bytes_of("spans").alias("n_removed"), F.floor(F.size("spans") / 2).cast("long").alias("n_spans"), F.col("sha").alias("kept_sha256"))


def deduplicate_both(docs: DataFrame) -> DataFrame:
    """deduplicate() and, last, n_passage_bytes: bytes in passages of WORD_LENGTH words that also start elsewhere, which
    are often shorter than LENGTH bytes. Those are counted, not taken out of the kept bytes."""
    per_row = repeated_spans(docs).select("doc_id", "h", "n_bytes", bytes_of("spans").alias("n_removed"), F.floor(F.size("spans") / 2).cast("long").alias("n_spans"), F.col("sha").alias("kept_sha256"))
    passages = repeated_spans(docs, WORD_LENGTH, words=True, keep_text=None).where(F.size("spans") > 0)
    passages = passages.groupBy(F.coalesce("doc_id", F.lit(LEFT_OUT)).alias("id"), "h").agg(F.max(bytes_of("spans")).alias("n_passage_bytes"))
    out = per_row.withColumn("id", F.coalesce("doc_id", F.lit(LEFT_OUT))).join(passages, ["id", "h"], "left")
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", F.coalesce("n_passage_bytes", F.lit(0).cast("long")).alias("n_passage_bytes"))


# ---------------------------------------------------------------- the sort of open suffixes
SUFFIXES = "bucket int, core long, after binary, before binary, low int, high int, doc_id long, h long, at int"


def open_suffixes(part: pa.RecordBatch, length: int, words: bool, step: int = 1) -> Iterator[tuple]:
    """(text, core, symbols after the core, symbols before it from the core backwards, low, high, place of the core) of the
    open runs, every `step`-th; part holds texts and open runs in its first two columns.

    A window of a run has l of its units before the core, low <= l <= high, and reach - l after it.
    """
    gram, lo, hi = shape(length)
    reach, size = hi - lo, length - hi + lo
    row, flat = list_rows(part.column(1))
    d, flat = row[::2][step - 1 :: step], flat.to_numpy().astype(np.int64).reshape(-1, 2)[step - 1 :: step]
    if not len(d):
        return
    units = Units(part.column(0), words)
    symbol = units.symbol.astype(">u8") if words else units.symbol
    base = units.off[d]
    s, e = base + flat[:, 0], base + flat[:, 1]
    grams = np.lib.stride_tricks.sliding_window_view(units.order(0, len(units.symbol) - gram + 1, gram) >> U64(PLACE_BITS), hi - lo + 1)
    core = s + np.concatenate([grams[s[a : a + 1024] + lo].argmin(1) for a in range(0, len(s), 1024)])
    name = units.of(core, core + size).view(np.int64)
    low, high = core - e, core - s
    for d, name, s, core, low, high, at in zip(*(x.tolist() for x in (d, name, s, core, low, high, core - base)), strict=True):
        yield d, name, symbol[core + size : core + size + reach - low].tobytes(), symbol[s:core][::-1].tobytes(), low, high, at


def suffix_key(core: int, after: bytes, before: bytes, reach: int) -> bytes:
    """Bytes in the order of the sort: core, what follows it, what precedes it."""
    return (core + 2**63).to_bytes(8, "big") + after.ljust(reach, b"\0") + before


def splitters(opened: DataFrame, length: int, words: bool) -> list[bytes]:
    """Keys that cut the open suffixes into buckets of about BUCKET_RUNS, from a sample of documents spread by hash."""
    _, lo, hi = shape(length)
    reach = (hi - lo) * (8 if words else 1)
    sizes = opened.agg(F.sum(F.size("open") / 2), F.count(F.lit(1))).first()
    total, n_docs = int(sizes[0] or 0), int(sizes[1] or 0)
    buckets = min(MOST_BUCKETS, -(-total // BUCKET_RUNS))
    if buckets <= 1:
        return []
    every = max(1, n_docs // 4000)
    step = max(1, total // every // SAMPLE_KEYS)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            yield pa.RecordBatch.from_arrays([pa.array([suffix_key(core, after, before, reach) for _, core, after, before, *_ in open_suffixes(part, length, words, step)], pa.binary())], names=["key"])

    sample = opened.where(F.pmod(F.xxhash64("doc_id", "h"), F.lit(every)) == 0).select("text", "open").mapInArrow(emit, "key binary")
    keys = sorted(bytes(r[0]) for r in sample.collect())
    cuts = {keys[i] for i in np.linspace(0, len(keys), buckets + 1)[1:-1].astype(int)} if keys else set()
    return sorted(cuts)


def symbols(column: pa.Array, width: int) -> np.ndarray:
    """Binary rows as a matrix of bytes, filled up with zeros."""
    data, off = byte_view(column)
    out = np.zeros((len(off) - 1, width), np.uint8)
    out[np.arange(width)[None, :] < np.diff(off)[:, None]] = data
    return out


def multikey_order(group: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Order of the rows by (group, bytes): a multikey quicksort, which splits what is still tied by its next symbol of eight
    bytes and leaves alone what is not."""
    m, width = rows.shape
    wide = np.zeros((m, -(-max(width, 1) // 8) * 8), np.uint8)
    wide[:, :width] = rows
    key = wide.view(">u8").astype(np.uint64)
    order = np.argsort(group, kind="stable")
    _, tied = np.unique(group[order], return_inverse=True)  # rank of the tie each sorted place lies in
    for depth in range(key.shape[1]):
        several = np.bincount(tied)[tied] > 1
        at = np.flatnonzero(several)
        if not len(at):
            break
        own = key[order[at], depth]
        by = np.lexsort((own, tied[at]))
        order[at] = order[at][by]
        own, old = own[by], tied[at]
        fresh = np.zeros(m, np.int64)
        fresh[at[1:]] = (old[1:] == old[:-1]) & (own[1:] != own[:-1])
        fresh[0] = 0
        change = np.concatenate([[0], (np.diff(tied) > 0).astype(np.int64)])
        tied = np.cumsum(np.maximum(change, fresh))
    return order


def common(a: np.ndarray, b: np.ndarray, width: int) -> np.ndarray:
    """Symbols of `width` bytes that the rows of a and b have in common from their start."""
    same = a == b
    n = np.where(same.all(1), same.shape[1], same.argmin(1)) if same.shape[1] else np.zeros(len(same), np.int64)
    return n // width


class Side:
    """Rows in sorted order with the common stretch of each with its predecessor; -1 at the start of a group."""

    def __init__(self, group: np.ndarray, rows: np.ndarray, width: int):
        self.order = multikey_order(group, rows)
        self.lcp = np.full(len(group), -1)
        if len(group) > 1:
            a, b = self.order[:-1], self.order[1:]
            self.lcp[1:] = np.where(group[a] == group[b], common(rows[a], rows[b], width), -1)

    def classes(self, n: int) -> np.ndarray:
        """Equal numbers for rows of one group that agree in their first n symbols."""
        out = np.empty(len(self.order), np.int64)
        out[self.order] = np.cumsum(self.lcp < n)
        return out


FOUND = "doc_id long, h long, places binary, core long, name long, repeated boolean"
_FOUND = pa.schema([("doc_id", pa.int64()), ("h", pa.int64()), ("places", pa.binary()), ("core", pa.int64()), ("name", pa.int64()), ("repeated", pa.bool_())])


def sorted_bucket(rows: pa.Table, cuts: list[bytes], length: int, words: bool) -> Iterator[pa.RecordBatch]:
    """FOUND rows of SUFFIXES rows, whole (bucket, core) groups: places that repeat in the bucket, and the names of windows
    that may go on in another bucket, without place where they are known to repeat."""
    _, lo, hi = shape(length)
    reach, width = hi - lo, 8 if words else 1
    col = {n: rows.column(n).combine_chunks() for n in rows.column_names}
    bucket, core, low, high, at = (col[n].to_numpy() for n in ("bucket", "core", "low", "high", "at"))
    m = len(core)
    _, group = np.unique(np.stack([bucket, core]), axis=1, return_inverse=True)
    group = group.ravel()
    after, before = symbols(col["after"], reach * width), symbols(col["before"], reach * width)
    right, left = Side(group, after, width), Side(group, before, width)
    # symbols after the core that a row shares with a splitter of its bucket
    edge = np.full(m, -1)
    for b in np.unique(bucket).tolist():
        for cut in cuts[max(0, b - 1) : b + 1]:
            i = np.flatnonzero((bucket == b) & (core == int.from_bytes(cut[:8], "big") - 2**63))
            if len(i):
                end = np.frombuffer(cut[8 : 8 + reach * width], np.uint8)
                edge[i] = np.maximum(edge[i], common(after[i], np.broadcast_to(end, (len(i), len(end))), width))
    names = _Names(after, before, np.flatnonzero(edge >= 0), width) if (edge >= 0).any() else None
    own, place, out = [], [], []
    alone = np.bincount(group)[group] == 1
    for n_left in range(int(low.min()), int(high.max()) + 1):
        sel = np.flatnonzero((low <= n_left) & (n_left <= high) & (~alone | (edge >= reach - n_left)))
        if not len(sel):
            continue
        key = right.classes(reach - n_left)[sel] * (m + 1) + left.classes(n_left)[sel]
        _, first, back, count = np.unique(key, return_index=True, return_inverse=True, return_counts=True)
        twice = count[back] > 1
        own.append(sel[twice])
        place.append(at[sel[twice]] - n_left)
        lead = sel[first]
        open_ = edge[lead] >= reach - n_left
        if open_.any():
            i, known = lead[open_], count[open_] > 1
            name = names.of(i, n_left, reach - n_left)
            nothing = pa.array(known)
            who = [pa.array(np.where(known, 0, col[c].to_numpy()[i]), mask=known) for c in ("doc_id", "h")]
            places = pa.array([None if k else x.tobytes() for k, x in zip(known, (at[i] - n_left).astype(np.int32), strict=True)], pa.binary())
            out.append(pa.RecordBatch.from_arrays([*who, places, pa.array(core[i]), pa.array(name.view(np.int64)), nothing], schema=_FOUND))
    yield from out
    own, place = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (own, place))
    if len(own):
        order = np.lexsort((place, own))
        own, place = own[order], place[order].astype(np.int32)
        who, first = np.unique(own, return_index=True)
        ends = np.append(first, len(own))
        blobs = [place[a:b].tobytes() for a, b in zip(ends[:-1], ends[1:], strict=True)]
        none = pa.nulls(len(who), pa.int64())
        yield pa.RecordBatch.from_arrays([col["doc_id"].take(pa.array(who)), col["h"].take(pa.array(who)), pa.array(blobs, pa.binary()), none, none, pa.nulls(len(who), pa.bool_())], schema=_FOUND)


class _Names:
    """64-bit names of windows around the cores of some rows."""

    def __init__(self, after: np.ndarray, before: np.ndarray, which: np.ndarray, width: int):
        self.width, self.row = width, np.full(len(after), -1)
        self.row[which] = np.arange(len(which))
        up, _ = powers(after.shape[1] + 1)
        sums = []
        for side in (after, before):
            total = np.zeros((len(which), side.shape[1] + 1), np.uint64)
            np.cumsum(BYTE_CODE[side[which]] * up[: side.shape[1]], axis=1, out=total[:, 1:])
            sums.append(total)
        self.after, self.before = sums

    def of(self, rows: np.ndarray, n_before: int, n_after: int) -> np.ndarray:
        i = self.row[rows]
        return mix(mix(self.after[i, n_after * self.width] + U64(n_before)) + self.before[i, n_before * self.width])


def suffix_repeats(opened: DataFrame, length: int, words: bool) -> DataFrame:
    """(doc_id, h, places): places of open windows that occur again among the open windows of the corpus."""
    spark = opened.sparkSession
    cuts = splitters(opened, length, words)
    shared = spark.sparkContext.broadcast(cuts)
    _, lo, hi = shape(length)
    reach = (hi - lo) * (8 if words else 1)

    def ship(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cuts = shared.value
        for part in pieces(batches, "text"):
            got = list(open_suffixes(part, length, words))
            if not got:
                continue
            d, core, after, before, low, high, at = zip(*got, strict=True)
            buckets = [bisect.bisect_right(cuts, suffix_key(c, a, b, reach)) for c, a, b in zip(core, after, before, strict=True)] if cuts else [0] * len(d)
            take = pa.array(d)
            yield pa.RecordBatch.from_arrays(
                [pa.array(buckets, pa.int32()), pa.array(core, pa.int64()), pa.array(after, pa.binary()), pa.array(before, pa.binary()), pa.array(low, pa.int32()), pa.array(high, pa.int32()), part.column(2).take(take), part.column(3).take(take), pa.array(at, pa.int32())],
                names=[x.split()[0] for x in SUFFIXES.split(", ")],
            )

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n = 0
        for b in batches:
            if n >= CHUNK_RUNS and b.num_rows:
                # the chunk ends where the next group starts
                last = held[-1]
                ends = tuple(last.column(i)[last.num_rows - 1].as_py() for i in (0, 1))
                other = np.flatnonzero((b.column(0).to_numpy() != ends[0]) | (b.column(1).to_numpy() != ends[1]))
                if len(other):
                    held.append(b.slice(0, int(other[0])))
                    yield from sorted_bucket(pa.Table.from_batches(held), shared.value, length, words)
                    held, n, b = [], 0, b.slice(int(other[0]))
            if b.num_rows:
                held.append(b)
                n += b.num_rows
        if held:
            yield from sorted_bucket(pa.Table.from_batches(held), shared.value, length, words)

    rows = opened.select("text", "open", "doc_id", "h").mapInArrow(ship, SUFFIXES)
    rows = rows.repartition(len(cuts) + 1, "bucket").sortWithinPartitions("bucket", "core")
    out = rows.mapInArrow(compare, FOUND)
    if not cuts:
        return out.select("doc_id", "h", "places")
    out = written(out, "sorted")
    # a name comes at most once from each bucket that its core spans
    met = out.where("core IS NOT NULL").groupBy("core", "name").agg(F.count(F.lit(1)).alias("n"), F.collect_list(F.when(~F.col("repeated"), F.struct("doc_id", "h", "places"))).alias("who"))
    across = met.where("n > 1").select(F.explode("who").alias("w")).select("w.*")
    return out.where("core IS NULL").select("doc_id", "h", "places").unionByName(across)
