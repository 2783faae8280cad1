"""Similarity join of n-gram sets by Jaccard, with PartEnum signatures.

Sets. The distinct word shingles of a text, as 64-bit hashes. Equal sets are one node, named by a hash of the set;
everything below works on nodes, so exact copies cost nothing more than their row.

Signatures. Two sets of sizes x and y with Jaccard >= 3/4 differ in at most (x + y) / 7 shingles. Sizes fall into
bands of a factor of four; a set takes part in the band of its size and in the band its partners may reach into. In a
band the shingle domain is cut into half as many partitions as its largest sets have shingles (below 64, each shingle
is one), and a signature is what a set holds of one partition, empty ones left out. Of s signatures, two similar sets
share at least s - d, where d bounds their difference; so in any common order the first d + 1 signatures of both
sets meet. The order puts selective ones first - several shingles, and rare ones by a frequency sketch of fixed size
over all shingles: a passage in a third of all texts gives signatures that no text without need ships. The enumerated
subsets are single partitions.

Links. Few nodes with one signature are paired with each other; many form a star around the smallest. Pairs are first
compared by 16-bit fingerprints of their shingles, whose overlap is never below the true one; what could still be
similar is compared exactly. Links are merged into components. A star whose members are not all connected by then is
searched in full, in tiles of two blocks of members, by counting along posting lists; only links that connect
components leave a tile. So no link between different sets is lost, and no group is expanded into all pairs. A
signature that is very frequent within one map task is combined there: members hang from a local centre and only that
one is shipped, marked, so that its group is a star however few others meet it.

Defined cases: a text with fewer words than a shingle is one shingle; one without words, or null, has no shingle and
is alone; rows with a null id take part in comparisons, and their component is the smallest id in it that is not
null (null if none); each input row gives one output row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, KeyFilter, Words, bit_mask, gram_hash, is_word_table, mix, pieces, skew_join, written

SHINGLE = 5
NUM, DEN = 75, 100  # similar: DEN * intersection >= NUM * union
SKETCH = 1 << 18  # counters of the frequency sketch
SLICES = 16
SMALL = 64  # sets below this size have each shingle as its own partition
HOT = 2000  # members of one signature in one map task that are combined there
BUCKET_ROWS = 1_500_000
FLUSH = 1_500_000  # signatures a map task holds before it ships them
NO_ID = -(2**63)
WORDS = is_word_table([9, 10, 11, 12, 13, 32])


def sets_of(column: pa.Array, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(shingle hashes, sorted and distinct within each text; first[d] .. first[d+1]; node of each text)."""
    w = Words(column, WORDS)
    n_docs = len(w.offsets) - 1
    grams, whole = w.grams(k)
    h, doc = grams[whole], w.doc[: len(grams)][whole]
    counts = np.diff(w.first)
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        h = np.concatenate([h, np.array([gram_hash(w.hash[w.first[d] : w.first[d + 1]]) for d in short], np.uint64)])
        doc = np.concatenate([doc, short])
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    if len(h):
        fresh = np.ones(len(h), bool)
        fresh[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
        h, doc = h[fresh], doc[fresh]
    first = np.searchsorted(doc, np.arange(n_docs + 1))
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(mix(h + U64(0x1234567)), out=total[1:])
    node = mix(total[first[1:]] - total[first[:-1]] + np.diff(first).astype(np.uint64) * U64(0x9E3779B97F4A7C15))
    return h, first, node.view(np.int64)


PROFILE = "doc_id long, h long, n long, node long, slice int, counts binary"


def profile(base: DataFrame) -> tuple[DataFrame, np.ndarray]:
    """(doc_id, h, n, node of every row; the frequency sketch of all shingles)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketch = np.zeros(SKETCH, np.int64)
        for part in pieces(batches):
            h, first, node = sets_of(part.column(2))
            sketch += np.bincount((h & U64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
            n = part.num_rows
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(first), pa.int64()), pa.array(node), pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names=["doc_id", "h", "n", "node", "slice", "counts"])
        blobs = [x.tobytes() for x in sketch.reshape(SLICES, -1)]
        none = pa.nulls(SLICES, pa.int64())
        yield pa.RecordBatch.from_arrays([none, none, none, none, pa.array(range(SLICES), pa.int32()), pa.array(blobs, pa.binary())], names=["doc_id", "h", "n", "node", "slice", "counts"])

    rows = written(base.mapInArrow(emit, PROFILE), "profile")

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for i, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                own = np.frombuffer(x.as_buffer(), np.int64)
                sums[i] = sums[i] + own if i in sums else own.copy()
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(sums, pa.int32()), pa.array([x.tobytes() for x in sums.values()], pa.binary())], names=["slice", "counts"])

    parts = rows.where("slice IS NOT NULL").select("slice", "counts").repartition(SLICES, "slice").mapInArrow(add, "slice int, counts binary").collect()
    sketch = np.zeros((SLICES, SKETCH // SLICES), np.int64)
    for r in parts:
        sketch[r["slice"]] += np.frombuffer(r["counts"], np.int64)
    return rows.where("slice IS NULL").select("doc_id", "h", "n", "node"), sketch.ravel()


def reach(n: np.ndarray) -> np.ndarray:
    """The most shingles in which a set of n can differ from a similar one."""
    return (n + n * DEN // NUM) * (DEN - NUM) // (DEN + NUM)


def band(n: np.ndarray) -> np.ndarray:
    """0 below SMALL, then one band for each factor of four."""
    return np.where(n < SMALL, 0, 1 + (np.log2(np.maximum(n, 1) / SMALL + 1e-12) / 2 + 1e-9).astype(np.int64))


def signatures(h: np.ndarray, first: np.ndarray, sketch: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(signature, set it belongs to) of the sets first[i] .. first[i+1] of sorted hashes."""
    sizes = np.diff(first)
    count = sketch[(h & U64(SKETCH - 1)).astype(np.int64)]
    mixed = mix(h ^ U64(0xABCDEF))
    low = band(-(-sizes * NUM // DEN))
    high = band(sizes * DEN // NUM)
    all_sig, all_set = [], []
    for b in range(int(low.min()), int(high.max()) + 1) if len(sizes) else ():
        who = np.flatnonzero((low <= b) & (b <= high) & (sizes > 0))
        if not len(who):
            continue
        take = np.zeros(len(sizes), bool)
        take[who] = True
        inside = np.repeat(take, sizes)
        hs, cs, ms = h[inside], count[inside], mixed[inside]
        owner = np.repeat(who, sizes[who])
        part = hs if b == 0 else hs >> U64(64 - (5 + 2 * b))
        start = np.flatnonzero(np.concatenate([[True], (part[1:] != part[:-1]) | (owner[1:] != owner[:-1])]))
        sig = mix(np.add.reduceat(ms, start) + part[start] * U64(0x9E3779B97F4A7C15) + U64(b))
        several = np.diff(np.append(start, len(hs)))
        rare = np.minimum.reduceat(cs, start) / 16.0 ** (np.minimum(several, 4) - 1)
        own = owner[start]
        order = np.lexsort((sig, rare, own))
        sig, own = sig[order], own[order]
        begin = np.searchsorted(own, own)
        keep = np.arange(len(own)) - begin <= reach(sizes[own])
        all_sig.append(sig[keep])
        all_set.append(own[keep])
    if not all_sig:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(all_sig), np.concatenate(all_set)


PACKED = "bucket int, high binary, low binary, counts binary, nodes binary, sizes binary, centres binary, pairs binary"
PAIRS = "a long, b long, na int, nb int, star boolean, local boolean"
FEW = 8  # members of a signature that are paired with each other


def grouped(sig: np.ndarray, node: np.ndarray, size: np.ndarray, centre: np.ndarray) -> tuple[np.ndarray, ...]:
    """(nodes, sizes, group of each, members of that group, whether it holds a local centre), ordered by signature and
    node, each node once a signature."""
    order = np.lexsort((node, sig))
    s, v, n = sig[order], node[order], size[order]
    start = np.ones(len(s), bool)
    start[1:] = s[1:] != s[:-1]
    fresh = start.copy()
    fresh[1:] |= v[1:] != v[:-1]
    every = np.cumsum(start) - 1
    group = every[fresh]
    combined = np.bincount(every[centre[order]], minlength=int(start.sum())) > 0
    return v[fresh], n[fresh], group, np.bincount(group)[group] if len(group) else group, combined[group]


def fits(na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Whether sets of these sizes can be similar."""
    return (na * DEN >= nb * NUM) & (nb * DEN >= na * NUM)


def pairs_of(sig: np.ndarray, node: np.ndarray, size: np.ndarray, centre: np.ndarray) -> tuple[np.ndarray, ...]:
    """(a, b, na, nb, star): pairs of small groups that fit, and the stars of large ones; distinct.

    A group with a local centre is large whatever is left of it: what hangs from the centre belongs to it too.
    """
    v, n, group, members, combined = grouped(sig, node, size, centre)
    out = []
    small = (members <= FEW) & ~combined
    vs, ns, gs = v[small], n[small], group[small]
    for step in range(1, FEW):
        same = np.flatnonzero(gs[step:] == gs[:-step]) if len(gs) > step else np.zeros(0, np.int64)
        same = same[fits(ns[same], ns[same + step])]
        out.append((vs[same], vs[same + step], ns[same], ns[same + step], np.zeros(len(same), bool)))
    vl, nl, gl = v[~small], n[~small], group[~small]
    if len(vl):
        first = np.searchsorted(gl, gl)
        rest = np.flatnonzero(first != np.arange(len(gl)))
        out.append((vl[first[rest]], vl[rest], nl[first[rest]], nl[rest], np.ones(len(rest), bool)))
    a, b, na, nb, star = (np.concatenate(x) for x in zip(*out, strict=True))
    _, at = np.unique(np.stack([a, b, star.astype(np.int64)]), axis=1, return_index=True)
    return a[at], b[at], na[at], nb[at], star[at]


def candidate_pairs(base: DataFrame, sketch: np.ndarray, total: int) -> DataFrame:
    """Distinct (a, b, na, nb, star, local) with a < b; star pairs may not fit in size."""
    spark = base.sparkSession
    shared = spark.sparkContext.broadcast(sketch)
    n_buckets = max(1, -(-total // BUCKET_ROWS))

    def ship(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        count = 0

        def flush() -> Iterator[pa.RecordBatch]:
            sig, node, size = (np.concatenate(x) for x in zip(*held, strict=True))
            out = {k: [] for k in ("bucket", "high", "low", "counts", "nodes", "sizes", "centres", "pairs")}

            def put(*values):
                for k, v in zip(out, values, strict=True):
                    out[k].append(v)

            order = np.lexsort((node, sig))
            sig, node, size = sig[order], node[order], size[order]
            first = np.searchsorted(sig, sig)
            members = np.bincount(first, minlength=len(sig))[first]
            centre = (members >= HOT) & (first == np.arange(len(sig)))
            hang = np.flatnonzero((members >= HOT) & (first != np.arange(len(sig))))
            if len(hang):
                stars = np.unique(np.stack([node[first[hang]], node[hang], size[first[hang]], size[hang]]), axis=1)
                stars = stars[:, stars[0] != stars[1]]
                for i in range(0, stars.shape[1], 50_000):
                    put(i // 50_000 % n_buckets, b"", b"", b"", b"", b"", b"", np.ascontiguousarray(stars[:, i : i + 50_000]).tobytes())
                gone = np.zeros(len(sig), bool)
                gone[hang] = True
                sig, node, size, centre = sig[~gone], node[~gone], size[~gone], centre[~gone]
            bucket = (sig % U64(n_buckets)).astype(np.int64)
            order = np.lexsort((node, bucket))
            cuts = np.searchsorted(bucket[order], np.arange(n_buckets + 1))
            for k in range(n_buckets):
                i = order[cuts[k] : cuts[k + 1]]
                if len(i):
                    names, at, counts = np.unique(node[i], return_index=True, return_counts=True)
                    # 48 bits of a signature tell it from the others of its bucket
                    put(k, (sig[i] >> U64(32)).astype(np.uint32).tobytes(), (sig[i] >> U64(16)).astype(np.uint16).tobytes(), counts.astype(np.uint32).tobytes(), names.tobytes(), size[i][at].astype(np.uint32).tobytes(), np.flatnonzero(centre[i]).astype(np.uint32).tobytes(), b"")
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.int32() if k == "bucket" else pa.binary()) for k, v in out.items()], names=list(out))

        for part in pieces(batches):
            h, first, node = sets_of(part.column(2))
            sig, own = signatures(h, first, shared.value)
            new = np.array([x not in seen and not seen.add(x) for x in node.tolist()], bool)
            keep = new[own]
            held.append((sig[keep], node[own[keep]], np.diff(first)[own[keep]]))
            count += int(keep.sum())
            if count >= FLUSH:
                yield from flush()
                held, count = [], 0
        if count:
            yield from flush()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, rows = None, []
        for x in batches:
            for r in x.to_pylist():
                if r["pairs"]:
                    a, b, na, nb = np.frombuffer(r["pairs"], np.int64).reshape(4, -1)
                    yield _pairs((a, b, na, nb, np.ones(len(a), bool), np.ones(len(a), bool)))
                    continue
                if r["bucket"] != bucket:
                    yield from _meet(rows)
                    bucket, rows = r["bucket"], []
                counts = np.frombuffer(r["counts"], np.uint32)
                sig = (np.frombuffer(r["high"], np.uint32).astype(np.uint64) << U64(16)) | np.frombuffer(r["low"], np.uint16).astype(np.uint64)
                centre = np.zeros(len(sig), bool)
                centre[np.frombuffer(r["centres"], np.uint32)] = True
                rows.append((sig, np.repeat(np.frombuffer(r["nodes"], np.int64), counts), np.repeat(np.frombuffer(r["sizes"], np.uint32).astype(np.int64), counts), centre))
        yield from _meet(rows)

    met = base.mapInArrow(ship, PACKED).repartition(n_buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(meet, PAIRS)
    return met.groupBy("a", "b").agg(F.max("na").alias("na"), F.max("nb").alias("nb"), F.max("star").alias("star"), F.max("local").alias("local"))


def _pairs(columns: tuple[np.ndarray, ...]) -> pa.RecordBatch:
    types = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.bool_()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["a", "b", "na", "nb", "star", "local"])


def _meet(rows: list[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
    if not rows:
        return
    columns = pairs_of(*(np.concatenate(x) for x in zip(*rows, strict=True)))
    for i in range(0, len(columns[0]), 100_000):
        part = tuple(c[i : i + 100_000] for c in columns)
        yield _pairs((*part, np.zeros(len(part[0]), bool)))


def fingerprints(h: np.ndarray) -> np.ndarray:
    """Sorted 16-bit fingerprints, or 32-bit ones of a large set, of the hashes in one half of the domain.

    The overlap of two sets is at most that of these, plus what the smaller rest could share.
    """
    half = h[h & U64(1) == 0]
    return np.sort((half >> U64(7)).astype(np.uint16 if len(h) < 3000 else np.uint32))


def overlap(p: np.ndarray, q: np.ndarray) -> int:
    """Size of the intersection of two sorted multisets."""
    if p.dtype != q.dtype:
        p, q = np.sort(p.astype(np.uint16)), np.sort(q.astype(np.uint16))
    if len(p) > len(q):
        p, q = q, p
    # the i-th equal value of p is matched if q holds that value more than i times
    rank = np.arange(len(p)) - np.searchsorted(p, p, side="left")
    return int((np.searchsorted(q, p, side="right") - np.searchsorted(q, p, side="left") > rank).sum())


def sets_for(base: DataFrame, wanted: DataFrame, exact: bool) -> DataFrame:
    """node, shingles of the wanted (doc_id, h, node): sorted 64-bit hashes if exact, else fingerprints.

    A bitmap over the ids lets the executors pass over most other texts; the join decides.
    """
    spark = base.sparkSession
    known = KeyFilter(wanted, "doc_id", "h")
    shared = spark.sparkContext.broadcast(known.bits)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            b = b.filter(pa.array(bit_mask(shared.value, b.column(3))))
            for part in pieces([b]):
                h, first, node = sets_of(part.column(2))
                own = [h[first[d] : first[d + 1]] for d in range(part.num_rows)]
                blobs = [(x if exact else fingerprints(x)).tobytes() for x in own]  # the item size follows from n
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(node), pa.array(np.diff(first).astype(np.int32)), pa.array(blobs, pa.binary())], names=["doc_id", "h", "node", "n", "shingles"])

    rows = base.select("doc_id", "h", "text", known.place().alias("p")).mapInArrow(emit, "doc_id long, h long, node long, n int, shingles binary")
    return rows.join(wanted, ["doc_id", "h", "node"], "left_semi").select("node", "n", "shingles")


def compared(pairs: DataFrame, sets: DataFrame, exact: bool) -> DataFrame:
    """a, b, distance (a lower bound of the Jaccard distance, or the distance if exact), linked (or: could be)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            na, nb = x.column(2).to_numpy().astype(np.int64), x.column(3).to_numpy().astype(np.int64)
            both = []
            for p, q, m, n in zip(x.column(4), x.column(5), na.tolist(), nb.tolist(), strict=True):
                x0, x1 = (np.frombuffer(z.as_buffer(), np.uint64 if exact else np.uint16 if k < 3000 else np.uint32) for z, k in ((p, m), (q, n)))
                both.append(overlap(x0, x1) + (0 if exact else min(m - len(x0), n - len(x1))))
            i = np.array(both, np.int64)
            u = np.maximum(na + nb - i, 1)
            yield pa.RecordBatch.from_arrays([x.column(0), x.column(1), pa.array(1 - i / u), pa.array(DEN * i >= NUM * u)], names=["a", "b", "distance", "linked"])

    left = sets.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("shingles").alias("p"))
    right = sets.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("shingles").alias("q"))
    return pairs.select("a", "b").join(right, "b").join(left, "a").select("a", "b", "na", "nb", "p", "q").mapInArrow(emit, "a long, b long, distance double, linked boolean").distinct()


def verified(base: DataFrame, nodes: DataFrame, pairs: DataFrame) -> DataFrame:
    """a, b, low, high (bounds of the distance), linked of all pairs; fingerprints first, then exactly."""

    def sets(of: DataFrame, exact: bool) -> DataFrame:
        ends = of.select(F.col("a").alias("node")).union(of.select("b")).distinct()
        return written(sets_for(base, written(ends.join(nodes, "node").select("doc_id", "h", "node"), "wanted"), exact), "sets")

    rough = written(compared(pairs, sets(pairs, False), False), "rough")
    open_ = rough.where("linked")
    final = compared(open_, sets(open_, True), True)
    sure = rough.where(~F.col("linked")).select("a", "b", F.col("distance").alias("low"), F.lit(1.0).alias("high"), "linked")
    return written(sure.unionByName(final.select("a", "b", F.col("distance").alias("low"), F.col("distance").alias("high"), "linked")), "verified")


def components(links: DataFrame) -> DataFrame:
    """node, label (the smallest node it is connected with) of all ends of links (a, b)."""
    both = written(links.select("a", "b").union(links.select("b", "a")).distinct(), "links")
    labels = written(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.col("node")).alias("label")), "labels")
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        step = labels.join(near, "node", "left").select("node", "label", F.least("label", "near").alias("next"))
        jump = labels.select(F.col("node").alias("next"), F.col("label").alias("far"))
        step = written(step.join(jump, "next", "left").select("node", F.col("label").alias("old"), F.least("next", "far").alias("label")), "labels")
        labels = step.select("node", "label")
        if step.where("old <> label").isEmpty():
            return labels


def labelled(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(doc_id, h, n, label of rows with shingles, equal labels being one component; doc_id, h, n of the other rows).

    A null id is NO_ID here; h is xxhash64 of the text.
    """
    base = docs.select(F.coalesce("doc_id", F.lit(NO_ID)).alias("doc_id"), F.xxhash64("text").alias("h"), F.coalesce("text", F.lit("")).alias("text"))
    rows, sketch = profile(base)
    nodes = rows.where("n > 0").groupBy("node").agg(F.min(F.struct("doc_id", "h")).alias("r"), F.max("n").alias("n")).select("node", "n", "r.doc_id", "r.h")
    total = int((nodes.agg(F.sum("n")).first()[0] or 0) * 0.5) + 1
    pairs = written(candidate_pairs(base, sketch, total), "pairs")
    checked = verified(base, nodes, pairs.where(FITS))
    labels = components(checked.where("linked"))
    more = star_links(base, nodes, pairs, labels)
    if more is not None and not more.isEmpty():
        labels = components(checked.where("linked").select("a", "b").union(more))
    named = skew_join(rows.where("n > 0"), labels, ["node"], "left").select("doc_id", "h", "n", F.coalesce("label", "node").alias("label"))
    return named, rows.where("n = 0").select("doc_id", "h", "n")


def similar(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id: the op9 contract."""
    named, wordless = labelled(docs)
    smallest = named.groupBy("label").agg(F.min(F.when(F.col("doc_id") != NO_ID, F.col("doc_id"))).alias("component_id"))
    real = F.when(F.col("doc_id") != NO_ID, F.col("doc_id")).alias("doc_id")
    linked = skew_join(written(named, "named"), smallest, ["label"]).select(real, F.col("n").alias("n_shingles"), "component_id")
    return linked.unionByName(wordless.select(real, F.col("n").alias("n_shingles"), real.alias("component_id")))


def representatives(docs: DataFrame) -> DataFrame:
    """doc_id (NO_ID for null), h, copies: the row that stands for each component, and how many rows are equal to it.

    It is the row of the smallest id that is not null, then of the smallest h. Rows without words are alone, each of
    them stands: their copies count as 1.
    """
    named, wordless = labelled(docs)
    keys = named.groupBy("label", "doc_id", "h").agg(F.count(F.lit(1)).alias("copies"))
    first = keys.groupBy("label").agg(F.min(F.struct(F.col("doc_id") == NO_ID, "doc_id", "h", "copies")).alias("r"))
    return first.select("r.doc_id", "r.h", "r.copies").unionByName(wordless.select("doc_id", "h", F.lit(1).cast("long").alias("copies")).distinct())


FITS = f"na * {DEN} >= nb * {NUM} AND nb * {DEN} >= na * {NUM}"


def star_links(base: DataFrame, nodes: DataFrame, pairs: DataFrame, labels: DataFrame) -> DataFrame | None:
    """Links (a, b) between members of one star that are not connected yet; None if every star is one component.

    Members are cut into blocks and each two blocks of a star are one task's tile. There a pass over posting lists
    counts the overlap of a set with all others, and only links that connect two components of the tile leave it.
    """
    star = pairs.where("star").select("a", "b")
    # what hangs from a local centre belongs to every star that holds the centre; such stars have all their members as rows
    local = pairs.where("local").select(F.col("a").alias("m"), "b")
    through = star.select("a", F.col("b").alias("m")).join(local, "m").select("a", "b")
    member = star.union(through).union(star.select("a", F.col("a").alias("b"))).distinct()
    member = member.join(labels.withColumnRenamed("node", "b"), "b", "left").select("a", "b", F.coalesce("label", "b").alias("label"))
    member = written(member, "members")
    split = member.groupBy("a").agg(F.count(F.lit(1)).alias("m"), F.min("label").alias("l0"), F.max("label").alias("l1")).where("l0 <> l1").select("a", F.ceil(F.col("m") / TILE).cast("int").alias("blocks"))
    member = member.join(split, "a").withColumn("own", F.pmod(F.xxhash64("b"), F.col("blocks")).cast("int"))
    member = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tiles = written(member.select("a", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.col("b").alias("node"), "label"), "tiles")
    if tiles.isEmpty():
        return None
    wanted = written(tiles.select("node").distinct().join(nodes, "node").select("doc_id", "h", "node"), "wanted")
    sets = written(sets_for(base, wanted, True), "sets").select("node", "shingles").dropDuplicates(["node"])
    return written(tiles.join(sets, "node").groupBy("a", "i", "j").applyInPandas(tile_links, "a long, b long"), "links")


TILE = 512  # members of a star in a block


def tile_links(rows: pd.DataFrame) -> pd.DataFrame:
    """Links that connect components within the rows (node, label, shingles)."""
    sets = [np.frombuffer(x, np.uint64) for x in rows["shingles"]]
    node, label = rows["node"].to_numpy(), rows["label"].to_numpy()
    n = np.array([len(x) for x in sets])
    owner = np.repeat(np.arange(len(sets)), n)
    _, column = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(column, kind="stable")
    holders = owner[order]
    start = np.searchsorted(column[order], np.arange(column.max() + 2))
    first = np.concatenate([[0], np.cumsum(n)])
    names, component = np.unique(label, return_inverse=True)
    parent = list(range(len(names)))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for x in range(len(sets)):
        own = column[first[x] : first[x + 1]]
        lengths = start[own + 1] - start[own]
        at = np.repeat(start[own] - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths) + np.arange(lengths.sum())
        both = np.bincount(holders[at], minlength=len(sets))
        for y in np.flatnonzero((DEN * both >= NUM * (n + n[x] - both)) & (component != component[x])).tolist():
            p, q = root(component[x]), root(component[y])
            if p != q:
                parent[p] = q
                out.append((node[x], node[y]))
    return pd.DataFrame(out, columns=["a", "b"], dtype="int64")
