"""Nearest neighbours by multi-index hashing.

Vectors become binary codes: several orthogonal rotations, learned on a bounded sample so that rotated coordinates lie close
to their signs, give one bit a coordinate. A code is cut into substrings of eight bits, each with its own table
of rows by value. Two codes within Hamming radius r agree within r // m bits in one of m substrings
(pigeonhole), so probing the buckets within that distance retrieves every code within the radius; those that pass the full
distance are scored with the original vectors in double precision. The radius is chosen on the sample so that
it holds nearly all true neighbours.

The index is cut into blocks of rows and the queries into blocks too; a task searches one block of each, so memory
is bounded, and the best of each block are merged per query. Every row is indexed. A row is shipped once a block of
queries and a query once a block of rows, so blocks grow with the table, from what keeps a small cluster busy to what
a task can hold.

Defined cases: vectors that are null, zero, of another length than most, or hold null or non-finite components
take no part; equal scores go to the smaller id; repeated ids are separate candidates; a query with fewer
candidates than wanted, or whose radius holds fewer than wanted, is searched exhaustively.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

K = 20
EVERY = 20  # queries: ids divisible by this
SAMPLE_ROWS = 6000  # vectors read to learn rotations and radius
ROTATIONS = 2
ROUNDS = 30
SHARE = 0.97  # of true neighbours in the sample that the radius holds
LEAST_ROWS, MOST_ROWS = 8192, 1 << 16  # of a block; between them, BLOCKS of rows
BLOCKS = 512


class Coder:
    """Learned rotations and the search radius of a dimension."""

    def __init__(self, sample: np.ndarray, k: int = K, seed: int = 3):
        rng = np.random.default_rng(seed)
        x = sample / np.linalg.norm(sample, axis=1, keepdims=True)
        self.mean = x.mean(0)
        d = x.shape[1]
        y = x - self.mean
        self.rotations = []
        for _ in range(ROTATIONS):
            r, _ = np.linalg.qr(rng.normal(size=(d, d)))
            for _ in range(ROUNDS):  # alternate between signs and the rotation that fits them best
                u, _, v = np.linalg.svd(np.sign(y @ r).T @ y)
                r = (u @ v).T
            self.rotations.append(r)
        self.bits = -(-d * ROTATIONS // 8) * 8
        codes = self.codes(sample)
        some = rng.permutation(len(x))[:200]
        sims = sample[some] @ sample.T
        sims[np.arange(len(some)), some] = -np.inf
        kk = min(k, len(x) - 1)
        near = np.argpartition(-sims, kk - 1, axis=1)[:, :kk] if kk > 0 else np.zeros((len(some), 0), int)
        far = np.bitwise_count(codes[some][:, None, :] ^ codes[near]).sum(2) if kk > 0 else np.zeros((1, 1), int)
        self.radius = int(np.quantile(far, SHARE))

    def codes(self, x: np.ndarray) -> np.ndarray:
        """Rows of bytes, one bit a rotated coordinate."""
        y = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300) - self.mean
        bits = np.concatenate([(y @ r) > 0 for r in self.rotations], axis=1)
        return np.packbits(bits, axis=1)


#: Bytes within each distance of zero.
_NEAR = [np.flatnonzero(np.bitwise_count(np.arange(256, dtype=np.uint8)) <= d).astype(np.uint8) for d in range(9)]


class Tables:
    """One table a substring: rows in order of their value, and where each value starts."""

    def __init__(self, codes: np.ndarray):
        self.n, self.m = codes.shape
        self.words = np.ascontiguousarray(np.pad(codes, ((0, 0), (0, -self.m % 8)))).view(np.uint64)
        self.order = np.argsort(codes, axis=0, kind="stable").T.astype(np.int32).ravel()
        self.start = np.concatenate([np.searchsorted(np.sort(c), np.arange(257)) + j * self.n for j, c in enumerate(codes.T)])

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Rows whose code is within the radius."""
        reach, extra = divmod(radius, self.m)
        # substrings 0 .. extra are probed to `reach`, the others to one less: still no code within the radius escapes
        values = [(_NEAR[min(8, reach if j <= extra else reach - 1)] ^ code[j]).astype(np.int64) + 257 * j for j in range(self.m) if reach or j <= extra]
        bucket = np.concatenate(values)
        first = self.start[bucket]
        lengths = self.start[bucket + 1] - first
        ends = np.cumsum(lengths)
        at = np.arange(ends[-1]) + np.repeat(first - ends + lengths, lengths)
        hit = np.zeros(self.n, bool)
        hit[self.order[at]] = True
        rows = np.flatnonzero(hit)
        word = np.pad(code, (0, -self.m % 8)).view(np.uint64)
        return rows[np.bitwise_count(self.words[rows] ^ word).sum(1) <= radius]


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id, v (doubles) of the rows that take part, of the most frequent length."""
    v = F.transform(F.col("embedding"), lambda x: x.cast("double"))
    ok = F.col("embedding").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists("v", lambda x: x != 0)
    rows = vectors.where("vec_id IS NOT NULL").select("vec_id", "embedding", v.alias("v")).where(F.coalesce(ok, F.lit(False))).select("vec_id", "v")
    top = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return rows.where(F.size("v") == (top["n"] if top else 0))


RESULT = "query_id long, vec_id long, score double"


def blocks_of(total: int, every: int = EVERY) -> tuple[int, int]:
    """Blocks of rows and of queries for a table of so many rows; both are chosen by hash, so sizes are means."""
    size = min(MOST_ROWS, max(LEAST_ROWS, -(-total // BLOCKS)))
    return max(1, -(-total // size)), max(1, -(-total // (every * MOST_ROWS)))


def search(vectors: DataFrame, k: int = K, every: int = EVERY) -> DataFrame:
    """The op6 contract: query_id, rank, vec_id, score of the k best candidates of each query found."""
    spark = vectors.sparkSession
    rows = usable(vectors)
    total = rows.count()
    sample = np.array([r["v"] for r in rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE_ROWS).collect()], float)
    coder = Coder(sample, k) if len(sample) else None
    shared = spark.sparkContext.broadcast(coder)
    n_blocks, n_queries = blocks_of(total, every)
    block = F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)).cast("int")
    queries = rows.where(F.col("vec_id") % every == 0).select(F.pmod(F.xxhash64("vec_id"), F.lit(n_queries)).cast("int").alias("qb"), "vec_id", "v")
    left = rows.select(block.alias("b"), F.explode(F.sequence(F.lit(0), F.lit(n_queries - 1))).alias("qb"), "vec_id", "v")
    right = queries.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1)))).select("b", "qb", "vec_id", "v")

    def match(db: pd.DataFrame, qs: pd.DataFrame) -> pd.DataFrame:
        if not len(db) or not len(qs):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        model = shared.value
        order = np.argsort(db["vec_id"].to_numpy(), kind="stable")
        ids, x = db["vec_id"].to_numpy()[order], np.stack(db["v"].to_numpy())[order]
        q_ids, q = qs["vec_id"].to_numpy(), np.stack(qs["v"].to_numpy())
        tables, codes = Tables(model.codes(x)), model.codes(q)
        out = []
        for i in range(len(q)):
            near = tables.within(codes[i], model.radius)
            near = near[ids[near] != q_ids[i]]
            if len(near) < k:
                near = np.flatnonzero(ids != q_ids[i])
            score = x[near] @ q[i]
            if len(near) > 4 * k:
                floor = np.partition(score, len(score) - k)[len(score) - k]
                near = near[score >= floor - 1e-9 * abs(floor) - 1e-12]
            score = (x[near] * q[i]).sum(1)  # in double precision, the same for equal vectors
            best = np.lexsort((ids[near], -score))[:k]
            out.append((np.full(len(best), q_ids[i]), ids[near[best]], score[best]))
        a, b, c = (np.concatenate(z) for z in zip(*out, strict=True))
        return pd.DataFrame({"query_id": a, "vec_id": b, "score": c})

    found = left.groupBy("b", "qb").cogroup(right.groupBy("b", "qb")).applyInPandas(match, RESULT)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
