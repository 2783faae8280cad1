"""Quality classifier: supervised subword embeddings.

A document is the average of learned vectors of hashed words, word pairs and character n-grams; a linear layer
with softmax gives the class. Training is plain numpy stochastic gradient descent on a bounded sample of labelled
rows. Scoring uses that the model is linear once trained: the part of a word (itself and its character n-grams)
and the part of a word pair in the difference of the two logits are single numbers, so a whole text costs one
lookup a word and one a pair.

Defined cases: null and empty texts have no features and get the score of the bias alone. Without labels of both
classes every score is the share of label 1 (0.5 without any label). Repeated labels of a document count once,
the largest wins, and of texts with one id the smallest is learned from. A null doc_id stays null and is not held out. Texts
of any length are scored whole, repeated rows each.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Words, is_word_table, pieces

DIM = 12
BUCKETS = 1 << 17
SAMPLE_ROWS = 3000  # labelled documents read for training
EPOCHS = 4
RATE = 0.8
GRAM_SIZES = (3, 4)
THRESHOLD = 0.3
WHITE = is_word_table([9, 10, 11, 12, 13, 32])


def training_rows(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """text, quality of the labelled rows with the lowest id hashes, out of the learning fold."""
    chosen = (
        labels.where("quality IS NOT NULL AND doc_id IS NOT NULL AND crc32(cast(doc_id AS string)) % 5 <> 0")
        .groupBy("doc_id")
        .agg(F.max("quality").alias("quality"))
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(rows)
    )
    # one text an id, so that what is collected stays bounded
    found = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(chosen), "doc_id")
    return found.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("quality").alias("quality"))


def word_features(word: bytes) -> list[int]:
    """Buckets of a word, of its shape and of its character n-grams with word marks."""
    marked = b"<" + word + b">"
    text = marked.decode("utf-8", "replace")
    out = [zlib.crc32(b"w" + word) % BUCKETS]
    shape = "".join("A" if c.isupper() else "a" if c.isalpha() else "0" if c.isdigit() else c for c in text[1:-1])
    out.append(zlib.crc32(b"s" + shape[:3].encode() + b"~" + shape[-3:].encode()) % BUCKETS)
    for n in GRAM_SIZES:
        out += [zlib.crc32(b"g" + text[i : i + n].encode("utf-8", "replace")) % BUCKETS for i in range(len(text) - n + 1)]
    return out


def pair_buckets(w: Words) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of each adjacent pair, its document). A word that repeats its neighbour has one bucket of its own."""
    h, ok = w.grams(2)
    bucket = (h % np.uint64(BUCKETS - 1)).astype(np.int64) + 1
    same = w.hash[:-1] == w.hash[1:] if len(w.hash) > 1 else np.zeros(0, bool)
    bucket[same] = 0
    return bucket[ok], w.doc[: len(h)][ok]


class Model:
    """Vectors of the buckets, the output layer, and what they come to once trained."""

    def __init__(self, vectors: np.ndarray, pairs: np.ndarray, out: np.ndarray, bias: np.ndarray):
        direction = out[:, 1] - out[:, 0]
        self.word_part = vectors @ direction
        self.pair_part = pairs @ direction
        self.bias = float(bias[1] - bias[0])
        self.cache: dict[int, float] = {}

    def word(self, word: bytes) -> float:
        f = word_features(word)
        return float(self.word_part[f].sum()) / len(f)

    def scores(self, column: pa.Array) -> np.ndarray:
        """Probability of label 1 of each text."""
        w = Words(column, WHITE)
        n_docs = len(w.offsets) - 1
        uniq, at, back = np.unique(w.hash, return_index=True, return_inverse=True)
        data, cache = w.raw.tobytes(), self.cache
        value = np.empty(len(uniq))
        for i, (h, j) in enumerate(zip(uniq.tolist(), at.tolist(), strict=True)):
            v = cache.get(h)
            if v is None:
                v = self.word(data[w.start[j] : w.end[j]])
                if len(cache) < 400_000:  # only saves time: an evicted word is worked out again
                    cache[h] = v
            value[i] = v
        total = np.bincount(w.doc, value[back] if len(uniq) else [], n_docs)
        bucket, doc = pair_buckets(w)
        total_pairs = np.bincount(doc, self.pair_part[bucket], n_docs)
        n = np.diff(w.first)
        logit = self.bias + total / np.maximum(n, 1) + total_pairs / np.maximum(n - 1, 1)
        return 1.0 / (1.0 + np.exp(-np.clip(logit, -50, 50)))


def train(texts: list[str], labels: list[int], epochs: int = EPOCHS, seed: int = 7) -> Model:
    """Averaged embeddings and softmax, one document a step, with a rate that falls to zero."""
    rng = np.random.default_rng(seed)
    y = np.array([1 if x else 0 for x in labels])
    vectors = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM))
    pairs = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM))
    out, bias = np.zeros((DIM, 2)), np.zeros(2)
    share = y.mean() if len(y) else 0.5
    if len(set(y.tolist())) < 2:
        s = np.clip(share, 1e-3, 1 - 1e-3) if len(y) else 0.5
        return Model(vectors * 0, pairs * 0, out, np.log([1 - s, s]))
    out += rng.normal(0, 0.1, out.shape)
    rows = []
    memo: dict[bytes, np.ndarray] = {}
    for text in texts:
        w = Words(pa.array([text]), WHITE)
        data = w.raw.tobytes()
        ids, weights = [], []
        uniq, at, count = np.unique(w.hash, return_index=True, return_counts=True)
        for j, c in zip(at.tolist(), count.tolist(), strict=True):
            word = data[w.start[j] : w.end[j]]
            if word not in memo:
                memo[word] = np.array(word_features(word))
            f = memo[word]
            ids.append(f)
            weights.append(np.full(len(f), c / len(f)))
        n = max(1, len(w.hash))
        f = np.concatenate(ids) if ids else np.zeros(0, np.int64)
        g = np.concatenate(weights) if ids else np.zeros(0)
        f, back = np.unique(f, return_inverse=True)
        g = np.bincount(back, g, len(f)) / n
        bucket, _ = pair_buckets(w)
        b, c = np.unique(bucket, return_counts=True)
        rows.append((f, g, b, c / max(1, n - 1)))
    step, steps = 0, epochs * len(rows)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            f, g, b, c = rows[i]
            rate = RATE * (1 - step / steps)
            step += 1
            x = g @ vectors[f] + c @ pairs[b]
            z = x @ out + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            back = out @ p
            out -= rate * np.outer(x, p)
            bias -= rate * 0.1 * p
            vectors[f] -= rate * np.outer(g, back)
            pairs[b] -= rate * np.outer(c, back)
    return Model(vectors, pairs, out, bias)


def learn(spark: SparkSession, docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Model:
    sample = sorted((r["doc_id"], r["text"], r["quality"]) for r in training_rows(docs, labels, rows).collect())
    return train([t for _, t, _ in sample], [q for _, _, q in sample])


def score_quality(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches):
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(shared.value.scores(part.column(1)))], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(score, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The op1 contract: doc_id, held_out, score, predicted."""
    out = score_quality(docs, learn(docs.sparkSession, docs, labels))
    return out.select("doc_id", F.coalesce(F.expr("crc32(cast(doc_id AS string)) % 5") == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
