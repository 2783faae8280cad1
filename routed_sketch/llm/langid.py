"""Language identification by prediction by partial matching (PPM) with frozen statistics.

Each language has a context tree over bytes of orders 0 to 3, learned from a bounded sample of labelled rows. All bytes
that occur in the sample are symbols; a byte that never occurs there escapes from every context, and no context holds it,
so that all such bytes can share one symbol without changing a code length. The place before a text has a symbol of its own.
A byte that its context has seen costs -log(count / (total + kinds)); otherwise the escape costs
-log(kinds / (total + kinds)) and the next shorter context is asked, down to a uniform code over 256 bytes.
Since the statistics never change while scoring, the cost of each (context, byte) is tabulated once for every
context of the union tree, and a whole text is scored by table lookups: the code length is exact, not sampled.

Defined cases: a text that is null or has no letter gives `und` with score 0. A corpus without one labelled row
gives `und` for all; a null doc_id stays null, is not held out and never learned from; of equal ids with one lang the smallest
text is learned from; a row of any length is scored whole, repeated rows each. Ties of code length go to the language that sorts first. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import byte_view, pieces

ORDER = 3
SAMPLE_PER_LANG = 200  # labelled documents read per language
LETTER = regex.compile(r"\p{L}")


def training_rows(docs: DataFrame, per_lang: int = SAMPLE_PER_LANG) -> DataFrame:
    """A bounded, repeatable sample of labelled rows: the lowest id hashes of each language."""
    rows = docs.where("lang IS NOT NULL AND crc32(cast(doc_id AS string)) % 3 <> 1 AND text IS NOT NULL")
    chosen = (
        rows.select("doc_id", "lang", F.xxhash64("doc_id").alias("h"))
        .withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h", "doc_id")))
        .where(F.col("r") <= per_lang)
        .select("doc_id", "lang")
    )
    # one text an id, so that what is collected stays bounded
    return rows.join(F.broadcast(chosen.distinct()), ["doc_id", "lang"], "left_semi").groupBy("lang", "doc_id").agg(F.min("text").alias("text"))


class Trees:
    """The context trees of all languages, as one table of costs per (context, next byte, language)."""

    def __init__(self, samples: dict[str, list[bytes]]):
        self.langs = sorted(samples)
        streams = {lang: [np.frombuffer(t, np.uint8) for t in samples[lang] if t] for lang in self.langs}
        seen = np.bincount(np.concatenate([p for parts in streams.values() for p in parts] or [np.zeros(1, np.uint8)]), minlength=256)
        alphabet = np.flatnonzero(seen)
        a = self.a = len(alphabet) + 2
        self.start = a - 2  # the place before a text; a - 1 stands for all bytes out of the sample
        self.code = np.full(256, a - 1, np.int64)
        self.code[alphabet] = np.arange(a - 2)
        grams = {lang: [self._grams(parts, o) for o in range(ORDER + 1)] for lang, parts in streams.items()}
        # contexts that have a row of costs: all of orders 0 and 1, those that were seen of the others
        rows = [np.arange(a**o) if o < 2 else np.unique(np.concatenate([grams[lang][o][0] // a for lang in self.langs])) for o in range(ORDER + 1)]
        below, tables = np.full((1, a, len(self.langs)), np.log(256.0), np.float32), []
        for o, contexts in enumerate(rows):
            # the next shorter context of one that was seen was seen too
            cost = below[np.searchsorted(rows[o - 1], contexts % a ** (o - 1))] if o else below.copy()
            for i, lang in enumerate(self.langs):
                keys, n = grams[lang][o]
                count = np.zeros((len(contexts), a), np.float32)
                count[np.searchsorted(contexts, keys // a), keys % a] = n
                total, kinds = count.sum(1, keepdims=True), (count > 0).sum(1, keepdims=True)
                with np.errstate(divide="ignore", invalid="ignore"):
                    cost[:, :, i] = np.where(total == 0, cost[:, :, i], np.where(count > 0, -np.log(count / (total + kinds)), cost[:, :, i] - np.log(kinds / (total + kinds))))
            tables.append(cost)
            below = cost
        self.rows = rows
        self.cost = np.concatenate(tables[:0:-1]).reshape(-1, len(self.langs))
        self._state = None

    @property
    def state(self) -> np.ndarray:
        """Row of the longest known suffix of each full-order context; built where it is used, 4 * (symbols ** 3) bytes, 69 MB at most."""
        if self._state is None:
            a, sizes = self.a, [len(r) for r in self.rows]
            first = np.cumsum([0, *sizes[:0:-1]])  # rows of order 3, 2, 1 follow each other
            two = (first[2] + np.arange(a**2) % a).astype(np.int32)
            two[self.rows[2]] = first[1] + np.arange(sizes[2])
            self._state = np.tile(two, a)
            self._state[self.rows[3]] = np.arange(sizes[3])
        return self._state

    def _grams(self, parts, order):
        keys = []
        for p in parts:
            s = np.concatenate([np.full(ORDER, self.start), self.code[p]])
            k = np.zeros(len(p), np.int64)
            for j in range(order + 1):
                k = k * self.a + s[ORDER - order + j : ORDER - order + j + len(p)]
            keys.append(k)
        return np.unique(np.concatenate(keys or [np.zeros(0, np.int64)]), return_counts=True)

    def lengths(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Code length in nats of each document (rows) under each language (columns)."""
        n_docs = len(offsets) - 1
        c = self.code[raw]
        context = np.zeros(len(c), np.int64)
        place = np.arange(len(c)) - np.repeat(offsets[:-1], np.diff(offsets))
        for back in range(ORDER, 0, -1):
            prior = np.full(len(c), self.start)
            prior[back:] = c[:-back]
            prior[place < back] = self.start
            context = context * self.a + prior
        each = self.cost[self.state[context].astype(np.int64) * self.a + c]
        total = np.zeros((len(c) + 1, len(self.langs)))
        np.cumsum(each, axis=0, out=total[1:], dtype=np.float64)
        return total[offsets[1:]] - total[offsets[:-1]] if n_docs else np.zeros((0, len(self.langs)))


def learn(spark: SparkSession, docs: DataFrame, per_lang: int = SAMPLE_PER_LANG) -> Trees | None:
    samples: dict[str, list[bytes]] = {}
    for r in training_rows(docs, per_lang).collect():
        samples.setdefault(r["lang"], []).append(r["text"].encode("utf-8", "replace"))
    return Trees(samples) if samples else None


def identify(docs: DataFrame, trees: Trees | None) -> DataFrame:
    """doc_id, lang_pred, score for every row; score is the posterior of the shortest code under equal priors."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(trees)
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for part in pieces(batches, limit=1 << 19):
            texts = part.column(1)
            raw, offsets = byte_view(texts)
            ok = np.array([x is not None and model is not None and LETTER.search(x) is not None for x in texts.to_pylist()], bool)
            pred, scores = np.full(part.num_rows, "und", object), np.zeros(part.num_rows)
            if model is not None and ok.any():
                cost = model.lengths(raw, offsets)
                best = cost.argmin(1)
                scores = np.where(ok, 1.0 / np.exp(cost.min(1, keepdims=True) - cost).sum(1), 0.0)
                pred = np.where(ok, np.array(model.langs, object)[best], "und")
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(pred, pa.string()), pa.array(scores)], schema=schema)

    return docs.select("doc_id", "text").mapInArrow(score, "doc_id long, lang_pred string, score double")


def predict_languages(docs: DataFrame) -> DataFrame:
    """The op10 contract: doc_id, held_out, lang_pred, score."""
    out = identify(docs, learn(docs.sparkSession, docs))
    return out.select("doc_id", F.coalesce(F.expr("crc32(cast(doc_id AS string)) % 3") == 1, F.lit(False)).alias("held_out"), "lang_pred", "score")
