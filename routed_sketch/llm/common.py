"""Shared pieces of the corpus operators: written tables, byte hashing, word hashing.

Arrow string columns are viewed as one byte buffer with offsets, so hashing runs as numpy passes over many
documents at once and never per word in Python.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
CHUNK_BYTES = 1 << 20


# ---------------------------------------------------------------- written tables
def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir. Only a local master may do without the setting."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError(f"spark.checkpoint.dir is not set: executors of {master} need a shared folder for intermediate tables")
        found = "file://" + tempfile.mkdtemp(prefix="corpus-shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write df to the shared folder and read it back."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_path = path
    return out


def drop(*tables: DataFrame) -> None:
    """Delete written tables that nothing reads any more."""
    for t in tables:
        spark = t.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(t._written_path)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def parallelism(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


# ---------------------------------------------------------------- joins with very common keys
HOT_KEYS = 1000  # keys dealt by a salt at most, the most common ones
HOT_ROWS = 2000  # rows that make a key common


def skew_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """left joined with right, whose keys are unique, where a few keys may hold most rows of left.

    The rows of the most common keys are dealt over all partitions by a salt, and these few rows of right are repeated
    for each salt. Keys are marked by their hash; that a rare key shares it does no harm. A key with one in HOT_KEYS of
    the rows is always among the HOT_KEYS most common ones.
    """
    mark = F.xxhash64(*on)
    hot = [r["m"] for r in left.groupBy(mark.alias("m")).count().where(F.col("count") >= HOT_ROWS).orderBy(F.desc("count"), "m").limit(HOT_KEYS).collect()]
    if not hot:
        return left.join(right, on, how)
    salts = parallelism(left.sparkSession)
    own = F.when(mark.isin(hot), F.pmod(F.xxhash64(*left.columns), F.lit(salts))).otherwise(0).cast("int")
    every = F.when(mark.isin(hot), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    return left.withColumn("_salt", own).join(right.withColumn("_salt", F.explode(every)), [*on, "_salt"], how).drop("_salt")


# ---------------------------------------------------------------- filters sized by their keys
LEAST_BITS, MOST_BITS = 1 << 20, 1 << 27


class KeyFilter:
    """A bitmap over keys, 16 bits a key and at most MOST_BITS (16 MB), that lets executors pass over most other rows.

    It only saves work: what passes is joined exactly afterwards. With so many keys that a quarter of the bits would be
    set, there is no bitmap and every row passes on to the join.
    """

    def __init__(self, wanted: DataFrame, *columns: str, hashed: bool = False):
        """hashed: the one column is a 64-bit hash already, whose low bits are the place (places_of in numpy)."""
        n = wanted.count()
        self.columns, self.hashed = columns, hashed
        self.n_bits = min(MOST_BITS, max(LEAST_BITS, 1 << (16 * n).bit_length()))
        self.bits = None if 4 * n > self.n_bits else self._bits(wanted)

    def place(self) -> Column:
        """Place of a row's key; the bitmap functions number from 1."""
        if self.hashed:
            return F.col(self.columns[0]).bitwiseAND(F.lit(self.n_bits - 1).cast("long")) + 1
        return F.pmod(F.xxhash64(*self.columns), F.lit(self.n_bits)) + 1

    def _bits(self, wanted: DataFrame) -> np.ndarray:
        found = wanted.select(self.place().alias("p")).groupBy(F.expr("bitmap_bucket_number(p)").alias("part")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(p))").alias("bits"))
        out = np.zeros(self.n_bits // 8, np.uint8)
        for r in found.collect():  # n_bits / 32768 rows of 4 KB at most
            own = np.frombuffer(bytes(r["bits"]), np.uint8)
            out[(r["part"] - 1) * 4096 : (r["part"] - 1) * 4096 + len(own)] = own
        return out


def places_of(hashes: np.ndarray, n_bits: int) -> pa.Array:
    return pa.array((hashes & U64(n_bits - 1)).astype(np.int64) + 1)


def bit_mask(bits: np.ndarray | None, places: pa.Array) -> np.ndarray:
    """Which places are set; without a bitmap, all."""
    if bits is None:
        return np.ones(len(places), bool)
    at = places.to_numpy(zero_copy_only=False) - 1
    return (bits[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1


# ---------------------------------------------------------------- bytes
def byte_view(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    column = column.cast(pa.large_binary())
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]] if len(offsets) else raw[:0], offsets - offsets[0]


def pieces(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of the batches that hold about `limit` bytes of the column, or one row where that is longer."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, offsets = byte_view(batch.column(batch.schema.get_field_index(column)))
        start = 0
        while start < batch.num_rows:
            end = int(np.searchsorted(offsets, offsets[start] + limit, side="right")) - 1
            end = min(max(end, start + 1), batch.num_rows)
            yield batch.slice(start, end - start)
            start = end


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values (xor-shift and multiply)."""
    h = h ^ (h >> U64(32))
    h = h * U64(0xD6E8FEB86659FD93)
    h = h ^ (h >> U64(32))
    h = h * U64(0xD6E8FEB86659FD93)
    return h ^ (h >> U64(32))


_RNG = np.random.default_rng(20240229)
BYTE_CODE = _RNG.integers(0, 2**64, 256, dtype=np.uint64)
STEP = [U64(int(x) | 1) for x in _RNG.integers(0, 2**63, 64)]
_BASE = int(_RNG.integers(0, 2**63)) * 2 + 1
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least n of each."""
    if "up" not in _powers or len(_powers["up"]) < n:
        size = max(n, 2 * CHUNK_BYTES)
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 2**64))):
            x = np.full(size, U64(base))
            x[0] = 1
            _powers[name] = np.cumprod(x, dtype=np.uint64)
    return _powers["up"], _powers["down"]


def lower_codes() -> np.ndarray:
    """Byte codes with A-Z taken as a-z."""
    code = BYTE_CODE.copy()
    code[65:91] = code[97:123]
    return code


LOWER = lower_codes()


class Words:
    """Hashes, places and documents of the words of a piece: maximal runs of bytes that `is_word` marks.

    hash[i], start[i], end[i] (byte places in the piece), doc[i] (row in the piece), first[d] .. first[d+1].
    """

    def __init__(self, column: pa.Array, is_word: np.ndarray):
        raw, off = byte_view(column)
        self.raw, self.offsets = raw, off
        n = len(raw)
        inside = is_word[raw]
        edge = np.zeros(n + 1, bool)
        edge[off] = True
        before = np.empty(n, bool)
        after = np.empty(n, bool)
        if n:
            before[0] = False
            before[1:] = inside[:-1]
            after[-1] = False
            after[:-1] = inside[1:]
        self.start = np.flatnonzero(inside & (~before | edge[:-1]))
        self.end = np.flatnonzero(inside & (~after | edge[1:])) + 1
        up, down = powers(n)
        total = np.zeros(n + 1, np.uint64)
        np.cumsum(LOWER[raw] * up[:n], out=total[1:])
        self.hash = mix((total[self.end] - total[self.start]) * down[self.start] if n else np.zeros(0, np.uint64))
        self.first = np.searchsorted(self.start, off)
        self.doc = np.repeat(np.arange(len(off) - 1), np.diff(self.first))

    def grams(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(hashes of k words in sequence, which of them stay inside one document)."""
        w = self.hash
        n = len(w) - k + 1
        if n <= 0:
            return np.zeros(0, np.uint64), np.zeros(0, bool)
        h = np.zeros(n, np.uint64)
        for j in range(k):
            h += w[j : j + n] * STEP[j]
        return mix(h), self.doc[:n] == self.doc[k - 1 :]


def gram_hash(words: np.ndarray) -> int:
    """Words.grams for one whole sequence."""
    h = U64(0)
    with np.errstate(over="ignore"):
        for j, w in enumerate(words):
            h = h + w * (STEP[j] if j < len(STEP) else U64(2 * j + 3))
    return int(mix(np.array([h], np.uint64))[0])


def is_word_table(separators: list[int]) -> np.ndarray:
    table = np.ones(256, bool)
    table[separators] = False
    return table


def batch_of(schema: pa.Schema, **columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, f.type) for f, x in ((f, columns[f.name]) for f in schema)], schema=schema)
