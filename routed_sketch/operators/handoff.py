"""Hand-off buffers: what a sub-stream collects for an owner before it ships it.

Policies: distinct (a buffer is shipped when it holds f different keys; an ordered loop a sub-stream), rows (every so
many arrivals) and interval (by event time); the last two are plain aggregations.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions.hashing import numpy_owner, owner
from ..session import ship

FLUSHES = "owner int, sub int, flush_no long, flush_seq long, key long, cnt long, residual boolean"


class Buffer:
    """At most `capacity` different keys with their counts."""

    def __init__(self, capacity: int):
        self.capacity, self.counts = capacity, {}

    def add(self, key: int, weight: int = 1) -> bool:
        """Whether the buffer is full now."""
        self.counts[key] = self.counts.get(key, 0) + weight
        return len(self.counts) >= self.capacity

    def empty(self) -> dict[int, int]:
        out, self.counts = self.counts, {}
        return out


def flush_events(keys: DataFrame, cfg: SketchConfig) -> DataFrame:
    """FLUSHES by the distinct policy: what each (owner, sub) shipped and when, and what is left (residual)."""
    ship(keys.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        buffers: dict[tuple[int, int], Buffer] = {}
        flushed: dict[tuple[int, int], int] = {}
        for b in batches:
            sub, key, weight, seq = (b.column(i) for i in range(4))
            owners = numpy_owner(key.to_numpy(), cfg.T, cfg.owner_kind).tolist()
            rows = []
            for o, j, k, w, s in zip(owners, sub.to_pylist(), key.to_pylist(), weight.to_pylist(), seq.to_pylist(), strict=True):
                own = buffers.get((o, j))
                if own is None:
                    own = buffers[o, j] = Buffer(cfg.f)
                if own.add(k, w):
                    n = flushed.get((o, j), 0)
                    rows += [(o, j, n, s, x, c, False) for x, c in own.empty().items()]
                    flushed[o, j] = n + 1
            yield _batch(rows)
        yield _batch([(o, j, flushed.get((o, j), 0), None, x, c, True) for (o, j), own in buffers.items() for x, c in own.counts.items()])

    rows = keys.select("sub", "key", "weight", "seq").repartition(cfg.T, "sub").sortWithinPartitions("sub", "seq", "key")
    return rows.mapInArrow(run, FLUSHES)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    types = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_()]
    cols = list(zip(*rows, strict=True)) or [[]] * 7
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=[x.split()[0] for x in FLUSHES.split(", ")])


def flush_rows(keys: DataFrame, cfg: SketchConfig, every: int) -> DataFrame:
    """(owner, sub, flush_no, key, cnt, residual) with a flush every `every` arrivals at a buffer."""
    routed = keys.withColumn("owner", owner(F.col("key"), cfg.T, cfg.owner_kind))
    w = Window.partitionBy("owner", "sub")
    at = F.row_number().over(w.orderBy("seq", "key")) - 1
    each = routed.withColumn("flush_no", F.floor(at / every)).withColumn("size", F.count(F.lit(1)).over(w))
    full = (F.col("flush_no") + 1) * every <= F.col("size")
    return each.groupBy("owner", "sub", "flush_no", "key").agg(F.sum("weight").alias("cnt"), F.first(~full).alias("residual"))


def flush_intervals(keys: DataFrame, cfg: SketchConfig, slice_: Column) -> DataFrame:
    """(owner, sub, slice, key, cnt): one flush an event-time slice."""
    routed = keys.withColumn("owner", owner(F.col("key"), cfg.T, cfg.owner_kind))
    return routed.groupBy("owner", "sub", slice_.alias("slice"), "key").agg(F.sum("weight").alias("cnt"))
