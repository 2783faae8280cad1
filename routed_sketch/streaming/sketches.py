"""Structured Streaming: delta cells by micro-batch, owner state with queries, windows, late rows, alerts."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import ArrayType, BinaryType, LongType, StructField, StructType

from ..config import SketchConfig
from ..functions.hashing import owner
from ..operators import countmin
from ..operators.filtered import FilteredKernel
from ..operators.handoff import Buffer
from ..plans import layouts
from ..sources import store


def events(df: DataFrame, T: int) -> DataFrame:
    """(ts, seq, sub, key, weight) of an events frame, batch or stream; event time must be a plain timestamp."""
    return df.select(F.col("ts").cast("timestamp").alias("ts"), F.col("event_id").alias("seq"), F.pmod("event_id", F.lit(T)).cast("int").alias("sub"), F.col("user_id").alias("key"), F.lit(1).cast("long").alias("weight"))


def file_stream(spark, path: str, schema: StructType, files_a_batch: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream; Kafka would only change this line."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def delta_cells(stream: DataFrame, cfg: SketchConfig, path: str, checkpoint: str, layout: str = "owner"):
    """Each micro-batch adds its cells as a version; a batch that runs again overwrites its own version."""

    def add(batch: DataFrame, batch_id: int) -> None:
        cells = layouts.build(batch, cfg, layout)
        out = cells.withColumns({"layout": F.lit(layout), "version": F.lit(batch_id)}).withColumnRenamed("grp", "owner")
        out.repartition("owner").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("layout", "version", "owner").parquet(f"{path}/cells")

    return stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint)


def read_cells(spark, path: str, layout: str = "owner") -> DataFrame:
    return store.load(spark, path, layout)


ANSWER = StructType([StructField("qid", LongType()), StructField("key", LongType()), StructField("est", LongType())])
_STATE = StructType([StructField("cells", BinaryType()), StructField("hot", ArrayType(LongType())), StructField("buffers", ArrayType(LongType()))])


class OwnerProcessor(StatefulProcessor):
    """One owner as state: its kernel, its hot-key filter, and the buffers that the sub-streams fill for it.

    Rows of a micro-batch are taken in order of seq. An insert (I) goes to the buffer of its sub-stream; a buffer with f keys is
    drained through the filter into the kernel. A query (Q) waits in the mailbox and is answered at the end of the batch out of buffers, filter
    and kernel, equal keys by one search; with visible=False it is answered before the batch's inserts are taken. Both orders
    are allowed, since the rows of one micro-batch overlap. With `bare`, rows go straight to the kernel (the owner layout).
    State is a few binary columns of the size of the configuration; with ttl_ms an owner that is idle so long starts again.
    """

    def __init__(self, cfg: SketchConfig, visible: bool = True, bare: bool = False, ttl_ms: int | None = None):
        self.cfg, self.visible, self.bare, self.ttl_ms = cfg, visible, bare, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("owner", _STATE, self.ttl_ms)

    def _load(self) -> tuple[FilteredKernel, dict[int, Buffer]]:
        kernel, buffers = FilteredKernel(self.cfg, "none" if self.bare else "promote"), {}
        if self.state.exists():
            cells, hot, held = self.state.get()
            kernel.table = np.frombuffer(cells, np.int64).reshape(self.cfg.rows, self.cfg.buckets).tolist()
            kernel.hot = {k: [new, old] for k, new, old in zip(hot[::3], hot[1::3], hot[2::3], strict=True)}
            for sub, k, n in zip(held[::3], held[1::3], held[2::3], strict=True):
                buffers.setdefault(sub, Buffer(self.cfg.f)).counts[k] = n
        return kernel, buffers

    def _save(self, kernel: FilteredKernel, buffers: dict[int, Buffer]) -> None:
        hot = [x for k, (new, old) in kernel.hot.items() for x in (k, new, old)]
        held = [x for sub, b in buffers.items() for k, n in b.counts.items() for x in (sub, k, n)]
        self.state.update((np.array(kernel.table, np.int64).tobytes(), hot, held))

    def handleInputRows(self, key, rows, timerValues):
        kernel, buffers = self._load()
        batch = pd.concat(list(rows)).sort_values(["seq", "key"], kind="stable")
        asked, inserts = batch[batch.op == "Q"], batch[batch.op == "I"]

        def answer() -> pd.DataFrame:
            seen = {k: kernel.query(k) + sum(b.counts.get(k, 0) for b in buffers.values()) for k in map(int, asked["key"].unique())}
            return pd.DataFrame({"qid": asked["seq"], "key": asked["key"], "est": [seen[int(k)] for k in asked["key"]]})

        before = None if self.visible else answer()
        if self.bare:
            for k, n in inserts.groupby("key")["weight"].sum().items():
                kernel.insert(int(k), int(n))
        else:
            for sub, k, n in zip(inserts["sub"].tolist(), inserts["key"].tolist(), inserts["weight"].tolist(), strict=True):
                own = buffers.setdefault(sub, Buffer(self.cfg.f))
                if own.add(k, n):
                    for x, count in own.empty().items():
                        kernel.insert(x, count)
        self._save(kernel, buffers)
        yield answer() if before is None else before

    def close(self) -> None:
        pass


def owner_answers(ops: DataFrame, cfg: SketchConfig, visible: bool = True, bare: bool = False, ttl_ms: int | None = None) -> DataFrame:
    """Answers (qid, key, est) of an operation stream (seq, sub, key, weight, op); needs the RocksDB state store."""
    rows = ops.select(owner(F.col("key"), cfg.T, cfg.owner_kind).alias("owner"), "seq", "sub", "key", "weight", "op")
    return rows.groupBy("owner").transformWithStateInPandas(OwnerProcessor(cfg, visible, bare, ttl_ms), ANSWER, "Append", "None" if ttl_ms is None else "ProcessingTime")


def rate_stream(spark, rows_a_batch: int, universe: int, T: int) -> DataFrame:
    """A generated stream (ts, seq, sub, key, weight) with a fixed number of rows a micro-batch; keys repeat within `universe`."""
    rows = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_a_batch).load()
    return rows.select(F.col("timestamp").alias("ts"), F.col("value").alias("seq"), F.pmod("value", F.lit(T)).cast("int").alias("sub"), F.pmod(F.col("value") * 7919, F.lit(universe)).alias("key"), F.lit(1).cast("long").alias("weight"))


def windowed_cells(stream: DataFrame, cfg: SketchConfig, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Cells of each event-time window and owner; rows later than the watermark are dropped by the aggregation."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    each = stream.withWatermark("ts", late) if stream.isStreaming else stream
    each = each.select(w.alias("w"), owner(F.col("key"), cfg.T, cfg.owner_kind).alias("grp"), "weight", F.explode(countmin.spread(F.col("key"), cfg)).alias("c"))
    return each.groupBy("w", "grp", "c.row", "c.bucket").agg(F.sum("weight").alias("cnt")).select(F.unix_timestamp("w.start").alias("start"), "grp", "row", "bucket", "cnt")


def sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    each = stream.withWatermark("ts", late) if stream.isStreaming else stream
    out = each.groupBy("key", F.session_window("ts", gap).alias("w")).agg(F.sum("weight").alias("n"))
    return out.select("key", F.unix_timestamp("w.start").alias("start"), "n")


def deduplicated(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """A repeated seq counts once."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["seq"]) if stream.isStreaming else stream.dropDuplicates(["seq"])


def alerts(stream: DataFrame, share: float, length: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """(start, n, threshold): windows, their mass and the count that is a share of it."""
    each = stream.withWatermark("ts", late) if stream.isStreaming else stream
    return each.groupBy(F.window("ts", length).alias("w")).agg(F.sum("weight").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "n", (F.col("n") * share).alias("threshold"))


def key_alerts(stream: DataFrame, cfg: SketchConfig, share: float, length: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """(start, key, est): keys whose estimate in a window's owner sketches is at least a share of the window's mass.

    Works on a batch, or on each micro-batch of a stream in foreachBatch, where a window is what the batch holds of it.
    """
    each = stream.select(F.unix_timestamp(F.window("ts", length).start).alias("start"), owner(F.col("key"), cfg.T, cfg.owner_kind).alias("grp"), "key", "weight")
    per = each.groupBy("start", "grp", "key").agg(F.sum("weight").alias("n"))
    spread = F.explode(countmin.spread(F.col("key"), cfg)).alias("c")
    cells = per.select("start", "grp", "n", spread).groupBy("start", "grp", "c.row", "c.bucket").agg(F.sum("n").alias("cnt"))
    asked = per.select("start", "grp", "key", spread).select("start", "grp", "key", "c.row", "c.bucket")
    est = asked.join(cells, ["start", "grp", "row", "bucket"]).groupBy("start", "key").agg(F.min("cnt").alias("est"))
    mass = per.groupBy("start").agg(F.sum("n").alias("mass"))
    return est.join(mass, "start").where(F.col("est") >= F.col("mass") * share).select("start", "key", "est")
