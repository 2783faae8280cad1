"""Answering queries: coalescing, as-of answers, consistency checks, and the ordered engine."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions.hashing import owner
from ..plans import layouts
from . import countmin, filtered, handoff


def coalesced(asked: DataFrame, cfg: SketchConfig, epoch: Column | None = None) -> DataFrame:
    """One search for all queries of a key that are pending at one owner in one epoch."""
    e = F.lit(0).cast("long") if epoch is None else epoch
    return asked.groupBy(owner(F.col("key"), cfg.T, cfg.owner_kind).alias("owner"), "key", e.alias("epoch")).agg(F.count(F.lit(1)).alias("pending"), F.min("seq").alias("first_qid"))


def _placed(ops: DataFrame, cfg: SketchConfig) -> DataFrame:
    each = ops.withColumn("owner", owner(F.col("key"), cfg.T, cfg.owner_kind)).select("*", F.explode(countmin.spread(F.col("key"), cfg)).alias("c"))
    return each.select("seq", "op", "key", "weight", "owner", "c.row", "c.bucket")


def asof(ops: DataFrame, cfg: SketchConfig) -> DataFrame:
    """(qid, key, est): each query Q counts the inserts I before its own seq."""
    w = Window.partitionBy("owner", "row", "bucket").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.coalesce(F.sum(F.when(F.col("op") == "I", F.col("weight")).otherwise(0)).over(w), F.lit(0))
    each = _placed(ops, cfg).withColumn("cnt", seen).where("op = 'Q'")
    return each.groupBy(F.col("seq").alias("qid"), "key").agg(F.min("cnt").alias("est"))


def asof_sliced(ops: DataFrame, cfg: SketchConfig, width: int) -> DataFrame:
    """As asof, in two levels: sums of whole slices before the query's, and its own slice by a window.

    A hot cell is spread over its slices, so no task holds all arrivals of one key.
    """
    each = _placed(ops, cfg).withColumn("slice", F.floor(F.col("seq") / width))
    added = F.when(F.col("op") == "I", F.col("weight")).otherwise(0)
    whole = each.groupBy("owner", "row", "bucket", "slice").agg(F.sum(added).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("owner", "row", "bucket").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    whole = whole.select("owner", "row", "bucket", "slice", before.alias("before"))
    w = Window.partitionBy("owner", "row", "bucket", "slice").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    own = each.withColumn("own", F.coalesce(F.sum(added).over(w), F.lit(0))).where("op = 'Q'")
    out = own.join(whole, ["owner", "row", "bucket", "slice"])
    return out.groupBy(F.col("seq").alias("qid"), "key").agg(F.min(F.col("own") + F.col("before")).alias("est"))


def asof_exact(ops: DataFrame) -> DataFrame:
    w = Window.partitionBy("key").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.coalesce(F.sum(F.when(F.col("op") == "I", F.col("weight")).otherwise(0)).over(w), F.lit(0))
    return ops.withColumn("truth", seen).where("op = 'Q'").select(F.col("seq").alias("qid"), "key", "truth")


def regular_bounds(ops: DataFrame, lasts: int) -> DataFrame:
    """(qid, key, low, high): inserts before a query is issued, and before it ends `lasts` places later."""
    w = Window.partitionBy("key").orderBy("seq")
    n = F.when(F.col("op") == "I", F.col("weight")).otherwise(0)
    low = F.coalesce(F.sum(n).over(w.rangeBetween(Window.unboundedPreceding, -1)), F.lit(0))
    high = F.coalesce(F.sum(n).over(w.rangeBetween(Window.unboundedPreceding, lasts - 1)), F.lit(0))
    return ops.withColumns({"low": low, "high": high}).where("op = 'Q'").select(F.col("seq").alias("qid"), "key", "low", "high")


def claims(ops: DataFrame, cfg: SketchConfig) -> DataFrame:
    """(rule, broken): counts of rows that break a claim."""
    below = asof(ops, cfg).join(asof_exact(ops), ["qid", "key"]).where("est < truth").agg(F.count(F.lit(1)).alias("broken")).select(F.lit("answers below the truth").alias("rule"), "broken")
    twice = ops.groupBy("key").agg(F.countDistinct(owner(F.col("key"), cfg.T, cfg.owner_kind)).alias("n")).where("n > 1").agg(F.count(F.lit(1)).alias("broken")).select(F.lit("keys counted at two owners").alias("rule"), "broken")
    left = ops.select("sub").distinct().agg((F.lit(cfg.T).cast("long") - F.count(F.lit(1))).alias("broken")).select(F.lit("sub-streams left out").alias("rule"), "broken")
    return below.union(twice).union(left)


def flush_shape(flushes: DataFrame, stream: DataFrame, cfg: SketchConfig) -> DataFrame:
    """(rule, broken) of the distinct policy with unit weights."""
    size = flushes.groupBy("owner", "sub", "flush_no", "residual").agg(F.count(F.lit(1)).alias("n"))
    a = size.where(~F.col("residual") & (F.col("n") != cfg.f)).agg(F.count(F.lit(1)).alias("broken")).select(F.lit("flushes without f keys").alias("rule"), "broken")
    b = size.where(F.col("residual") & (F.col("n") >= cfg.f)).agg(F.count(F.lit(1)).alias("broken")).select(F.lit("residuals with f keys or more").alias("rule"), "broken")
    last = flushes.where("NOT residual").join(stream.select("sub", "key", F.col("seq").alias("flush_seq")), ["sub", "key", "flush_seq"])
    c = last.where("cnt <> 1").agg(F.count(F.lit(1)).alias("broken")).select(F.lit("flushes whose last key came before").alias("rule"), "broken")
    return a.union(b).union(c)


def handoff_stats(flushes: DataFrame) -> DataFrame:
    """Per owner: rows shipped, occurrences they stand for, flushes, occurrences a row."""
    out = flushes.where("NOT residual").groupBy("owner").agg(F.count(F.lit(1)).alias("shipped"), F.sum("cnt").alias("absorbed"), F.countDistinct(F.col("sub") * 1000000 + F.col("flush_no")).alias("flushes"))
    return out.withColumn("combine", F.round(F.col("absorbed") / F.col("shipped"), 6))


def ordered_engine(stream: DataFrame, cfg: SketchConfig) -> layouts.Routed:
    """Buffers by sub-stream, drained by owners in order of (flush_seq, sub, key) into promote filters.

    Both ordered loops run once: what they give is kept. Each is as parallel as there are sub-streams and owners; a hot
    owner is one task, since a promote filter depends on the order of its whole stream.
    """
    flushes = handoff.flush_events(stream, cfg).persist(StorageLevel.DISK_ONLY)
    drained = flushes.where("NOT residual").select("owner", "sub", "key", F.col("cnt").alias("weight"), F.col("flush_seq").alias("seq"))
    state = filtered.build_ordered(drained, cfg, F.col("owner"), "promote", order=("seq", "sub", "key")).persist(StorageLevel.DISK_ONLY)
    return layouts.Routed(cfg, filtered.hot_of(state), filtered.cells_of(state), flushes.where("residual"))
