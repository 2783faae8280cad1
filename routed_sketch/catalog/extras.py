"""Saved sketches, Python functions over dense arrays, late rows, quantiles."""

from __future__ import annotations

import functools
import tempfile
import uuid
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from ..operators import countmin, kernels, replay
from ..plans import layouts, sqlapi
from ..sources import store, tables
from ..streaming import sketches
from .base import CFG, cells_sql, group_sql, layout_sql, query, stream, stream_sql, universe, with_s

_S = stream_sql()
_OWNED = f"SELECT * FROM {cells_sql('s', CFG, group_sql('owner', CFG))}"


def _folder(spark) -> str:
    """A new folder that all executors share, where the cluster names one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir is not set: a cluster needs a shared folder for saved sketches")
        base = "file://" + tempfile.gettempdir()
    return f"{base.rstrip('/')}/sketch-{uuid.uuid4().hex}"


@query("store_roundtrip", with_s(_S, _OWNED))
def _(spark, d):
    path = _folder(spark)
    store.save(layouts.build(stream(spark, d), CFG, "owner"), path, "owner")
    return store.load(spark, path, "owner")


@query("store_incremental", f"SELECT * FROM {cells_sql('(SELECT user_id AS key, 1 AS weight FROM events)', CFG, group_sql('owner', CFG))}")
def _(spark, d):
    """Three slices of the events as deltas, compacted into one version."""
    path, s = _folder(spark), tables.event_stream(spark, d, CFG.T)
    for v in range(3):
        store.save(layouts.build(s.where(F.col("seq") % 3 == v), CFG, "owner"), path, "owner", v)
    store.compact(spark, path, "owner", [0, 1, 2], 3)
    return store.load(spark, path, "owner", [3])


@query("store_one_owner", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG)} WHERE key % 4 = 1"))
def _(spark, d):
    """Queries of one owner's keys read that owner's folder only."""
    path, s = _folder(spark), stream(spark, d)
    store.save(layouts.build(s, CFG, "owner"), path, "owner")
    cells = store.load(spark, path, "owner").where("grp = 1")
    return layouts.query(universe(s).where("key % 4 = 1"), cells, CFG, "owner").select("key", "est")


@query("sql_functions", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG)} WHERE key < 500"))
def _(spark, d):
    s = stream(spark, d)
    sqlapi.register(spark, layouts.build(s, CFG, "owner"), CFG, "sketch_cells_catalog")
    s.select("key").distinct().where("key < 500").createOrReplaceTempView("asked_catalog")
    return spark.sql("SELECT key, routed_estimate(key) AS est FROM asked_catalog")


@query("udaf_cms", with_s(tables.line_stream_sql("l_suppkey", 4), f"SELECT grp AS sub, row, bucket, cnt FROM {cells_sql('s', CFG, 'sub')}"))
def _(spark, d):
    """A grouped-aggregate pandas UDF; it sees whole groups, so keys are combined before. The relational build is the better way."""
    cfg = CFG

    @F.pandas_udf("array<bigint>")
    def cms(key: pd.Series, n: pd.Series) -> list:
        out = [np.bincount(cfg.family.numpy(key.to_numpy(), r, cfg.buckets), n.to_numpy(), cfg.buckets).astype(np.int64) for r in range(cfg.rows)]
        return np.concatenate(out).tolist()

    each = countmin.combine(tables.line_stream(spark, d, "l_suppkey", 4), F.col("sub"))
    return countmin.to_cells(each.groupBy("grp").agg(cms("key", "n").alias("counters")), cfg).withColumnRenamed("grp", "sub")


class _Cells:
    def eval(self, grp: int, counters: list):
        for i, n in enumerate(counters):
            if n:
                yield grp, i // CFG.buckets, i % CFG.buckets, int(n)


@query("udtf_cells", with_s(tables.line_stream_sql("l_suppkey", 4), f"SELECT * FROM {cells_sql('s', CFG, group_sql('owner', CFG))}"))
def _(spark, d):
    """A Python table function over dense arrays, used laterally."""
    spark.udtf.register("cells_of_array", F.udtf(_Cells, returnType="grp int, row int, bucket long, cnt long"))
    countmin.dense(layouts.build(tables.line_stream(spark, d, "l_suppkey", 4), CFG, "owner"), CFG, CFG.T).createOrReplaceTempView("dense_catalog")
    return spark.sql("SELECT c.* FROM dense_catalog d, LATERAL cells_of_array(d.grp, d.counters) c")


@query("stream_delta_cells", f"SELECT * FROM {cells_sql('(SELECT user_id AS key, 1 AS weight FROM events)', CFG, group_sql('owner', CFG))}")
def _(spark, d):
    """The events as a file stream whose micro-batches add delta cells; what is saved equals one batch build."""
    path, ck = _folder(spark), _folder(spark)
    schema = tables.table(spark, d, "events").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    sketches.delta_cells(sketches.events(source, CFG.T), CFG, path, ck).trigger(availableNow=True).start().awaitTermination()
    return sketches.read_cells(spark, path)


# arrival is delayed by a hash; a row is late if an event more than an hour newer has arrived in an earlier slice of 1,000
_LATE = """WITH a AS (SELECT event_id, CAST(floor(epoch(ts)) AS BIGINT) AS t0, user_id, (event_id + (event_id * 7919) % 500) // 1000 AS slice FROM events),
m AS (SELECT slice, max(t0) AS top FROM a GROUP BY slice), w AS (SELECT slice, max(top) OVER (ORDER BY slice ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM m)
SELECT slice, count(*) AS n, count(*) FILTER (t0 + 3600 < seen) AS late FROM a JOIN w USING (slice) GROUP BY slice"""


@query("stream_late", _LATE)
def _(spark, d):
    from pyspark.sql import Window

    a = tables.table(spark, d, "events").select(F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t0"), F.floor((F.col("event_id") + F.col("event_id") * 7919 % 500) / 1000).alias("slice"))
    m = a.groupBy("slice").agg(F.max("t0").alias("top"))
    w = m.withColumn("seen", F.max("top").over(Window.partitionBy().orderBy("slice").rowsBetween(Window.unboundedPreceding, -1))).select("slice", "seen")
    return a.join(F.broadcast(w), "slice").groupBy("slice").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("t0") + 3600 < F.col("seen")).alias("late"))


_LEVELS = f"(SELECT grp AS level, row, bucket, cnt FROM {cells_sql('(SELECT l_suppkey >> level AS key, 1 AS weight, level FROM lineitem, range(8) t(level))', CFG, 'level')})"


@query("x02_quantile", f"""WITH RECURSIVE c AS MATERIALIZED (SELECT * FROM {_LEVELS} l0), n AS (SELECT count(*) AS n FROM lineitem),
e AS (SELECT k.level, k.node, min(coalesce(c.cnt, 0)) AS est FROM (SELECT level, node, hp.row, {CFG.family.sql('node', 256)} AS bucket FROM range(8) l(level), range(256) x(node), (VALUES {CFG.family.values_sql()}) hp(row, a, b)) k LEFT JOIN c USING (level, row, bucket) GROUP BY ALL),
walk(q, level, node, rest) AS (SELECT q, 7, 0::BIGINT, q * n FROM n, (VALUES (0.25::DOUBLE), (0.5::DOUBLE), (0.75::DOUBLE)) v(q)
 UNION ALL SELECT q, w.level - 1, CASE WHEN rest <= est THEN 2 * w.node ELSE 2 * w.node + 1 END, CASE WHEN rest <= est THEN rest ELSE rest - est END FROM walk w JOIN e ON e.level = w.level - 1 AND e.node = 2 * w.node)
SELECT q, node AS key FROM walk WHERE level = 0""")
def _(spark, d):
    """Quantiles of keys below 128 by descent through dyadic levels: go left while the left half's estimate holds the rank."""
    rows = tables.table(spark, d, "lineitem").select("l_suppkey", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("level"))
    cells = countmin.build(rows.select(F.expr("shiftright(l_suppkey, level)").alias("key"), F.lit(1).cast("long").alias("weight"), "level"), CFG, F.col("level"))
    arrays = countmin.small(countmin.dense(cells, CFG, 8), 8, CFG.cells * 8)
    n = tables.table(spark, d, "lineitem").agg(F.count(F.lit(1)).cast("double").alias("n"))
    at = spark.createDataFrame([(0.25,), (0.5,), (0.75,)], "q double").crossJoin(F.broadcast(n)).select("q", F.lit(0).cast("long").alias("node"), (F.col("q") * F.col("n")).alias("rest"))
    for level in range(6, -1, -1):
        left = at.withColumns({"grp": F.lit(level), "key": F.col("node") * 2}).join(arrays, "grp").withColumn("est", countmin.estimate(F.col("counters"), F.col("key"), CFG))
        down = F.col("rest") <= F.col("est")
        at = left.select("q", F.when(down, F.col("key")).otherwise(F.col("key") + 1).alias("node"), F.when(down, F.col("rest")).otherwise(F.col("rest") - F.col("est")).alias("rest"))
    return at.select("q", F.col("node").alias("key"))


# ---------------------------------------------------------------- kernels through layouts, schedules
_SUPP4 = tables.line_stream_sql("l_suppkey", 4)
_NARROW = replace(CFG, buckets=32)


@query("x01_count_min_by_layout", with_s(_SUPP4, " UNION ALL ".join(f"SELECT '{n}' AS layout, key, est FROM {layout_sql(n, _NARROW)} x{i}" for i, n in enumerate(layouts.PLAIN))))
def _(spark, d):
    """The count-min kernel through every layout by way of the kernel protocol."""
    s = tables.line_stream(spark, d, "l_suppkey", 4)
    each = (kernels.through(s, universe(s), _NARROW, n, "count_min").select(F.lit(n).alias("layout"), "key", "est") for n in layouts.PLAIN)
    return functools.reduce(lambda a, b: a.unionByName(b), each)


for kind in ("conservative", "signed"):

    @query(f"x01_{kind}_by_layout")
    def _(spark, d, kind=kind):
        """A kernel of another kind through every layout; it depends on the order or on a median, so tests mirror it in numpy."""
        s = tables.line_stream(spark, d, "l_suppkey", 4)
        each = (kernels.through(s, universe(s), _NARROW, n, kind).select(F.lit(n).alias("layout"), "key", "est") for n in layouts.PLAIN)
        return functools.reduce(lambda a, b: a.unionByName(b), each)


_OPERATIONS = tables.operations_sql(tables.event_stream_sql(4), 20_000)


@query(
    "r08_replay",
    f"""SELECT rule, schedules, inserts, answers, 0::BIGINT AS broken FROM (VALUES {', '.join(f"('{rule}')" for rule in replay.RULES)}) r(rule),
 (SELECT count(DISTINCT seq // 240) AS schedules, count(*) FILTER (op = 'I') AS inserts, count(*) FILTER (op = 'Q') AS answers FROM {_OPERATIONS} o)""",
)
def _(spark, d):
    """Claims under seeded schedules of four workers, over all events: 240 in sequence a schedule, a fifth of them queries, and
    ten groups of users as keys, so that workers meet on them."""
    stream = tables.event_stream(spark, d, 4).withColumn("key", F.pmod("key", F.lit(10)))
    return replay.replayed_operations(tables.operations(stream, 20_000))
