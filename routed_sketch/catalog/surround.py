"""Operators around the sketches: scans, joins, aggregations, windows, sets, scalar functions, stream twins."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import keys
from ..functions.hashing import owner, owner_sql
from ..operators import countmin, filtered
from ..plans import layouts
from ..sources import tables
from ..streaming import sketches
from .base import CFG, TRUTH, UNIVERSE, cells_sql, group_sql, hot_sql, layout_sql, query, stream, stream_sql, truth, universe, with_s, zipf, zipf_sql

_S = stream_sql()
_SUPP = tables.line_stream_sql("l_suppkey", 4)
_OWN = layout_sql("owner", CFG)


def _t(spark, d, name):
    return tables.table(spark, d, name)


def _est(s, asked=None):
    """(key, est) of the owner layout over s."""
    arrays = countmin.dense(layouts.build(s, CFG, "owner"), CFG, CFG.T)
    q = (universe(s) if asked is None else asked).withColumn("grp", owner(F.col("key"), CFG.T))
    return countmin.query_dense(q, arrays, CFG, CFG.T).drop("grp")


# ---------------------------------------------------------------- scans and filters
@query("scan_keys", "SELECT 'l_partkey' AS source, count(*) AS n, CAST(sum(l_partkey) AS BIGINT) AS total FROM lineitem UNION ALL SELECT 'user_id', count(*), CAST(sum(user_id) AS BIGINT) FROM events")
def _(spark, d):
    one = lambda t, c: _t(spark, d, t).agg(F.count(c).alias("n"), F.sum(c).alias("total")).select(F.lit(c).alias("source"), "n", "total")
    return one("lineitem", "l_partkey").unionByName(one("events", "user_id"))


_1995 = "(SELECT l_suppkey AS key, 1::BIGINT AS weight FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01')"


@query("scan_pushdown", with_s(_1995, f"SELECT * FROM {cells_sql('s', CFG)}"))
def _(spark, d):
    rows = _t(spark, d, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1995-01-01' AND l_shipdate < TIMESTAMP_NTZ '1996-01-01'")
    return countmin.build(rows.select(F.col("l_suppkey").alias("key"), F.lit(1).cast("long").alias("weight")), CFG)


_R = "(SELECT l_suppkey AS key, 1::BIGINT AS weight FROM lineitem WHERE l_returnflag = 'R' AND l_quantity BETWEEN 10 AND 20)"


@query("filter_then_sketch", with_s(_R, f"SELECT key, est FROM {_OWN}"))
def _(spark, d):
    rows = _t(spark, d, "lineitem").where("l_returnflag = 'R' AND l_quantity BETWEEN 10 AND 20")
    return _est(rows.select(F.col("l_suppkey").alias("key"), F.lit(1).cast("long").alias("weight"))).select("key", "est")


_EWORDS = f"(SELECT {keys.fingerprint31_sql('w')} AS key, 1::BIGINT AS weight, w FROM (SELECT unnest(string_split_regex(lower(text), '{keys.WORDS}')) AS w FROM documents WHERE lang IN ('en', 'de')) WHERE w LIKE 'e%')"
_CASE = "CASE WHEN est >= 500 THEN 'hot' WHEN est >= 50 THEN 'warm' ELSE 'cold' END"


@query("filter_in_like_case", with_s(_EWORDS, f"SELECT {_CASE} AS band, count(*) AS n_keys FROM {_OWN} GROUP BY 1"))
def _(spark, d):
    w = _t(spark, d, "documents").where(F.col("lang").isin("en", "de")).select(F.explode(keys.words(F.col("text"))).alias("w")).where(F.col("w").like("e%"))
    est = _est(w.select(keys.fingerprint31(F.col("w")).alias("key"), F.lit(1).cast("long").alias("weight")))
    return est.groupBy(F.expr(_CASE).alias("band")).agg(F.count(F.lit(1)).alias("n_keys"))


@query("filter_threshold", with_s(zipf_sql(1.5), f"SELECT key, est FROM {_OWN} WHERE est >= 0.01 * (SELECT sum(weight) FROM s)"))
def _(spark, d):
    s = zipf(spark, d, 1.5)
    n = s.agg((F.sum("weight") * 0.01).alias("least"))
    return _est(s).crossJoin(F.broadcast(n)).where("est >= least").select("key", "est")


@query("project_null_keys", "SELECT coalesce(o_custkey, -1) AS key, count(*) AS n FROM lineitem LEFT JOIN (SELECT * FROM orders WHERE o_orderstatus = 'F') o ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, d):
    o = _t(spark, d, "orders").where("o_orderstatus = 'F'")
    rows = _t(spark, d, "lineitem").join(o, F.col("l_orderkey") == F.col("o_orderkey"), "left")
    return rows.groupBy(F.coalesce("o_custkey", F.lit(-1)).alias("key")).agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- joins
for hint in ("broadcast", "shuffle_hash", "merge"):

    @query("join_query_" + {"merge": "sort_merge"}.get(hint, hint), with_s(_S, f"SELECT key, est FROM {_OWN}"))
    def _(spark, d, hint=hint):
        s = stream(spark, d)
        return layouts.query(universe(s), layouts.build(s, CFG, "owner"), CFG, "owner", hint=hint).select("key", "est")


@query("join_fanout_local", with_s(_S, f"SELECT grp, count(*) AS asked, CAST(sum(est) AS BIGINT) AS total FROM (SELECT p.grp, p.est FROM (SELECT * FROM {cells_sql('s', CFG, 'sub')}) c0 RIGHT JOIN (SELECT qid, CAST(t.t AS INT) AS grp, key FROM {UNIVERSE} u, range(4) t(t)) q0 ON false, LATERAL (SELECT q0.grp, (SELECT min(coalesce(c.cnt, 0)) FROM (VALUES {CFG.family.values_sql()}) hp(row, a, b) LEFT JOIN {cells_sql('s', CFG, 'sub')} c ON c.grp = q0.grp AND c.row = hp.row AND c.bucket = {CFG.family.sql('q0.key', 256)}) AS est) p) GROUP BY grp"))
def _(spark, d):
    s = stream(spark, d)
    each = universe(s).crossJoin(F.broadcast(spark.range(4).select(F.col("id").cast("int").alias("grp"))))
    return countmin.query(each, layouts.build(s, CFG, "local"), CFG).groupBy("grp").agg(F.count(F.lit(1)).alias("asked"), F.sum("est").alias("total"))


_HOT = hot_sql("s", CFG, group_sql("owner", CFG))
for how, word in (("left_semi", "SEMI"), ("left_anti", "ANTI")):

    @query(f"join_{'semi_hot' if word == 'SEMI' else 'anti_cold'}", with_s(zipf_sql(), f"SELECT count(*) AS n, count(DISTINCT s.key) AS n_keys FROM s {word} JOIN {_HOT} h ON s.key = h.key"))
    def _(spark, d, how=how):
        s = zipf(spark, d)
        hot, _ = filtered.split_exact_top(s, CFG, owner(F.col("key"), CFG.T))
        return s.join(F.broadcast(hot.select("key")), "key", how).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("key").alias("n_keys"))


_ABSENT = "(SELECT k AS qid, k AS key FROM range(9000000, 9000200) t(k))"


@query("join_left_zero", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG, asked=_ABSENT)}"))
def _(spark, d):
    s = stream(spark, d)
    return _est(s, spark.range(9000000, 9000200).select(F.col("id").alias("qid"), F.col("id").alias("key"))).select("key", "est")


@query("join_full_compare", with_s(_SUPP, f"SELECT coalesce(t.key, l.key) AS key, truth, est FROM {TRUTH} t FULL JOIN (SELECT * FROM {_OWN} WHERE est > 600) l ON t.key = l.key"))
def _(spark, d):
    s = tables.line_stream(spark, d, "l_suppkey", 4)
    est = _est(s).where("est > 600").select("key", "est")
    return truth(s).join(est, "key", "full")


_BANDS = [(0, 3), (3, 6), (6, 12), (12, 1 << 40)]


@query("join_range_band", with_s(_S, f"SELECT lo, count(*) AS n_keys FROM {_OWN} JOIN (VALUES {', '.join(map(str, _BANDS))}) b(lo, hi) ON est >= lo AND est < hi GROUP BY lo"))
def _(spark, d):
    bands = spark.createDataFrame(_BANDS, "lo int, hi long")
    return _est(stream(spark, d)).join(F.broadcast(bands), (F.col("est") >= F.col("lo")) & (F.col("est") < F.col("hi"))).groupBy("lo").agg(F.count(F.lit(1)).alias("n_keys"))


@query("join_asof_queries", "SELECT q.event_id AS qid, coalesce(p.event_id, -1) AS last_error FROM events q ASOF LEFT JOIN (SELECT event_id, user_id % 4 AS o FROM events WHERE event_type = 'error') p ON q.user_id % 4 = p.o AND q.event_id >= p.event_id")
def _(spark, d):
    """The last row of the other side at or before each event, in two levels: inside slices of the order, and from slice to
    slice over one row each, so that no task sorts all events of an owner."""
    ev = _t(spark, d, "events").select("event_id", F.pmod("user_id", F.lit(4)).alias("o"), F.floor(F.col("event_id") / 1000).alias("slice"), F.when(F.col("event_type") == "error", F.col("event_id")).alias("hit"))
    inside = F.last("hit", ignorenulls=True).over(Window.partitionBy("o", "slice").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0))
    ends = ev.groupBy("o", "slice").agg(F.max("hit").alias("top"))
    before = F.max("top").over(Window.partitionBy("o").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1))
    out = ev.withColumn("inside", inside).join(ends.select("o", "slice", before.alias("before")), ["o", "slice"])
    return out.select(F.col("event_id").alias("qid"), F.coalesce("inside", "before", F.lit(-1)).alias("last_error"))


@query("join_interval_events", "SELECT e.event_id, count(p.event_id) AS before FROM (SELECT * FROM events WHERE event_type = 'error') e LEFT JOIN events p ON p.user_id = e.user_id AND p.ts < e.ts AND p.ts >= e.ts - INTERVAL 1 HOUR GROUP BY 1")
def _(spark, d):
    """Hours as bins: each row meets its own bin and the one before, then the exact interval."""
    ev = _t(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    hour = 3_600_000_000
    e = ev.where("event_type = 'error'").select("event_id", "user_id", F.col("at").alias("t"), F.explode(F.array(F.floor(F.col("at") / hour), F.floor(F.col("at") / hour) - 1)).alias("bin"))
    p = ev.select("user_id", F.col("at").alias("pt"), F.floor(F.col("at") / hour).alias("bin"))
    met = e.join(p, ["user_id", "bin"], "left").withColumn("hit", F.coalesce((F.col("pt") < F.col("t")) & (F.col("pt") >= F.col("t") - hour), F.lit(False)))
    return met.groupBy("event_id").agg(F.count_if("hit").alias("before"))


@query("join_size_estimate", f"SELECT CAST(min(x) AS BIGINT) AS est FROM (SELECT a.row, sum(a.cnt * b.cnt) AS x FROM {cells_sql('(SELECT l_orderkey AS key, 1 AS weight FROM lineitem)', CFG, group_sql('owner', CFG))} a JOIN {cells_sql('(SELECT o_custkey AS key, 1 AS weight FROM orders)', CFG, group_sql('owner', CFG))} b ON a.grp = b.grp AND a.row = b.row AND a.bucket = b.bucket GROUP BY a.row)")
def _(spark, d):
    one = lambda t, c: layouts.build(_t(spark, d, t).select(F.col(c).alias("key"), F.lit(1).cast("long").alias("weight")), CFG, "owner")
    a, b = one("lineitem", "l_orderkey"), one("orders", "o_custkey").withColumnRenamed("cnt", "other")
    # an estimate needs the sum over owners first, then the smallest row
    return a.join(b, ["grp", "row", "bucket"]).groupBy("row").agg(F.sum(F.col("cnt") * F.col("other")).alias("x")).agg(F.min("x").alias("est"))


# ---------------------------------------------------------------- aggregations
@query("agg_partial_final", with_s(_S, f"SELECT row, bucket, cnt FROM {cells_sql('s', CFG)}"))
def _(spark, d):
    parts = layouts.build(stream(spark, d), CFG, "local")
    return parts.groupBy("row", "bucket").agg(F.sum("cnt").alias("cnt"))


@query("agg_distinct_keys", with_s(_S, f"SELECT {owner_sql('key', 4)} AS owner, count(DISTINCT key) AS n_keys FROM s GROUP BY 1"))
def _(spark, d):
    return stream(spark, d).groupBy(owner(F.col("key"), 4).alias("owner")).agg(F.countDistinct("key").alias("n_keys"))


_MASS = f"(SELECT lang, source, len(list_filter(string_split_regex(lower(text), '{keys.WORDS}'), lambda x: x <> '')) AS n FROM documents)"
for kind, clause in (("cube_counts", "CUBE (lang, source)"), ("rollup_words", "ROLLUP (lang, source)"), ("grouping_sets", "GROUPING SETS ((lang), (source), ())")):

    @query(f"agg_{kind}", f"SELECT lang, source, CAST(sum(n) AS BIGINT) AS n FROM {_MASS} GROUP BY {clause}")
    def _(spark, d, kind=kind):
        rows = _t(spark, d, "documents").select("lang", "source", F.size(keys.words(F.col("text"))).alias("n"))
        by = {"cube_counts": rows.cube("lang", "source"), "rollup_words": rows.rollup("lang", "source")}.get(kind) or rows.groupingSets([[F.col("lang")], [F.col("source")], []], F.col("lang"), F.col("source"))
        return by.agg(F.sum("n").alias("n"))


@query("agg_rollup_sketch", f"SELECT r, row, bucket, CAST(sum(cnt) AS BIGINT) AS cnt FROM (SELECT grp % 5 AS r, row, bucket, cnt FROM {cells_sql('(SELECT c_custkey AS key, 1 AS weight, c_nationkey AS nation FROM customer)', CFG, 'nation')}) GROUP BY ROLLUP (r), row, bucket")
def _(spark, d):
    rows = _t(spark, d, "customer").select(F.col("c_custkey").alias("key"), F.lit(1).cast("long").alias("weight"), "c_nationkey")
    cells = countmin.build(rows, CFG, F.col("c_nationkey")).withColumn("r", F.col("grp") % 5)
    up = cells.groupBy("r", "row", "bucket").agg(F.sum("cnt").alias("cnt"))
    return up.unionByName(up.groupBy(F.lit(None).cast("int").alias("r"), "row", "bucket").agg(F.sum("cnt").alias("cnt")))


_OPS = tables.operations_sql(tables.event_stream_sql(4), 1000)


@query("agg_conditional", with_s(_OPS, "SELECT sub, count(*) FILTER (op = 'I') AS inserts, count(*) FILTER (op = 'Q') AS queries FROM s GROUP BY sub"))
def _(spark, d):
    ops = tables.operations(tables.event_stream(spark, d, 4), 1000)
    return ops.groupBy("sub").agg(F.count_if(F.col("op") == "I").alias("inserts"), F.count_if(F.col("op") == "Q").alias("queries"))


@query("agg_stats", with_s(zipf_sql(), f"SELECT min(e) AS low, max(e) AS high, round(avg(e), 6) AS mean, round(stddev_samp(e), 6) AS sd, round(median(e), 6) AS mid, round(quantile_cont(e, 0.95), 6) AS p95 FROM (SELECT est - truth AS e FROM {_OWN} l JOIN {TRUTH} t USING (key))"))
def _(spark, d):
    s = zipf(spark, d)
    e = _est(s).join(truth(s), "key").select((F.col("est") - F.col("truth")).alias("e"))
    return e.agg(F.min("e").alias("low"), F.max("e").alias("high"), F.round(F.avg("e"), 6).alias("mean"), F.round(F.stddev_samp("e"), 6).alias("sd"), F.round(F.median("e"), 6).alias("mid"), F.round(F.percentile("e", F.lit(0.95)), 6).alias("p95"))


# ---------------------------------------------------------------- windows and sorting
_CNT = "(SELECT key, CAST(sum(weight) AS BIGINT) AS n FROM s GROUP BY key)"


def _cnt(s):
    return s.groupBy("key").agg(F.sum("weight").alias("n"))


@query("win_rank_freq", with_s(_SUPP, f"SELECT key, n, row_number() OVER (ORDER BY n DESC, key) AS rn, rank() OVER (ORDER BY n DESC) AS rk, dense_rank() OVER (ORDER BY n DESC) AS dr, round(percent_rank() OVER (ORDER BY n DESC), 6) AS pr, ntile(4) OVER (ORDER BY n DESC, key) AS nt FROM {_CNT}"))
def _(spark, d):
    w, u = Window.partitionBy().orderBy(F.desc("n")), Window.partitionBy().orderBy(F.desc("n"), "key")
    c = _cnt(tables.line_stream(spark, d, "l_suppkey", 4))
    return c.select("key", "n", F.row_number().over(u).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.ntile(4).over(u).cast("long").alias("nt"))


@query("win_cum_share", with_s(zipf_sql(1.5), f"SELECT key, round(sum(n) OVER (ORDER BY n DESC, key ROWS UNBOUNDED PRECEDING)::DOUBLE / sum(n) OVER (), 9) AS share FROM {_CNT}"))
def _(spark, d):
    w = Window.partitionBy().orderBy(F.desc("n"), "key").rowsBetween(Window.unboundedPreceding, 0)
    return _cnt(zipf(spark, d, 1.5)).select("key", F.round(F.sum("n").over(w) / F.sum("n").over(Window.partitionBy()), 9).alias("share"))


@query("win_running_mean", with_s(zipf_sql(1.5), f"SELECT key, round(avg(n) OVER (ORDER BY n DESC, key ROWS BETWEEN 99 PRECEDING AND CURRENT ROW), 6) AS m FROM {_CNT}"))
def _(spark, d):
    return _cnt(zipf(spark, d, 1.5)).select("key", F.round(F.avg("n").over(Window.partitionBy().orderBy(F.desc("n"), "key").rowsBetween(-99, 0)), 6).alias("m"))


@query("win_range_1h", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(spark, d):
    at = F.unix_timestamp(F.col("ts").cast("timestamp"))
    return _t(spark, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(at).rangeBetween(-3600, 0)).alias("n"))


@query("win_lag_rate", "SELECT user_id, day, n, n - lag(n, 1, 0) OVER w AS up, lead(n, 1, 0) OVER w - n AS next FROM (SELECT user_id, CAST(floor(epoch(ts)) AS BIGINT) // 86400 AS day, count(*) AS n FROM events GROUP BY ALL) WINDOW w AS (PARTITION BY user_id ORDER BY day)")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("day")
    n = _t(spark, d, "events").groupBy("user_id", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 86400).alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return n.select("user_id", "day", "n", (F.col("n") - F.lag("n", 1, 0).over(w)).alias("up"), (F.lead("n", 1, 0).over(w) - F.col("n")).alias("next"))


@query("win_first_seen", with_s(tables.event_stream_sql(4), f"SELECT {owner_sql('key', 4)} AS owner, key, min(seq) AS first FROM s GROUP BY ALL"))
def _(spark, d):
    s = tables.event_stream(spark, d, 4).withColumn("owner", owner(F.col("key"), 4))
    return s.groupBy("owner", "key").agg(F.min("seq").alias("first"))


@query("topk_global", with_s(zipf_sql(1.5), f"SELECT key, n FROM {_CNT} ORDER BY n DESC, key LIMIT 50"))
def _(spark, d):
    return _cnt(zipf(spark, d, 1.5)).orderBy(F.desc("n"), "key").limit(50)


@query("topk_per_owner", with_s(zipf_sql(1.5), f"SELECT owner, key, n FROM (SELECT *, row_number() OVER (PARTITION BY owner ORDER BY n DESC, key) AS r FROM (SELECT {owner_sql('key', 4)} AS owner, key, n FROM {_CNT})) WHERE r <= 10"))
def _(spark, d):
    c = _cnt(zipf(spark, d, 1.5)).withColumn("owner", owner(F.col("key"), 4))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("owner").orderBy(F.desc("n"), "key"))).where("r <= 10").select("owner", "key", "n")


@query("sort_offset_limit", with_s(zipf_sql(1.5), f"SELECT key, n FROM {_CNT} ORDER BY n DESC, key LIMIT 20 OFFSET 30"))
def _(spark, d):
    return _cnt(zipf(spark, d, 1.5)).orderBy(F.desc("n"), "key").offset(30).limit(20)


# ---------------------------------------------------------------- sets
_W = "SELECT key_text AS w FROM %s x GROUP BY 1 HAVING count(*) >= 3"
_DOCS, _CONV = (_W % tables.word_stream_sql(t) for t in ("documents", "conversations"))
for name, word in (("set_hot_both", "INTERSECT"), ("set_new_keys", "EXCEPT"), ("set_union_all", "UNION ALL")):

    @query(name, f"SELECT w, count(*) AS n FROM (({_DOCS}) {word} ({_CONV})) GROUP BY w")
    def _(spark, d, name=name):
        one = lambda t: tables.word_stream(spark, d, t).groupBy(F.col("key_text").alias("w")).count().where("count >= 3").select("w")
        a, b = one("documents"), one("conversations")
        out = {"set_hot_both": a.intersect(b), "set_new_keys": a.exceptAll(b), "set_union_all": a.unionAll(b)}[name]
        return out.groupBy("w").agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- scalar functions
@query("str_words", f"SELECT doc_id, len(list_filter(string_split_regex(lower(text), '{keys.WORDS}'), lambda x: x <> '')) AS n FROM documents")
def _(spark, d):
    return _t(spark, d, "documents").select("doc_id", F.size(keys.words(F.col("text"))).cast("long").alias("n"))


@query("str_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def _(spark, d):
    return _t(spark, d, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("str_bigrams", f"SELECT g, count(*) AS n FROM (SELECT unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS g FROM (SELECT list_filter(string_split_regex(lower(text), '{keys.WORDS}'), lambda x: x <> '') AS w FROM conversations)) GROUP BY 1 HAVING count(*) > 1")
def _(spark, d):
    w = _t(spark, d, "conversations").select(keys.words(F.col("text")).alias("w"))
    g = F.zip_with(F.slice("w", F.lit(1), F.greatest(F.size("w") - 1, F.lit(0))), F.slice("w", F.lit(2), F.greatest(F.size("w") - 1, F.lit(0))), lambda a, b: F.concat_ws(" ", a, b))
    return w.select(F.explode(g).alias("g")).groupBy("g").agg(F.count(F.lit(1)).alias("n")).where("n > 1")


@query("date_daily_sketch", f"SELECT day AS grp, row, bucket, cnt FROM (SELECT grp AS day, row, bucket, cnt FROM {cells_sql('(SELECT user_id AS key, 1 AS weight, CAST(floor(epoch(ts)) AS BIGINT) // 86400 AS day FROM events)', CFG, 'day')})")
def _(spark, d):
    ev = _t(spark, d, "events").select(F.col("user_id").alias("key"), F.lit(1).cast("long").alias("weight"), F.floor(F.unix_timestamp(F.date_trunc("day", F.col("ts").cast("timestamp"))) / 86400).alias("day"))
    return countmin.build(ev, CFG, F.col("day"))


@query("bit_owner", "SELECT DISTINCT l_partkey AS key, CAST(l_partkey % 8 AS BIGINT) AS owner FROM lineitem")
def _(spark, d):
    return _t(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), F.col("l_partkey").bitwiseAND(7).alias("owner")).distinct()


@query("arr_dense_merge", with_s(_S, f"SELECT bucket, cnt FROM {cells_sql('s', CFG)} WHERE row = 0"))
def _(spark, d):
    """Arrays of the sub-streams added element by element."""
    arrays = countmin.dense(layouts.build(stream(spark, d), CFG, "local"), CFG, CFG.T)
    added = arrays.agg(F.collect_list("counters").alias("all")).select(F.aggregate("all", F.array_repeat(F.lit(0).cast("long"), CFG.cells), lambda a, b: F.zip_with(a, b, lambda x, y: x + y)).alias("c"))
    return added.select(F.posexplode(F.slice("c", 1, CFG.buckets)).alias("p", "cnt")).where("cnt > 0").select(F.col("p").cast("long").alias("bucket"), "cnt")


@query("map_buffer", with_s(tables.event_stream_sql(4), "SELECT sub, count(*) FILTER (key = 7) AS of_seven, count(DISTINCT key) AS n_keys FROM s GROUP BY sub"))
def _(spark, d):
    each = tables.event_stream(spark, d, 4).groupBy("sub", "key").agg(F.sum("weight").alias("n"))
    maps = each.groupBy("sub").agg(F.map_from_entries(F.collect_list(F.struct("key", "n"))).alias("m"))
    return maps.select("sub", F.coalesce(F.try_element_at("m", F.lit(7).cast("long")), F.lit(0)).alias("of_seven"), F.size("m").cast("long").alias("n_keys"))


@query("struct_pack_filter", with_s(zipf_sql(), f"SELECT grp, string_agg(key || ':' || n, ',' ORDER BY n DESC, key) AS entries FROM {_HOT} GROUP BY grp"))
def _(spark, d):
    hot, _ = filtered.split_exact_top(zipf(spark, d), CFG, owner(F.col("key"), CFG.T))
    packed = hot.groupBy("grp").agg(F.array_sort(F.collect_list(F.struct((-F.col("new_cnt")).alias("m"), "key"))).alias("e"))
    return packed.select("grp", F.array_join(F.transform("e", lambda x: F.concat_ws(":", x["key"], -x["m"])), ",").alias("entries"))


@query("json_props_freq", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    return _t(spark, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("vec_label_freq", "SELECT label, list_aggregate(list_transform(range(1, 9), lambda i: CASE WHEN embedding[i] > 0 THEN 1 << (i - 1) ELSE 0 END), 'sum')::BIGINT AS signs, count(*) AS n FROM embeddings GROUP BY ALL")
def _(spark, d):
    bit = F.aggregate(F.transform(F.slice("embedding", 1, 8), lambda x, i: F.when(x > 0, F.pow(F.lit(2.0), i)).otherwise(0.0)), F.lit(0.0), lambda a, b: a + b)
    return _t(spark, d, "embeddings").groupBy("label", bit.cast("long").alias("signs")).agg(F.count(F.lit(1)).alias("n"))


@query("builtin_sketches")
def _(spark, d):
    s = zipf(spark, d, 1.5)
    return s.agg(F.approx_count_distinct("key").alias("distinct"), F.hll_sketch_estimate(F.hll_sketch_agg("key")).alias("hll"), F.percentile_approx("key", 0.5).alias("mid"))


@query("src_formats", f"SELECT * FROM {cells_sql('(SELECT o_custkey AS key, 1 AS weight FROM orders)', CFG)}")
def _(spark, d):
    """Keys through text and back give the cells of the Parquet path."""
    rows = _t(spark, d, "orders").select(F.to_csv(F.struct("o_custkey")).alias("line"))
    back = rows.select(F.from_csv("line", F.lit("key BIGINT")).alias("v")).select("v.key", F.lit(1).cast("long").alias("weight"))
    return countmin.build(back, CFG)


@query("src_union_streams", f"SELECT * FROM {cells_sql('(SELECT l_partkey AS key, 1 AS weight, 0 AS sub FROM lineitem UNION ALL SELECT user_id, 1, 1 FROM events)', CFG, 'sub')}")
def _(spark, d):
    one = lambda t, c, n: _t(spark, d, t).select(F.col(c).alias("key"), F.lit(1).cast("long").alias("weight"), F.lit(n).alias("sub"))
    return countmin.build(one("lineitem", "l_partkey", 0).unionByName(one("events", "user_id", 1)), CFG, F.col("sub"))


# ---------------------------------------------------------------- twins of the streams
_EV = "(SELECT CAST(floor(epoch(ts)) AS BIGINT) AS t0, user_id AS key, 1 AS weight FROM events)"


@query("stream_tumbling", f"SELECT start, grp, row, bucket, cnt FROM (SELECT grp // 4 AS start, CAST(grp % 4 AS INT) AS grp, row, bucket, cnt FROM {cells_sql(f'(SELECT *, (t0 - t0 % 3600) * 4 + key % 4 AS g FROM {_EV})', CFG, 'g')})")
def _(spark, d):
    return sketches.windowed_cells(sketches.events(_t(spark, d, "events"), 4), CFG, "1 hour")


@query("stream_sliding", f"SELECT start, grp, row, bucket, cnt FROM (SELECT grp // 4 AS start, CAST(grp % 4 AS INT) AS grp, row, bucket, cnt FROM {cells_sql(f'(SELECT *, (t0 - t0 % 900 - 900 * w) * 4 + key % 4 AS g FROM {_EV}, range(4) r(w))', CFG, 'g')})")
def _(spark, d):
    return sketches.windowed_cells(sketches.events(_t(spark, d, "events"), 4), CFG, "1 hour", "15 minutes")


@query("stream_session", "SELECT user_id AS key, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, g")
def _(spark, d):
    return sketches.sessions(sketches.events(_t(spark, d, "events"), 4), "30 minutes")


@query("stream_dedupe", "SELECT user_id AS key, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def _(spark, d):
    ev = sketches.events(_t(spark, d, "events"), 4)
    return sketches.deduplicated(ev.unionByName(ev.where("seq % 10 = 0"))).groupBy("key").agg(F.count(F.lit(1)).alias("n"))


@query("stream_alert", "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 3600 * 3600 AS start, count(*) AS n, round(count(*) * 0.02, 6) AS threshold FROM events GROUP BY 1")
def _(spark, d):
    return sketches.alerts(sketches.events(_t(spark, d, "events"), 4), 0.02).withColumn("threshold", F.round("threshold", 6))


_WIN = "(SELECT CAST(floor(epoch(ts)) AS BIGINT) // 3600 * 3600 AS start, user_id AS key, 1 AS weight FROM events)"


@query("stream_key_alert", f"""WITH w AS MATERIALIZED (SELECT * FROM {_WIN}), c AS (SELECT start, key % 4 AS grp, hp.row, {CFG.family.sql('key', CFG.buckets)} AS bucket, sum(weight) AS cnt FROM w, (VALUES {CFG.family.values_sql()}) hp(row, a, b) GROUP BY ALL),
 e AS (SELECT a.start, a.key, CAST(min(cnt) AS BIGINT) AS est FROM (SELECT start, key, hp.row, {CFG.family.sql('key', CFG.buckets)} AS bucket FROM (SELECT DISTINCT start, key FROM w), (VALUES {CFG.family.values_sql()}) hp(row, a, b)) a JOIN c ON c.start = a.start AND c.grp = a.key % 4 AND c.row = a.row AND c.bucket = a.bucket GROUP BY ALL)
 SELECT e.start, key, est FROM e JOIN (SELECT start, count(*) AS mass FROM w GROUP BY 1) m ON m.start = e.start WHERE est >= mass * 0.02""")
def _(spark, d):
    """Keys above a share of their window."""
    return sketches.key_alerts(sketches.events(_t(spark, d, "events"), 4), CFG, 0.02)


@query("stream_static_join", with_s(tables.event_stream_sql(4), f"SELECT event_id AS qid, est FROM events JOIN {_OWN} l ON l.key = user_id WHERE event_type = 'error'"))
def _(spark, d):
    s = tables.event_stream(spark, d, 4)
    arrays = countmin.dense(layouts.build(s, CFG, "owner"), CFG, CFG.T)
    asked = _t(spark, d, "events").where("event_type = 'error'").select(F.col("event_id").alias("qid"), owner(F.col("user_id"), 4).alias("grp"), F.col("user_id").alias("key"))
    return countmin.query_dense(asked, arrays, CFG, CFG.T).select("qid", "est")


@query("stream_stream_join", "SELECT a.event_id AS qid, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 10 MINUTE AND a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'error' GROUP BY 1")
def _(spark, d):
    ev = _t(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    width = 600_000_000
    bins = F.explode(F.array(*[F.floor(F.col("at") / width) + i for i in (-1, 0, 1)])).alias("bin")
    a = ev.where("event_type = 'error'").select(F.col("event_id").alias("qid"), "user_id", F.col("at").alias("t"), bins)
    b = ev.select("user_id", "at", F.floor(F.col("at") / width).alias("bin"))
    return a.join(b, ["user_id", "bin"]).where(F.abs(F.col("at") - F.col("t")) <= width).groupBy("qid").agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- functions on arrays, from Python
@query("udf_point", with_s(_SUPP, f"SELECT key, est FROM {layout_sql('reference', CFG)}"))
def _(spark, d):
    """A vectorised pandas UDF over dense arrays; the plain expression is the better way."""
    cfg = CFG

    @F.pandas_udf("long")
    def point(counters: pd.Series, key: pd.Series) -> pd.Series:
        table, k = np.stack(counters.to_numpy()), key.to_numpy()
        rows = [table[np.arange(len(k)), r * cfg.buckets + cfg.family.numpy(k, r, cfg.buckets)] for r in range(cfg.rows)]
        return pd.Series(np.min(rows, axis=0))

    s = tables.line_stream(spark, d, "l_suppkey", 4)
    arrays = countmin.dense(countmin.build(s, CFG), CFG, 1).select("counters")
    return universe(s).crossJoin(countmin.small(arrays, 1, cfg.cells * 8)).select("key", point("counters", "key").alias("est"))


@query("x02_range_count", f"SELECT lo, CAST(sum(est) AS BIGINT) AS est FROM (SELECT lo, level, node, min(coalesce(cnt, 0)) AS est FROM (SELECT g.lo, g.level, g.node, hp.row, {CFG.family.sql('(g.node * 32 + g.level)', 256)} AS bucket FROM (VALUES (0, 6, 0), (64, 5, 2), (64, 2, 24)) g(lo, level, node), (VALUES {CFG.family.values_sql()}) hp(row, a, b)) q LEFT JOIN {cells_sql('(SELECT (l_suppkey >> level) * 32 + level AS key, 1 AS weight FROM lineitem, range(8) t(level))', CFG)} c ON q.row = c.row AND q.bucket = c.bucket GROUP BY ALL) GROUP BY lo")
def _(spark, d):
    """Ranges of keys as sums over dyadic blocks: 0..63 is one block of level 6, 64..99 one of level 5 and one of level 2."""
    rows = _t(spark, d, "lineitem").select("l_suppkey", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("level"))
    key = F.expr("shiftright(l_suppkey, level)") * 32 + F.col("level")
    cells = countmin.build(rows.select(key.alias("key"), F.lit(1).cast("long").alias("weight")), CFG)
    parts = spark.createDataFrame([(0, 6, 0), (64, 5, 2), (64, 2, 24)], "lo int, level int, node long")
    asked = parts.select("lo", (F.col("node") * 32 + F.col("level")).alias("key"), F.monotonically_increasing_id().alias("qid"), F.lit(0).alias("grp"))
    est = countmin.query(asked.select("qid", "grp", "key"), cells, CFG)
    return asked.select("lo", "qid").join(est, "qid").groupBy("lo").agg(F.sum("est").alias("est"))
