"""Primitives, kernels, layouts, hand-off, queries and measures."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..config import SketchConfig, charge, guarantee, size_for
from ..functions import hashing, keys
from ..functions.hashing import HashFamily, owner, owner_sql
from ..operators import countmin, dense, filtered, handoff, serving
from ..plans import layouts
from ..sources import tables
from .base import CFG, FIG, TRUTH, UNIVERSE, cells_sql, filtered_sql, group_sql, hot_sql, layout_sql, query, stream, stream_sql, truth, universe, with_s, zipf, zipf_sql

E = 2.718281828459045
Z = replace(FIG, f=16)

# ---------------------------------------------------------------- primitives


@query("p01_buckets", f"SELECT DISTINCT l_partkey AS key, hp.row, {CFG.family.sql('l_partkey', 256)} AS bucket FROM lineitem, (VALUES {CFG.family.values_sql()}) hp(row, a, b)")
def _(spark, d):
    each = tables.table(spark, d, "lineitem").select(F.col("l_partkey").alias("key")).distinct()
    return each.select("key", F.explode(countmin.spread(F.col("key"), CFG)).alias("c")).select("key", "c.row", "c.bucket")


_61 = HashFamily("pairwise61", 2)


@query("p02_buckets_61", f"SELECT DISTINCT o_custkey AS key, hp.row, {_61.sql('o_custkey', 1024)} AS bucket FROM orders, (VALUES {_61.values_sql()}) hp(row, a, b)")
def _(spark, d):
    each = tables.table(spark, d, "orders").select(F.col("o_custkey").alias("key")).distinct()
    rows = F.explode(F.array(*[F.struct(F.lit(r).alias("row"), _61.bucket(F.col("key"), r, 1024).alias("bucket")) for r in range(2)]))
    return each.select("key", rows.alias("c")).select("key", "c.row", "c.bucket")


@query("p02_buckets_xx64")
def _(spark, d):
    f = HashFamily("xx64", 2)
    return tables.table(spark, d, "orders").select(F.col("o_custkey").alias("key"), f.bucket(F.col("o_custkey"), 0, 1024).alias("b0"), f.bucket(F.col("o_custkey"), 1, 1024).alias("b1")).distinct()


@query("p03_fingerprint", f"SELECT DISTINCT url, {keys.fingerprint31_sql('url')} AS key FROM pages")
def _(spark, d):
    return tables.table(spark, d, "pages").select("url", keys.fingerprint31(F.col("url")).alias("key")).distinct()


for kind in ("mod", "mixed"):

    @query(f"p0{4 + (kind == 'mixed')}_owner_{kind}", f"SELECT {owner_sql('l_orderkey * 2', 4, kind)} AS owner, count(*) AS n, count(DISTINCT l_orderkey) AS n_keys FROM lineitem GROUP BY 1")
    def _(spark, d, kind=kind):
        rows = tables.table(spark, d, "lineitem")
        return rows.groupBy(owner(F.col("l_orderkey") * 2, 4, kind).alias("owner")).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("l_orderkey").alias("n_keys"))


@query("p06_substreams", with_s(tables.event_stream_sql(4), "SELECT 'round_robin' AS how, sub, count(*) AS n FROM s GROUP BY ALL UNION ALL SELECT 'by_column', CAST(key % 4 AS INT), count(*) FROM s GROUP BY ALL"))
def _(spark, d):
    s = tables.event_stream(spark, d, 4)
    by = s.withColumn("sub", F.pmod("key", F.lit(4)).cast("int"))
    one = lambda x, how: x.groupBy(F.lit(how).alias("how"), "sub").agg(F.count(F.lit(1)).alias("n"))
    return one(s, "round_robin").unionByName(one(by, "by_column"))


@query("p06_substream_by_partition")
def _(spark, d):
    return tables.table(spark, d, "events").groupBy(F.spark_partition_id().alias("sub")).agg(F.count(F.lit(1)).alias("n"))


_GRID = [(e, x) for e in (0.001, 0.01, 0.1) for x in (0.001, 0.01, 0.1)]


@query(
    "p07_sizing",
    "SELECT eps, delta, CAST(ceil(ln(1 / delta)) AS INT) AS rows, CAST(ceil(exp(1.0::DOUBLE) / eps) AS INT) AS buckets, round(exp(1.0::DOUBLE) / ceil(exp(1.0::DOUBLE) / eps), 9) AS eps_got, round(exp(-ceil(ln(1 / delta))), 9) AS delta_got FROM (VALUES "
    + ", ".join(f"({e}::DOUBLE, {x}::DOUBLE)" for e, x in _GRID)
    + ") g(eps, delta)",
)
def _(spark, d):
    rows = []
    for e, x in _GRID:
        r, b = size_for(e, x)
        got = guarantee(SketchConfig(rows=r, buckets=b))
        rows.append((e, x, r, b, round(got[0], 9), round(got[1], 9)))
    return spark.createDataFrame(rows, "eps double, delta double, rows int, buckets int, eps_got double, delta_got double")


# ---------------------------------------------------------------- kernels
_S = stream_sql()


@query("m01_cells", with_s(_S, f"SELECT * FROM {cells_sql('s', CFG)}"))
def _(spark, d):
    return countmin.build(stream(spark, d), CFG)


@query("m02_weighted_cells", with_s(tables.line_stream_sql("l_suppkey", 4, weight=True), f"SELECT * FROM {cells_sql('s', CFG, 'sub')}"))
def _(spark, d):
    return countmin.build(tables.line_stream(spark, d, "l_suppkey", 4, weight=True), CFG, F.col("sub"))


@query("m03_point_query", with_s(_S, f"SELECT key, est FROM {layout_sql('reference', CFG)}"))
def _(spark, d):
    s = stream(spark, d)
    return layouts.query(universe(s), countmin.build(s, CFG), CFG, "reference").select("key", "est")


@query("m03_dense_query", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG)}"))
def _(spark, d):
    s = stream(spark, d)
    arrays = countmin.dense(layouts.build(s, CFG, "owner"), CFG, CFG.T)
    asked = universe(s).withColumn("grp", owner(F.col("key"), CFG.T))
    return countmin.query_dense(asked, arrays, CFG, CFG.T).select("key", "est")


@query("m03b_merge", f"WITH s AS (SELECT o_custkey AS key, 1 AS weight FROM orders UNION ALL SELECT l_orderkey, 1 FROM lineitem) SELECT * FROM {cells_sql('s', CFG)}")
def _(spark, d):
    a = tables.table(spark, d, "orders").select(F.col("o_custkey").alias("key"), F.lit(1).cast("long").alias("weight"))
    return countmin.merge(countmin.build(a, CFG), countmin.build(stream(spark, d), CFG))


for name in ("reference", "local", "owner"):

    @query(f"m03c_dense_build_{name}", with_s(_S, f"SELECT * FROM {cells_sql('s', CFG, group_sql(name, CFG))}"))
    def _(spark, d, name=name):
        return dense.build(stream(spark, d), CFG, name)


@query("m03d_builtin_sketch")
def _(spark, d):
    return dense.builtin(stream(spark, d), "key", 0.01, 0.99, 7)


@query("m03e_dense_round_trip", with_s(_S, f"SELECT * FROM {cells_sql('s', CFG, group_sql('owner', CFG))}"))
def _(spark, d):
    return countmin.to_cells(countmin.dense(layouts.build(stream(spark, d), CFG, "owner"), CFG, CFG.T), CFG)


for policy in ("static", "exact_top"):

    @query(f"m0{5 if policy == 'static' else 7}_filter_{policy}", with_s(zipf_sql(), f"SELECT * FROM {hot_sql('s', CFG, group_sql('owner', CFG), policy)}"))
    def _(spark, d, policy=policy):
        split = filtered.split_static if policy == "static" else filtered.split_exact_top
        return split(zipf(spark, d), CFG, owner(F.col("key"), CFG.T))[0].select("grp", "key", F.col("new_cnt").alias("n"))

    @query(f"m04_filtered_query_{policy}", with_s(zipf_sql(), f"SELECT key, est FROM {filtered_sql('owner', CFG, policy=policy)}"))
    def _(spark, d, policy=policy):
        s = zipf(spark, d)
        make = filtered.build_static if policy == "static" else filtered.build_exact_top
        hot, cells = make(s, CFG, owner(F.col("key"), CFG.T))
        return filtered.query(universe(s).withColumn("grp", owner(F.col("key"), CFG.T)), hot, cells, CFG).select("key", "est")


@query("m06_filter_promote")
def _(spark, d):
    return filtered.hot_of(filtered.build_ordered(zipf(spark, d), CFG, owner(F.col("key"), CFG.T), "promote"))


@query("m09_conservative")
def _(spark, d):
    return filtered.cells_of(filtered.build_ordered(zipf(spark, d), CFG, owner(F.col("key"), CFG.T), "none", conservative=True))


# signed sketch: the sign is the parity of an independent pairwise hash; the answer is the median over rows
_SIGN = HashFamily("pairwise31", 5, seed=977)
_SIGNED = SketchConfig(T=4, rows=5, buckets=256)


@query(
    "m09_signed_sketch",
    with_s(
        _S,
        f"""SELECT q.key, CAST(median(q.sgn * coalesce(c.cnt, 0)) AS BIGINT) AS est FROM
 (SELECT u.key, hp.row, {_SIGNED.family.sql('u.key', 256)} AS bucket, 1 - 2 * {_SIGN.sql('u.key', 2, 'sg')} AS sgn FROM {UNIVERSE} u, (VALUES {_SIGNED.family.values_sql()}) hp(row, a, b) JOIN (VALUES {_SIGN.values_sql()}) sg(row, a, b) ON hp.row = sg.row) q
 LEFT JOIN (SELECT hp.row, {_SIGNED.family.sql('s.key', 256)} AS bucket, CAST(sum(weight * (1 - 2 * {_SIGN.sql('s.key', 2, 'sg')})) AS BIGINT) AS cnt
  FROM s, (VALUES {_SIGNED.family.values_sql()}) hp(row, a, b) JOIN (VALUES {_SIGN.values_sql()}) sg(row, a, b) ON hp.row = sg.row GROUP BY ALL) c ON q.row = c.row AND q.bucket = c.bucket GROUP BY q.key""",
    ),
)
def _(spark, d):
    s = stream(spark, d)
    place = F.explode(F.array(*[F.struct(F.lit(r).alias("row"), _SIGNED.family.bucket(F.col("key"), r, 256).alias("bucket"), (1 - 2 * _SIGN.bucket(F.col("key"), r, 2)).alias("sgn")) for r in range(5)]))
    cells = countmin.combine(s).select("n", place.alias("c")).groupBy("c.row", "c.bucket").agg(F.sum(F.col("n") * F.col("c.sgn")).alias("cnt"))
    each = universe(s).select("key", place.alias("c")).select("key", "c.*").join(cells, ["row", "bucket"], "left")
    return each.groupBy("key").agg(F.median(F.col("sgn") * F.coalesce("cnt", F.lit(0))).cast("long").alias("est"))


# ---------------------------------------------------------------- layouts
for number, name in enumerate(("reference", "local", "shared"), 1):

    @query(f"l0{number}_{name}", with_s(_S, f"SELECT key, est FROM {layout_sql(name, CFG)}"))
    def _(spark, d, name=name):
        s = stream(spark, d)
        return layouts.query(universe(s), layouts.build(s, CFG, name), CFG, name).select("key", "est")


FLAGSHIP = f"SELECT l.key, est, truth, est - truth AS abs_error FROM {layout_sql('owner', CFG)} l JOIN {TRUTH} t ON l.key = t.key"


@query("l05_owner", with_s(_S, FLAGSHIP))
def flagship(spark, d):
    """Owner layout: every key of the stream once, estimate beside truth."""
    s = stream(spark, d)
    arrays = countmin.dense(layouts.build(s, CFG, "owner"), CFG, CFG.T)
    asked = truth(s).withColumn("grp", owner(F.col("key"), CFG.T))
    out = countmin.query_dense(asked, arrays, CFG, CFG.T)
    return out.select("key", "est", "truth", (F.col("est") - F.col("truth")).alias("abs_error"))


@query("l02b_local_merged", with_s(_S, f"SELECT key, est FROM {layout_sql('reference', CFG)}"))
def _(spark, d):
    s = stream(spark, d)
    return layouts.query(universe(s), layouts.build(s, CFG, "local"), CFG, "local", merge=True).select("key", "est")


@query("l03b_structured_shared", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG)}"))
def _(spark, d):
    s = stream(spark, d)
    return layouts.query_structured(universe(s), layouts.structured_shared(s, CFG), CFG).select("key", "est")


_FL = replace(Z, buckets=Z.buckets - charge(Z, "filter"))
for policy in ("exact_top", "static"):

    @query(f"l04_filtered_local_{policy}", with_s(zipf_sql(), f"SELECT key, est FROM {filtered_sql('filtered_local', _FL, policy=policy)}"))
    def _(spark, d, policy=policy):
        s = zipf(spark, d)
        if policy == "exact_top":
            s = layouts.combined(s, "sub", "key")
        cfg, hot, cells = layouts.build_filtered_local(s, Z, policy)
        return layouts.query_filtered_local(universe(s), hot, cells, cfg).select("key", "est")


@query("l04_filtered_local_promote")
def _(spark, d):
    s = zipf(spark, d)
    state = filtered.build_ordered(s, _FL, F.col("sub"), "promote")
    return layouts.query_filtered_local(universe(s), filtered.hot_of(state), filtered.cells_of(state), _FL).select("key", "est")


for mode in ("formula", "strict", "full"):

    @query(f"l07_routed_{mode}", with_s(zipf_sql(), f"SELECT key, est FROM {filtered_sql('owner', Z.charged(mode))}"))
    def _(spark, d, mode=mode):
        s = layouts.combined(zipf(spark, d), "key")
        return layouts.build_routed(s, Z, mode).query(universe(s)).select("key", "est")


@query("l08_routed_uncoalesced", with_s(zipf_sql(), f"SELECT key, est FROM {filtered_sql('owner', Z.charged('formula'))}"))
def _(spark, d):
    s = zipf(spark, d)
    return layouts.build_routed(s, Z).query(universe(s), coalesce=False).select("key", "est")


@query("l09_routed_without_filter", with_s(zipf_sql(), f"SELECT key, est FROM {layout_sql('owner', Z.charged('formula'))}"))
def _(spark, d):
    s = zipf(spark, d)
    return layouts.build_routed(s, Z, inner_filter=False).query(universe(s)).select("key", "est")


@query("l06_routed_ordered")
def _(spark, d):
    """The whole engine in order: distinct-key buffers, owners drain them, filters promote; buffers count in answers."""
    s = zipf(spark, d)
    return serving.ordered_engine(s, Z.charged("formula")).query(universe(s)).select("key", "est")


@query("l09_ordered_without_buffers")
def _(spark, d):
    s = zipf(spark, d)
    cfg = Z.charged("formula")
    state = filtered.build_ordered(s, cfg, owner(F.col("key"), cfg.T), "promote")
    return layouts.Routed(cfg, filtered.hot_of(state), filtered.cells_of(state)).query(universe(s)).select("key", "est")


@query("l12_exact", with_s(_S, f"SELECT key, truth FROM {TRUTH}"))
def _(spark, d):
    return truth(stream(spark, d))


# ---------------------------------------------------------------- hand-off
_EV = tables.event_stream_sql(4)


@query("r01_flush_distinct")
def _(spark, d):
    return handoff.flush_events(tables.event_stream(spark, d, 4), CFG)


@query(
    "r02b_flush_shape",
    "SELECT 'flushes without f keys' AS rule, CAST(0 AS BIGINT) AS broken UNION ALL SELECT 'residuals with f keys or more', 0 UNION ALL SELECT 'flushes whose last key came before', 0",
)
def _(spark, d):
    return serving.flush_shape(handoff.flush_events(tables.event_stream(spark, d, 4), CFG), tables.event_stream(spark, d, 4), CFG)


_ROWS_SQL = f"""(SELECT owner, sub, flush_no, key, CAST(sum(weight) AS BIGINT) AS cnt, bool_or((flush_no + 1) * 64 > size) AS residual FROM
 (SELECT *, (row_number() OVER (PARTITION BY owner, sub ORDER BY seq, key) - 1) // 64 AS flush_no, count(*) OVER (PARTITION BY owner, sub) AS size FROM (SELECT *, {owner_sql('key', 4)} AS owner FROM s)) GROUP BY ALL)"""


@query("r03_flush_rows", with_s(_EV, f"SELECT * FROM {_ROWS_SQL}"))
def _(spark, d):
    return handoff.flush_rows(tables.event_stream(spark, d, 4), CFG, 64)


@query("r04_flush_interval", f"SELECT {owner_sql('user_id', 4)} AS owner, CAST(event_id % 4 AS INT) AS sub, CAST(floor(epoch(ts)) AS BIGINT) // 3600 AS slice, user_id AS key, count(*) AS cnt FROM events GROUP BY ALL")
def _(spark, d):
    ev = tables.table(spark, d, "events")
    s = ev.select(F.pmod("event_id", F.lit(4)).cast("int").alias("sub"), F.col("user_id").alias("key"), F.lit(1).cast("long").alias("weight"), F.unix_timestamp(F.col("ts").cast("timestamp")).alias("at"))
    return handoff.flush_intervals(s, CFG, F.floor(F.col("at") / 3600))


@query("r05_drain", with_s(_EV, f"SELECT * FROM {cells_sql(f'(SELECT key, cnt AS weight, owner FROM {_ROWS_SQL} WHERE NOT residual)', CFG, 'owner')}"))
def _(spark, d):
    f = handoff.flush_rows(tables.event_stream(spark, d, 4), CFG, 64).where("NOT residual")
    return countmin.build(f.select("owner", "key", F.col("cnt").alias("weight")), CFG, F.col("owner"))


for policy in ("rows", "distinct"):

    @query(f"r06_conservation_{policy}", with_s(_EV, "SELECT key, CAST(sum(weight) AS BIGINT) AS arrived, CAST(sum(weight) AS BIGINT) AS accounted FROM s GROUP BY key"))
    def _(spark, d, policy=policy):
        s = tables.event_stream(spark, d, 4)
        f = handoff.flush_rows(s, CFG, 64) if policy == "rows" else handoff.flush_events(s, CFG)
        return truth(s).join(f.groupBy("key").agg(F.sum("cnt").alias("accounted")), "key", "left").select("key", F.col("truth").alias("arrived"), "accounted")


@query("r07_residual_rows", with_s(_EV, f"SELECT owner, sub, key, cnt FROM {_ROWS_SQL} WHERE residual"))
def _(spark, d):
    return handoff.flush_rows(tables.event_stream(spark, d, 4), CFG, 64).where("residual").select("owner", "sub", "key", "cnt")


@query("r07_residual_distinct")
def _(spark, d):
    return handoff.flush_events(tables.event_stream(spark, d, 4), CFG).where("residual").select("owner", "sub", "key", "cnt")


@query("r09_handoff_stats_rows", with_s(_EV, f"SELECT owner, count(*) AS shipped, CAST(sum(cnt) AS BIGINT) AS absorbed, count(DISTINCT sub * 1000000 + flush_no) AS flushes, round(sum(cnt)::DOUBLE / count(*), 6) AS combine FROM {_ROWS_SQL} WHERE NOT residual GROUP BY owner"))
def _(spark, d):
    return serving.handoff_stats(handoff.flush_rows(tables.event_stream(spark, d, 4), CFG, 64))


@query("r09_handoff_stats_distinct")
def _(spark, d):
    return serving.handoff_stats(handoff.flush_events(zipf(spark, d, 1.5), CFG))


# ---------------------------------------------------------------- queries
_OPS = tables.operations_sql(_EV, 1000)


def _ops(spark, d):
    return tables.operations(tables.event_stream(spark, d, 4), 1000)


@query("q01_route", with_s(_OPS, f"SELECT seq AS qid, sub AS requester, {owner_sql('key', 4)} AS owner, key FROM s WHERE op = 'Q'"))
def _(spark, d):
    return _ops(spark, d).where("op = 'Q'").select(F.col("seq").alias("qid"), F.col("sub").alias("requester"), owner(F.col("key"), 4).alias("owner"), "key")


_RES = f"(SELECT owner AS grp, key, CAST(sum(cnt) AS BIGINT) AS n FROM {_ROWS_SQL} WHERE residual GROUP BY ALL)"
_DRAINED = f"(SELECT key, cnt AS weight, owner AS sub, flush_no AS seq FROM {_ROWS_SQL} WHERE NOT residual)"


@query("q02_serve", with_s(_EV, f"SELECT e.key, CAST(e.est + coalesce(r.n, 0) AS BIGINT) AS est FROM {filtered_sql('owner', CFG, _DRAINED)} e LEFT JOIN {_RES} r ON e.key = r.key"))
def _(spark, d):
    s = tables.event_stream(spark, d, 4)
    f = handoff.flush_rows(s, CFG, 64)
    drained = f.where("NOT residual").select("key", F.col("cnt").alias("weight"), F.col("flush_no").alias("seq"))
    hot, cells = filtered.build_exact_top(drained, CFG, owner(F.col("key"), CFG.T))
    return layouts.Routed(CFG, hot, cells, f.where("residual")).query(universe(s)).select("key", "est")


@query("q03_coalesce", with_s(_OPS, f"SELECT {owner_sql('key', 4)} AS owner, key, count(*) AS pending, min(seq) AS first_qid FROM s WHERE op = 'Q' GROUP BY ALL"))
def _(spark, d):
    return serving.coalesced(_ops(spark, d).where("op = 'Q'"), CFG).groupBy("owner", "key").agg(F.sum("pending").alias("pending"), F.min("first_qid").alias("first_qid"))


@query("q04_epochs", with_s(_OPS, f"SELECT {owner_sql('key', 4)} AS owner, key, seq // 1000 AS epoch, count(*) AS pending, min(seq) AS first_qid FROM s WHERE op = 'Q' GROUP BY ALL"))
def _(spark, d):
    return serving.coalesced(_ops(spark, d).where("op = 'Q'"), CFG, F.floor(F.col("seq") / 1000)).select("owner", "key", "epoch", "pending", "first_qid")


_SMALL = replace(CFG, buckets=16)
_ASOF_SQL = f"""(SELECT q.seq AS qid, q.key, CAST(min(c) AS BIGINT) AS est FROM (SELECT q.seq, q.key, hp.row, count(i.seq) AS c
  FROM (SELECT * FROM s WHERE op = 'Q') q CROSS JOIN (VALUES {_SMALL.family.values_sql()}) hp(row, a, b)
  LEFT JOIN (SELECT i.seq, i.key, hp.row, {_SMALL.family.sql('i.key', 16)} AS bucket FROM s i, (VALUES {_SMALL.family.values_sql()}) hp(row, a, b) WHERE op = 'I') i
  ON i.seq < q.seq AND i.row = hp.row AND i.key % 4 = q.key % 4 AND i.bucket = {_SMALL.family.sql('q.key', 16)} GROUP BY ALL) q GROUP BY ALL)"""
_ASOF_TRUTH = "(SELECT q.seq AS qid, q.key, count(i.seq) AS truth FROM (SELECT * FROM s WHERE op = 'Q') q LEFT JOIN (SELECT * FROM s WHERE op = 'I') i ON i.seq < q.seq AND i.key = q.key GROUP BY ALL)"


@query("q05_asof", with_s(_OPS, f"SELECT qid, key, est FROM {_ASOF_SQL}"))
def _(spark, d):
    return serving.asof(_ops(spark, d), _SMALL)


@query("q05_asof_sliced", with_s(_OPS, f"SELECT qid, key, est FROM {_ASOF_SQL}"))
def _(spark, d):
    return serving.asof_sliced(_ops(spark, d), _SMALL, 500)


@query("q06_asof_exact", with_s(_OPS, f"SELECT qid, key, truth FROM {_ASOF_TRUTH}"))
def _(spark, d):
    return serving.asof_exact(_ops(spark, d))


_REG = f"""WITH s AS MATERIALIZED (SELECT * FROM {_OPS} s0), f AS (SELECT seq AS qid, key, seq + 50 AS fin FROM s WHERE op = 'Q')
SELECT f.qid, f.key, count(*) FILTER (i.seq < f.qid) AS low, count(*) FILTER (i.seq < f.fin) AS high FROM f LEFT JOIN (SELECT * FROM s WHERE op = 'I') i ON i.key = f.key AND i.seq < f.fin GROUP BY ALL"""


@query("q07_regular_bounds", _REG)
def _(spark, d):
    return serving.regular_bounds(_ops(spark, d), 50)


@query("q08_claims", "SELECT * FROM (VALUES ('answers below the truth', 0::BIGINT), ('keys counted at two owners', 0::BIGINT), ('sub-streams left out', 0::BIGINT)) v(rule, broken)")
def _(spark, d):
    return serving.claims(_ops(spark, d), _SMALL)


@query("q09_single_key", with_s(_S, f"SELECT key, est FROM {layout_sql('owner', CFG, asked='(SELECT 7::BIGINT AS qid, 7::BIGINT AS key)')}"))
def _(spark, d):
    cells = layouts.build(stream(spark, d), CFG, "owner").where(F.col("grp") == 7 % CFG.T)
    return countmin.query(spark.createDataFrame([(7, 7 % CFG.T, 7)], "qid long, grp int, key long"), cells, CFG).select("key", "est")


@query("q10_universe", with_s(tables.word_stream_sql(), f"SELECT count(*) AS n_keys, CAST(sum(est) AS BIGINT) AS total, count(*) FILTER (est < truth) AS below FROM {layout_sql('owner', CFG)} l JOIN {TRUTH} t USING (key)"))
def _(spark, d):
    s = tables.word_stream(spark, d)
    arrays = countmin.dense(layouts.build(s, CFG, "owner"), CFG, CFG.T)
    out = countmin.query_dense(truth(s).withColumn("grp", owner(F.col("key"), CFG.T)), arrays, CFG, CFG.T)
    return out.agg(F.count(F.lit(1)).alias("n_keys"), F.sum("est").alias("total"), F.count_if(F.col("est") < F.col("truth")).alias("below"))


@query("q11_sample_queries", with_s(tables.operations_sql(_S, 300), "SELECT seq, key FROM s WHERE op = 'Q'"))
def _(spark, d):
    return tables.operations(stream(spark, d), 300).where("op = 'Q'").select("seq", "key")


@query("q12_top_k", with_s(zipf_sql(1.5), f"SELECT key, est, row_number() OVER (ORDER BY est DESC, key) AS rank FROM {filtered_sql('owner', CFG)} QUALIFY rank <= 20"))
def _(spark, d):
    s = layouts.combined(zipf(spark, d, 1.5), "key")
    est = layouts.build_routed(s, CFG, "none").query(universe(s)).orderBy(F.desc("est"), "key").limit(20)
    return est.select("key", "est", F.row_number().over(Window.orderBy(F.desc("est"), "key")).cast("long").alias("rank"))
