"""Measures and the experiment workloads on the given tables."""

from __future__ import annotations

import functools
import math
from dataclasses import replace

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions import keys
from ..functions.hashing import P31, owner, owner_sql
from ..operators import countmin, filtered, handoff, metrics
from ..plans import layouts
from ..sources import tables
from .base import CATALOG, CFG, FIG, TRUTH, UNIVERSE, ZIPF, filtered_sql, group_sql, hot_sql, layout_sql, query, stream, stream_sql, truth, universe, with_s, zipf, zipf_sql

TS = [1, 2, 4, 8, 16, 32, 64]


def grid_sql(source: str, cfg: SketchConfig, Ts=tuple(TS)) -> str:
    """CTEs up to est (T, layout, key, truth, est) over a source with key, u, weight."""
    grp = "CAST(CASE layout WHEN 'owner' THEN key % T WHEN 'local' THEN u % T ELSE 0 END AS INT)"
    wide = f"({cfg.buckets} * CASE layout WHEN 'shared' THEN T ELSE 1 END)"
    place = f"CAST(((hp.a * key + hp.b) % {P31}) % {wide} AS BIGINT)"
    hp = f"(VALUES {cfg.family.values_sql()}) hp(row, a, b)"
    return f"""WITH s AS MATERIALIZED (SELECT key, seq AS u, weight FROM {source} s0), grid(T, layout) AS (VALUES {", ".join(f"({t}, '{n}')" for t in Ts for n in layouts.PLAIN)}),
tr AS (SELECT key, CAST(sum(weight) AS BIGINT) AS truth FROM s GROUP BY key),
each AS MATERIALIZED (SELECT T, layout, {grp} AS grp, key, sum(weight) AS n FROM s, grid GROUP BY ALL),
cells AS MATERIALIZED (SELECT T, layout, grp, hp.row, {place} AS bucket, CAST(sum(n) AS BIGINT) AS cnt FROM each, {hp} GROUP BY ALL),
ask AS (SELECT T, layout, key, truth, unnest(CASE layout WHEN 'local' THEN range(T) WHEN 'owner' THEN [key % T] ELSE [0] END) AS grp FROM tr, grid),
point AS (SELECT T, layout, grp, key, truth, min(coalesce(cnt, 0)) AS one FROM (SELECT ask.*, hp.row, {place} AS bucket FROM ask, {hp}) a LEFT JOIN cells USING (T, layout, grp, row, bucket) GROUP BY ALL),
est AS (SELECT T, layout, key, truth, CAST(sum(one) AS BIGINT) AS est FROM point GROUP BY ALL)"""


_ARE = "SELECT T, layout, round(avg((est - truth)::DOUBLE / truth), 6) AS are FROM est GROUP BY ALL"


def _grid(s, cfg=FIG, Ts=TS):
    counts = s.select("key", F.col("seq").alias("u"), "weight")
    return layouts.grid_estimates(counts, cfg, Ts)


@query("fig2a_are_uniform", f"{grid_sql(stream_sql(), FIG)} {_ARE}")
def _(spark, d):
    return metrics.are(_grid(stream(spark, d)), "T", "layout")


@query("fig2b_are_zipf", f"{grid_sql(zipf_sql(), FIG)} {_ARE}")
def _(spark, d):
    return metrics.are(_grid(zipf(spark, d)), "T", "layout")


@query("agg_pivot_are", f"{grid_sql(zipf_sql(), FIG)} SELECT T, {', '.join(f'max(are) FILTER (layout = {n!r}) AS {n}' for n in sorted(layouts.PLAIN))} FROM ({_ARE}) GROUP BY T")
def _(spark, d):
    return metrics.are(_grid(zipf(spark, d)), "T", "layout").groupBy("T").pivot("layout", sorted(layouts.PLAIN)).agg(F.first("are"))


def _memory_sql(mode: str) -> str:
    paid = {"formula": "T * 16", "strict": "32 * (T + 1)", "full": "32 * (T + 1) + 3 * T"}[mode]
    twice = 1 if mode == "formula" else 2
    return f"""WITH g(T) AS (VALUES {', '.join(f'({t})' for t in TS)}), p AS (SELECT DISTINCT seq % {max(TS)} AS a, key % {max(TS)} AS b FROM {stream_sql()} s),
 used AS (SELECT T, count(DISTINCT a % T) AS subs, count(DISTINCT b % T) AS owners, count(DISTINCT (a % T) * T + b % T) AS pairs FROM p, g GROUP BY T)
 SELECT CAST(T AS INT) AS T, layout, CAST(CASE WHEN layout IN ('local', 'filtered_local') THEN subs WHEN layout IN ('owner', 'routed') THEN owners WHEN layout = 'shared' THEN T ELSE 1 END * 8 * (1024 - CASE layout WHEN 'filtered_local' THEN 4 WHEN 'routed' THEN ceil(({paid}) / 8.0) ELSE 0 END) AS BIGINT) AS cells,
 CAST(CASE WHEN layout = 'routed' THEN pairs * 16 * {twice} ELSE 0 END AS BIGINT) AS buffer_cells, CAST(CASE WHEN layout = 'filtered_local' THEN 32 * subs WHEN layout = 'routed' THEN {0 if twice == 1 else 32} * owners ELSE 0 END AS BIGINT) AS filter_cells,
 CAST(CASE WHEN layout = 'routed' AND {mode == 'full'} THEN 3 * pairs ELSE 0 END AS BIGINT) AS mailbox_cells FROM used, (VALUES {', '.join(f"('{n}')" for n in metrics.LAYOUTS)}) l(layout)"""


for mode in ("formula", "strict", "full"):

    @query("fig2c_memory" if mode == "formula" else f"a11_memory_{mode}", _memory_sql(mode))
    def _(spark, d, mode=mode):
        return metrics.stream_memory(stream(spark, d), replace(FIG, buckets=1024), TS, mode)


# ---------------------------------------------------------------- top frequencies
_HOSTS = "(SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS key FROM pages)"
_WORDS = f"(SELECT unnest(string_split_regex(lower(text), '{keys.WORDS}')) AS key FROM %s)"


def _sources(spark, d):
    word = lambda t: tables.table(spark, d, t).select(F.lit(t).alias("source"), F.explode(keys.words(F.col("text"))).alias("key"))
    host = tables.table(spark, d, "pages").select(F.lit("hosts").alias("source"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("key"))
    user = tables.table(spark, d, "events").select(F.lit("users").alias("source"), F.col("user_id").cast("string").alias("key"))
    ports = zipf(spark, d, 1.5).select(F.lit("zipf 1.5").alias("source"), F.col("key").cast("string").alias("key"))
    return functools.reduce(lambda a, b: a.unionByName(b), (word("documents"), word("conversations"), host, user, ports)).groupBy("source", "key").agg(F.count(F.lit(1)).alias("n"))


_SOURCES = f"""(SELECT source, key, count(*) AS n FROM (SELECT 'documents' AS source, key FROM {_WORDS % 'documents'} WHERE key <> '' UNION ALL SELECT 'conversations', key FROM {_WORDS % 'conversations'} WHERE key <> ''
 UNION ALL SELECT 'hosts', key FROM {_HOSTS} UNION ALL SELECT 'users', CAST(user_id AS VARCHAR) FROM events UNION ALL SELECT 'zipf 1.5', CAST(key AS VARCHAR) FROM {zipf_sql(1.5)} z) GROUP BY ALL)"""


@query("fig3_top20", f"SELECT source, CAST(rank AS INT) AS rank, key, n, round(n::DOUBLE / total, 9) AS freq FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n DESC, key) AS rank, sum(n) OVER (PARTITION BY source) AS total FROM {_SOURCES}) WHERE rank <= 20")
def _(spark, d):
    return metrics.top_frequencies(_sources(spark, d))


# ---------------------------------------------------------------- error by key
_Z = FIG
_R = _Z.charged("formula")
_FL = replace(_Z, buckets=_Z.buckets - 4)
_FIG4 = " UNION ALL ".join(
    [f"SELECT '{n}' AS layout, key, est FROM {layout_sql(n, _Z)} x{i}" for i, n in enumerate(("local", "shared"))]
    + [f"SELECT 'filtered_local', key, est FROM {filtered_sql('filtered_local', _FL)} x2", f"SELECT 'routed', key, est FROM {filtered_sql('owner', _R)} x3"]
)


def _fig4(spark, d, skew=1.0):
    s = layouts.combined(zipf(spark, d, skew), "sub", "key")
    asked = universe(s)
    fl, hot, cells = layouts.build_filtered_local(s, _Z)
    parts = {n: layouts.query(asked, layouts.build(s, _Z, n), _Z, n) for n in ("local", "shared")}
    parts |= {"filtered_local": layouts.query_filtered_local(asked, hot, cells, fl), "routed": layouts.build_routed(s, _Z).query(asked)}
    est = functools.reduce(lambda a, b: a.unionByName(b), (p.select(F.lit(n).alias("layout"), "key", "est") for n, p in parts.items()))
    return est.join(truth(s), "key")


_F4 = f"f4 AS MATERIALIZED (SELECT e.*, t.truth AS truth FROM ({_FIG4}) e JOIN {TRUTH} t ON e.key = t.key)"


def _f4(skew: float, select: str) -> str:
    return f"WITH s AS MATERIALIZED (SELECT * FROM {zipf_sql(skew)} s0), {_F4} {select}"


@query("fig4_error_by_key", _f4(1.0, "SELECT layout, key, est, truth, est - truth AS abs_error FROM f4"))
def _(spark, d):
    return _fig4(spark, d).select("layout", "key", "est", "truth", (F.col("est") - F.col("truth")).alias("abs_error"))


@query(
    "fig4_error_curve",
    _f4(
        1.0,
        """, p AS (SELECT layout, e, row_number() OVER (PARTITION BY layout ORDER BY truth DESC, key) AS pos FROM (SELECT layout, key, truth, est - truth AS e, unnest(range(truth)) FROM f4))
 SELECT layout, pos, round(m, 6) AS running_mean FROM (SELECT layout, pos, avg(e) OVER (PARTITION BY layout ORDER BY pos ROWS BETWEEN 999 PRECEDING AND CURRENT ROW) AS m FROM p) WHERE pos % 1000 = 0""",
    ),
)
def _(spark, d):
    return metrics.error_curve(_fig4(spark, d), "layout")


for skew in (1.0, 1.5):

    @query(
        f"a04_exact_keys_{str(skew).replace('.', '_')}",
        _f4(
            skew,
            """SELECT layout, count(*) FILTER (est = truth) AS exact_keys, count(*) FILTER (est = truth AND r <= 100) AS exact_top, max(est - truth) AS max_error, round(sum((est - truth) * truth)::DOUBLE / sum(truth), 6) AS mean_error
 FROM (SELECT *, row_number() OVER (PARTITION BY layout ORDER BY truth DESC, key) AS r FROM f4) GROUP BY layout""",
        ),
    )
    def _(spark, d, skew=skew):
        return metrics.exact_keys(_fig4(spark, d, skew), "layout")


@query("a01_are", _f4(1.0, "SELECT layout, round(avg((est - truth)::DOUBLE / truth), 6) AS are FROM f4 GROUP BY layout"))
def _(spark, d):
    return metrics.are(_fig4(spark, d), "layout")


# ---------------------------------------------------------------- bounds
_EPS = metrics.epsilon(FIG)
_LIMIT = f"CASE layout WHEN 'shared' THEN {_EPS!r}::DOUBLE / est.T * N WHEN 'owner' THEN {_EPS!r}::DOUBLE * No ELSE {_EPS!r}::DOUBLE * N END"


@query(
    "a05_bound_violations",
    f"""{grid_sql(zipf_sql(), FIG)}, load AS (SELECT T, key % T AS o, sum(truth) AS No FROM tr, (SELECT DISTINCT T FROM grid) g GROUP BY ALL), lim AS (SELECT est.*, {_LIMIT.replace('N WHEN', '(SELECT sum(truth) FROM tr) WHEN').replace('* N END', '* (SELECT sum(truth) FROM tr) END')} AS lim
 FROM est JOIN load ON load.T = est.T AND load.o = est.key % est.T)
 SELECT layout, T, count(*) AS n_keys, count(*) FILTER (est < truth) AS below, count(*) FILTER (est > truth + lim) AS above FROM lim GROUP BY ALL""",
)
def _(spark, d):
    est = _grid(zipf(spark, d))
    first = est.where("layout = 'reference' AND T = 1").select("key", "truth")
    grid = F.broadcast(spark.createDataFrame([(t,) for t in TS], "T int"))
    load = first.crossJoin(grid).groupBy("T", F.pmod("key", F.col("T")).alias("o")).agg(F.sum("truth").alias("No"))
    total = first.agg(F.sum("truth").alias("N"))
    each = est.withColumn("o", F.pmod("key", F.col("T"))).join(F.broadcast(load), ["T", "o"]).crossJoin(F.broadcast(total))
    eps = F.lit(_EPS)
    limit = F.when(F.col("layout") == "shared", eps / F.col("T") * F.col("N")).when(F.col("layout") == "owner", eps * F.col("No")).otherwise(eps * F.col("N"))
    above = F.col("est") > F.col("truth") + limit
    return each.groupBy("layout", "T").agg(F.count(F.lit(1)).alias("n_keys"), F.count_if(F.col("est") < F.col("truth")).alias("below"), F.count_if(above).alias("above"))


@query(
    "a06_local_confidence",
    f"""SELECT CAST(T AS INT) AS T, n_subs, n, round({_EPS!r}::DOUBLE * n, 6) AS error_limit, round(pow(1 - exp(-8.0::DOUBLE), n_subs), 9) AS confidence FROM
 (SELECT T, count(DISTINCT seq % T) AS n_subs, CAST(sum(weight) AS BIGINT) AS n FROM {stream_sql()} s, (VALUES {', '.join(f'({t})' for t in TS)}) g(T) GROUP BY T)""",
)
def _(spark, d):
    return metrics.local_confidence(stream(spark, d), FIG, TS)


@query("a07_owner_load", with_s(zipf_sql(1.5), f"SELECT {owner_sql('key', 4)} AS owner, CAST(sum(weight) AS BIGINT) AS n, count(DISTINCT key) AS n_keys, round(sum(weight) * 4::DOUBLE / (SELECT sum(weight) FROM s), 6) AS imbalance FROM s GROUP BY ALL"))
def _(spark, d):
    return metrics.owner_load(zipf(spark, d, 1.5), FIG)


@query("a08_sub_load", with_s(zipf_sql(1.5), "SELECT sub, CAST(sum(weight) AS BIGINT) AS n FROM s GROUP BY ALL"))
def _(spark, d):
    return zipf(spark, d, 1.5).groupBy("sub").agg(F.sum("weight").alias("n"))


_H = hot_sql("s", _R, group_sql("owner", _R))
_RE = math.e / _R.buckets


@query(
    "a09_routed_bound",
    with_s(
        zipf_sql(),
        f"""SELECT o AS owner, n_owner, filtered, count(*) AS n_keys, count(*) FILTER (est < truth) AS below, count(*) FILTER (est > truth + {_RE!r}::DOUBLE * (n_owner - filtered)) AS above FROM
 (SELECT key, est, truth, {owner_sql('key', 4)} AS o FROM {filtered_sql('owner', _R)} e JOIN {TRUTH} t USING (key)) JOIN
 (SELECT {owner_sql('key', 4)} AS o, CAST(sum(weight) AS BIGINT) AS n_owner FROM s GROUP BY 1) USING (o) JOIN (SELECT grp AS o, CAST(sum(n) AS BIGINT) AS filtered FROM {_H} GROUP BY 1) USING (o) GROUP BY ALL""",
    ),
)
def _(spark, d):
    s = zipf(spark, d)
    r = layouts.build_routed(s, _Z)
    load = s.groupBy(owner(F.col("key"), 4).alias("owner")).agg(F.sum("weight").alias("n_owner"))
    mass = r.hot.groupBy(F.col("grp").alias("owner")).agg(F.sum(F.col("new_cnt") - F.col("old_cnt")).alias("filtered"))
    each = r.query(universe(s)).join(truth(s), "key").withColumn("owner", owner(F.col("key"), 4)).join(F.broadcast(load), "owner").join(F.broadcast(mass), "owner")
    above = F.col("est") > F.col("truth") + F.lit(_RE) * (F.col("n_owner") - F.col("filtered"))
    return each.groupBy("owner", "n_owner", "filtered").agg(F.count(F.lit(1)).alias("n_keys"), F.count_if(F.col("est") < F.col("truth")).alias("below"), F.count_if(above).alias("above"))


@query("a10_filter_mass_promote")
def _(spark, d):
    """Mass of each owner that its kernel has not seen, and that each kernel row sums to the rest."""
    s = zipf(spark, d)
    state = filtered.build_ordered(s, _Z, owner(F.col("key"), 4), "promote")
    mass = filtered.hot_of(state).groupBy("grp").agg(F.sum(F.col("new_cnt") - F.col("old_cnt")).alias("filtered"))
    rows = filtered.cells_of(state).groupBy("grp", "row").agg(F.sum("cnt").alias("n")).groupBy("grp").agg(F.min("n").alias("low"), F.max("n").alias("high"))
    load = s.groupBy(owner(F.col("key"), 4).alias("grp")).agg(F.sum("weight").alias("n_owner"))
    return load.join(mass, "grp").join(rows, "grp")


@query("a17_hit_share", with_s(zipf_sql(), f"SELECT how, grp, round(sum(n) FILTER (r <= 16)::DOUBLE / sum(n), 6) AS share FROM (SELECT *, row_number() OVER (PARTITION BY how, grp ORDER BY n DESC, key) AS r FROM (SELECT 'owner' AS how, {owner_sql('key', 4)} AS grp, key, sum(weight) AS n FROM s GROUP BY ALL UNION ALL SELECT 'whole', 0, key, sum(weight) FROM s GROUP BY ALL)) GROUP BY ALL"))
def _(spark, d):
    s = zipf(spark, d)
    one = lambda how, g: countmin.combine(s, g).withColumn("how", F.lit(how))
    each = one("owner", owner(F.col("key"), 4)).unionByName(one("whole", F.lit(0)))
    r = F.row_number().over(Window.partitionBy("how", "grp").orderBy(F.desc("n"), "key"))
    return each.withColumn("r", r).groupBy("how", "grp").agg(F.round(F.sum(F.when(F.col("r") <= 16, F.col("n"))) / F.sum("n"), 6).alias("share"))


@query(
    "a19_dominance",
    f"""{grid_sql(zipf_sql(), FIG)}, p AS (SELECT T, key, any_value(truth) AS truth, max(est) FILTER (layout = 'reference') AS ref, max(est) FILTER (layout = 'local') AS loc, max(est) FILTER (layout = 'owner') AS own, max(est) FILTER (layout = 'shared') AS shr FROM est GROUP BY ALL)
 SELECT T, count(*) FILTER (loc > ref) AS local_over_reference, count(*) FILTER (own > ref) AS owner_over_reference, count(*) FILTER (least(ref, loc, own, shr) < truth) AS below_truth FROM p GROUP BY T""",
)
def _(spark, d):
    one = lambda n: F.max(F.when(F.col("layout") == n, F.col("est"))).alias(n)
    p = _grid(zipf(spark, d)).groupBy("T", "key", "truth").agg(*[one(n) for n in layouts.PLAIN])
    return p.groupBy("T").agg(
        F.count_if(F.col("local") > F.col("reference")).alias("local_over_reference"),
        F.count_if(F.col("owner") > F.col("reference")).alias("owner_over_reference"),
        F.count_if(F.least("reference", "local", "owner", "shared") < F.col("truth")).alias("below_truth"),
    )


_SEEDS = range(10)
_OWN = {(m, seed): replace(FIG if m == "none" else FIG.charged(m), seed=seed) for m in ("none", "formula", "strict") for seed in _SEEDS}


@query(
    "appendix_charge",
    with_s(zipf_sql(), "SELECT mode, buckets, round(avg(are), 6) AS are FROM (" + " UNION ALL ".join(f"SELECT '{m}' AS mode, {c.buckets} AS buckets, avg((est - truth)::DOUBLE / truth) AS are FROM {layout_sql('owner', c)} l JOIN {TRUTH} t USING (key)" for (m, _s), c in _OWN.items()) + ") x GROUP BY ALL"),
)
def _(spark, d):
    """ARE of the bare owner layout with the buckets that buffers and filters leave, averaged over hash seeds."""
    s = zipf(spark, d).cache()
    asked = truth(s)
    parts = []
    for (mode, _seed), c in _OWN.items():
        arrays = countmin.dense(layouts.build(s, c, "owner"), c, c.T)
        est = countmin.query_dense(asked.withColumn("grp", owner(F.col("key"), c.T)), arrays, c, c.T)
        parts.append(est.agg(F.avg((F.col("est") - F.col("truth")) / F.col("truth")).alias("are")).select(F.lit(mode).alias("mode"), F.lit(c.buckets).alias("buckets"), "are"))
    return functools.reduce(lambda a, b: a.unionByName(b), parts).groupBy("mode", "buckets").agg(F.round(F.avg("are"), 6).alias("are"))


# ---------------------------------------------------------------- cost of mixes
def _counts(spark, d, skew, per_100k, T):
    ops = tables.operations(zipf(spark, d, skew, T), per_100k)
    return ops.groupBy("sub", "key").agg(F.count_if(F.col("op") == "I").alias("n"), F.count_if(F.col("op") == "Q").alias("q"))


def _cost_sql(source: str, cfg: SketchConfig) -> str:
    r, f, T = cfg.rows, cfg.f, cfg.T
    return f"""SELECT v.* FROM (SELECT sum(n) AS n, sum(q) AS q FROM {source}) t,
 (SELECT coalesce(sum(n) FILTER (r > {f}), 0) AS n_miss FROM (SELECT n, row_number() OVER (PARTITION BY sub ORDER BY n DESC, key) AS r FROM {source})) b,
 (SELECT sum(shipped) AS s, coalesce(sum(shipped) FILTER (r > {f}), 0) AS s_miss, coalesce(sum(q) FILTER (r > {f}), 0) AS q_miss FROM (SELECT *, row_number() OVER (PARTITION BY key % {T} ORDER BY n DESC, key) AS r FROM (SELECT key, sum(n) AS n, sum(q) AS q, count(*) FILTER (n > 0) AS shipped FROM {source} GROUP BY key))) c,
 LATERAL (SELECT layout, CAST(i AS BIGINT) AS insert_touches, CAST(si AS BIGINT) AS insert_scans, CAST(x AS BIGINT) AS query_touches, CAST(sx AS BIGINT) AS query_scans, sketches_a_query FROM (VALUES
  ('local', n * {r}, 0, q * {r * T}, 0, {T}), ('shared', n * {r}, 0, q * {r}, 0, 1), ('filtered_local', n_miss * {r}, n * {f}, q * {r * T}, q * {f * T}, {T}),
  ('routed', s_miss * {r}, (n + s) * {f}, q_miss * {r}, q * {T * f + f}, 1)) x(layout, i, si, x, sx, sketches_a_query)) v"""


def _counts_sql(skew: float, per_100k: int, T: int) -> str:
    return f"(SELECT sub, key, count(*) FILTER (op = 'I') AS n, count(*) FILTER (op = 'Q') AS q FROM {tables.operations_sql(zipf_sql(skew, T), per_100k)} o GROUP BY ALL)"


def _cost_query(name: str, points: list[tuple[float, int, int]], label: str, value):
    """Register cost counters over (skew, queries in 100,000, T) points."""
    cfgs = [(p, replace(FIG, T=p[2])) for p in points]
    sql = " UNION ALL ".join(f"SELECT {value(p)} AS {label}, c.* FROM ({_cost_sql(_counts_sql(*p), c)}) c" for p, c in cfgs)

    @query(name, sql)
    def _(spark, d):
        return functools.reduce(lambda a, b: a.unionByName(b), (metrics.cost_counters(_counts(spark, d, *p), c).withColumn(label, F.expr(str(value(p)))) for p, c in cfgs))


_cost_query("fig5_cost_insert_only", [(1.5, 0, t) for t in (1, 2, 4, 8, 16, 32)], "T", lambda p: p[2])
_cost_query("fig5b_mix", [(1.5, 100, t) for t in (1, 2, 4, 8, 16, 32)], "T", lambda p: p[2])
_cost_query("fig5c_mix", [(1.5, 300, t) for t in (1, 2, 4, 8, 16, 32)], "T", lambda p: p[2])
_cost_query("fig7_rate_sweep", [(1.5, r, 32) for r in (0, 100, 200, 300)], "per_100k", lambda p: p[1])
_cost_query("fig6_wide_platform", [(1.5, 300, t) for t in (36, 72, 144, 288)], "T", lambda p: p[2])

SKEWS, LOADS = (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0), (0, 100, 300)


def _loads(s, *by):
    """Counts of a stream under each load, in one pass: a load's queries are drawn from the same hash."""
    draw = F.pmod(keys.fingerprint31(F.col("seq")), F.lit(100_000))
    each = s.withColumn("draw", draw).withColumn("per_100k", F.explode(F.array(*map(F.lit, LOADS))))
    asks = F.col("draw") < F.col("per_100k")
    return each.groupBy(*by, "per_100k", "sub", "key").agg(F.count_if(~asks).alias("n"), F.count_if(asks).alias("q"))


@query("fig8_skew_sweep", " UNION ALL ".join(f"SELECT {int(s * 10)} AS skew_x10, {load} AS per_100k, c.* FROM ({_cost_sql(_counts_sql(s, load, 32), replace(FIG, T=32))}) c" for s in SKEWS for load in LOADS))
def _(spark, d):
    """All skews and the three loads of the figure: rate 0, 0.1 % and 0.3 %."""
    s = functools.reduce(lambda a, b: a.unionByName(b), (zipf(spark, d, x, 32).withColumn("skew_x10", F.lit(int(x * 10))) for x in SKEWS))
    return metrics.cost_counters(_loads(s, "skew_x10"), replace(FIG, T=32), ("skew_x10", "per_100k"))


@query("fig5_cost_bounded")
def _(spark, d):
    """Cost with what buffers of f keys really ship: an ordered loop, so there is no SQL; tests compare it with a plain one."""
    parts = []
    for t in (1, 4, 16, 32):
        cfg = replace(FIG, T=t)
        ops = tables.operations(zipf(spark, d, 1.5, t), 300)
        sent = handoff.flush_events(ops.where("op = 'I'"), cfg).where("NOT residual").groupBy("key").agg(F.count(F.lit(1)).alias("shipped"))
        parts.append(metrics.cost_counters(_counts(spark, d, 1.5, 300, t), cfg, shipped=sent).withColumn("T", F.lit(t)))
    return functools.reduce(lambda a, b: a.unionByName(b), parts)


@query("fig8_combine_ratio", " UNION ALL ".join(f"SELECT {int(s * 10)} AS skew_x10, count(*) AS arrivals, count(DISTINCT sub * 1000000::BIGINT + key) AS shipped, round(count(*)::DOUBLE / count(DISTINCT sub * 1000000::BIGINT + key), 6) AS combine FROM {zipf_sql(s, 32)} z{int(s * 10)}" for s in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0)))
def _(spark, d):
    def one(s):
        rows = zipf(spark, d, s, 32).groupBy("sub", "key").agg(F.count(F.lit(1)).alias("n"))
        return rows.agg(F.sum("n").alias("arrivals"), F.count(F.lit(1)).alias("shipped")).select(F.lit(int(s * 10)).alias("skew_x10"), "arrivals", "shipped", F.round(F.col("arrivals") / F.col("shipped"), 6).alias("combine"))

    return functools.reduce(lambda a, b: a.unionByName(b), (one(s) for s in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0)))


_REAL = {"words": tables.word_stream_sql("documents", 16), "conversations": tables.word_stream_sql("conversations", 16), "users": tables.event_stream_sql(16), "zipf 1.5": zipf_sql(1.5, 16)}


@query("fig8_real", " UNION ALL ".join(f"SELECT '{n}' AS source, CAST(sum(n) AS BIGINT) AS arrivals, count(*) AS shipped, round(sum(n)::DOUBLE / count(*), 6) AS combine FROM (SELECT sub, key, count(*) AS n FROM {q} x GROUP BY ALL)" for n, q in _REAL.items()))
def _(spark, d):
    streams = {"words": tables.word_stream(spark, d, "documents", 16), "conversations": tables.word_stream(spark, d, "conversations", 16), "users": tables.event_stream(spark, d, 16), "zipf 1.5": zipf(spark, d, 1.5, 16)}
    each = functools.reduce(lambda a, b: a.unionByName(b), (s.groupBy(F.lit(n).alias("source"), "sub", "key").agg(F.count(F.lit(1)).alias("n")) for n, s in streams.items()))
    return each.groupBy("source").agg(F.sum("n").alias("arrivals"), F.count(F.lit(1)).alias("shipped")).withColumn("combine", F.round(F.col("arrivals") / F.col("shipped"), 6))


# words repeat, so that their own code can't draw queries; a hash of the code and of the load's place does for all sources
_REAL_COST = {"conversations": tables.word_stream_sql("conversations", 32), "users": tables.event_stream_sql(32)}


def _real_counts_sql(source: str, load: int) -> str:
    n = f"(SELECT sub, key, count(*) AS m FROM {source} x GROUP BY ALL)"
    return f"(SELECT sub, key, m - m * {load} // 100000 AS n, m * {load} // 100000 AS q FROM {n} y)"


@query("fig8_real_cost", " UNION ALL ".join(f"SELECT '{name}' AS source, {load} AS per_100k, c.* FROM ({_cost_sql(_real_counts_sql(sql, load), replace(FIG, T=32))}) c" for name, sql in _REAL_COST.items() for load in (0, 1000, 3000)))
def _(spark, d):
    """Real streams by layout under three loads; a load takes its share of each key's occurrences as queries."""
    streams = {"conversations": tables.word_stream(spark, d, "conversations", 32).drop("key_text"), "users": tables.event_stream(spark, d, 32)}
    each = functools.reduce(lambda a, b: a.unionByName(b), (s.groupBy(F.lit(n).alias("source"), "sub", "key").agg(F.count(F.lit(1)).alias("m")) for n, s in streams.items()))
    each = each.withColumn("per_100k", F.explode(F.array(*map(F.lit, (0, 1000, 3000))))).withColumn("q", F.expr("m * per_100k div 100000"))
    return metrics.cost_counters(each.select("source", "per_100k", "sub", "key", (F.col("m") - F.col("q")).alias("n"), "q"), replace(FIG, T=32), ("source", "per_100k"))


# the k-th queries of all workers are pending at the same time; equal keys among them are searched once
def _searches(s, per_100k=300):
    asked = tables.operations(s, per_100k).where("op = 'Q'")
    epoch = F.row_number().over(Window.partitionBy("sub").orderBy("seq", "key"))
    return asked.withColumn("epoch", epoch).groupBy("epoch", "key").agg(F.count(F.lit(1)).alias("m")).agg(F.sum("m").alias("queries"), F.count(F.lit(1)).alias("searches"))


def _searches_sql(skew: float, T: int, per_100k: int = 300) -> str:
    return f"(SELECT CAST(sum(m) AS BIGINT) AS queries, count(*) AS searches FROM (SELECT epoch, key, count(*) AS m FROM (SELECT key, row_number() OVER (PARTITION BY sub ORDER BY seq, key) AS epoch FROM {tables.operations_sql(zipf_sql(skew, T), per_100k)} o WHERE op = 'Q') GROUP BY ALL))"


@query("fig9a_coalesce", " UNION ALL ".join(f"SELECT {t} AS T, x.* FROM {_searches_sql(1.5, t)} x" for t in (1, 2, 4, 8, 16, 32, 64)))
def _(spark, d):
    return functools.reduce(lambda a, b: a.unionByName(b), (_searches(zipf(spark, d, 1.5, t)).select(F.lit(t).alias("T"), "queries", "searches") for t in (1, 2, 4, 8, 16, 32, 64)))


@query("fig9b_coalesce", " UNION ALL ".join(f"SELECT {int(s * 10)} AS skew_x10, x.* FROM {_searches_sql(s, 32)} x" for s in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0)))
def _(spark, d):
    return functools.reduce(lambda a, b: a.unionByName(b), (_searches(zipf(spark, d, s, 32)).select(F.lit(int(s * 10)).alias("skew_x10"), "queries", "searches") for s in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0)))


@query("fig9a_coalesce_dense", " UNION ALL ".join(f"SELECT {t} AS T, x.* FROM {_searches_sql(1.5, t, 3000)} x" for t in (1, 8, 64)))
def _(spark, d):
    """At ten times the figure's query share, for streams too short to have many queries pending."""
    return functools.reduce(lambda a, b: a.unionByName(b), (_searches(zipf(spark, d, 1.5, t), 3000).select(F.lit(t).alias("T"), "queries", "searches") for t in (1, 8, 64)))


_cost_query("fig10a_query_cost", [(1.2, 300, t) for t in (1, 2, 4, 8, 16, 32, 64)], "T", lambda p: p[2])
_cost_query("fig10b_query_cost", [(s, 300, 64) for s in (0.0, 1.0, 2.0, 3.0)], "skew_x10", lambda p: int(p[0] * 10))


# how many workers write to one sketch, how many sketches a query reads, whether it is mailed to another worker, and the relative error
# against one sketch of a worker's size (the reference) decide the four columns
_M32 = replace(FIG, T=32)
_RATED = """SELECT layout, CASE WHEN writers > 1 THEN 'low' ELSE 'high' END AS insert_rate, CASE WHEN sketches > 1 THEN 'low' WHEN mailed THEN 'medium-high' ELSE 'high' END AS query_support,
 CASE WHEN writers > 1 THEN 'low' ELSE 'high' END AS scalability, CASE WHEN error_ratio > 0.5 THEN 'low' ELSE 'high' END AS accuracy, error_ratio"""


@query(
    "l11_design_matrix",
    f"""{grid_sql(zipf_sql(1.5, 32), FIG, (32,))}, err AS (SELECT layout, avg((est - truth)::DOUBLE / truth) AS e FROM est GROUP BY layout)
 {_RATED} FROM (SELECT m.*, round(e / (SELECT e FROM err WHERE layout = 'reference'), 6) AS error_ratio FROM (VALUES ('local', 'local', 1, 32, false), ('shared', 'shared', 32, 1, false), ('routed', 'owner', 1, 1, true)) m(layout, kernel, writers, sketches, mailed) JOIN err ON err.layout = m.kernel)""",
)
def _(spark, d):
    """The four columns of the comparison of designs at T = 32, from counts and the measured error."""
    err = _grid(zipf(spark, d, 1.5, 32), FIG, [32]).groupBy("layout").agg(F.avg((F.col("est") - F.col("truth")) / F.col("truth")).alias("e"))
    kinds = spark.createDataFrame([("local", "local", 1, 32, False), ("shared", "shared", 32, 1, False), ("routed", "owner", 1, 1, True)], "layout string, kernel string, writers int, sketches int, mailed boolean")
    base = err.where("layout = 'reference'").select(F.col("e").alias("base"))
    rated = kinds.join(err.withColumnRenamed("layout", "kernel"), "kernel").crossJoin(F.broadcast(base)).withColumn("error_ratio", F.round(F.col("e") / F.col("base"), 6))
    one_writer = F.when(F.col("writers") > 1, "low").otherwise("high")
    return rated.select(
        "layout",
        one_writer.alias("insert_rate"),
        F.when(F.col("sketches") > 1, "low").when(F.col("mailed"), "medium-high").otherwise("high").alias("query_support"),
        one_writer.alias("scalability"),
        F.when(F.col("error_ratio") > 0.5, "low").otherwise("high").alias("accuracy"),
        "error_ratio",
    )


# ---------------------------------------------------------------- monitors and joins
@query("monitor_user_rate", "SELECT user_id, hour, n, n - lag(n) OVER (PARTITION BY user_id ORDER BY hour) AS change, n * 50 >= sum(n) OVER (PARTITION BY hour) AS alert FROM (SELECT user_id, CAST(floor(epoch(ts)) AS BIGINT) // 3600 AS hour, count(*) AS n FROM events GROUP BY ALL)")
def _(spark, d):
    ev = tables.table(spark, d, "events").groupBy("user_id", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600).alias("hour")).agg(F.count(F.lit(1)).alias("n"))
    change = F.col("n") - F.lag("n").over(Window.partitionBy("user_id").orderBy("hour"))
    return ev.select("user_id", "hour", "n", change.alias("change"), (F.col("n") * 50 >= F.sum("n").over(Window.partitionBy("hour"))).alias("alert"))


@query("sketch_join_nation", with_s(tables.line_stream_sql("l_suppkey", 4), f"SELECT r_name, n_name, CAST(sum(est) AS BIGINT) AS est FROM {layout_sql('owner', CFG)} l JOIN supplier ON s_suppkey = l.key JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL"))
def _(spark, d):
    s = tables.line_stream(spark, d, "l_suppkey", 4)
    est = layouts.query(universe(s), layouts.build(s, CFG, "owner"), CFG, "owner")
    t = lambda n: tables.table(spark, d, n)
    return est.join(t("supplier"), F.col("key") == F.col("s_suppkey")).join(t("nation"), F.col("n_nationkey") == F.col("s_nationkey")).join(t("region"), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("r_name", "n_name").agg(F.sum("est").alias("est"))


@query("x04_f_sweep", " UNION ALL ".join(f"SELECT {f} AS f, count(*) FILTER (est = truth) AS exact_keys, CAST(sum(est - truth) AS BIGINT) AS error FROM (WITH s AS MATERIALIZED (SELECT * FROM {zipf_sql()} s0) SELECT e.key, e.est, t.truth FROM {filtered_sql('owner', replace(FIG, f=f).charged('formula'))} e JOIN {TRUTH} t USING (key)) x{f}" for f in (1, 4, 16, 64)))
def _(spark, d):
    s = zipf(spark, d).cache()
    parts = []
    for f in (1, 4, 16, 64):
        est = layouts.build_routed(s, replace(FIG, f=f)).query(universe(s)).join(truth(s), "key")
        parts.append(est.agg(F.count_if(F.col("est") == F.col("truth")).alias("exact_keys"), F.sum(F.col("est") - F.col("truth")).alias("error")).select(F.lit(f).alias("f"), "exact_keys", "error"))
    return functools.reduce(lambda a, b: a.unionByName(b), parts)


@query("x05_fold_owners", with_s(stream_sql(replace(CFG, T=8)), f"SELECT key, est FROM {layout_sql('owner', CFG)}"))
def _(spark, d):
    """A sketch of eight owners folded to four: owners equal modulo four add up."""
    wide = replace(CFG, T=8)
    s = stream(spark, d, wide)
    cells = layouts.build(s, wide, "owner").groupBy((F.col("grp") % 4).alias("grp"), "row", "bucket").agg(F.sum("cnt").alias("cnt"))
    return layouts.query(universe(s), cells, CFG, "owner").select("key", "est")
