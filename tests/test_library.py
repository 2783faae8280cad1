"""Kernels, buffers, claims, bounds, shapes of the figures, store, planner, SQL functions and streams."""

import datetime
import itertools
import random
import re
import time
import uuid
from collections import Counter
from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from routed_sketch import catalog
from routed_sketch.catalog import base
from routed_sketch.config import SketchConfig, charge, guarantee, size_for
from routed_sketch.functions import keys
from routed_sketch.functions.hashing import P31, HashFamily, numpy_owner, owner
from routed_sketch.operators import countmin, dense, filtered, handoff, kernels, metrics, replay, serving
from routed_sketch.plans import layouts, planner, sqlapi
from routed_sketch.sources import store, tables
from routed_sketch.streaming import sketches

CFG = SketchConfig(T=4, rows=4, buckets=64, f=4)
SCHEMA = "seq long, sub int, key long, weight long"


def stream_of(spark, ks, T=4):
    return spark.createDataFrame([(i, i % T, k, 1) for i, k in enumerate(ks)], SCHEMA)


def zipf_keys(n, seed=1, top=200):
    r = random.Random(seed)
    return [min(top, int(1 / (r.random() + 1e-9)) + 1) for _ in range(n)]


# ---------------------------------------------------------------- configuration and hashing
def test_config():
    with pytest.raises(ValueError):
        SketchConfig(f=0)
    with pytest.raises(ValueError):
        SketchConfig(buckets=4).charged("formula")
    assert size_for(0.01, 0.01) == (5, 272)
    assert guarantee(SketchConfig(rows=5, buckets=272))[0] <= 0.01
    cfg = SketchConfig(T=4, rows=8, buckets=256, f=16)
    assert [charge(cfg, m) for m in ("none", "formula", "strict", "full")] == [0, 8, 20, 22]
    assert cfg.charged("formula").buckets == 248 and cfg.charged("strict").buckets == 236


def test_hash_forms_agree(spark):
    f = HashFamily(rows=3)
    ks = [0, 1, 7, 10**6, P31 - 1]
    got = spark.createDataFrame([(k,) for k in ks], "key long").select(*[f.bucket(F.col("key"), r, 100) for r in range(3)], owner(F.col("key"), 5, "mixed")).collect()
    for k, row in zip(ks, got, strict=True):
        assert list(row)[:3] == [int(f.numpy(np.array([k]), r, 100)[0]) for r in range(3)]
        assert row[3] == numpy_owner(np.array([k]), 5, "mixed")[0]


def test_xx64_matches_its_public_form(spark, sf):
    """Buckets of xx64 against xxhash itself: 8 bytes of the key, seeded by the hash of the row's 4 bytes."""
    import xxhash

    def bucket(key, row, buckets=1024):
        h = xxhash.xxh64_intdigest((42 + row).to_bytes(4, "little"), seed=42)
        h = xxhash.xxh64_intdigest(key.to_bytes(8, "little", signed=True), seed=h)
        return (h - 2**64 if h >= 2**63 else h) % buckets

    got = {tuple(r) for r in catalog.queries()["p02_buckets_xx64"](spark, sf).select("key", "b0", "b1").collect()}
    assert got == {(r[0], bucket(r[0], 0), bucket(r[0], 1)) for r in spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey").distinct().collect()}


def test_substreams_of_partitions(spark, sf):
    """Each partition that holds rows is one sub-stream, and together they hold every row."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    got = {r["sub"]: r["n"] for r in catalog.queries()["p06_substream_by_partition"](spark, sf).collect()}
    assert sum(got.values()) == events.count() and min(got) >= 0 and len(got) <= events.rdd.getNumPartitions()


def test_strided_keys_need_mixed_owners():
    k = np.arange(0, 4000, 4)
    assert len(set(numpy_owner(k, 4))) == 1 and len(set(numpy_owner(k, 4, "mixed"))) == 4


def test_key_stream_edges(spark):
    df = spark.createDataFrame([(0, "ä", 5), (1, "", -1), (2, None, None), (3, "ä", P31)], "i long, s string, n long")
    text = keys.key_stream(df, F.col("s"), F.col("i"), 2).collect()
    assert len(text) == 3 and text[0].key == text[2].key
    assert len(keys.key_stream(df, F.col("s"), F.col("i"), 2, null_key="count").collect()) == 4
    assert all(0 <= r.key < P31 for r in keys.key_stream(df, F.col("n"), F.col("i"), 2).collect())
    with pytest.raises(Exception, match="negative weight"):
        df.select(keys.positive(F.col("n"))).collect()


# ---------------------------------------------------------------- kernels
def test_empty_and_single(spark):
    none = stream_of(spark, [])
    assert countmin.build(none, CFG).count() == 0
    one = stream_of(spark, [9] * 1000)
    cells = layouts.build(one, CFG, "owner")
    assert cells.count() == CFG.rows and {r.cnt for r in cells.collect()} == {1000}
    asked = spark.createDataFrame([(1, 9), (2, 10)], "qid long, key long")
    assert {r.key: r.est for r in layouts.query(asked, cells, CFG, "owner").collect()} == {9: 1000, 10: 0}


def test_one_worker_is_the_reference(spark):
    cfg = replace(CFG, T=1)
    s = stream_of(spark, zipf_keys(500), 1)
    asked = s.select(F.col("key").alias("qid"), "key").distinct()
    got = [sorted(map(tuple, layouts.query(asked, layouts.build(s, cfg, n), cfg, n).collect())) for n in layouts.PLAIN]
    assert all(g == got[0] for g in got)


def test_merge_is_associative(spark):
    a, b, c = (countmin.build(stream_of(spark, zipf_keys(200, i)), CFG) for i in range(3))
    whole = countmin.build(stream_of(spark, [k for i in range(3) for k in zipf_keys(200, i)]), CFG)
    rows = lambda x: sorted(map(tuple, x.select("grp", "row", "bucket", "cnt").collect()))
    assert rows(countmin.merge(countmin.merge(a, b), c)) == rows(countmin.merge(a, countmin.merge(b, c))) == rows(whole)


@settings(max_examples=30, deadline=None)
@given(st.lists(st.integers(0, 40), max_size=200), st.sampled_from(["promote", "static", "none"]), st.booleans())
def test_filtered_kernel_never_low(ks, policy, conservative):
    k = filtered.FilteredKernel(SketchConfig(T=1, rows=2, buckets=8, f=3), policy, conservative)
    for x in ks:
        k.insert(x)
    true = Counter(ks)
    assert all(k.query(x) >= n for x, n in true.items())
    if not conservative:
        mass = len(ks) - sum(new - old for new, old in k.hot.values())
        assert all(sum(row) == mass for row in k.table)
    with pytest.raises(ValueError, match="negative"):
        k.insert(1, -1)


def test_ordered_build_matches_a_loop(spark):
    ks = zipf_keys(2000, 3)
    s = stream_of(spark, ks)
    state = filtered.build_ordered(s, CFG, owner(F.col("key"), 4), "promote")
    loops = {}
    for x in ks:
        loops.setdefault(x % 4, filtered.FilteredKernel(CFG)).insert(x)
    assert {(r.grp, r.key): (r.new_cnt, r.old_cnt) for r in filtered.hot_of(state).collect()} == {(g, k): tuple(v) for g, own in loops.items() for k, v in own.hot.items()}


# ---------------------------------------------------------------- buffers and claims
@pytest.mark.parametrize(("T", "f"), [(1, 1), (2, 2), (4, 16), (7, 3)])
def test_conservation(spark, T, f):
    cfg = SketchConfig(T=T, rows=2, buckets=512, f=f)
    s = stream_of(spark, zipf_keys(1500, T), T)
    for flushes in (handoff.flush_events(s, cfg), handoff.flush_rows(s, cfg, 10)):
        got = {r.key: r.n for r in flushes.groupBy("key").agg(F.sum("cnt").alias("n")).collect()}
        assert got == dict(Counter(zipf_keys(1500, T)))
    assert all(r.broken == 0 for r in serving.flush_shape(handoff.flush_events(s, cfg), s, cfg).collect())


def test_no_double_count_without_collisions(spark):
    """With so many buckets that nothing collides, the whole engine is exact."""
    cfg = SketchConfig(T=4, rows=4, buckets=20_000, f=4)
    ks = zipf_keys(3000, 5)
    s = stream_of(spark, ks)
    asked = s.select(F.col("key").alias("qid"), "key").distinct()
    got = {r.key: r.est for r in serving.ordered_engine(s, cfg).query(asked).collect()}
    assert got == dict(Counter(ks))


def test_unsafe_reader_counts_twice():
    """Reading a buffer first and the kernel later, without the owner's help, can count a drained buffer twice."""
    buffer, kernel = handoff.Buffer(2), filtered.FilteredKernel(SketchConfig(T=1, rows=2, buckets=64, f=2), "none")
    buffer.add(1)
    seen = buffer.counts.get(1, 0)
    if buffer.add(2):
        for k, n in buffer.empty().items():
            kernel.insert(k, n)
    assert seen + kernel.query(1) == 2  # the truth is 1


def test_coalescing_keeps_answers(spark):
    s = stream_of(spark, zipf_keys(800, 6))
    r = layouts.build_routed(s, SketchConfig(T=4, rows=4, buckets=64, f=4))
    asked = s.select(F.col("seq").alias("qid"), "key")
    a, b = (sorted(map(tuple, r.query(asked, coalesce=c).collect())) for c in (True, False))
    assert a == b and len(a) == 800


# ---------------------------------------------------------------- shapes that the figures report
def test_figure_shapes(spark, sf):
    q = catalog.queries()
    for name in ("fig2a_are_uniform", "fig2b_are_zipf"):
        are = {(r.T, r.layout): r.are for r in q[name](spark, sf).collect()}
        for t in (4, 16, 64):
            assert are[t, "owner"] < are[t, "local"] < are[t, "reference"]
        assert are[64, "owner"] <= are[16, "owner"] < are[4, "owner"] < are[1, "owner"]
    top = {r.layout: r for r in q["a04_exact_keys_1_5"](spark, sf).collect()}
    assert top["routed"].exact_top >= top["filtered_local"].exact_top >= top["local"].exact_top
    saved = {r.T: r.queries / r.searches for r in q["fig9a_coalesce"](spark, sf).collect()}
    assert saved[64] > saved[8] > saved[1] == 1
    combine = {r.skew_x10: r.combine for r in q["fig8_combine_ratio"](spark, sf).collect()}
    assert combine[0] < 1.1 and combine[30] > combine[20] > combine[10]
    dom = q["a19_dominance"](spark, sf).agg(F.sum("local_over_reference"), F.sum("owner_over_reference"), F.sum("below_truth")).first()
    assert tuple(dom) == (0, 0, 0)


# ---------------------------------------------------------------- store, planner, SQL, plans
def test_store(spark, tmp_path):
    s = stream_of(spark, zipf_keys(600, 7))
    path = str(tmp_path / "sketch")
    half = s.where("seq < 300"), s.where("seq >= 300")
    for v, part in enumerate(half):
        store.save(layouts.build(part, CFG, "owner"), path, "owner", v)
    rows = lambda x: sorted(map(tuple, x.select("grp", "row", "bucket", "cnt").collect()))
    assert rows(store.load(spark, path, "owner")) == rows(layouts.build(s, CFG, "owner"))
    store.compact(spark, path, "owner", [0, 1], 2)
    assert rows(store.load(spark, path, "owner", [2])) == rows(layouts.build(s, CFG, "owner"))
    plan = spark.read.parquet(f"{path}/cells").where("owner = 1")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(owner" in plan


def test_planner():
    cfg = SketchConfig(T=4, rows=4, buckets=256)
    assert planner.choose_build(planner.Stats(100, 10), cfg) == "relational"
    assert planner.choose_build(planner.Stats(100, 10**6), cfg) == "dense"
    assert planner.choose_query(cfg) == "broadcast" and planner.choose_query(replace(cfg, T=4096, buckets=2048)) == "join"
    assert "build: dense" in planner.explain(planner.Stats(100, 10**6), cfg)


def test_sql_functions(spark):
    s = stream_of(spark, zipf_keys(600, 8))
    cells = layouts.build(s, CFG, "owner").cache()
    sqlapi.register(spark, cells, CFG)
    asked = s.select("key").distinct()
    asked.createOrReplaceTempView("asked")
    got = {r.key: r.e for r in spark.sql("SELECT key, routed_estimate(key) AS e FROM asked").collect()}
    want = {r.key: r.est for r in layouts.query(asked.withColumn("qid", F.col("key")), cells, CFG, "owner").collect()}
    assert got == want
    assert spark.sql("SELECT routed_estimate(999999) AS e, owner_of(7) AS o").first().o == 3


def test_plans(spark, sf):
    plan = catalog.queries()["scan_pushdown"](spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate)" in plan and "ReadSchema: struct<l_suppkey:bigint,l_shipdate" in plan
    plan = catalog.queries()["l05_owner"](spark, sf)._jdf.queryExecution().toString()
    assert "BatchEvalPython" not in plan and "CartesianProduct" not in plan
    plan = catalog.queries()["topk_per_owner"](spark, sf)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan


def test_dense_equals_relational(spark, sf):
    s = tables.line_stream(spark, sf, "l_partkey", 4)
    rows = lambda x: sorted(map(tuple, x.select("grp", "row", "bucket", "cnt").collect()))
    assert rows(dense.build(s, CFG, "owner")) == rows(layouts.build(s, CFG, "owner"))


# ---------------------------------------------------------------- streams
def _split(spark, sf, path, n=3):
    ev = spark.read.parquet(f"{sf}/events.parquet")
    for i in range(n):
        ev.where(F.pmod("event_id", F.lit(n)) == i).coalesce(1).write.mode("append").parquet(path)
    return ev


def test_stream_cells_and_restart(spark, sf, tmp_path):
    src, out, ck = (str(tmp_path / x) for x in ("src", "out", "ck"))
    ev = _split(spark, sf, src)
    for _ in range(2):  # the second start finds nothing new and changes nothing
        live = sketches.events(sketches.file_stream(spark, src, ev.schema), 4)
        sketches.delta_cells(live, CFG, out, ck).trigger(availableNow=True).start().awaitTermination()
    rows = lambda x: sorted(map(tuple, x.select("grp", "row", "bucket", "cnt").collect()))
    assert rows(sketches.read_cells(spark, out)) == rows(layouts.build(sketches.events(ev, 4), CFG, "owner"))


def test_stream_windows(spark, sf, tmp_path):
    src, ck = (str(tmp_path / x) for x in ("src", "ck"))
    ev = _split(spark, sf, src, 1)
    live = sketches.windowed_cells(sketches.events(sketches.file_stream(spark, src, ev.schema), 4), CFG, "1 hour")
    live.writeStream.format("memory").queryName("win").outputMode("complete").option("checkpointLocation", ck).start().processAllAvailable()
    for q in spark.streams.active:
        q.stop()
    rows = lambda x: sorted(map(tuple, x.collect()))
    assert rows(spark.table("win")) == rows(sketches.windowed_cells(sketches.events(ev, 4), CFG, "1 hour"))


ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def streamed(spark, df, tmp_path, mode="append"):
    """All rows a stream gives for what is there now."""
    name = "t" + uuid.uuid4().hex
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    return spark.table(name)


def ops_of(x):
    return tables.operations(sketches.events(x, 4).select("seq", "sub", "key", "weight"), 3000)


@pytest.mark.parametrize("visible", [True, False])
def test_stream_owner_state(spark, sf, tmp_path, visible):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    src = str(tmp_path / "src")
    ev = _split(spark, sf, src, 1)
    got = {r.qid: r.est for r in streamed(spark, sketches.owner_answers(ops_of(sketches.file_stream(spark, src, ev.schema)), CFG, visible, bare=True), tmp_path).collect()}
    cells = layouts.build(ops_of(ev).where("op = 'I'"), CFG, "owner")
    want = {r.qid: r.est for r in layouts.query(ops_of(ev).where("op = 'Q'").select(F.col("seq").alias("qid"), "key"), cells, CFG, "owner").collect()}
    assert got == (want if visible else dict.fromkeys(want, 0)) and got


def test_stream_routed_state(spark, sf, tmp_path):
    """Buffers, filter and mailbox survive from batch to batch: as a plain loop over the same batches."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    src = str(tmp_path / "src")
    ev = _split(spark, sf, src, 3)
    own, buffers, want = {}, {}, {}
    rows = [(r.seq, r.sub, r.key, r.op) for r in ops_of(ev).collect()]
    got = {r.qid: r.est for r in streamed(spark, sketches.owner_answers(ops_of(sketches.file_stream(spark, src, ev.schema)), CFG), tmp_path).collect()}
    parts = {m: sorted(x for x in rows if x[0] % 3 == m) for m in range(3)}
    fits = []
    for order in itertools.permutations(range(3)):  # files may be read in any order
        own, buffers, want = {}, {}, {}
        for m in order:
            for _, sub, k, op in parts[m]:
                if op == "I":
                    b = buffers.setdefault((k % 4, sub), handoff.Buffer(CFG.f))
                    if b.add(k):
                        for x, n in b.empty().items():
                            own.setdefault(k % 4, filtered.FilteredKernel(CFG)).insert(x, n)
            for seq, _, k, op in parts[m]:
                if op == "Q":
                    kernel = own.get(k % 4)
                    want[seq] = (kernel.query(k) if kernel else 0) + sum(b.counts.get(k, 0) for (o, _), b in buffers.items() if o == k % 4)
        fits.append(want == got)
    assert any(fits) and got


def test_stream_time_to_live(spark, sf, tmp_path):
    """With a time to live far off, answers are those without one; such a stream never ends by itself."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    src = str(tmp_path / "src")
    ev = _split(spark, sf, src, 1)
    ops = lambda: ops_of(sketches.file_stream(spark, src, ev.schema))
    want = sorted(map(tuple, streamed(spark, sketches.owner_answers(ops(), CFG), tmp_path).collect()))
    q = sketches.owner_answers(ops(), CFG, ttl_ms=3_600_000).writeStream.format("memory").queryName("lives").outputMode("append").option("checkpointLocation", str(tmp_path / "lives")).start()
    for _ in range(300):
        if spark.table("lives").count():
            break
        time.sleep(0.2)
    got = sorted(map(tuple, spark.table("lives").collect()))
    q.stop()
    assert got == want and got


def test_streams_equal_their_twins(spark, sf, tmp_path):
    src = str(tmp_path / "src")
    ev = _split(spark, sf, src, 1)
    live = lambda: sketches.events(sketches.file_stream(spark, src, ev.schema), 4)
    batch = sketches.events(ev, 4)
    rows = lambda x: sorted(map(tuple, x.collect()))
    sliding = lambda x: sketches.windowed_cells(x, CFG, "1 hour", "15 minutes")
    assert rows(streamed(spark, sliding(live()), tmp_path, "complete")) == rows(sliding(batch))
    assert rows(streamed(spark, sketches.sessions(live(), "30 minutes"), tmp_path, "complete")) == rows(sketches.sessions(batch, "30 minutes"))
    assert rows(streamed(spark, sketches.alerts(live(), 0.02), tmp_path, "complete")) == rows(sketches.alerts(batch, 0.02))
    twice = live().unionByName(live())
    once = streamed(spark, sketches.deduplicated(twice, "1000 days").select("seq", "key"), tmp_path)
    assert rows(once) == rows(batch.select("seq", "key"))
    arrays = countmin.dense(layouts.build(batch, CFG, "owner"), CFG, CFG.T)
    asked = lambda x: countmin.query_dense(x.select("seq", "key", owner(F.col("key"), 4).alias("grp")), arrays, CFG, CFG.T).select("seq", "est")
    assert rows(streamed(spark, asked(live()), tmp_path)) == rows(asked(batch))
    a, b = (live().withWatermark("ts", "1 hour").select(F.col("seq").alias(f"{n}_seq"), F.col("key").alias(f"{n}_key"), F.col("ts").alias(f"{n}_ts")) for n in "ab")
    near = F.expr("a_key = b_key AND b_ts BETWEEN a_ts - INTERVAL 10 MINUTES AND a_ts + INTERVAL 10 MINUTES")
    met = streamed(spark, a.join(b, near).select("a_seq", "b_seq"), tmp_path)
    x, y = (batch.select(F.col("seq").alias(f"{n}_seq"), F.col("key").alias(f"{n}_key"), F.col("ts").alias(f"{n}_ts")) for n in "ab")
    assert rows(met) == rows(x.join(y, near).select("a_seq", "b_seq"))


def test_stream_alert_keys_and_rate(spark, tmp_path):
    cfg, seen = SketchConfig(T=4, rows=3, buckets=64, f=4), {}

    def keep(batch, number):
        seen[number] = [tuple(r) for r in sketches.key_alerts(batch, cfg, 0.05, "1000 days").collect()], batch.count()

    q = sketches.rate_stream(spark, 100, 10, 4).writeStream.foreachBatch(keep).option("checkpointLocation", str(tmp_path / "ck")).start()
    for _ in range(300):
        if len(seen) >= 2:
            break
        time.sleep(0.2)
    q.stop()
    assert all(n == 100 and {k for _, k, _ in got} == set(range(10)) for got, n in list(seen.values())[:2])


def test_late_rows_are_dropped(spark, tmp_path):
    """A row behind the watermark of the batches before doesn't count."""
    src = str(tmp_path / "src")
    schema = "ts timestamp, seq long, sub int, key long, weight long"
    day = lambda h, i: (datetime.datetime(2024, 1, 1, h), i, 0, 1, 1)
    for part in ([day(1, 0), day(9, 1)], [day(9, 2)], [day(2, 3), day(9, 4)], [day(20, 5)]):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(src)
        time.sleep(1.1)
    live = sketches.windowed_cells(sketches.file_stream(spark, src, spark.createDataFrame([], schema).schema), SketchConfig(T=1, rows=1, buckets=8), "1 hour", late="1 hour")
    got = {r.start % 86400 // 3600: r.cnt for r in streamed(spark, live, tmp_path).collect()}
    assert got == {1: 1, 9: 3}  # hour 2 came two batches after hour 9; hour 20 is still open


# ---------------------------------------------------------------- kernels, schedules, costs
@pytest.mark.parametrize("kind", ["count_min", "conservative", "signed"])
@pytest.mark.parametrize("layout", layouts.PLAIN)
def test_kernels_through_layouts(spark, kind, layout):
    ks = zipf_keys(1200, 11)
    cfg = SketchConfig(T=3, rows=3, buckets=16, f=4)
    s = stream_of(spark, ks, 3)
    asked = s.select(F.col("key").alias("qid"), "key").distinct()
    got = {r.key: r.est for r in kernels.through(s, asked, cfg, layout, kind).collect()}
    wide = replace(cfg, buckets=48) if layout == "shared" else cfg
    group = {"reference": lambda i, k: 0, "shared": lambda i, k: 0, "local": lambda i, k: i % 3, "owner": lambda i, k: k % 3}[layout]
    own = {g: kernels.KINDS[kind](wide) for g in range(3)}
    for i, k in enumerate(ks):
        own[group(i, k)].insert(np.array([k]), np.array([1]))
    one = lambda g, k: int(own[g].query(np.array([k]))[0])
    assert got == {k: sum(one(g, k) for g in range(3)) if layout == "local" else one(group(0, k), k) for k in set(ks)}
    if kind != "signed":
        assert all(got[k] >= n for k, n in Counter(ks).items())
    with pytest.raises(ValueError, match="negative"):
        kernels.CountMin(cfg).insert(np.array([1]), np.array([-1]))


def test_replay(spark):
    assert {r.rule: r.broken for r in replay.replayed(spark, 60).collect()} == dict.fromkeys(replay.RULES, 0)
    stuck = {r.rule: r.broken for r in replay.replayed(spark, 60, helping=False).collect()}
    assert stuck[replay.RULES[3]] > 0  # without help, workers wait for each other


def test_bounded_cost_counters(spark):
    """What buffers of f keys ship, against a plain loop."""
    cfg, ks = SketchConfig(T=4, rows=2, buckets=64, f=3), zipf_keys(1500, 12)
    s = stream_of(spark, ks)
    counts = s.groupBy("sub", "key").agg(F.sum("weight").alias("n"), F.lit(0).cast("long").alias("q"))
    sent = handoff.flush_events(s, cfg).where("NOT residual").groupBy("key").agg(F.count(F.lit(1)).alias("shipped"))
    got = {r.layout: r for r in metrics.cost_counters(counts, cfg, shipped=sent).collect()}
    buffers, shipped = {}, Counter()
    for i, k in enumerate(ks):
        b = buffers.setdefault((k % 4, i % 4), set())
        b.add(k)
        if len(b) >= 3:
            shipped.update(b)
            b.clear()
    total = Counter(ks)
    hot = {k for o in range(4) for k in sorted((k for k in total if k % 4 == o), key=lambda k: (-total[k], k))[:3]}
    assert got["routed"].insert_touches == 2 * sum(n for k, n in shipped.items() if k not in hot)
    assert got["routed"].insert_scans == 3 * (len(ks) + sum(shipped.values()))
    assert got["local"].insert_touches == 2 * len(ks)


def test_mirrors_of_order_dependent_queries(spark, sf):
    """Queries without SQL against plain loops over the same stream."""
    q, cfg = catalog.queries(), base.CFG
    s = [tuple(r) for r in base.zipf(spark, sf).select("seq", "sub", "key").collect()]
    fl = replace(base.FIG, buckets=base.FIG.buckets - charge(base.FIG, "filter"))
    local, direct, mass = {}, {}, {}
    paid = base.FIG.charged("formula")
    for _seq, sub, k in sorted(s, key=lambda r: (r[0], r[2])):
        local.setdefault(sub, filtered.FilteredKernel(fl)).insert(k)
        direct.setdefault(k % 4, filtered.FilteredKernel(paid)).insert(k)
        mass.setdefault(k % 4, filtered.FilteredKernel(base.FIG)).insert(k)
    distinct = {k for _, _, k in s}
    assert {r.key: r.est for r in q["l04_filtered_local_promote"](spark, sf).collect()} == {k: sum(x.query(k) for x in local.values()) for k in distinct}
    assert {r.key: r.est for r in q["l09_ordered_without_buffers"](spark, sf).collect()} == {k: direct[k % 4].query(k) for k in distinct}
    for r in q["a10_filter_mass_promote"](spark, sf).collect():
        assert r.filtered == sum(new - old for new, old in mass[r.grp].hot.values()) and r.low == r.high == r.n_owner - r.filtered
    ev = sorted((r.event_id, r.user_id) for r in spark.read.parquet(f"{sf}/events.parquet").collect())
    buffers = {}
    for i, k in ev:
        b = buffers.setdefault((k % 4, i % 4), Counter())
        b[k] += 1
        if len(b) >= cfg.f:
            b.clear()
    left = {(o, sub, k): n for (o, sub), b in buffers.items() for k, n in b.items()}
    assert {(r.owner, r.sub, r.key): r.cnt for r in q["r07_residual_distinct"](spark, sf).collect()} == left
    found = q["m03d_builtin_sketch"](spark, sf).first().sketch
    assert len(found) > 8 and q["builtin_sketches"](spark, sf).first().distinct > 0.9 * len({r.key for r in base.zipf(spark, sf, 1.5).select("key").distinct().collect()})


def test_scans_and_loops(spark, sf):
    """Sources are read once and ordered loops run twice, by the final adaptive plans."""

    def final(name):
        df = catalog.queries()[name](spark, sf)
        df.collect()
        return df._jdf.queryExecution().executedPlan().toString()

    spark.catalog.clearCache()
    for name in ("l07_routed_formula", "l04_filtered_local_exact_top", "q12_top_k"):
        plan = final(name)
        assert "InMemoryTableScan" in plan and "FlatMap" not in plan, name
    before = set(re.findall(r"MapInArrow run\(", final("l06_routed_ordered")))
    assert len(before) <= 1


# ---------------------------------------------------------------- measures of parameters, on a stream
def test_local_confidence_of_a_stream(spark):
    """Sub-streams without rows have no sketch that could miss its limit."""
    s = spark.createDataFrame([(q, 7, 2) for q in (0, 4, 8, 5)], "seq long, key long, weight long")
    cfg = SketchConfig(rows=8, buckets=256)
    got = {r.T: (r.n_subs, r.n, r.error_limit, r.confidence) for r in metrics.local_confidence(s, cfg, [1, 2, 4, 8]).collect()}
    limit, one = round(np.e / 256 * 8, 6), 1 - np.exp(-8)
    assert got == {t: (k, 8, limit, round(one**k, 9)) for t, k in ((1, 1), (2, 2), (4, 2), (8, 3))}
    with pytest.raises(ValueError, match="divide"):
        metrics.local_confidence(s, cfg, [2, 3])


def used_memory(ks, T, cfg, mode):
    """Memory of each layout over (seq, key) pairs, group by group."""
    c = replace(cfg, T=T)
    subs, owners, pairs = {q % T for q, _ in ks}, {k % T for _, k in ks}, {(q % T, k % T) for q, k in ks}
    size = lambda m: c.rows * (c.buckets - (charge(c, m) if m else 0))
    f2 = 2 * c.f
    routed = {"formula": (c.f, 0, 0), "strict": (f2, f2, 0), "full": (f2, f2, 3)}[mode]
    return {
        "reference": (size(None), 0, 0, 0), "local": (len(subs) * size(None), 0, 0, 0), "shared": (T * size(None), 0, 0, 0), "owner": (len(owners) * size(None), 0, 0, 0),
        "filtered_local": (len(subs) * size("filter"), 0, len(subs) * f2, 0),
        "routed": (len(owners) * size(mode), len(pairs) * routed[0], len(owners) * routed[1], len(pairs) * routed[2]),
    }


def check_memory(spark, mode):
    """A stream that leaves owners, sub-streams and pairs of both without keys; then the catalog's query must read its table."""
    ks, cfg = [(0, 5), (1, 5), (9, 13), (4, 2), (0, 2)], SketchConfig(rows=8, buckets=256, f=3)
    s = spark.createDataFrame(ks, "seq long, key long")
    got = {(r.T, r.layout): tuple(r)[2:] for r in metrics.stream_memory(s, cfg, [1, 2, 4, 8], mode).collect()}
    assert got == {(t, n): v for t in (1, 2, 4, 8) for n, v in used_memory(ks, t, cfg, mode).items()}
    name = "fig2c_memory" if mode == "formula" else f"a11_memory_{mode}"
    assert any("lineitem" in f for f in catalog.queries()[name](spark, "/root/testdata/sf0.001").inputFiles())


def test_memory_full(spark):
    check_memory(spark, "full")


def test_memory_strict(spark):
    check_memory(spark, "strict")


def test_memory_formula(spark):
    check_memory(spark, "formula")


def test_replay_of_a_stream(spark):
    """Every operation of the stream is replayed, in the order of seq whatever the order of rows; without help some workers wait for ever."""
    r = random.Random(14)
    rows = [(q, q % 4, min(9, int(1 / (r.random() + 0.05))), "Q" if r.random() < 0.2 else "I") for q in range(60 * 240 + 7)]
    n = Counter(op for *_, op in rows)
    r.shuffle(rows)
    s = spark.createDataFrame(rows, "seq long, sub int, key long, op string")
    got = {x.rule: tuple(x)[1:] for x in replay.replayed_operations(s).collect()}
    assert got == {rule: (61, n["I"], n["Q"], 0) for rule in replay.RULES}
    stuck = {x.rule: tuple(x)[1:] for x in replay.replayed_operations(s, helping=False).collect()}
    assert stuck[replay.RULES[3]][3] > 0 and stuck[replay.RULES[3]][1] < n["I"]


def test_replay_reads_events(spark):
    assert any("events" in f for f in catalog.queries()["r08_replay"](spark, "/root/testdata/sf0.001").inputFiles())
