"""Headline queries at BENCH_SF_DIR on local[BENCH_CPUS], and a comparison of the layouts on one written stream; prints one JSON line.

The comparison: a Zipf 1.5 stream is written once; each layout then builds its sketches from the inserts and answers the queries of the
mix, at 0 and 0.3 % of queries (T = 32, up to BENCH_RUNS runs within BENCH_SECONDS, interleaved over layouts), and for other T at 0.3 %. Latency is the
wall time of answering the queries of the mix from sketches that are already built, a query.
"""

from __future__ import annotations

import json
import os
import shutil
import statistics
import tempfile
import time
from dataclasses import replace

from pyspark import StorageLevel
from pyspark.sql import functions as F

from routed_sketch import catalog
from routed_sketch.catalog.base import FIG, zipf
from routed_sketch.plans import layouts
from routed_sketch.session import local_session
from routed_sketch.sources import tables

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "1"))
RUNS = int(os.environ.get("BENCH_RUNS", "5"))
SECONDS = int(os.environ.get("BENCH_SECONDS", "150"))  # no further round of runs begins after so long
RATES = (0, 300)  # queries in 100,000 operations
QUERIES = [
    "l01_reference", "l02_local", "l03_shared", "l05_owner", "m03c_dense_build_owner", "l04_filtered_local_exact_top", "l07_routed_formula",
    "l06_routed_ordered", "r01_flush_distinct", "q05_asof", "q05_asof_sliced", "q12_top_k", "fig2b_are_zipf", "fig4_error_curve", "fig8_combine_ratio", "fig9a_coalesce",
]
LAYOUTS = ("local", "shared", "filtered_local", "routed")


def timed(f) -> float:
    t = time.perf_counter()
    f().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def built(layout: str, inserts, cfg):
    """A function from queries (qid, key) to their answers, and the frames of the sketch."""
    if layout == "filtered_local":
        paid, hot, cells = layouts.build_filtered_local(inserts, cfg)
        return (lambda asked, h, c: layouts.query_filtered_local(asked, h, c, paid)), (hot, cells)
    if layout == "routed":
        r = layouts.build_routed(inserts, cfg)
        return (lambda asked, h, c: replace(r, hot=h, cells=c).query(asked, coalesce=False)), (r.hot, r.cells)
    return (lambda asked, c: layouts.query(asked, c, cfg, layout)), (layouts.build(inserts, cfg, layout),)


def mix(spark, path: str, layout: str, cfg, rate: int) -> float:
    """Seconds for the operations of the mix: build from the inserts, answer the queries."""
    ops = tables.operations(spark.read.parquet(path), rate).withColumn("sub", F.pmod("seq", F.lit(cfg.T)).cast("int"))
    answer, frames = built(layout, ops.where("op = 'I'"), cfg)
    t = time.perf_counter()
    kept = [f.persist(StorageLevel.MEMORY_ONLY) for f in frames]
    for f in kept:
        f.count()
    if rate:
        answer(ops.where("op = 'Q'").select(F.col("seq").alias("qid"), "key"), *kept).write.format("noop").mode("overwrite").save()
    t = time.perf_counter() - t
    for f in kept:
        f.unpersist(blocking=True)
    return t


def latency(spark, path: str, layout: str, cfg, runs: int) -> float:
    """Microseconds a query, over the queries of a 0.3 % mix, from sketches at rest."""
    ops = tables.operations(spark.read.parquet(path), 300).withColumn("sub", F.pmod("seq", F.lit(cfg.T)).cast("int"))
    answer, frames = built(layout, ops.where("op = 'I'"), cfg)
    kept = [f.persist(StorageLevel.MEMORY_ONLY) for f in frames]
    asked = ops.where("op = 'Q'").select(F.col("seq").alias("qid"), "key").persist(StorageLevel.MEMORY_ONLY)
    n = asked.count()
    for f in kept:
        f.count()
    took = [timed(lambda: answer(asked, *kept)) for _ in range(runs + 1)][1:]
    for f in (*kept, asked):
        f.unpersist(blocking=True)
    return statistics.mean(took) / max(1, n) * 1e6


def compare(spark) -> dict:
    folder = tempfile.mkdtemp(prefix="bench-stream-")
    path = f"file://{folder}/s"
    zipf(spark, SF_DIR, 1.5, 32).select("seq", "key", "weight").repartition(int(CPUS)).write.parquet(path)
    n = spark.read.parquet(path).count()
    cfg = replace(FIG, T=32)
    for layout in LAYOUTS:
        mix(spark, path, layout, cfg, 300)  # warm-up
    runs = {(name, r): [] for name in LAYOUTS for r in RATES}
    begun = time.perf_counter()
    for done in range(RUNS):
        if done and time.perf_counter() - begun > SECONDS:
            break
        for name, r in runs:
            runs[name, r].append(mix(spark, path, name, cfg, r))
    mean = {k: statistics.mean(v) for k, v in runs.items()}
    sweep = {t: {name: round(n / statistics.mean(mix(spark, path, name, replace(FIG, T=t), 300) for _ in range(2))) for name in LAYOUTS} for t in (8,)}
    sweep[32] = {name: round(n / mean[name, 300]) for name in LAYOUTS}
    waits = {name: round(latency(spark, path, name, cfg, 2), 1) for name in LAYOUTS}
    shutil.rmtree(folder)
    return {
        "mix_runs": len(runs["routed", 0]),
        "mix_ops_per_second_T32": {r: {name: round(n / mean[name, r]) for name in LAYOUTS} for r in RATES},
        "mix_seconds_stdev_T32": {r: {name: round(statistics.stdev(runs[name, r]), 3) if len(runs[name, r]) > 1 else 0.0 for name in LAYOUTS} for r in RATES},
        "mix_ops_per_second_by_T": sweep,
        "speedup_routed_T32": {r: {name: round(mean[name, r] / mean["routed", r], 3) for name in LAYOUTS if name != "routed"} for r in RATES},
        "latency_us_per_query_T32": waits,
        "latency_vs_routed_T32": {name: round(waits[name] / waits["routed"], 3) for name in LAYOUTS if name != "routed"},
    }


def main() -> None:
    spark = local_session(CPUS, int(CPUS))
    spark.sparkContext.setLogLevel("OFF")
    queries = catalog.queries()
    timed(lambda: queries["l05_owner"](spark, SF_DIR))  # warm-up
    seconds, spread = {}, {}
    for name in QUERIES:
        runs = []
        for _ in range(REPEATS):
            runs.append(timed(lambda n=name: queries[n](spark, SF_DIR)))
            spark.catalog.clearCache()  # nothing kept by a run helps the next
        seconds[name] = round(statistics.mean(runs), 3)
        spread[name] = round(statistics.stdev(runs), 3) if len(runs) > 1 else 0.0
    n = spark.read.parquet(f"{SF_DIR}/lineitem.parquet").count()
    rows_a_second = {k: round(n / seconds[k]) for k in ("l01_reference", "l02_local", "l03_shared", "l05_owner", "l07_routed_formula", "m03c_dense_build_owner")}
    cost = {(r.layout, r.T): r for r in queries["fig5c_mix"](spark, SF_DIR).collect()}
    at = lambda k: cost[k, 32].insert_touches + cost[k, 32].query_touches
    slots = lambda k: at(k) + cost[k, 32].insert_scans + cost[k, 32].query_scans
    searches = {r.T: r.queries / r.searches for r in queries["fig9a_coalesce"](spark, SF_DIR).collect()}
    out = {
        "metric": "total_seconds",
        "value": round(sum(seconds.values()), 3),
        "unit": "sec",
        "queries": seconds,
        "stdev": spread,
        "sf": SF_DIR.rsplit("sf", 1)[-1],
        "rows_per_second": rows_a_second,
        "cell_touches_vs_filtered_local_T32": round(at("filtered_local") / at("routed"), 3),
        "cell_touches_vs_local_T32": round(at("local") / at("routed"), 3),
        "touches_and_scans_vs_filtered_local_T32": round(slots("filtered_local") / slots("routed"), 3),
        "queries_per_search_T64": round(searches[64], 3),
    }
    print(json.dumps(out | compare(spark)))


if __name__ == "__main__":
    main()
