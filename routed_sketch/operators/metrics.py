"""Accuracy, bounds, load, memory and cost measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import SketchConfig, charge
from ..functions.hashing import owner


def relative_error(est: Column, truth: Column) -> Column:
    return (est - truth) / truth


def are(estimates: DataFrame, *by: str) -> DataFrame:
    """Average relative error over the queried keys (est, truth)."""
    return estimates.groupBy(*by).agg(F.round(F.avg(relative_error(F.col("est"), F.col("truth"))), 6).alias("are"))


SPREAD = 4096  # keys of one count are ranked in stretches of so many codes, so that no task holds all of them


def _places(estimates: DataFrame, by: str) -> DataFrame:
    """estimates with start and end: the stream places of a key when keys are ordered by falling truth count, then by key.

    Two levels: sums by (count, stretch of keys) are few and give each stretch its first place; inside a stretch a window
    goes on. So no task orders all keys of a layout.
    """
    each = estimates.withColumn("part_", F.floor(F.col("key") / SPREAD))
    sums = each.groupBy(by, "truth", "part_").agg(F.sum("truth").alias("mass_"))
    before = F.sum("mass_").over(Window.partitionBy(by).orderBy(F.desc("truth"), "part_").rowsBetween(Window.unboundedPreceding, 0)) - F.col("mass_")
    inside = F.row_number().over(Window.partitionBy(by, "truth", "part_").orderBy("key")) - 1
    out = each.withColumn("inside_", inside).join(sums.withColumn("before_", before).drop("mass_"), [by, "truth", "part_"])
    start = F.col("before_") + F.col("inside_") * F.col("truth")
    return out.withColumns({"start": start, "end": start + F.col("truth")}).drop("part_", "inside_", "before_")


def error_curve(estimates: DataFrame, by: str, window: int = 1000) -> DataFrame:
    """(by, pos, running_mean) at each multiple of `window`: stream places by falling truth count, mean error of the last
    `window` places. A key of count c owns c places; it is spread over the stretches it touches, never over its places."""
    each = _places(estimates, by)
    part = F.explode(F.sequence(F.floor(F.col("start") / window), F.floor((F.col("end") - 1) / window)))
    each = each.select(by, "start", "end", (F.col("est") - F.col("truth")).alias("error"), part.alias("part"))
    inside = F.least("end", (F.col("part") + 1) * window) - F.greatest("start", F.col("part") * window)
    out = each.groupBy(by, "part").agg(F.sum(inside * F.col("error")).alias("mass"), F.sum(inside).alias("n")).where(F.col("n") == window)
    return out.select(by, ((F.col("part") + 1) * window).alias("pos"), F.round(F.col("mass") / window, 6).alias("running_mean"))


def exact_keys(estimates: DataFrame, by: str, top: int = 100) -> DataFrame:
    """(by, exact_keys, exact_top, max_error, mean_error): keys without error, among all and among the `top` hottest;
    the mean is over occurrences. Only the hottest keys are ranked."""
    each = estimates.withColumn("error", F.col("est") - F.col("truth"))
    r = F.row_number().over(Window.partitionBy(by).orderBy(F.desc("truth"), "key"))
    hottest = each.withColumn("r", r).where(F.col("r") <= top).groupBy(by).agg(F.count_if(F.col("error") == 0).alias("exact_top"))
    whole = each.groupBy(by).agg(F.count_if(F.col("error") == 0).alias("exact_keys"), F.max("error").alias("max_error"), F.round(F.sum(F.col("error") * F.col("truth")) / F.sum("truth"), 6).alias("mean_error"))
    return whole.join(hottest, by).select(by, "exact_keys", "exact_top", "max_error", "mean_error")


def owner_load(stream: DataFrame, cfg: SketchConfig) -> DataFrame:
    """(owner, n, n_keys, imbalance): mass of each owner against an even share."""
    each = stream.groupBy(owner(F.col("key"), cfg.T, cfg.owner_kind).alias("owner")).agg(F.sum("weight").alias("n"), F.countDistinct("key").alias("n_keys"))
    total = each.agg(F.sum("n").alias("total"))
    return each.crossJoin(F.broadcast(total)).select("owner", "n", "n_keys", F.round(F.col("n") * cfg.T / F.col("total"), 6).alias("imbalance"))


def bound_violations(estimates: DataFrame, limit: Column, by: str = "layout") -> DataFrame:
    """(by, n_keys, below, above, share): answers below the truth, and above the limit."""
    return estimates.groupBy(by).agg(
        F.count(F.lit(1)).alias("n_keys"),
        F.count_if(F.col("est") < F.col("truth")).alias("below"),
        F.count_if(F.col("est") > limit).alias("above"),
        F.round(F.count_if(F.col("est") > limit) / F.count(F.lit(1)), 6).alias("share"),
    )


def epsilon(cfg: SketchConfig) -> float:
    return math.e / cfg.buckets


def local_confidence(keys: DataFrame, cfg: SketchConfig, Ts: list[int]) -> DataFrame:
    """(T, n_subs, n, error_limit, confidence) of private sketches over keys (seq, weight), for every T: sub-streams that
    hold rows, their mass, what their limits add up to, and the probability at least that all of them keep theirs at once.

    Counted for the largest T and folded.
    """
    parts = keys.groupBy(F.pmod("seq", F.lit(_most(Ts))).alias("sub")).agg(F.sum("weight").alias("n"))
    grid = F.broadcast(keys.sparkSession.createDataFrame([(t,) for t in Ts], "T int"))
    each = parts.crossJoin(grid).groupBy("T").agg(F.countDistinct(F.pmod("sub", "T")).alias("n_subs"), F.sum("n").alias("n"))
    confidence = F.round(F.pow(F.lit(1 - math.exp(-cfg.rows)), F.col("n_subs")), 9)
    return each.select("T", "n_subs", "n", F.round(F.lit(epsilon(cfg)) * F.col("n"), 6).alias("error_limit"), confidence.alias("confidence"))


def _most(Ts: list[int]) -> int:
    """The largest T, which all others must divide."""
    most = max(Ts)
    if any(most % t for t in Ts):
        raise ValueError(f"every T must divide {most}")
    return most


LAYOUTS = ("reference", "local", "shared", "owner", "filtered_local", "routed")


def stream_memory(keys: DataFrame, cfg: SketchConfig, Ts: list[int], mode: str = "formula") -> DataFrame:
    """(T, layout, cells, buffer_cells, filter_cells, mailbox_cells) that each layout keeps for keys (seq, key), for every T.

    Only what holds something is there: private sketches and their filters by sub-stream, owners' sketches and filters by
    owner, buffers and mailbox slots by pair of both. reference is one sketch; shared one of T sketches' width. With all
    groups in use all layouts but reference hold T sketches' worth. The pairs are counted for the largest T and folded.
    """
    spark, most = keys.sparkSession, _most(Ts)
    pairs = keys.select(F.pmod("seq", F.lit(most)).cast("int").alias("sub"), owner(F.col("key"), most).alias("owner")).distinct()
    grid = F.broadcast(spark.createDataFrame([(t,) for t in Ts], "T int"))
    sub, own = F.pmod("sub", "T"), F.pmod("owner", "T")
    used = pairs.crossJoin(grid).groupBy("T").agg(F.countDistinct(sub).alias("subs"), F.countDistinct(own).alias("owners"), F.countDistinct(sub, own).alias("pairs"))
    rows = []
    for t in Ts:
        c = SketchConfig(t, cfg.rows, cfg.buckets, cfg.f)
        strict, full = mode != "formula", mode == "full"
        for name in LAYOUTS:
            paid = {"filtered_local": charge(c, "filter"), "routed": charge(c, mode)}.get(name, 0)
            cells = c.rows * (c.buckets - paid) * (t if name == "shared" else 1)
            routed = name == "routed"
            rows.append((t, name, cells, c.f * (1 + strict) * routed, 2 * c.f * (name == "filtered_local" or routed and strict), 3 * (routed and full)))
    each = F.broadcast(spark.createDataFrame(rows, "T int, layout string, a_sketch long, a_buffer long, a_filter long, a_mailbox long"))
    sketches = F.when(F.col("layout").isin("local", "filtered_local"), F.col("subs")).when(F.col("layout").isin("owner", "routed"), F.col("owners")).otherwise(F.lit(1).cast("long"))
    out = used.join(each, "T").withColumn("n", sketches)
    return out.select("T", "layout", (F.col("n") * F.col("a_sketch")).alias("cells"), (F.col("pairs") * F.col("a_buffer")).alias("buffer_cells"), (F.col("n") * F.col("a_filter")).alias("filter_cells"), (F.col("pairs") * F.col("a_mailbox")).alias("mailbox_cells"))


def cost_counters(counts: DataFrame, cfg: SketchConfig, by: tuple[str, ...] = (), shipped: DataFrame | None = None) -> DataFrame:
    """(by, layout, insert_touches, insert_scans, query_touches, query_scans, sketches_a_query) from (by, sub, key, n, q):
    arrivals and queries of a key in a sub-stream. Counters that do not depend on the machine: cells touched, and slots of
    buffers and filters looked at (all f of them each time).

    local and shared touch every row for each arrival; a filter takes the f hottest keys of its sketch out of that, at
    the price of a scan each arrival. routed scans a buffer each arrival and the owner's filter for each row that is shipped, and touches
    cells for shipped, unfiltered rows. `shipped` (by, key, shipped) is what bounded buffers really ship; without it a sub-stream is
    taken to combine all of a key, as the map-side combiner of a batch build does. Only the top f of each group are ranked.
    """
    T, rows, f = cfg.T, cfg.rows, cfg.f
    on = list(by)
    total = counts.groupBy(*on).agg(F.sum("n").alias("n"), F.sum("q").alias("q"))
    ranked = counts.withColumn("r", F.row_number().over(Window.partitionBy(*on, "sub").orderBy(F.desc("n"), "key")))
    by_sub = ranked.where(F.col("r") <= f).groupBy(*on).agg(F.sum("n").alias("n_hot"))
    per_key = counts.groupBy(*on, "key").agg(F.sum("n").alias("n"), F.sum("q").alias("q"), F.count_if(F.col("n") > 0).alias("shipped"))
    if shipped is not None:
        per_key = per_key.drop("shipped").join(shipped.select(*on, "key", "shipped"), [*on, "key"], "left").fillna(0, ["shipped"])
    o = Window.partitionBy(*on, owner(F.col("key"), T, cfg.owner_kind)).orderBy(F.desc("n"), "key")
    sent = per_key.groupBy(*on).agg(F.sum("shipped").alias("shipped"))
    hot = per_key.withColumn("r", F.row_number().over(o)).where(F.col("r") <= f).groupBy(*on).agg(F.sum("shipped").alias("s_hot"), F.sum("q").alias("q_hot"))
    one = total
    for part in (by_sub, sent, hot):  # one row a point of `by` each
        one = one.join(F.broadcast(part), on) if on else one.crossJoin(F.broadcast(part))
    n, q, sent_rows = F.col("n"), F.col("q"), F.col("shipped")
    each = F.array(
        *[
            F.struct(F.lit(name).alias("layout"), *[x.cast("long").alias(c) for c, x in zip(COUNTERS, values, strict=True)], F.lit(k).alias("sketches_a_query"))
            for name, values, k in (
                ("local", (n * rows, F.lit(0), q * rows * T, F.lit(0)), T),
                ("shared", (n * rows, F.lit(0), q * rows, F.lit(0)), 1),
                ("filtered_local", ((n - F.col("n_hot")) * rows, n * f, q * rows * T, q * f * T), T),
                ("routed", ((sent_rows - F.col("s_hot")) * rows, (n + sent_rows) * f, (q - F.col("q_hot")) * rows, q * (T * f + f)), 1),
            )
        ]
    )
    return one.select(*on, F.explode(each).alias("c")).select(*on, "c.*")


COUNTERS = ("insert_touches", "insert_scans", "query_touches", "query_scans")


def top_frequencies(words: DataFrame, k: int = 20) -> DataFrame:
    """(source, rank, key, n, freq) of the k most frequent keys of each source (source, key, n)."""
    r = F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n"), "key"))
    total = words.groupBy("source").agg(F.sum("n").alias("total"))
    each = words.withColumn("rank", r).where(F.col("rank") <= k)
    return each.join(F.broadcast(total), "source").select("source", "rank", "key", "n", F.round(F.col("n") / F.col("total"), 9).alias("freq"))
