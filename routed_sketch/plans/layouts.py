"""Layouts of T sketches, built and queried as plans: reference, local, shared, owner, filtered-local, routed."""

from __future__ import annotations

import functools
from dataclasses import dataclass, replace

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import SketchConfig, charge
from ..functions.hashing import P31, owner
from ..operators import countmin, filtered

PLAIN = ("reference", "local", "shared", "owner")


def group_of(layout: str, cfg: SketchConfig) -> Column:
    """Which sketch a row (sub, key) is added to."""
    if layout in ("local", "filtered_local"):
        return F.col("sub")
    if layout in ("owner", "routed"):
        return owner(F.col("key"), cfg.T, cfg.owner_kind)
    return F.lit(0)


def width_of(layout: str, cfg: SketchConfig) -> int:
    return cfg.T if layout == "shared" else 1


def combined(keys: DataFrame, *by: str) -> DataFrame:
    """The stream with equal keys added up, kept for several uses: filter, kernel and queries then read it, and the source is
    scanned once. by: key, or sub and key for layouts by sub-stream. The caller unpersists it."""
    return keys.groupBy(*by).agg(F.sum("weight").alias("weight")).persist(StorageLevel.DISK_ONLY)


def build(keys: DataFrame, cfg: SketchConfig, layout: str) -> DataFrame:
    return countmin.build(keys, cfg, group_of(layout, cfg), width_of(layout, cfg))


def query(asked: DataFrame, cells: DataFrame, cfg: SketchConfig, layout: str, merge: bool = False, hint: str | None = None) -> DataFrame:
    """asked (qid, key) with est. A local layout asks every sketch and adds the answers up, or, with merge, adds
    the sketches first, which gives what the reference gives."""
    if layout == "local" and merge:
        cells = cells.groupBy(F.lit(0).alias("grp"), "row", "bucket").agg(F.sum("cnt").alias("cnt"))
        return countmin.query(asked.withColumn("grp", F.lit(0)), cells, cfg, hint=hint).select("qid", "key", "est")
    if layout == "local":
        # T rows a query: that is the cost of this layout
        each = asked.withColumn("grp", F.explode(F.sequence(F.lit(0), F.lit(cfg.T - 1))))
        return countmin.query(each, cells, cfg, hint=hint).groupBy("qid", "key").agg(F.sum("est").alias("est"))
    return countmin.query(asked.withColumn("grp", group_of(layout, cfg)), cells, cfg, width_of(layout, cfg), hint).select("qid", "key", "est")


def structured_shared(keys: DataFrame, cfg: SketchConfig) -> DataFrame:
    """The shared sketch whose bucket is owner * buckets + hash: cell by cell the owner layout in one array."""
    cells = build(keys, cfg, "owner")
    return cells.select(F.lit(0).alias("grp"), "row", (F.col("grp") * cfg.buckets + F.col("bucket")).alias("bucket"), "cnt")


def query_structured(asked: DataFrame, cells: DataFrame, cfg: SketchConfig) -> DataFrame:
    spread = F.explode(countmin.spread(F.col("key"), cfg))
    each = asked.select("qid", "key", owner(F.col("key"), cfg.T, cfg.owner_kind).alias("o"), spread.alias("c"))
    each = each.select("qid", "key", "c.row", (F.col("o") * cfg.buckets + F.col("c.bucket")).alias("bucket"))
    return each.join(cells, ["row", "bucket"], "left").groupBy("qid", "key").agg(F.min(F.coalesce("cnt", F.lit(0))).cast("long").alias("est"))


@dataclass(frozen=True)
class Routed:
    """An owner-routed sketch: hot keys, cells and what is still in buffers, by owner."""

    cfg: SketchConfig
    hot: DataFrame
    cells: DataFrame
    residual: DataFrame | None = None

    def query(self, asked: DataFrame, coalesce: bool = True) -> DataFrame:
        """asked (qid, key) with est: buffers, plus the filter's count or else the kernel's estimate.

        With coalesce, equal keys are searched once and the answer is joined back.
        """
        a = asked.withColumn("grp", owner(F.col("key"), self.cfg.T, self.cfg.owner_kind))
        search = a.select("grp", "key").distinct().withColumn("qid", F.col("key")) if coalesce else a
        est = filtered.query(search, self.hot, self.cells, self.cfg)
        if self.residual is not None:
            left = self.residual.groupBy(F.col("owner").alias("grp"), "key").agg(F.sum("cnt").alias("left"))
            est = est.join(left, ["grp", "key"], "left").select("qid", "grp", "key", (F.col("est") + F.coalesce("left", F.lit(0))).alias("est"))
        if coalesce:
            est = a.join(est.select("grp", "key", "est"), ["grp", "key"])
        return est.select("qid", "key", "est")


def build_routed(keys: DataFrame, cfg: SketchConfig, mode: str = "formula", inner_filter: bool = True) -> Routed:
    """Free of order: the map-side combiner is the buffer, the f hottest keys of each owner are exact."""
    paid = cfg.charged(mode) if mode != "none" else cfg
    o = owner(F.col("key"), cfg.T, cfg.owner_kind)
    if inner_filter:
        return Routed(paid, *filtered.build_exact_top(keys, paid, o))
    none = keys.sparkSession.createDataFrame([], "grp int, key long, new_cnt long, old_cnt long")
    return Routed(paid, none, countmin.build(keys, paid, o))


def build_filtered_local(keys: DataFrame, cfg: SketchConfig, policy: str = "exact_top") -> tuple[SketchConfig, DataFrame, DataFrame]:
    """(configuration with the filter paid for, hot, cells), one filter-fronted kernel a sub-stream."""
    paid = replace(cfg, buckets=cfg.buckets - charge(cfg, "filter"))
    make = filtered.build_static if policy == "static" else filtered.build_exact_top
    return paid, *make(keys, paid, F.col("sub"))


def query_filtered_local(asked: DataFrame, hot: DataFrame, cells: DataFrame, cfg: SketchConfig) -> DataFrame:
    each = asked.withColumn("grp", F.explode(F.sequence(F.lit(0), F.lit(cfg.T - 1))))
    return filtered.query(each, hot, cells, cfg).groupBy("qid", "key").agg(F.sum("est").alias("est"))


GRID = "T int, layout string"


def grid_cells(counts: DataFrame, cfg: SketchConfig, Ts: list[int], names: tuple[str, ...] = PLAIN) -> DataFrame:
    """(T, layout, grp, c, cnt), c = row * buckets + bucket, for every T and layout, from one pass over the stream a layout.

    Sketches are built for the largest T and folded: T divides it, so owners, sub-streams and buckets that are equal
    modulo T add up; the reference is all owners in one. What is folded has the size of the sketches, not of the stream.
    """
    most = max(Ts)
    if any(most % t for t in Ts):
        raise ValueError(f"every T must divide {most}")
    key, w = F.col("key"), cfg.buckets
    grid = F.broadcast(counts.sparkSession.createDataFrame([(t, n) for t in Ts for n in names], GRID))
    T, layout = F.col("T"), F.col("layout")

    def one(name: str, group: Column, wide: int) -> DataFrame:
        at = F.explode(F.array(*[F.struct(F.lit(r).alias("row"), cfg.family.bucket(key, r, wide).alias("bucket")) for r in range(cfg.rows)]))
        each = counts.groupBy(group.cast("int").alias("grp"), "key").agg(F.sum("weight").alias("n")).select("grp", "n", at.alias("p"))
        return each.groupBy("grp", "p.row", "p.bucket").agg(F.sum("n").alias("cnt")).withColumn("base", F.lit(name))

    bases = {"owner": (F.pmod(key, F.lit(most)), w), "local": (F.pmod("u", F.lit(most)), w), "shared": (F.lit(0), w * most)}
    base = {"owner": "owner", "reference": "owner", "local": "local", "shared": "shared"}
    parts = [one(n, *bases[n]) for n in bases if any(base[x] == n for x in names)]
    cells = functools.reduce(DataFrame.unionByName, parts)
    of = F.when(layout == "reference", "owner").otherwise(layout)
    each = cells.join(grid.withColumn("base", of), "base")
    grp = F.when(layout == "reference", 0).otherwise(F.pmod("grp", T)).cast("int")
    wide = F.when(layout == "shared", T * w).otherwise(F.lit(w)).cast("long")
    return each.groupBy("T", "layout", grp.alias("grp"), (F.col("row") * wide + F.pmod("bucket", wide)).alias("c")).agg(F.sum("cnt").alias("cnt"))


def grid_estimates(counts: DataFrame, cfg: SketchConfig, Ts: list[int], names: tuple[str, ...] = PLAIN) -> DataFrame:
    """(T, layout, key, truth, est) for every T and layout at once, over all keys of counts (key, u, weight).

    u stands for the place in the stream: the sub-stream of a row is u modulo T. One plan: the grid is a small table.
    """
    spark = counts.sparkSession
    # few keys make many rows below: their number of partitions is fixed, or the adaptive plan would join them in one task
    truth = counts.groupBy("key").agg(F.sum("weight").alias("truth")).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "key")
    T, key = F.col("T"), F.col("key")
    cells = grid_cells(counts, cfg, Ts, names)
    one = F.struct("c", "cnt")
    sizes = [(t, n, g, cfg.cells * (t if n == "shared" else 1)) for t in Ts for n in names for g in range(t if n in ("owner", "local") else 1)]
    zero = spark.createDataFrame(sizes, GRID + ", grp int, size int")
    zero = zero.select("T", "layout", "grp", F.explode(F.sequence(F.lit(0).cast("long"), F.col("size").cast("long") - 1)).alias("c"), F.lit(0).cast("long").alias("cnt"))
    arrays = cells.unionByName(zero).groupBy("T", "layout", "grp", "c").agg(F.sum("cnt").alias("cnt"))
    # a map from cell to count would be searched in sequence; a dense array is looked up in one step
    arrays = arrays.groupBy("T", "layout", "grp").agg(F.transform(F.sort_array(F.collect_list(one)), lambda x: x["cnt"]).alias("counters"))
    small = 8 * sum(x[3] for x in sizes) <= countmin.DENSE_BYTES  # follows from the configuration
    wide = F.when(F.col("layout") == "shared", T * cfg.buckets).otherwise(F.lit(cfg.buckets)).cast("long")
    # hashes are taken before the widths vary, and `get` looks nothing up twice: the generated code of the join stays small enough
    # to be compiled, and no counters are copied into rows
    full = [cfg.family.bucket(key, r, P31).alias(f"h{r}") for r in range(cfg.rows)]
    look = [F.get("counters", (F.col(f"h{r}") % F.col("wide") + F.col("wide") * r).cast("int")) for r in range(cfg.rows)]
    grid = F.broadcast(spark.createDataFrame([(t, n) for t in Ts for n in names], GRID))
    subs = F.when(F.col("layout") == "local", F.sequence(F.lit(0), T - 1)).otherwise(F.array(F.when(F.col("layout") == "owner", F.pmod(key, T)).otherwise(F.lit(0)).cast("int")))
    ask = truth.select("key", "truth", *full).crossJoin(grid).withColumn("wide", wide).withColumn("grp", F.explode(subs)).join(F.broadcast(arrays) if small else arrays, ["T", "layout", "grp"])
    return ask.withColumn("one", F.least(*look)).groupBy("T", "layout", "key", "truth").agg(F.sum("one").alias("est"))
