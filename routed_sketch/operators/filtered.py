"""Hot-key filters in front of a kernel.

static: the first f distinct keys stay. exact_top: the f most frequent keys of each group are exact, everything else
goes to the kernel; free of order, two aggregations. promote: a missed key whose kernel estimate passes the smallest
count of the filter takes its place, and the evicted key gives the kernel only what it has not seen. promote depends on the
order, so each group is one task's stream.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..session import ship
from . import countmin


def split_exact_top(keys: DataFrame, cfg: SketchConfig, group: Column) -> tuple[DataFrame, DataFrame]:
    """(hot: grp, key, new_cnt, old_cnt; rest: grp, key, weight)."""
    each = countmin.combine(keys, group)
    rank = F.row_number().over(Window.partitionBy("grp").orderBy(F.desc("n"), "key"))
    hot = each.withColumn("r", rank).where(F.col("r") <= cfg.f).select("grp", "key", F.col("n").alias("new_cnt"), F.lit(0).cast("long").alias("old_cnt"))
    return hot, _rest(each, hot, cfg)


def split_static(keys: DataFrame, cfg: SketchConfig, group: Column) -> tuple[DataFrame, DataFrame]:
    """As split_exact_top, with the f keys that come first by seq."""
    each = keys.groupBy(group.alias("grp"), "key").agg(F.sum("weight").alias("n"), F.min("seq").alias("first"))
    rank = F.row_number().over(Window.partitionBy("grp").orderBy("first", "key"))
    hot = each.withColumn("r", rank).where(F.col("r") <= cfg.f).select("grp", "key", F.col("n").alias("new_cnt"), F.lit(0).cast("long").alias("old_cnt"))
    return hot, _rest(each.drop("first"), hot, cfg)


def _rest(each: DataFrame, hot: DataFrame, cfg: SketchConfig) -> DataFrame:
    # at most T * f rows are sent around
    return each.join(countmin.small(hot.select("grp", "key"), cfg.T * cfg.f), ["grp", "key"], "left_anti").select("grp", "key", F.col("n").alias("weight"))


def build_exact_top(keys: DataFrame, cfg: SketchConfig, group: Column) -> tuple[DataFrame, DataFrame]:
    """(hot, cells)."""
    hot, rest = split_exact_top(keys, cfg, group)
    return hot, countmin.build(rest, cfg, F.col("grp"))


def build_static(keys: DataFrame, cfg: SketchConfig, group: Column) -> tuple[DataFrame, DataFrame]:
    hot, rest = split_static(keys, cfg, group)
    return hot, countmin.build(rest, cfg, F.col("grp"))


def query(asked: DataFrame, hot: DataFrame, cells: DataFrame, cfg: SketchConfig) -> DataFrame:
    """asked (qid, grp, key) with est: the filter's count, else the kernel's estimate."""
    est = countmin.query(asked, cells, cfg)
    return est.join(countmin.small(hot.select("grp", "key", "new_cnt"), cfg.T * cfg.f), ["grp", "key"], "left").select("qid", "grp", "key", F.coalesce("new_cnt", "est").alias("est"))


class FilteredKernel:
    """One filter-fronted count-min kernel; insert and query by weight. `conservative` raises only the smallest cells."""

    def __init__(self, cfg: SketchConfig, policy: str = "promote", conservative: bool = False):
        if policy not in ("promote", "static", "none"):
            raise ValueError(f"unknown policy {policy}")
        self.cfg, self.policy, self.conservative = cfg, policy, conservative
        self.table = [[0] * cfg.buckets for _ in range(cfg.rows)]
        self.hot: dict[int, list[int]] = {}
        self.touches = 0
        self.consts = cfg.family.constants

    def _places(self, key: int) -> list[int]:
        p, w = 2**31 - 1, self.cfg.buckets
        return [((a * key + b) % p) % w for a, b in self.consts]

    def _add(self, key: int, weight: int) -> int:
        """Add to the kernel; the estimate afterwards."""
        at = self._places(key)
        self.touches += len(at)
        if self.conservative:
            floor = min(row[i] for row, i in zip(self.table, at, strict=True)) + weight
            for row, i in zip(self.table, at, strict=True):
                row[i] = max(row[i], floor)
            return floor
        for row, i in zip(self.table, at, strict=True):
            row[i] += weight
        return min(row[i] for row, i in zip(self.table, at, strict=True))

    def insert(self, key: int, weight: int = 1) -> None:
        if weight < 0:
            raise ValueError("negative weight")
        entry = self.hot.get(key)
        if entry is not None:
            entry[0] += weight
            return
        if self.policy != "none" and len(self.hot) < self.cfg.f:
            self.hot[key] = [weight, 0]
            return
        est = self._add(key, weight)
        if self.policy == "promote":
            low = min(self.hot, key=lambda k: (self.hot[k][0], k))
            if est > self.hot[low][0]:
                new, old = self.hot.pop(low)
                if new > old:
                    self._add(low, new - old)
                self.hot[key] = [est, est]

    def kernel_estimate(self, key: int) -> int:
        return min(row[i] for row, i in zip(self.table, self._places(key), strict=True))

    def query(self, key: int) -> int:
        entry = self.hot.get(key)
        return entry[0] if entry is not None else self.kernel_estimate(key)


STATE = "grp int, kind string, row int, bucket long, key long, cnt long, old_cnt long"


def build_ordered(keys: DataFrame, cfg: SketchConfig, group: Column, policy: str = "promote", conservative: bool = False, order: tuple[str, ...] = ("seq", "key")) -> DataFrame:
    """State rows of one kernel a group: kind cell (row, bucket, cnt) or hot (key, cnt, old_cnt).

    Rows go to the task of their group and are read in order; a task holds one kernel a group and no rows.
    """
    ship(keys.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernels: dict[int, FilteredKernel] = {}
        for b in batches:
            for g, k, w in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                own = kernels.get(g)
                if own is None:
                    own = kernels[g] = FilteredKernel(cfg, policy, conservative)
                own.insert(k, w)
        rows = []
        for g, own in sorted(kernels.items()):
            table = np.array(own.table)
            rows += [(g, "cell", int(r), int(c), None, int(table[r, c]), None) for r, c in zip(*np.nonzero(table), strict=True)]
            rows += [(g, "hot", None, None, k, n, o) for k, (n, o) in own.hot.items()]
            rows.append((g, "touches", None, None, None, own.touches, None))
        cols = list(zip(*rows, strict=True)) or [[]] * 7
        types = [pa.int32(), pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=[x.split()[0] for x in STATE.split(", ")])

    rows = keys.select(group.cast("int").alias("grp"), "key", "weight", *[F.col(c).alias(f"o_{c}") for c in order if c not in ("key", "weight")])
    sort = [F.col(c if c in ("key", "weight") else f"o_{c}") for c in order]
    return rows.repartition(cfg.T, "grp").sortWithinPartitions("grp", *sort).mapInArrow(run, STATE)


def hot_of(state: DataFrame) -> DataFrame:
    return state.where("kind = 'hot'").select("grp", "key", F.col("cnt").alias("new_cnt"), "old_cnt")


def cells_of(state: DataFrame) -> DataFrame:
    return state.where("kind = 'cell'").select("grp", "row", "bucket", "cnt")
