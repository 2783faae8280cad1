"""Kernels as a protocol, and any kernel through any layout.

A kernel is a summary with weighted inserts, point queries and a byte form. The plans need nothing else of it: `through`
builds one kernel a sketch of the layout in one ordered pass over each sketch's rows, and answers queries from the
saved kernels. The count-min layouts of `plans.layouts` are the relational form of the first kernel and the faster way for it.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions.hashing import HashFamily, owner
from ..session import ship
from . import countmin


class Kernel(Protocol):
    """What a layout needs of a summary; keys and weights are arrays."""

    def insert(self, keys: np.ndarray, weights: np.ndarray) -> None: ...

    def query(self, keys: np.ndarray) -> np.ndarray: ...

    def save(self) -> bytes: ...

    @classmethod
    def load(cls, cfg: SketchConfig, data: bytes) -> Kernel: ...


class CountMin:
    """Counters only grow; answers are never below the truth."""

    def __init__(self, cfg: SketchConfig):
        self.cfg, self.table = cfg, np.zeros((cfg.rows, cfg.buckets), np.int64)

    def _at(self, keys: np.ndarray) -> list[np.ndarray]:
        return [self.cfg.family.numpy(keys, r, self.cfg.buckets) for r in range(self.cfg.rows)]

    def insert(self, keys: np.ndarray, weights: np.ndarray) -> None:
        if len(weights) and weights.min() < 0:
            raise ValueError("negative weight")
        for row, at in zip(self.table, self._at(keys), strict=True):
            np.add.at(row, at, weights)

    def query(self, keys: np.ndarray) -> np.ndarray:
        return np.min([row[at] for row, at in zip(self.table, self._at(keys), strict=True)], axis=0) if len(keys) else np.zeros(0, np.int64)

    def save(self) -> bytes:
        return self.table.tobytes()

    @classmethod
    def load(cls, cfg: SketchConfig, data: bytes) -> CountMin:
        out = cls(cfg)
        out.table = np.frombuffer(data, np.int64).reshape(out.table.shape).copy()
        return out


class Conservative(CountMin):
    """Raises only the cells that are below the new estimate; depends on the order, never low, never above count-min."""

    def insert(self, keys: np.ndarray, weights: np.ndarray) -> None:
        places = np.stack(self._at(keys), axis=1) if len(keys) else np.zeros((0, self.cfg.rows), np.int64)
        rows = np.arange(self.cfg.rows)
        for at, w in zip(places, weights.tolist(), strict=True):
            own = self.table[rows, at]
            self.table[rows, at] = np.maximum(own, own.min() + w)


class Signed(CountMin):
    """Adds with the sign of a second hash; the median over rows is unbiased and may be low."""

    def _signs(self, keys: np.ndarray) -> list[np.ndarray]:
        f = HashFamily("pairwise31", self.cfg.rows, self.cfg.seed + 935)
        return [1 - 2 * f.numpy(keys, r, 2) for r in range(self.cfg.rows)]

    def insert(self, keys: np.ndarray, weights: np.ndarray) -> None:
        for row, at, sign in zip(self.table, self._at(keys), self._signs(keys), strict=True):
            np.add.at(row, at, sign * weights)

    def query(self, keys: np.ndarray) -> np.ndarray:
        each = [row[at] * sign for row, at, sign in zip(self.table, self._at(keys), self._signs(keys), strict=True)]
        return np.median(each, axis=0).astype(np.int64) if len(keys) else np.zeros(0, np.int64)


KINDS: dict[str, type[CountMin]] = {"count_min": CountMin, "conservative": Conservative, "signed": Signed}


def _group(layout: str, cfg: SketchConfig):
    return {"reference": F.lit(0), "shared": F.lit(0), "local": F.col("sub"), "owner": owner(F.col("key"), cfg.T, cfg.owner_kind)}[layout].cast("int")


def _width(layout: str, cfg: SketchConfig) -> SketchConfig:
    from dataclasses import replace

    return replace(cfg, buckets=cfg.buckets * cfg.T) if layout == "shared" else cfg


def built(stream: DataFrame, cfg: SketchConfig, layout: str, kind: str) -> DataFrame:
    """(grp, kernel): the saved kernel of each sketch. Rows arrive by (seq, key); a task holds kernels, never rows."""
    ship(stream.sparkSession)
    own_cfg, make = _width(layout, cfg), KINDS[kind]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernels: dict[int, CountMin] = {}
        for b in batches:
            grp, key, weight = (b.column(i).to_numpy() for i in range(3))
            for g in np.unique(grp).tolist():
                kernels.setdefault(g, make(own_cfg)).insert(key[grp == g], weight[grp == g])
        yield pa.RecordBatch.from_arrays([pa.array(list(kernels), pa.int32()), pa.array([k.save() for k in kernels.values()], pa.binary())], names=["grp", "kernel"])

    rows = stream.select(_group(layout, cfg).alias("grp"), "key", "weight", "seq")
    return rows.repartition(cfg.T, "grp").sortWithinPartitions("grp", "seq", "key").select("grp", "key", "weight").mapInArrow(run, "grp int, kernel binary")


def answered(asked: DataFrame, kernels: DataFrame, cfg: SketchConfig, layout: str, kind: str) -> DataFrame:
    """asked (qid, key) with est; a local layout asks all sketches and adds up."""
    own_cfg, make = _width(layout, cfg), KINDS[kind]
    each = asked.withColumn("grp", F.explode(F.sequence(F.lit(0), F.lit(cfg.T - 1)))) if layout == "local" else asked.withColumn("grp", _group(layout, cfg))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, CountMin] = {}
        for b in batches:
            qid, key, grp = (b.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            est = np.zeros(len(key), np.int64)
            for g in np.unique(grp).tolist():
                i = np.flatnonzero(grp == g)
                if g not in seen:
                    data = b.column(3)[int(i[0])].as_py()
                    seen[g] = make.load(own_cfg, data) if data is not None else make(own_cfg)
                est[i] = seen[g].query(key[i])
            yield pa.RecordBatch.from_arrays([pa.array(qid), pa.array(key), pa.array(est)], names=["qid", "key", "est"])

    met = each.select("qid", "key", "grp").join(countmin.small(kernels, cfg.T, own_cfg.cells * 8), "grp", "left").select("qid", "key", "grp", "kernel")
    return met.mapInArrow(run, "qid long, key long, est long").groupBy("qid", "key").agg(F.sum("est").alias("est"))


def through(stream: DataFrame, asked: DataFrame, cfg: SketchConfig, layout: str, kind: str) -> DataFrame:
    """Answers (qid, key, est) of a layout of T kernels of a kind."""
    return answered(asked, built(stream, cfg, layout, kind), cfg, layout, kind)
