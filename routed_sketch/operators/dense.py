"""Dense builds: each task adds up one array and ships it, however many keys it reads.

The shuffle is tasks x groups x rows x buckets, independent of occurrences and of distinct keys: the better way where
keys hardly repeat. Arrays are numpy, filled batch by batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions.hashing import numpy_owner
from ..session import ship


def build(keys: DataFrame, cfg: SketchConfig, layout: str = "owner") -> DataFrame:
    """Cells (grp, row, bucket, cnt) of (sub, key, weight); layout: reference, local or owner."""
    family, groups = cfg.family, 1 if layout == "reference" else cfg.T

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros((groups, cfg.rows, cfg.buckets), np.int64)
        for b in batches:
            sub, key, weight = (b.column(i).to_numpy() for i in range(3))
            grp = {"reference": np.zeros(len(key), np.int64), "local": sub.astype(np.int64)}.get(layout)
            if grp is None:
                grp = numpy_owner(key, cfg.T, cfg.owner_kind)
            for r in range(cfg.rows):
                at = grp * cfg.buckets + family.numpy(key, r, cfg.buckets)
                table[:, r, :] += np.bincount(at, weight, groups * cfg.buckets).astype(np.int64).reshape(groups, cfg.buckets)
        g, r, c = np.nonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(g.astype(np.int32)), pa.array(r.astype(np.int32)), pa.array(c), pa.array(table[g, r, c])], names=["grp", "row", "bucket", "cnt"])

    ship(keys.sparkSession)
    parts = keys.select("sub", "key", "weight").mapInArrow(add, "grp int, row int, bucket long, cnt long")
    return parts.groupBy("grp", "row", "bucket").agg(F.sum("cnt").alias("cnt"))


def builtin(df: DataFrame, column: str, eps: float, confidence: float, seed: int) -> DataFrame:
    """Spark's own binary sketch of a column, for interchange with other readers of that format."""
    return df.agg(F.count_min_sketch(F.col(column), F.lit(eps), F.lit(confidence), F.lit(seed)).alias("sketch"))
