"""Count-min cells as relations: build, query, merge; dense arrays where a sketch is small enough to be sent around.

Cells are (grp, row, bucket, cnt), grp being an owner, a sub-stream, or 0. An absent cell is zero, so queries join
from the left. Keys are combined before they are spread over rows, so a hot key shuffles one row a map task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import SketchConfig

DENSE_BYTES = 64 << 20  # of all dense arrays together; beyond it, queries join cells instead


def small(df: DataFrame, rows: int, row_bytes: int = 32) -> DataFrame:
    """df, to be broadcast if so many rows, which follow from a configuration, stay below DENSE_BYTES."""
    return F.broadcast(df) if rows * row_bytes <= DENSE_BYTES else df


def spread(key: Column, cfg: SketchConfig, width: int = 1) -> Column:
    """Array of (row, bucket) of a key; `width` multiplies the buckets."""
    return F.array(*[F.struct(F.lit(r).alias("row"), cfg.family.bucket(key, r, cfg.buckets * width).alias("bucket")) for r in range(cfg.rows)])


def combine(keys: DataFrame, group: Column | None = None) -> DataFrame:
    """(grp, key, n): weights of equal keys added up, on the map side first."""
    g = F.lit(0) if group is None else group
    return keys.groupBy(g.alias("grp"), "key").agg(F.sum("weight").alias("n"))


def build(keys: DataFrame, cfg: SketchConfig, group: Column | None = None, width: int = 1) -> DataFrame:
    """Cells of a key stream (key, weight)."""
    each = combine(keys, group).select("grp", "n", F.explode(spread(F.col("key"), cfg, width)).alias("c"))
    return each.groupBy("grp", "c.row", "c.bucket").agg(F.sum("n").alias("cnt"))


def merge(*sketches: DataFrame) -> DataFrame:
    """Sum of sketches of one configuration."""
    out = sketches[0]
    for s in sketches[1:]:
        out = out.unionByName(s)
    return out.groupBy("grp", "row", "bucket").agg(F.sum("cnt").alias("cnt"))


def query(asked: DataFrame, cells: DataFrame, cfg: SketchConfig, width: int = 1, hint: str | None = None) -> DataFrame:
    """asked (qid, grp, key) with est: the smallest cell of the key in its group."""
    each = asked.select("qid", "grp", "key", F.explode(spread(F.col("key"), cfg, width)).alias("c")).select("qid", "grp", "key", "c.row", "c.bucket")
    right = cells.hint(hint) if hint else cells
    return each.join(right, ["grp", "row", "bucket"], "left").groupBy("qid", "grp", "key").agg(F.min(F.coalesce("cnt", F.lit(0))).cast("long").alias("est"))


def dense(cells: DataFrame, cfg: SketchConfig, groups: int, width: int = 1) -> DataFrame:
    """(grp, counters): row-major array of each group, zeros included."""
    per = cfg.buckets * width
    places = cells.sparkSession.range(groups * cfg.rows * per).select(
        F.floor(F.col("id") / (cfg.rows * per)).cast("int").alias("grp"),
        F.floor(F.col("id") / per % cfg.rows).cast("int").alias("row"),
        (F.col("id") % per).alias("bucket"),
    )
    each = places.join(cells, ["grp", "row", "bucket"], "left")
    one = F.struct((F.col("row") * per + F.col("bucket")).alias("i"), F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))
    return each.groupBy("grp").agg(F.transform(F.sort_array(F.collect_list(one)), lambda x: x["cnt"]).alias("counters"))


def to_cells(arrays: DataFrame, cfg: SketchConfig, width: int = 1) -> DataFrame:
    per = cfg.buckets * width
    each = arrays.select("grp", F.posexplode("counters").alias("i", "cnt")).where("cnt > 0")
    return each.select("grp", F.floor(F.col("i") / per).cast("int").alias("row"), (F.col("i") % per).cast("long").alias("bucket"), "cnt")


def estimate(counters: Column, key: Column, cfg: SketchConfig, width: int = 1) -> Column:
    """The point query against a dense array: one lookup a row, no join and no aggregation."""
    per = cfg.buckets * width
    cells = [F.element_at(counters, (cfg.family.bucket(key, r, per) + F.lit(r * per + 1)).cast("int")) for r in range(cfg.rows)]
    return F.least(*cells) if len(cells) > 1 else cells[0]


def query_dense(asked: DataFrame, arrays: DataFrame, cfg: SketchConfig, groups: int, width: int = 1) -> DataFrame:
    """asked with est, by broadcasting the dense arrays; their size follows from the configuration and is checked."""
    return asked.join(small(arrays, groups, cfg.cells * width * 8), "grp").withColumn("est", estimate(F.col("counters"), F.col("key"), cfg, width)).drop("counters")
