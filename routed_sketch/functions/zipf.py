"""Repeatable Zipf streams: a key of rank 1 .. universe drawn from a row's hash.

exact: integer weights proportional to rank**-skew, a running sum, and a range lookup of the scaled hash through bins of
fixed width (an equality join, no nested loop). approx: the inverse of a continuous law, without a join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

BIN = 1 << 18


def scale(skew: float) -> int:
    """Weight of the first rank; small enough that all weights sum below 2**31."""
    return 1 << (26 if skew >= 1 else 20 if skew > 0 else 14)


def rank_table(spark: SparkSession, skew: float, universe: int) -> DataFrame:
    """key, lo, hi: the stretch of each rank in the running sum; `universe` rows, whatever the data's size."""
    w = F.lit(float(scale(skew))) / F.pow(F.col("key").cast("double"), F.lit(float(skew)))
    w = (F.floor(w) if skew >= 2 else F.ceil(w)).cast("long")
    ranks = spark.range(1, universe + 1).select(F.col("id").alias("key"), F.lit(0).alias("one")).withColumn("w", w)
    hi = F.sum("w").over(Window.partitionBy("one").orderBy("key").rowsBetween(Window.unboundedPreceding, 0))
    return ranks.withColumn("hi", hi).select("key", (F.col("hi") - F.col("w")).alias("lo"), "hi").where("hi > lo")


def exact(df: DataFrame, draw: Column, skew: float, universe: int = 100_000) -> DataFrame:
    """df with column key; `draw` is a 32-bit hash of the row."""
    ranks = rank_table(df.sparkSession, skew, universe)
    total = ranks.agg(F.max("hi").alias("total"))
    bins = ranks.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / BIN), F.floor((F.col("hi") - 1) / BIN))))
    at = df.withColumn("_draw", draw).crossJoin(F.broadcast(total)).withColumn("_r", F.expr("(_draw * total) div 4294967296"))
    at = at.withColumn("bin", F.floor(F.col("_r") / BIN))
    return at.join(F.broadcast(bins), "bin").where("_r >= lo AND _r < hi").drop("bin", "_draw", "_r", "lo", "hi", "total")


def exact_sql(source: str, draw: str, skew: float, universe: int = 100_000, keep: str = "*") -> str:
    """DuckDB select of `keep` and key over `source` (a FROM item)."""
    w = f"{'floor' if skew >= 2 else 'ceil'}({float(scale(skew))}::DOUBLE / pow(k::DOUBLE, {float(skew)}::DOUBLE))::BIGINT"
    ranks = f"(SELECT k AS key, CAST(sum(w) OVER (ORDER BY k) AS BIGINT) AS hi, w FROM (SELECT k, {w} AS w FROM range(1, {universe + 1}) AS t(k)) WHERE w > 0)"
    return f"""(SELECT {keep}, z.key FROM (SELECT *, ({draw} * (SELECT max(hi) FROM {ranks}) // 4294967296)::BIGINT AS r_ FROM {source}) d
  ASOF JOIN (SELECT key, hi - w AS lo FROM {ranks}) z ON d.r_ >= z.lo)"""


def approx(draw: Column, skew: float, universe: int = 100_000) -> Column:
    u = (draw.cast("double") + F.lit(0.5)) / F.lit(4294967296.0)
    m = float(universe + 1)
    if skew == 0:
        return F.floor(u * F.lit(float(universe))).cast("long") + 1
    if skew == 1:
        return F.floor(F.exp(u * F.log(F.lit(m)))).cast("long")
    e = 1.0 - skew
    return F.floor(F.pow(F.lit(1.0) + u * F.lit(m**e - 1.0), F.lit(1.0 / e))).cast("long")


def approx_sql(draw: str, skew: float, universe: int = 100_000) -> str:
    u, m = f"(({draw})::DOUBLE + 0.5::DOUBLE) / 4294967296::DOUBLE", float(universe + 1)
    if skew == 0:
        return f"floor({u} * {float(universe)}::DOUBLE)::BIGINT + 1"
    if skew == 1:
        return f"floor(exp({u} * ln({m}::DOUBLE)))::BIGINT"
    e = 1.0 - skew
    return f"floor(pow(1.0::DOUBLE + {u} * ({m**e - 1.0!r})::DOUBLE, ({1.0 / e!r})::DOUBLE))::BIGINT"
