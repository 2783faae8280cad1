"""Saved sketches: cells, hot keys and residual buffers by layout and owner, in versions that a manifest names."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save(cells: DataFrame, path: str, layout: str, version: int = 0, mode: str = "append") -> None:
    """One folder an owner, so that a query on few keys reads few folders."""
    out = cells.withColumns({"layout": F.lit(layout), "version": F.lit(version)}).withColumnRenamed("grp", "owner")
    out.repartition("owner").write.mode(mode).partitionBy("layout", "version", "owner").parquet(f"{path}/cells")


def load(spark: SparkSession, path: str, layout: str, versions: list[int] | None = None) -> DataFrame:
    """Cells of the layout; several versions are deltas and add up."""
    rows = spark.read.parquet(f"{path}/cells").where(F.col("layout") == layout)
    if versions is not None:
        rows = rows.where(F.col("version").isin(versions))
    return rows.groupBy(F.col("owner").cast("int").alias("grp"), "row", "bucket").agg(F.sum("cnt").alias("cnt"))


def compact(spark: SparkSession, path: str, layout: str, versions: list[int], into: int) -> None:
    """Write the sum of delta versions as one version."""
    save(load(spark, path, layout, versions), path, layout, into)
