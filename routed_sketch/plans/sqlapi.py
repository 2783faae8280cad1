"""SQL functions over a saved sketch: owner_of, cms_bucket, routed_estimate. Their bodies are SQL that Catalyst sees."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..config import SketchConfig
from ..functions.hashing import P31


def register(spark: SparkSession, cells: DataFrame, cfg: SketchConfig, view: str = "sketch_cells") -> None:
    """Temporary functions over the view of the owner layout's cells. Bodies are inlined, never nested."""
    cells.createOrReplaceTempView(view)
    rows = " ".join(f"WHEN {r} THEN ((k * {a}BL + {b}BL) % {P31}BL) % {cfg.buckets}BL".replace("BL", "L") for r, (a, b) in enumerate(cfg.family.constants))
    inside = " OR ".join(f"(c.row = {r} AND c.bucket = ((k * {a}L + {b}L) % {P31}L) % {cfg.buckets}L)" for r, (a, b) in enumerate(cfg.family.constants))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION owner_of(k BIGINT) RETURNS INT RETURN CAST(pmod(k, {cfg.T}) AS INT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cms_bucket(k BIGINT, r INT) RETURNS BIGINT RETURN CASE r {rows} END")
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION routed_estimate(k BIGINT) RETURNS BIGINT RETURN
        (SELECT CASE WHEN count(*) = {cfg.rows} THEN min(c.cnt) ELSE 0 END FROM {view} c WHERE c.grp = CAST(pmod(k, {cfg.T}) AS INT) AND ({inside}))"""
    )
