"""The catalog: named queries, each with its DuckDB SQL where SQL can express it, and the SQL pieces they share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import SketchConfig
from ..functions.hashing import owner_sql
from ..session import ship
from ..sources import tables

CATALOG: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}

CFG = SketchConfig(T=4, rows=4, buckets=256)
FIG = SketchConfig(T=4, rows=8, buckets=256)
ZIPF = 100_000


def query(name: str, sql: str | None = None):
    """Register a function (spark, sf_dir) -> DataFrame."""

    def add(f):
        if name in CATALOG:
            raise ValueError(f"{name} is registered twice")
        CATALOG[name] = (lambda spark, sf_dir: f(ship(spark), sf_dir), sql)
        return f

    return add


# ---------------------------------------------------------------- streams
def stream(spark: SparkSession, d: str, cfg: SketchConfig = CFG, column: str = "l_orderkey") -> DataFrame:
    return tables.line_stream(spark, d, column, cfg.T)


def stream_sql(cfg: SketchConfig = CFG, column: str = "l_orderkey") -> str:
    return tables.line_stream_sql(column, cfg.T)


def zipf(spark: SparkSession, d: str, skew: float = 1.0, T: int = 4) -> DataFrame:
    return tables.zipf_stream(spark, d, skew, T, ZIPF)


def zipf_sql(skew: float = 1.0, T: int = 4) -> str:
    return tables.zipf_stream_sql(skew, T, ZIPF)


def universe(keys: DataFrame) -> DataFrame:
    """Each key once, as queries (qid, key)."""
    return keys.select(F.col("key").alias("qid"), "key").distinct()


def truth(keys: DataFrame) -> DataFrame:
    return keys.groupBy("key").agg(F.sum("weight").alias("truth"))


UNIVERSE = "(SELECT DISTINCT key AS qid, key FROM s)"
TRUTH = "(SELECT key, CAST(sum(weight) AS BIGINT) AS truth FROM s GROUP BY key)"


# ---------------------------------------------------------------- SQL of the layouts
def group_sql(layout: str, cfg: SketchConfig, key: str = "key", sub: str = "sub") -> str:
    if layout in ("local", "filtered_local"):
        return sub
    if layout in ("owner", "routed"):
        return owner_sql(key, cfg.T, cfg.owner_kind)
    return "0"


def cells_sql(source: str, cfg: SketchConfig, group: str = "0", width: int = 1) -> str:
    """Cells (grp, row, bucket, cnt) of a source with key and weight."""
    return f"""(SELECT {group} AS grp, hp.row, {cfg.family.sql('key', cfg.buckets * width)} AS bucket, CAST(sum(weight) AS BIGINT) AS cnt
  FROM {source} src, (VALUES {cfg.family.values_sql()}) hp(row, a, b) GROUP BY ALL)"""


def point_sql(asked: str, cells: str, cfg: SketchConfig, width: int = 1) -> str:
    """(qid, grp, key, est) of asked (qid, grp, key) against cells."""
    return f"""(SELECT q.qid, q.grp, q.key, CAST(min(coalesce(c.cnt, 0)) AS BIGINT) AS est
  FROM (SELECT a_.*, hp.row, {cfg.family.sql('a_.key', cfg.buckets * width)} AS bucket FROM {asked} a_, (VALUES {cfg.family.values_sql()}) hp(row, a, b)) q
  LEFT JOIN {cells} c ON q.grp = c.grp AND q.row = c.row AND q.bucket = c.bucket GROUP BY q.qid, q.grp, q.key)"""


def layout_sql(layout: str, cfg: SketchConfig, source: str = "s", asked: str = UNIVERSE) -> str:
    """(qid, key, est) of the layout's build over source and its answers to asked (qid, key)."""
    width = cfg.T if layout == "shared" else 1
    cells = cells_sql(source, cfg, group_sql(layout, cfg), width)
    if layout == "local":
        each = f"(SELECT qid, CAST(t.t AS INT) AS grp, key FROM {asked} u_, range({cfg.T}) t(t))"
        return f"(SELECT qid, key, CAST(sum(est) AS BIGINT) AS est FROM {point_sql(each, cells, cfg)} p GROUP BY qid, key)"
    each = f"(SELECT qid, {group_sql(layout, cfg)} AS grp, key FROM {asked} u_)"
    return f"(SELECT qid, key, est FROM {point_sql(each, cells, cfg, width)} p)"


def hot_sql(source: str, cfg: SketchConfig, group: str, policy: str = "exact_top") -> str:
    """(grp, key, n) of the filter's keys."""
    first = "n DESC, key" if policy == "exact_top" else "first, key"
    return f"""(SELECT grp, key, n FROM (SELECT *, row_number() OVER (PARTITION BY grp ORDER BY {first}) AS r FROM
  (SELECT {group} AS grp, key, CAST(sum(weight) AS BIGINT) AS n, min(seq) AS first FROM {source} h_ GROUP BY ALL)) WHERE r <= {cfg.f})"""


def filtered_sql(layout: str, cfg: SketchConfig, source: str = "s", asked: str = UNIVERSE, policy: str = "exact_top") -> str:
    """(qid, key, est) of filter-fronted kernels by owner or by sub-stream."""
    group = group_sql(layout, cfg)
    hot = hot_sql(source, cfg, group, policy)
    rest = f"(SELECT x.* FROM (SELECT *, {group} AS g_ FROM {source}) x ANTI JOIN {hot} h ON x.g_ = h.grp AND x.key = h.key)"
    cells = cells_sql(rest, cfg, "g_")
    if layout in ("local", "filtered_local"):
        each = f"(SELECT qid, CAST(t.t AS INT) AS grp, key FROM {asked} u_, range({cfg.T}) t(t))"
    else:
        each = f"(SELECT qid, {group_sql('owner', cfg)} AS grp, key FROM {asked} u_)"
    one = f"(SELECT p.qid, p.key, coalesce(h.n, p.est) AS est FROM {point_sql(each, cells, cfg)} p LEFT JOIN {hot} h ON p.grp = h.grp AND p.key = h.key)"
    return f"(SELECT qid, key, CAST(sum(est) AS BIGINT) AS est FROM {one} o GROUP BY qid, key)"


def with_s(source: str, select: str) -> str:
    """The statement with s as the key stream (computed once)."""
    return f"WITH s AS MATERIALIZED (SELECT * FROM {source} s0) {select}"
