"""Key streams of the given tables, and their DuckDB mirrors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import keys, zipf

LINE_ID = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "cents")
CENTS = "cast(round(l_extendedprice * 100) as bigint)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with u, a 32-bit hash of the row: it stands for the place of a row where no order is needed."""
    df = table(spark, sf_dir, "lineitem").withColumn("cents", F.expr(CENTS))
    return df.withColumn("u", keys.row_hash(*[F.col(c) for c in LINE_ID]))


LINEITEM_SQL = f"(SELECT *, {keys.row_hash_sql(*LINE_ID)} AS u FROM (SELECT *, {CENTS} AS cents FROM lineitem))"


def line_stream(spark: SparkSession, sf_dir: str, column: str, T: int, weight: bool = False) -> DataFrame:
    """(seq, sub, key, weight) of a lineitem column; seq is the row's hash, so it needs no global order."""
    df = lineitem(spark, sf_dir)
    return keys.key_stream(df, F.col(column), F.col("u"), T, F.col("l_quantity") if weight else None)


def line_stream_sql(column: str, T: int, weight: bool = False) -> str:
    return f"(SELECT u AS seq, CAST(u % {T} AS INT) AS sub, {column} AS key, CAST({'l_quantity' if weight else 1} AS BIGINT) AS weight FROM {LINEITEM_SQL})"


def zipf_stream(spark: SparkSession, sf_dir: str, skew: float, T: int, universe: int = 100_000) -> DataFrame:
    df = zipf.exact(lineitem(spark, sf_dir).select("u"), F.col("u"), skew, universe)
    return df.select(F.col("u").alias("seq"), F.pmod("u", F.lit(T)).cast("int").alias("sub"), "key", F.lit(1).cast("long").alias("weight"))


def zipf_stream_sql(skew: float, T: int, universe: int = 100_000) -> str:
    return f"(SELECT u AS seq, CAST(u % {T} AS INT) AS sub, key, 1::BIGINT AS weight FROM {zipf.exact_sql(LINEITEM_SQL, 'u', skew, universe, 'u')})"


def event_stream(spark: SparkSession, sf_dir: str, T: int) -> DataFrame:
    """Events in order: seq is event_id, sub its remainder, key the user."""
    return keys.key_stream(table(spark, sf_dir, "events"), F.col("user_id"), F.col("event_id"), T)


def event_stream_sql(T: int) -> str:
    return f"(SELECT event_id AS seq, CAST(event_id % {T} AS INT) AS sub, user_id AS key, 1::BIGINT AS weight FROM events)"


def word_stream(spark: SparkSession, sf_dir: str, name: str = "documents", T: int = 4) -> DataFrame:
    df = table(spark, sf_dir, name).select(F.explode(keys.words(F.col("text"))).alias("key_text"))
    code = keys.fingerprint31(F.col("key_text"))
    return df.select(code.alias("seq"), F.pmod(code, F.lit(T)).cast("int").alias("sub"), code.alias("key"), F.lit(1).cast("long").alias("weight"), "key_text")


def word_stream_sql(name: str = "documents", T: int = 4) -> str:
    words = f"(SELECT unnest(string_split_regex(lower(text), '{keys.WORDS}')) AS key_text FROM {name})"
    return f"(SELECT k AS seq, CAST(k % {T} AS INT) AS sub, k AS key, 1::BIGINT AS weight, key_text FROM (SELECT key_text, {keys.fingerprint31_sql('key_text')} AS k FROM {words} WHERE key_text <> ''))"


def operations(stream: DataFrame, per_100k: int) -> DataFrame:
    """A mix of inserts (I) and queries (Q): a share of the rows, drawn by a hash of seq, asks for its key instead."""
    draw = F.pmod(keys.fingerprint31(F.col("seq")), F.lit(100_000))
    return stream.withColumn("op", F.when(draw < per_100k, "Q").otherwise("I"))


def operations_sql(stream: str, per_100k: int) -> str:
    return f"(SELECT *, CASE WHEN {keys.fingerprint31_sql('seq')} % 100000 < {per_100k} THEN 'Q' ELSE 'I' END AS op FROM {stream} s_)"
