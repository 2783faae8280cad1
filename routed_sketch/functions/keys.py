"""Keys and key streams: rows (seq, sub, key, weight), whatever the source column was."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import P31

WORDS = r"[ \n\t\r]+"


def fingerprint31(value: Column) -> Column:
    """A 31-bit code of any value by way of its string: the first eight hex digits of md5, modulo 2**31 - 1."""
    return F.conv(F.substring(F.md5(value.cast("string")), 1, 8), 16, 10).cast("long") % P31


def fingerprint31_sql(value: str) -> str:
    return f"(('0x' || substr(md5(CAST({value} AS VARCHAR)), 1, 8))::BIGINT % {P31})"


def row_hash(*columns: Column) -> Column:
    """32 bits of md5 of the row's columns: a repeatable draw for each row."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *columns)), 1, 8), 16, 10).cast("long")


def row_hash_sql(*columns: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', {', '.join(columns)})), 1, 8))::BIGINT"


def key_stream(df: DataFrame, key: Column, seq: Column, T: int, weight: Column | None = None, sub: Column | None = None, null_key: str = "drop") -> DataFrame:
    """Normalise to (seq, sub, key, weight). Integer keys in [0, 2**31 - 1) stay, wider ones take their fingerprint.

    null_key: drop, or count (under the reserved code 2**31 - 2).
    """
    kind = df.select(key.alias("k")).schema["k"].dataType.typeName()
    code = key.cast("long") if kind in ("integer", "long", "short", "byte") else fingerprint31(key)
    if kind == "long":
        code = F.when((key >= 0) & (key < P31), key).otherwise(fingerprint31(key))
    if null_key == "count":
        code = F.coalesce(code, F.lit(P31 - 1).cast("long"))
    out = df.select(
        seq.cast("long").alias("seq"),
        (F.pmod(seq, F.lit(T)) if sub is None else sub).cast("int").alias("sub"),
        code.alias("key"),
        (F.lit(1) if weight is None else weight).cast("long").alias("weight"),
    )
    return out.where("key IS NOT NULL")


def positive(weight: Column) -> Column:
    """The weight, or an error where it is negative: sketches here only grow."""
    return F.when(weight < 0, F.raise_error(F.concat(F.lit("negative weight "), weight.cast("string")))).otherwise(weight)


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), WORDS), lambda w: w != "")
