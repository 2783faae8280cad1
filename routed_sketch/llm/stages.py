"""Stages of the corpus pipeline. Each takes (spark, docs, sf_dir) and returns what the next stage reads.

All but the last return the columns of documents. A stage decides on all rows of its own input, and row by row: rows of
one doc_id with different texts, and rows without doc_id, are rows like others. A row is named by its id and text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, langid, packing, partenum, suffix_dedup
from .common import written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
ROW = "xxhash64(doc_id, text)"  # never null; what depends on the text alone is the same for equal rows


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without a language (no letters or no text) go; the others stay, also those without id."""
    named = docs.select(F.expr(ROW).alias("doc_id"), "text")
    out = langid.identify(named, langid.learn(spark, docs)).where("lang_pred <> 'und'").select(F.col("doc_id").alias("row")).distinct()
    return docs.select(COLUMNS).withColumn("row", F.expr(ROW)).join(out, "row", "left_semi").select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of similar ones stays, that of the smallest id, of equal ids that of the smallest text hash.

    A row without id stands for its group only if no row of the group has one. Of equal rows one stays, that of the
    smallest lang, source and n_chars. Rows without words are groups of their own.
    """
    on = ["own", "h"]
    rows = docs.select(*COLUMNS, F.coalesce("doc_id", F.lit(partenum.NO_ID)).alias("own"), F.xxhash64("text").alias("h"))
    kept = written(partenum.representatives(docs).withColumnRenamed("doc_id", "own"), "kept")
    out = rows.join(kept.where("copies = 1").select(on), on, "left_semi").select(COLUMNS)
    several = kept.where("copies > 1").select(on)
    if several.isEmpty():
        return out
    order = ["lang", "source", "n_chars", "doc_id", "text"]
    one = rows.join(several, on, "left_semi").groupBy(on).agg(F.min(F.struct(order)).alias("r"))
    return out.unionByName(one.select("r.*").select(COLUMNS))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of WORD_LENGTH words that also start elsewhere leave the texts; a document of which only white space is left goes."""
    out = suffix_dedup.repeated_spans(docs, suffix_dedup.WORD_LENGTH, words=True, extra=("lang", "source"), keep_text=True)
    text = F.decode("kept", "utf-8")
    return out.select("doc_id", text.alias("text"), "lang", "source", F.length(text).cast("long").alias("n_chars")).where(F.trim("text") != "")


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold a benchmark window go, also those without id."""
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    named = docs.select(F.expr(ROW).alias("doc_id"), "text")
    hit = decontam.contamination(named, benchmark).where(F.size("spans") > 0).select(F.col("doc_id").alias("row")).distinct()
    return docs.select(COLUMNS).withColumn("row", F.expr(ROW)).join(hit, "row", "left_anti").select(COLUMNS)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What is left, packed."""
    return packing.pack_documents(docs)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("clean", clean), ("sequences", sequences)]
