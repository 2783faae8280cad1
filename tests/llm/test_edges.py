"""Very long texts, repeated rows and ties of the operators, and the SQL of the licence scan on wrapped notices."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from routed_sketch.llm import ann, langid, licenses, partenum, quality, suffix_dedup
from tests.llm.test_operators import APACHE, BSD, BSD3, GPL, MIT, docs_of, words

LONG = words(350_000, 11)  # about 2 MB


def rows_of(df, *columns):
    return sorted((tuple(r) for r in df.select(*columns).collect()), key=repr)


def test_licenses_equal_their_sql(spark):
    """Every form the operator reads, also wrapped, gives the rows of the SQL; repeated rows give a row each."""
    texts = [None, "", "\n\n", MIT, MIT.replace("\n", "\r\n"), GPL, BSD, BSD + BSD3, APACHE, APACHE + "\n\n" + MIT, "Released under\nthe MIT License", "Released under\n\nthe MIT License"]
    texts += ["All rights reserved! Licensed under CC BY 4.0.\nSPDX-License-Identifier: MIT\n", "a\1All rights reserved.", "Ünïcode. All rights reserved. É", "All rights\treserved", LONG + ". All rights reserved.\n" + MIT]
    rows = [(i, t) for i, t in enumerate(texts)] + [(3, MIT), (3, BSD), (None, MIT)]
    got = rows_of(licenses.scan(docs_of(spark, rows)), "doc_id", "n_sentences", "licenses", "licensed")
    con = duckdb.connect()
    con.register("documents", pd.DataFrame({"doc_id": pd.array([r[0] for r in rows], "Int64"), "text": pd.array([r[1] for r in rows], "string")}))
    want = con.execute(f"SELECT doc_id, n_sentences, licenses, licensed FROM ({licenses.scan_sql()})").fetchall()
    assert got == sorted(want, key=repr)
    assert [r for r in got if r[0] == 3] == [(3, 2, "MIT", True), (3, 2, "MIT", True), (3, 3, "BSD-2-Clause", True)]


def test_language_of_long_and_repeated_texts(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    first = docs.where("lang IS NOT NULL AND length(text) > 200").orderBy("doc_id").first()
    long = first.text * (4_000_000 // len(first.text))
    extra = docs_of(spark, [(9001, first.text), (9001, first.text), (9001, None), (9002, long), (9003, "7" * 4_000_000)]).select(docs.columns)
    out = langid.predict_languages(docs.unionByName(extra.withColumn("lang", F.lit(None).cast("string"))))
    by_id = {}
    for r in out.where("doc_id > 9000").collect():
        by_id.setdefault(r.doc_id, []).append(r.lang_pred)
    assert sorted(by_id[9001]) == sorted([first.lang, first.lang, "und"]) and by_id[9002] == [first.lang] and by_id[9003] == ["und"]
    assert out.count() == docs.count() + 5


def test_quality_of_long_and_repeated_texts(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    first = docs.where("length(text) > 200").orderBy("doc_id").first()
    again = [(9001, first.text), (9001, first.text), (9002, LONG), (9003, "x" * 4_000_000)]
    out = quality.classify(docs.unionByName(docs_of(spark, again).select(docs.columns)), labels).where(F.col("doc_id").isin(first.doc_id, 9001, 9002, 9003)).collect()
    assert len(out) == 5 and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in out)
    assert len({round(r.score, 6) for r in out if r.doc_id in (first.doc_id, 9001)}) == 1


def test_long_texts_that_meet(spark):
    """Two texts of 2 MB that share all but their ends, and one that holds a passage twice."""
    rows = [(1, LONG), (2, LONG + " more"), (3, LONG[:5000] + " " + LONG[:5000])]
    got = rows_of(partenum.similar(docs_of(spark, rows)), "doc_id", "component_id")
    assert got == [(1, 1), (2, 1), (3, 3)]
    kept = {r.doc_id: (r.n_bytes, r.n_removed) for r in suffix_dedup.deduplicate(docs_of(spark, rows)).collect()}
    assert kept[1] == (len(LONG),) * 2 and kept[2] == (len(LONG) + 5, len(LONG)) and kept[3] == (10001, 10000)


# ---------------------------------------------------------------- op6
def test_neighbour_ties_and_repeated_ids(spark, monkeypatch):
    """Equal scores go to the smaller id, repeated ids are candidates of their own, however rows are cut into blocks."""
    rng = np.random.default_rng(1)
    base = rng.normal(size=(4, 8)).astype(np.float32)
    rows = [(i, base[i % 4].tolist(), 1) for i in range(120)] + [(8, base[0].tolist(), 2), (9, base[2].tolist(), 2)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score int")
    ids, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    want = []
    for q in range(0, 120, 20):
        s = (y * y[q]).sum(1)
        best = [i for i in np.lexsort((ids, -s)) if ids[i] != q][:20]
        want += [(q, n + 1, int(ids[i]), float(s[i])) for n, i in enumerate(best)]
    for size in (8192, 32):
        monkeypatch.setattr(ann, "LEAST_ROWS", size)
        assert rows_of(ann.search(df), "query_id", "rank", "vec_id", "score") == sorted(want, key=repr)


@pytest.mark.parametrize("total", [0, 1, 8192, 51_282, 10**6, 10**8, 10**10])
def test_blocks_stay_bounded(total):
    """A block holds between the least and most rows, and copies of the table grow by blocks of queries only."""
    n_rows, n_queries = ann.blocks_of(total)
    assert total / n_rows <= ann.MOST_ROWS and total / ann.EVERY / n_queries <= ann.MOST_ROWS
    assert n_rows <= max(ann.BLOCKS, -(-total // ann.MOST_ROWS)) and n_queries <= 1 + total // (ann.EVERY * ann.MOST_ROWS)
