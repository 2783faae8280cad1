"""The pipeline's stages take effect, one after the other."""

import re

import corpus_pipeline
from test_operators import BASE, brute_components, brute_contamination, docs_of, words


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sizes = [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True) and 0 < sizes[-1] < sizes[0]
    kept = {r.doc_id for r in docs.select("doc_id").collect()}
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == kept


def grouped_rows(rows):
    """Indices of rows by component; rows of their own id each, so that the brute force names every row."""
    groups = {}
    for i, _, component in brute_components([(i, t) for i, (_, t, _) in enumerate(rows)]):
        groups.setdefault(component, []).append(i)
    return groups.values()


def without_repeats(texts, length=50):
    """Texts of words with single blanks, without what is part of a run of `length` words that occurs more than once."""
    seen, split = {}, [t.split() for t in texts]
    for w in split:
        for i in range(len(w) - length + 1):
            k = tuple(w[i : i + length])
            seen[k] = seen.get(k, 0) + 1
    out = []
    for t, w in zip(texts, split, strict=True):
        gone = set()
        for i in range(len(w) - length + 1):
            if seen[tuple(w[i : i + length])] > 1:
                gone.update(range(i, i + length))
        at, kept = [m.span() for m in re.finditer(r"\S+", t)], ""
        for i, (start, end) in enumerate(at):
            if i not in gone:
                kept += t[start:end]
            if not (i in gone and i + 1 in gone):
                kept += t[end : at[i + 1][0] if i + 1 < len(at) else len(t)]
        out.append(kept)
    return out


def plain_pipeline(rows, items):
    """(doc_id, text) that are left of rows (doc_id, text, hash of text) before packing."""
    rows = [r for r in rows if re.search("[a-z]", r[1] or "")]
    rows = [min((rows[i] for i in g), key=lambda r: (r[0] is None, r[0] or 0, r[2])) for g in grouped_rows(rows)]
    rows = [(d, t) for (d, _, _), t in zip(rows, without_repeats([t for _, t, _ in rows]), strict=True) if t.strip(" ")]
    marked = [(i, t) for i, (_, t) in enumerate(rows)]
    clean = {r[0] for r in brute_contamination(marked, items) if not r[-1]}
    return sorted((rows[i] for i in clean), key=repr)


def test_against_plain_python(spark, tmp_path, monkeypatch):
    """Copies, repeated rows, equal ids, null ids, shared passages, benchmark windows and rows without letters."""
    passage, window = words(90, 900), words(14, 901)
    rows = [(1, BASE), (1, BASE), (1, BASE), (2, BASE + " more"), (3, BASE)]  # repeated rows, a near copy, a copy
    rows += [(4, words(120, 4)), (4, words(120, 5)), (4, words(120, 4) + " end")]  # one id, several texts
    rows += [(None, words(150, 6)), (None, words(150, 7)), (None, words(150, 7)), (None, words(20, 8))]
    rows += [(None, words(130, 9)), (9, words(130, 9) + " other")]  # the row with an id stands
    rows += [(10, words(100, 10) + " " + passage + " " + words(100, 11)), (11, words(150, 12) + " " + passage), (None, passage + " " + words(200, 13))]
    short = " ".join(w[:2] for w in words(51, 902).split())  # over 50 words, but far under 400 bytes
    rows += [(12, words(150, 14) + " " + short), (13, short + " " + words(160, 15))]
    rows += [(14, words(150_000, 16) + " " + passage)]  # about a megabyte
    rows += [(20, words(60, 20) + " " + window), (None, window + " " + words(60, 21)), (20, words(60, 22)), (22, words(60, 23))]
    rows += [(30, "123 ..."), (30, words(40, 30)), (None, "456"), (31, None), (32, "")]
    items = [(1, window), (2, words(12, 902))]
    docs_of(spark, rows).select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    hashed = [tuple(r) for r in spark.read.parquet(f"{tmp_path}/documents.parquet").selectExpr("doc_id", "text", "xxhash64(text)").collect()]
    monkeypatch.setattr(corpus_pipeline, "STAGES", [*corpus_pipeline.STAGES[:-1], ("rows", lambda s, docs, d: docs)])
    got = sorted((tuple(r) for r in corpus_pipeline.run(spark, str(tmp_path)).select("doc_id", "text").collect()), key=repr)
    assert got == plain_pipeline(hashed, items)
