"""Queries of the corpus operators, and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..session import ship
from . import ann, decontam, html_extract, langid, licenses, packing, partenum, quality, suffix_dedup, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    t = _table
    return {
        "op1_quality": lambda s, d: quality.classify(t(s, d, "documents"), t(s, d, "labels")),
        "op2_main_text": lambda s, d: html_extract.extract(t(s, d, "pages")),
        "op3_decontamination": lambda s, d: decontam.decontaminate(t(s, d, "documents"), t(s, d, "benchmark")),
        "op4_packing": lambda s, d: packing.pack_documents(t(s, d, "documents")),
        "op5_warc": lambda s, d: warc.archive(t(s, d, "pages")),
        "op6_neighbours": lambda s, d: ann.search(t(s, d, "embeddings")),
        "op7_licenses": lambda s, d: licenses.scan(t(s, d, "documents")),
        "op8_suffix_dedup": lambda s, d: suffix_dedup.deduplicate_both(t(s, d, "documents")),
        "op9_similar": lambda s, d: partenum.similar(t(s, d, "documents")),
        "op10_language": lambda s, d: langid.predict_languages(t(s, d, "documents")),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_decontamination": DECONTAMINATION_SQL,
        "op5_warc": warc.archive_sql(),
        "op7_licenses": licenses.scan_sql(),
        "op8_suffix_dedup": SUFFIX_SQL,
        "op9_similar": SIMILAR_SQL,
    }


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = rf"regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
DECONTAMINATION_SQL = f"""
WITH i AS (SELECT CAST(item_id AS VARCHAR) AS item_id, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
iw AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[p:p + least(len(w), 10) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS p FROM i WHERE len(w) > 0)),
d AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
sizes AS (SELECT DISTINCT n FROM iw),
dw AS (SELECT rid, n, p, array_to_string(w[p:p + n - 1], ' ') AS g FROM (SELECT rid, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, sizes WHERE len(w) >= n)),
m AS (SELECT rid, dw.n, p, item_id FROM dw JOIN iw ON dw.n = iw.n AND dw.g = iw.g),
h AS (SELECT rid, count(DISTINCT q) AS n_hit FROM (SELECT rid, unnest(range(p, p + n)) AS q FROM m) GROUP BY rid),
f AS (SELECT rid, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id, ',' ORDER BY item_id) AS ids FROM m GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (rid) LEFT JOIN f USING (rid)"""

# documents are cut into hex digits, two a byte, so that places and lengths count bytes
SUFFIX_SQL = rf"""
WITH d AS MATERIALIZED (SELECT row_number() OVER () AS rid, doc_id, hex(encode(coalesce(text, ''))) AS x, {_LOWER} AS small FROM documents),
tok AS (SELECT rid, small, regexp_extract_all(small, '[^\x20\x09-\x0D]+') AS v FROM d),
u AS (SELECT rid, p, hash(array_to_string(v[p:p + 49], ' ')) AS k, md5(array_to_string(v[p:p + 49], ' ')) AS m FROM (SELECT rid, v, unnest(range(1, len(v) - 48)) AS p FROM tok WHERE len(v) >= 50)),
again AS (SELECT rid, p FROM u SEMI JOIN (SELECT k, m FROM u GROUP BY k, m HAVING count(*) > 1) r ON u.k = r.k AND u.m = r.m),
hits AS (SELECT DISTINCT rid, unnest(range(p, p + 50)) AS i FROM again),
pieces AS (SELECT rid, regexp_split_to_array(regexp_replace(small, '^[\x20\x09-\x0D]+', ''), '[^\x20\x09-\x0D]+') AS gaps, v FROM tok WHERE rid IN (SELECT rid FROM hits)),
passages AS (SELECT hits.rid, sum(strlen(v[hits.i]) + CASE WHEN following.i IS NOT NULL THEN strlen(gaps[hits.i + 1]) ELSE 0 END) AS n_passage_bytes
  FROM hits JOIN pieces ON pieces.rid = hits.rid LEFT JOIN (SELECT rid AS r2, i - 1 AS before, i FROM hits) following ON following.r2 = hits.rid AND following.before = hits.i GROUP BY hits.rid),
w AS (SELECT rid, p, hash(substr(x, 2 * p + 1, 800)) AS k, md5(substr(x, 2 * p + 1, 800)) AS m
  FROM (SELECT rid, x, unnest(range(0, length(x) // 2 - 399)) AS p FROM d WHERE length(x) >= 800)),
r AS (SELECT rid, p FROM w SEMI JOIN (SELECT k, m FROM w GROUP BY k, m HAVING count(*) > 1) t ON w.k = t.k AND w.m = t.m),
e AS (SELECT rid, p, CASE WHEN p > 400 + lag(p) OVER o THEN 1 WHEN lag(p) OVER o IS NULL THEN 1 ELSE 0 END AS fresh FROM r WINDOW o AS (PARTITION BY rid ORDER BY p)),
g AS (SELECT rid, p, sum(fresh) OVER (PARTITION BY rid ORDER BY p) AS span FROM e),
spans AS (SELECT rid, span, min(p) AS s, max(p) + 400 AS t FROM g GROUP BY rid, span),
kept AS (SELECT rid, s, t, coalesce(lag(t) OVER o, 0) AS before, lead(s) OVER o AS nxt FROM spans WINDOW o AS (PARTITION BY rid ORDER BY s)),
parts AS (SELECT kept.rid, string_agg(substr(x, 2 * before + 1, 2 * (s - before)), '' ORDER BY s) AS head, max(t) AS last, sum(t - s) AS gone, count(*) AS n
  FROM kept JOIN d ON d.rid = kept.rid GROUP BY kept.rid)
SELECT doc_id, CAST(length(x) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
  sha256(unhex(CASE WHEN n IS NULL THEN x ELSE head || substr(x, 2 * last + 1) END)) AS kept_sha256,
  CAST(coalesce(n_passage_bytes, 0) AS BIGINT) AS n_passage_bytes
FROM d LEFT JOIN parts ON d.rid = parts.rid LEFT JOIN passages ON d.rid = passages.rid"""

SIMILAR_SQL = f"""
WITH RECURSIVE d AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT rid, array_to_string(w[p:p + 4], ' ') AS g FROM (SELECT rid, w, unnest(range(1, greatest(len(w) - 3, 2))) AS p FROM d WHERE len(w) > 0)),
n AS (SELECT rid, count(*) AS n FROM s GROUP BY rid),
shared AS (SELECT a.rid AS x, b.rid AS y, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.rid <> b.rid GROUP BY a.rid, b.rid),
links AS (SELECT x, y FROM shared JOIN n a ON a.rid = x JOIN n b ON b.rid = y WHERE 100 * i >= 75 * (a.n + b.n - i)),
reach(rid, other) AS (SELECT rid, rid FROM d UNION SELECT reach.rid, links.y FROM reach JOIN links ON links.x = reach.other),
low AS (SELECT reach.rid, min(doc_id) AS component_id FROM reach JOIN d ON d.rid = reach.other GROUP BY reach.rid)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id FROM d LEFT JOIN n USING (rid) JOIN low USING (rid)"""
