"""License scans by sentence rules, in DataFrame functions only.

A text is split into sentences after . ! or ?, after a colon at a line end and at blank lines; each is normalised
(lower case, runs of other characters than a-z and 0-9 as one space) and looked up in a fixed map to licence-sentence
identifiers. So a sentence may be wrapped; if it is not known as a whole, its lines are looked up one by one. A rule is
an ordered sequence of identifiers; it matches where its identifiers follow each other in the sequence of the
sentences the map knows. A document can match several rules.

Defined cases: null and empty texts match nothing; each input row gives one output row.
"""

from __future__ import annotations

from itertools import chain

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Sentences of well-known licence notices, normalised, and their identifiers.
SENTENCES = {
    "licensed under the apache license version 2 0": 1,
    "licensed under the apache license version 2 0 the license": 1,
    "you may not use this file except in compliance with the license": 2,
    "you may obtain a copy of the license at http www apache org licenses license 2 0": 3,
    "released under the mit license": 10,
    "licensed under the mit license": 10,
    "this project is licensed under the mit license": 10,
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction": 11,
    "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software": 12,
    "this work is licensed under the gnu general public license version 3": 20,
    "licensed under the gnu general public license version 3": 20,
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version": 21,
    "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose": 22,
    "licensed under cc by nc 4 0": 30,
    "licensed under cc by 4 0": 31,
    "licensed under cc by sa 4 0": 32,
    "this work is licensed under a creative commons attribution 4 0 international license": 31,
    "this work is licensed under a creative commons attribution noncommercial 4 0 international license": 30,
    "this work is licensed under a creative commons attribution sharealike 4 0 international license": 32,
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": 40,
    "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer": 41,
    "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution": 42,
    "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": 43,
    "spdx license identifier apache 2 0": 50,
    "spdx license identifier mit": 51,
    "spdx license identifier gpl 3 0 only": 52,
    "all rights reserved": 60,
}
# Ordered rules, a licence and the sentence identifiers that must follow each other.
RULES = [
    ("Apache-2.0", [1]),
    ("Apache-2.0-notice", [1, 2, 3]),
    ("Apache-2.0", [50]),
    ("BSD-2-Clause", [40, 41, 42]),
    ("BSD-3-Clause", [40, 41, 42, 43]),
    ("CC-BY-4.0", [31]),
    ("CC-BY-NC-4.0", [30]),
    ("CC-BY-SA-4.0", [32]),
    ("GPL-3.0", [20]),
    ("GPL-3.0", [52]),
    ("GPL-3.0-or-later", [21, 22]),
    ("MIT", [10]),
    ("MIT", [11, 12]),
    ("MIT", [51]),
    ("all-rights-reserved", [60]),
]
# Sentences of the notices in their usual layout that the line-wise table above does not hold; the Apache address stands in a paragraph of its own.
_APACHE_URL = "www apache org licenses license 2 0"
WRAPPED = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions": [11],
    "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license": [1, 2],
    "you may obtain a copy of the license at https " + _APACHE_URL: [3],
    "you may obtain a copy of the license at": [4],
    "http " + _APACHE_URL: [5],
    "https " + _APACHE_URL: [5],
}
WRAPPED_RULES = [("Apache-2.0-notice", [1, 2, 4, 5])]
KNOWN = {k: [v] for k, v in SENTENCES.items()} | WRAPPED


def sentences(text: Column) -> Column:
    """Sentences of a text, in order, normalised but for their line ends."""
    marked = F.regexp_replace(F.translate(text, "\1", " "), r"[.!?][ \t\r\n]+|:[ \t\r]*\n|\n[^A-Za-z0-9\n]*\n", "\1")
    plain = F.regexp_replace(F.translate(marked, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), r"[^a-z0-9\n\x01]+", " ")
    return F.split(plain, "\1")


def identifiers(text: Column) -> Column:
    """Identifiers of the known sentences, in order."""
    table = F.create_map(*chain.from_iterable((F.lit(k), F.array(*map(F.lit, v))) for k, v in KNOWN.items()))
    known = lambda parts: F.flatten(F.transform(F.filter(parts, lambda s: s.isin(*KNOWN)), lambda s: table[s]))
    whole = lambda s: F.trim(F.regexp_replace(s, "[ \n]+", " "))
    lines = lambda s: F.transform(F.split(s, "\n"), lambda x: F.trim(x))
    return F.flatten(F.transform(sentences(text), lambda s: F.when(whole(s).isin(*KNOWN), known(F.array(whole(s)))).otherwise(known(lines(s)))))


def scan(docs: DataFrame) -> DataFrame:
    """The op7 result: doc_id, n_sentences (known ones), licenses (sorted, comma-joined), licensed."""
    ids = docs.select("doc_id", F.coalesce(identifiers(F.col("text")), F.array().cast("array<int>")).alias("ids"))
    line = F.concat(F.lit(" "), F.array_join(F.col("ids").cast("array<string>"), " "), F.lit(" "))
    rules = [F.when(line.contains(" " + " ".join(map(str, r)) + " "), F.lit(name)) for name, r in RULES + WRAPPED_RULES]
    return ids.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_sentences"),
        F.array_join(F.array_sort(F.array_distinct(F.array_compact(F.array(*rules)))), ",").alias("licenses"),
    ).withColumn("licensed", F.col("licenses") != "")


def scan_sql() -> str:
    """DuckDB SQL for scan()."""
    known = ", ".join(f"('{k}', {at}, {i})" for k, v in KNOWN.items() for at, i in enumerate(v))
    rules = ", ".join(f"('{name}', ' {' '.join(map(str, r))} ')" for name, r in RULES + WRAPPED_RULES)
    return f"""
WITH known(sentence, part, id) AS (VALUES {known}),
rules(name, ids) AS (VALUES {rules}),
marked AS (SELECT row_number() OVER () AS rid, doc_id, regexp_replace(translate(coalesce(text, ''), chr(1), ' '), '[.!?][ \\t\\r\\n]+|:[ \\t\\r]*\\n|\\n[^A-Za-z0-9\\n]*\\n', chr(1), 'g') AS t FROM documents),
split AS (SELECT rid, doc_id, string_split(regexp_replace(translate(t, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z0-9\\n\\x01]+', ' ', 'g'), chr(1)) AS parts FROM marked),
sentences AS (SELECT rid, i, parts[i] AS s, trim(regexp_replace(parts[i], '[ \\n]+', ' ', 'g'), ' ') AS whole FROM (SELECT rid, parts, unnest(range(1, len(parts) + 1)) AS i FROM split)),
wholes AS (SELECT rid, i, 0 AS j, whole AS sentence FROM sentences WHERE whole IN (SELECT sentence FROM known)),
wrapped AS (SELECT rid, i, string_split(s, chr(10)) AS l FROM sentences WHERE whole NOT IN (SELECT sentence FROM known)),
lines AS (SELECT rid, i, j, trim(l[j], ' ') AS sentence FROM (SELECT rid, i, l, unnest(range(1, len(l) + 1)) AS j FROM wrapped)),
each AS (SELECT * FROM wholes UNION ALL SELECT * FROM lines),
seqs AS (SELECT rid, ' ' || string_agg(CAST(id AS VARCHAR), ' ' ORDER BY i, j, part) || ' ' AS ids, count(*) AS n FROM each JOIN known USING (sentence) GROUP BY rid),
found AS (SELECT rid, string_agg(DISTINCT name, ',' ORDER BY name) AS licenses FROM seqs JOIN rules ON contains(seqs.ids, rules.ids) GROUP BY rid)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_sentences, coalesce(licenses, '') AS licenses, coalesce(licenses, '') <> '' AS licensed
FROM marked LEFT JOIN seqs USING (rid) LEFT JOIN found USING (rid)"""
