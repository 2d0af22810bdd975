"""License scans as an exact set-similarity join, in DataFrame functions only.

Base labels come from fixed phrases found word by word. The method joins every
text block with license templates: a template is found in a block that
holds at least ``THRESHOLD`` of its distinct words. A block is a line, or a run
of up to RUN lines of at most WRAPPED words each, as long templates are wrapped
over lines. Template words are ordered
by their frequency over all documents; only the rarest words of a template (its
prefix) are looked up with those of a block, candidates too short or matched too
late in the order are dropped, and the rest is verified exactly. The index is a
literal of the size of the templates, so a row's blocks meet it inside the row:
nothing is shuffled, and rows need no key.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii

# What parts words, the base phrases, and the templates with the labels they give.
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
ANY_CASE_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
TEMPLATES = [
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction"),
    ("apache", "licensed under the apache license version 2 0"),
    ("apache", "you may not use this file except in compliance with the license you may obtain a copy of the license at www apache org"),
    ("gpl", "licensed under the gnu general public license version 3"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by", "licensed under a creative commons attribution license"),
    ("cc-by-sa", "licensed under a creative commons attribution sharealike license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license"),
    ("mit", "spdx license identifier mit"),
    ("apache", "spdx license identifier apache 2 0"),
    ("gpl", "spdx license identifier gpl 3 0"),
    ("cc0", "creative commons cc0 1 0 universal public domain dedication"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("proprietary", "all rights reserved"),
    ("proprietary", "all rights reserved no part of this publication may be reproduced without permission"),
]
THRESHOLD = (4, 5)
#: lines of a run, and words of a line that may be part of one
RUN, WRAPPED = 4, 16


def _needed(size: int) -> int:
    return -(-size * THRESHOLD[0] // THRESHOLD[1])


def template_words() -> list[tuple[str, list[str]]]:
    return [(label, sorted(set(text.split()))) for label, text in TEMPLATES]


def word_frequencies(docs: DataFrame) -> dict[str, int]:
    """In how many documents each template word occurs, over all documents (as many numbers as the templates have words)."""
    vocabulary = sorted({w for _, ws in template_words() for w in ws})
    own = F.array_intersect(F.split(lower_ascii(F.col("text")), SEPARATOR), F.array(*map(F.lit, vocabulary)))
    return dict.fromkeys(vocabulary, 0) | {r["w"]: r["count"] for r in docs.select(F.explode(own).alias("w")).groupBy("w").count().collect()}


def _blocks(lines: Column) -> Column:
    """Distinct template words (by rank, ascending) of every block, from the lines' struct(words, have)."""
    wrapped = lambda run: F.forall(run, lambda x: x.getField("words").between(1, WRAPPED))

    def runs(k: int) -> Column:
        starts = F.when(F.size(lines) >= k, F.sequence(F.lit(1), F.size(lines) - k + 1)).otherwise(F.array().cast("array<int>"))
        own = F.filter(F.transform(starts, lambda i: F.slice(lines, i, k)), wrapped)
        return F.transform(own, lambda run: F.flatten(F.transform(run, lambda x: x.getField("have"))))

    every = F.concat(F.transform(lines, lambda x: x.getField("have")), *[runs(k) for k in range(2, RUN + 1)])
    return F.transform(F.array_distinct(every), lambda have: F.array_sort(F.array_distinct(have)))


def matching_templates(docs: DataFrame) -> tuple[Column, Column]:
    """Whether ``text`` may hold a template at all, and its matches: array of struct(label, containment), for the rows of ``docs``."""
    from .quality import let

    seen = word_frequencies(docs)
    rank = {w: k for k, w in enumerate(sorted(seen, key=lambda w: (seen[w], w)))}
    index: dict[int, list[Column]] = {}
    word_sets = []
    for t, (label, ws) in enumerate(template_words()):
        order = sorted(rank[w] for w in ws)
        need = _needed(len(order))
        word_sets.append(F.array(*map(F.lit, order)))
        for place, r in enumerate(order[: len(order) - need + 1]):
            index.setdefault(r, []).append(F.struct(F.lit(t).alias("t"), F.lit(label).alias("label"), F.lit(place).alias("place"), F.lit(len(order)).alias("size"), F.lit(need).alias("need")))
    ranks = F.create_map(*[F.lit(x) for pair in rank.items() for x in pair])
    entries = F.create_map(*[x for r, found in index.items() for x in (F.lit(r), F.array(*found))])
    words = F.array(*word_sets)

    def of_block(have: Column) -> Column:
        def near(r: Column, at: Column) -> Column:
            long_enough = lambda e: (F.size(have) >= e.getField("need")) & (at <= F.size(have) - e.getField("need"))
            enough_left = lambda e: F.least(e.getField("size") - e.getField("place"), F.size(have) - at) >= e.getField("need")
            return F.filter(F.element_at(entries, r), lambda e: long_enough(e) & enough_left(e))

        met = F.flatten(F.filter(F.transform(have, near), lambda x: x.isNotNull()))
        common = lambda e: F.size(F.array_intersect(have, F.get(words, e.getField("t"))))
        counted = F.transform(met, lambda e: F.struct(e.getField("label").alias("label"), common(e).alias("common"), e.getField("size").alias("size"), e.getField("need").alias("need")))
        full = F.filter(counted, lambda e: e.getField("common") >= e.getField("need"))
        return F.transform(full, lambda e: F.struct(e.getField("label").alias("label"), (e.getField("common") / e.getField("size")).alias("containment")))

    def of_line(line: Column) -> Column:
        own = F.array_remove(F.split(line, SEPARATOR), "")
        return let(own, lambda ws: F.struct(F.size(ws).alias("words"), F.filter(F.transform(ws, lambda w: F.element_at(ranks, w)), lambda r: r.isNotNull()).alias("have")))

    lines = F.transform(F.split(lower_ascii(F.col("text")), "\n"), of_line)
    least = min(_needed(len(ws)) for _, ws in template_words())
    candidates = lambda found: F.filter(found, lambda have: F.size(have) >= least)
    matches = let(lines, lambda x: F.flatten(F.transform(candidates(_blocks(x)), of_block)))
    rare = sorted(w for w, r in rank.items() if r in index)
    may = let(F.lower("text"), lambda t: reduce(lambda x, y: x | y, [t.contains(w) for w in rare]))
    return may, matches


def base_scan(words: Column) -> Column:
    """Places of the base phrases in a word array: array of struct(at, label), by place."""
    return F.array_sort(F.concat(*[_phrase_scan(words, phrase.split(), label) for phrase, label in BASE.items()]))


def _phrase_scan(words: Column, parts: list[str], label: str) -> Column:
    def starts(i: Column) -> Column:
        same = [F.get(words, i + k) == p for k, p in enumerate(parts)]
        return F.coalesce(reduce(lambda x, y: x & y, same), F.lit(False))

    at = F.filter(F.transform(words, lambda w, i: i), starts)
    return F.transform(at, lambda i: F.struct(i.cast("long").alias("at"), F.lit(label).alias("label")))


def scan_licenses(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    score is 1 where a base phrase stands, else the best containment of a
    matching template, else 0. Null and empty texts have no words; rows are
    judged each, whatever their doc_id; other columns are not read.
    """
    from .quality import let

    slim = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    words = F.array_remove(F.split(lower_ascii(F.col("text")), SEPARATOR), "")
    none = F.array().cast("array<struct<at: bigint, label: string>>")
    base = F.when(F.col("text").rlike("(?i)license"), let(words, base_scan)).otherwise(none)
    may, matches = matching_templates(slim)
    no_match = F.array().cast("array<struct<label: string, containment: double>>")
    rows = slim.select("doc_id", F.regexp_count("text", F.lit(ANY_CASE_WORD)).cast("long").alias("n_words"), base.alias("hits"), F.when(may, matches).otherwise(no_match).alias("more"))
    base_labels = F.array_sort(F.array_distinct(F.col("hits.label")))
    every = F.array_sort(F.array_distinct(F.concat(F.col("hits.label"), F.col("more.label"))))
    return rows.select(
        "doc_id",
        "n_words",
        F.size("hits").cast("long").alias("n_base"),
        F.array_min("hits.at").alias("first_word"),
        F.array_max("hits.at").alias("last_word"),
        F.array_join(base_labels, ",").alias("base_labels"),
        F.array_join(every, ",").alias("labels"),
        F.when(F.size("hits") > 0, 1.0).otherwise(F.coalesce(F.array_max("more.containment"), F.lit(0.0))).alias("score"),
    )


def oracle_sql() -> str:
    """The same in DuckDB SQL, by comparing every block with every template."""
    templates = ", ".join(f"('{label}', [{', '.join(repr(w) for w in ws)}], {_needed(len(ws))})" for label, ws in template_words())
    lower = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    places = " UNION ALL ".join(
        f"SELECT rid, i - 1 AS place, '{label}' AS label FROM w, unnest(range(1, len(ws) + 1)) AS t(i) WHERE " + " AND ".join(f"ws[i + {k}] = '{p}'" for k, p in enumerate(phrase.split())) for phrase, label in BASE.items()
    )
    # l1 has the lines, lk the runs of k wrapped lines
    runs = ", ".join(f"l{k} AS (SELECT a.rid, a.i, list_concat(a.ws, b.ws) AS ws FROM {'w1' if k == 2 else f'l{k - 1}'} a JOIN w1 b ON b.rid = a.rid AND b.i = a.i + {k - 1})" for k in range(2, RUN + 1))
    runs = f"w1 AS (SELECT * FROM l1 WHERE len(ws) BETWEEN 1 AND {WRAPPED}), {runs}"
    blocks = " UNION ".join(f"SELECT rid, list_sort(list_distinct(ws)) AS have FROM l{k}" for k in range(1, RUN + 1))
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, {lower} AS text FROM (SELECT doc_id, coalesce(text, '') AS text FROM documents)),
w AS (SELECT rid, regexp_extract_all(text, '{word}') AS ws FROM d),
p AS ({places}),
b AS (SELECT rid, count(*) AS n, min(place) AS lo, max(place) AS hi, string_agg(DISTINCT label, ',' ORDER BY label) AS ls FROM p GROUP BY rid),
t AS (SELECT * FROM (VALUES {templates}) AS v(label, ws, need)),
ln AS (SELECT rid, unnest(a) AS line, generate_subscripts(a, 1) AS i FROM (SELECT rid, string_split(text, chr(10)) AS a FROM d)),
l1 AS (SELECT rid, i, regexp_extract_all(line, '{word}') AS ws FROM ln),
{runs},
li AS ({blocks}),
m AS (SELECT rid, label, len(list_intersect(have, ws)) / CAST(len(ws) AS DOUBLE) AS c FROM li, t WHERE len(list_intersect(have, ws)) >= need),
a AS (SELECT rid, string_agg(DISTINCT label, ',' ORDER BY label) AS ls FROM (SELECT rid, label FROM p UNION ALL SELECT rid, label FROM m) GROUP BY rid),
s AS (SELECT rid, max(c) AS c FROM m GROUP BY rid)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(b.n, 0) AS BIGINT) AS n_base, CAST(b.lo AS BIGINT) AS first_word, CAST(b.hi AS BIGINT) AS last_word,
  coalesce(b.ls, '') AS base_labels, coalesce(a.ls, '') AS labels, CASE WHEN b.n > 0 THEN 1.0 ELSE coalesce(s.c, 0.0) END AS score
FROM d JOIN w USING (rid) LEFT JOIN b USING (rid) LEFT JOIN a USING (rid) LEFT JOIN s USING (rid)"""
