"""Line-first quality rules in DataFrame functions only.

Every line is judged first: navigation, boilerplate, shouting, symbol noise,
lines without letters, short lines without final punctuation, and repeats of an
earlier line are removed. A document is then rejected if it fails the base rules
or if the lines that stay hold less than half of its text.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Patterns that judge a line (they mean the same in Java's and in RE2's syntax).
WORD = r"[^\x20\x09-\x0D]+"
BLANK = r"[\x20\x09-\x0D]"
SYMBOL = r"[#*$%&|<>]"
LETTER = r"[A-Za-zÀ-ÖØ-öø-ÿ]"
CAPITAL = r"[A-ZÀ-ÖØ-Þ]"
NOT_LETTERS = r"[^A-Za-zÀ-ÖØ-öø-ÿ]+"
NOT_CAPITALS = r"[^A-ZÀ-ÖØ-Þ]+"
SHOUT = r"[!?]{2,}"
BAR = r"[|»›•·]"
ODD = r"[!?|»›•·#*$%&<>]"
FINAL = r"[.!?:;…\"'”’»)\]][\x20\x09-\x0D]*\z"
BOILERPLATE = r"(?i)(cookie policy|privacy policy|terms of (use|service)|all rights reserved|click here|read more|sign (in|up)|log ?in|subscribe|javascript|skip to (main )?content|share (this|on)|powered by|back to top)"
BOILERPLATE_WORDS = 15
SHORT_LINE_WORDS = 4
WINDOW = 8


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once, also where lambdas use it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def count_of(text: Column, pattern: str) -> Column:
    return F.regexp_count(text, F.lit(pattern))


def bad_line(line: Column, words: Column) -> Column:
    """Whether a line with words fails a rule."""
    left = lambda others: F.length(F.regexp_replace(line, others, ""))
    odd = (2 * count_of(line, SHOUT) >= words) | ((count_of(line, BAR) >= 3) & (3 * count_of(line, BAR) >= words)) | (2 * count_of(line, SYMBOL) >= words)
    return (
        ~line.rlike(LETTER)
        | ((words < SHORT_LINE_WORDS) & ~line.rlike(FINAL))
        | let(left(NOT_CAPITALS), lambda capitals: (capitals >= 11) & let(left(NOT_LETTERS), lambda letters: (letters >= 12) & (10 * capitals >= 9 * letters)))
        | (line.rlike(ODD) & odd)
        | ((words < BOILERPLATE_WORDS) & line.rlike(BOILERPLATE))
    )


def repeated_words(words: Column, width: int = WINDOW) -> Column:
    """Words inside windows of ``width`` words that occur at least twice in the array.

    Window hashes are compared; only where some repeat are they sorted to find
    the positions, whose union is summed from the gaps between them.
    """

    def covered(hashes: Column) -> Column:
        tagged = F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))

        def places(s: Column) -> Column:
            last = F.size(s) - 1
            near = lambda i: F.get(s, i).getField("h")
            hit = F.filter(s, lambda x, i: ((i > 0) & (near(i - 1) == x.getField("h"))) | ((i < last) & (near(i + 1) == x.getField("h"))))
            return F.array_sort(F.transform(hit, lambda x: x.getField("i")))

        def length(p: Column) -> Column:
            gaps = F.transform(p, lambda x, k: F.least(F.lit(width), F.coalesce(F.get(p, k + 1) - x, F.lit(width))))
            return F.aggregate(gaps, F.lit(0), lambda a, x: a + x)

        return let(F.array_sort(tagged), lambda s: let(places(s), length))

    none = F.array().cast("array<long>")
    windows = lambda each: F.transform(F.sequence(F.lit(1), F.size(words) - width + 1), lambda i: F.xxhash64(F.slice(each, i, width)))
    hashes = F.when(F.size(words) > width, let(F.transform(words, lambda w: F.xxhash64(w)), windows)).otherwise(none)
    return let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) < F.size(h), covered(h)).otherwise(0))


def clean_documents(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, cleaned_text (the lines that stay), n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, line_kept_chars, line_chars, base_failed, kept.

    Null and empty texts have no words, an empty cleaned text, and fail;
    repeated rows are judged each; other columns are not read.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    words = F.array_remove(F.split(text, BLANK + "+"), "")
    lines = F.filter(F.transform(F.split(text, "\n"), lambda x: F.struct(x.alias("line"), count_of(x, WORD).cast("long").alias("words"))), lambda x: x.getField("words") > 0)

    def of_lines(rows: Column) -> Column:
        distinct = F.array_distinct(rows)
        chars = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + F.length(x.getField("line")))
        return let(F.filter(distinct, lambda x: ~bad_line(x.getField("line"), x.getField("words"))), lambda good: F.struct((F.size(rows) - F.size(distinct)).cast("long").alias("n_dup_lines"), chars(rows).alias("line_chars"), chars(good).alias("line_kept_chars"), F.array_join(F.transform(good, lambda x: x.getField("line")), "\n").alias("cleaned_text")))

    judged = docs.select(
        F.col("doc_id"),
        let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), repeated_words(w).cast("long").alias("n_repeat_words"))).alias("w"),
        (F.length(text) - count_of(text, BLANK)).cast("long").alias("word_chars"),
        count_of(text, SYMBOL).cast("long").alias("n_symbols"),
        let(lines, of_lines).alias("l"),
    )
    flat = judged.select("doc_id", "l.cleaned_text", "w.n_words", "word_chars", "n_symbols", "l.n_dup_lines", "w.n_repeat_words", "l.line_kept_chars", "l.line_chars")
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return flat.withColumn("base_failed", failed).withColumn("kept", ~failed & (2 * F.col("line_kept_chars") >= F.col("line_chars")))


def quality_rules(docs: DataFrame) -> DataFrame:
    """The verdicts of :func:`clean_documents`, with the MD5 of the cleaned text in its place."""
    return clean_documents(docs).withColumn("cleaned_md5", F.md5(F.encode("cleaned_text", "UTF-8"))).drop("cleaned_text")


def oracle_sql() -> str:
    """The same in DuckDB SQL, from plain windows and counts."""
    q = lambda s: s.replace("'", "''")
    n = lambda col, pattern: f"len(regexp_extract_all({col}, '{q(pattern)}'))"
    bad = f"""({n('line', LETTER)} = 0 OR ({n('line', LETTER)} >= 12 AND 10 * {n('line', CAPITAL)} >= 9 * {n('line', LETTER)}) OR 2 * {n('line', SHOUT)} >= words
      OR ({n('line', BAR)} >= 3 AND 3 * {n('line', BAR)} >= words) OR 2 * {n('line', SYMBOL)} >= words
      OR (words < {SHORT_LINE_WORDS} AND NOT regexp_matches(line, '{q(FINAL)}')) OR (words < {BOILERPLATE_WORDS} AND regexp_matches(line, '{q(BOILERPLATE)}')))"""
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT rid, regexp_extract_all(text, '{WORD}') AS ws FROM d),
win AS (SELECT rid, i, array_to_string(ws[i:i+{WINDOW - 1}], ' ') AS s FROM w, unnest(range(1, len(ws) - {WINDOW - 2})) AS t(i)),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, s) AS c FROM win) WHERE c > 1),
cov AS (SELECT rid, count(DISTINCT p) AS n FROM rep, unnest(range(i, i + {WINDOW})) AS t(p) GROUP BY rid),
ln AS (SELECT rid, unnest(a) AS line, generate_subscripts(a, 1) AS i FROM (SELECT rid, string_split(text, chr(10)) AS a FROM d)),
li AS (SELECT rid, line, min(i) AS i, {n('line', WORD)} AS words, length(line) AS chars, count(*) AS copies FROM ln GROUP BY rid, line),
l AS (SELECT rid, sum(copies - 1) AS dup, sum(copies * chars) AS total, sum(CASE WHEN {bad} THEN 0 ELSE chars END) AS good, string_agg(CASE WHEN {bad} THEN NULL ELSE line END, chr(10) ORDER BY i) AS cleaned FROM li WHERE words > 0 GROUP BY rid),
f AS (SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(text) - {n('text', BLANK)} AS BIGINT) AS word_chars, CAST({n('text', SYMBOL)} AS BIGINT) AS n_symbols,
  CAST(coalesce(dup, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words, CAST(coalesce(good, 0) AS BIGINT) AS line_kept_chars, CAST(coalesce(total, 0) AS BIGINT) AS line_chars, md5(coalesce(cleaned, '')) AS cleaned_md5
  FROM d JOIN w USING (rid) LEFT JOIN cov USING (rid) LEFT JOIN l USING (rid))
SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  (NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND 2 * line_kept_chars >= line_chars) AS kept FROM f"""
