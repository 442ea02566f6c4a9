"""Operator 10: a table of thresholds compiled into one projection, without user functions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.common import WHITE, body, read

#: Characters counted as symbols; frequent function words of the four languages of the corpus.
SYMBOLS = "[#*$%&|<>]"
STOP_WORDS = (
    "the be to of and that have with in is a for on "
    "der die und das von den zu mit ist ein "
    "le la les de des et un une que en est "
    "el los las y se por con del"
).split()
#: measure, least, most (None: no bound). A document is kept if every measure lies within its bounds.
THRESHOLDS = (
    ("n_words", 50, 100_000),
    ("mean_word_chars", 2.0, 12.0),
    ("symbols_per_word", None, 0.1),
    ("stop_words", 2, None),
    ("dup_line_share", None, 0.3),
    ("repeat_word_share", None, 0.5),
)


def compiled(table=THRESHOLDS) -> Column:
    """One boolean column that holds where every row of the table holds."""
    bounds = [F.col(m) >= lo for m, lo, _ in table if lo is not None] + [F.col(m) <= hi for m, _, hi in table if hi is not None]
    return reduce(lambda a, b: a & b, bounds, F.lit(True))


def rated(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", table=THRESHOLDS) -> DataFrame:
    """One row per document: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept.

    Words are runs of anything but ASCII white space; lines are split at newline, and one repeats if it has a word
    and equals an earlier line. A word is repeated if a three-word window over it occurs at least twice in
    the text; windows are compared by 64-bit hashes, gathered within the row. Null and empty texts have no words and fail.
    Repeated rows and null ids each give their own row. Nothing is shuffled.
    """
    one = docs.select(F.col(doc_id).alias("id"), body(text).alias("t"))
    one = one.select("id", "t", F.filter(F.split("t", WHITE), lambda w: w != "").alias("w"))
    one = one.select("id", "t", "w", F.size("w").cast("long").alias("n_words"), F.filter(F.split("t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("lines"))
    # hashes of three-word windows; the repeated ones from the sorted array's equal neighbours
    tri = F.when(F.col("n_words") >= 3, F.transform(F.slice("w", 1, F.size("w") - 2), lambda x, i: F.xxhash64(x, F.get("w", i + 1), F.get("w", i + 2)))).otherwise(F.array().cast("array<bigint>"))
    one = one.select("*", tri.alias("tri")).select("*", F.sort_array("tri").alias("ranked"))
    twice = F.array_distinct(F.filter("ranked", lambda h, i: h == F.get("ranked", i + 1)))
    one = one.select("*", twice.alias("twice"))
    # positions of repeated windows: sort (hash, place) pairs only where there are any
    pairs = F.sort_array(F.transform("tri", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    one = one.select("*", F.when(F.size("twice") > 0, pairs).alias("pairs"))
    again = F.filter("pairs", lambda p, i: (p["h"] == F.get("pairs", i + 1)["h"]) | ((i > 0) & (p["h"] == F.get("pairs", i - 1)["h"])))
    places = F.sort_array(F.transform(again, lambda p: p["i"]))
    one = one.select("*", places.alias("places"))
    # a window covers three words: each adds those not covered by the window before it
    added = F.aggregate(
        F.transform("places", lambda p, i: F.when(i == 0, F.lit(3)).otherwise(F.least(F.lit(3), p - F.get("places", i - 1)))), F.lit(0), lambda s, x: s + x
    )
    out = one.select(
        "id", "n_words",
        F.char_length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.regexp_count("t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(added, F.lit(0)).cast("long").alias("n_repeat_words"),
        F.size("lines").alias("n_lines"),
        F.size(F.array_intersect(F.transform("w", F.lower), F.array(*map(F.lit, STOP_WORDS)))).alias("stop_words"),
    )
    share = lambda a, b: F.coalesce(F.try_divide(F.col(a), F.col(b)), F.lit(0.0))
    out = out.select("*", share("word_chars", "n_words").alias("mean_word_chars"), share("n_symbols", "n_words").alias("symbols_per_word"), share("n_dup_lines", "n_lines").alias("dup_line_share"), share("n_repeat_words", "n_words").alias("repeat_word_share"))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return out.select(F.col("id").alias(doc_id), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & compiled(table)).alias("kept"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rated(read(spark, sf_dir, "documents"))


_STOP = ", ".join(f"'{w}'" for w in STOP_WORDS)
QUALITY_SQL = f"""
WITH d AS (SELECT doc_id, row_number() OVER () AS r, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, list_filter(regexp_split_to_array(t, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS l FROM d),
p AS (SELECT r, len(w) AS n, unnest(w) AS a, generate_subscripts(w, 1) AS i FROM w),
g AS (SELECT r, i, a, lead(a) OVER (PARTITION BY r ORDER BY i) AS b, lead(a, 2) OVER (PARTITION BY r ORDER BY i) AS c FROM p),
h AS (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS k FROM g WHERE c IS NOT NULL),
m AS (SELECT DISTINCT r, i + j AS i FROM h, (VALUES (0), (1), (2)) v(j) WHERE k >= 2),
q AS (SELECT r, count(*) AS n FROM m GROUP BY r),
s AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
             CAST(len(regexp_extract_all(t, '{SYMBOLS}')) AS BIGINT) AS n_symbols,
             CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, CAST(coalesce(q.n, 0) AS BIGINT) AS n_repeat_words, len(l) AS n_lines,
             len(list_intersect(list_distinct(list_transform(w, lambda x: lower(x))), [{_STOP}])) AS stops
      FROM w LEFT JOIN q USING (r)),
f AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM s)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND n_words BETWEEN 50 AND 100000 AND word_chars / n_words BETWEEN 2.0 AND 12.0 AND n_symbols / n_words <= 0.1
       AND stops >= 2 AND coalesce(n_dup_lines / nullif(n_lines, 0), 0) <= 0.3 AND n_repeat_words / n_words <= 0.5 AS kept
FROM f
"""
