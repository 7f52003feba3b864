r"""Quality rules, lines first.

Each line of a text is judged by itself: too many symbols, mostly capitals, a navigation bar, boilerplate, one word or few words over and
over, or an earlier line again. Failing lines go; a document that loses too much of its text with them is rejected. A base rule
rejects short texts and texts made of repeated three-word windows beforehand. All of it is native column expressions: a
document is one row from scan to result, nothing is exploded or shuffled.

Words are runs of `[^\x20\x09-\x0D]`, lines are split at \n. Windows are compared by 64-bit hashes of their words.

Cases: null and empty texts have no words and fail the base rule; a null doc_id keeps its row; repeated rows each get their result; an
empty table gives an empty result; names of the document's other columns don't matter, `cleaned` keeps them.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

MIN_WORDS = 50
MAX_REPEATED_PERCENT = 50
#: Fixed values of the line rules, in percent of a line's characters or words.
MAX_SYMBOL_PERCENT = 10
MAX_CAPITAL_PERCENT = 50
MIN_DISTINCT_PERCENT = 30
MIN_LINE_WORDS = 10
MAX_BARS = 2
#: A document is kept if its kept lines hold at least so much of its lines' characters.
MIN_KEPT_PERCENT = 60
BOILERPLATE = ("cookie policy", "accept cookies", "javascript is disabled", "enable javascript", "click here", "all rights reserved", "terms of use", "privacy policy", "sign up for", "subscribe to our", "lorem ipsum")

WHITE = " \t\n\x0b\f\r"
SYMBOLS = "#*$%&|<>"


def _words(text: Column) -> Column:
    return F.array_remove(F.split(F.translate(text, WHITE[1:], " " * len(WHITE[1:])), " "), "")


def _count_of(text: Column, characters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, characters, ""))


def line_fails(line: Column, words: Column) -> Column:
    """Whether a line (with a word) fails by itself."""
    length, lower = F.length(line), F.lower(line)
    symbols = 100 * _count_of(line, SYMBOLS + "!") > MAX_SYMBOL_PERCENT * length
    capitals = 100 * _count_of(line, "ABCDEFGHIJKLMNOPQRSTUVWXYZ") > MAX_CAPITAL_PERCENT * length
    bars = _count_of(line, "|") > MAX_BARS
    again = (F.size(words) >= MIN_LINE_WORDS) & (100 * F.size(F.array_distinct(words)) < MIN_DISTINCT_PERCENT * F.size(words))
    boilerplate = reduce(lambda a, b: a | b, [F.contains(lower, F.lit(p)) for p in BOILERPLATE])
    return symbols | capitals | bars | again | boilerplate


def measured(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents as a struct `whole`, with the counts, the kept text and the verdicts beside it."""
    text = F.coalesce(F.col(f"whole.`{text_col}`").cast("string"), F.lit(""))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("whole")).select("whole", text.alias("t"))
    rows = rows.select("whole", "t", _words(F.col("t")).alias("w"), F.filter(F.split("t", "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")).alias("lines"))
    word = lambda i: F.get("w", i)
    windows = F.transform(F.when(F.size("w") >= 3, F.sequence(F.lit(0), F.size("w") - 3)).otherwise(F.array().cast("array<int>")), lambda i: F.struct(F.xxhash64(word(i), word(i + 1), word(i + 2)).alias("h"), i.alias("i")))
    rows = rows.select("whole", "t", F.size("w").alias("n_words"), "lines", F.array_distinct("lines").alias("distinct_lines"), F.sort_array(windows).alias("g"))
    twice = F.filter(F.col("g"), lambda x, j: (F.get("g", j - 1)["h"] == x["h"]) | (F.get("g", j + 1)["h"] == x["h"]))
    rows = rows.select("whole", "t", "n_words", "lines", "distinct_lines", F.sort_array(F.transform(twice, lambda x: x["i"])).alias("at"), F.transform("distinct_lines", lambda x: F.struct(x.alias("line"), _words(x).alias("words"))).alias("worded"))
    good = F.transform(F.filter("worded", lambda x: ~line_fails(x["line"], x["words"])), lambda x: x["line"])
    rows = rows.select("whole", "t", "n_words", "lines", "distinct_lines", "at", good.alias("good"))
    covered = F.transform(F.col("at"), lambda x, j: F.least(F.lit(3), F.coalesce(F.get("at", j + 1) - x, F.lit(3))))
    total = lambda parts: F.aggregate(parts, F.lit(0).cast("long"), lambda a, x: a + x)
    rows = rows.select(
        "whole",
        F.col("n_words").cast("long").alias("n_words"),
        F.length(F.translate("t", WHITE, "")).cast("long").alias("word_chars"),
        _count_of(F.col("t"), SYMBOLS).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size("distinct_lines")).cast("long").alias("n_dup_lines"),
        total(covered).alias("n_repeat_words"),
        F.array_join("good", "\n").alias("kept_text"),
        total(F.transform("lines", lambda x: F.length(x))).alias("line_chars"),
        total(F.transform("good", lambda x: F.length(x))).alias("kept_chars"),
    )
    base = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED_PERCENT * F.col("n_words"))
    kept = ~F.col("base_failed") & (100 * F.col("kept_chars") >= MIN_KEPT_PERCENT * F.col("line_chars"))
    rows = rows.withColumn("base_failed", base).withColumn("kept", kept)
    # a later filter must not be pushed down: it would take the expressions along, and they'd be evaluated for each element
    rows = rows.select("whole", F.explode(F.array(F.struct(*rows.columns[1:]))).alias("found"))
    return rows.select("whole", "found.*")


def cleaned(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The kept documents with their kept lines as text; all columns stay."""
    rows = measured(docs, text_col).where("kept")
    return rows.select(*((F.col("kept_text") if c == text_col else F.col(f"whole.`{c}`")).alias(c) for c in docs.columns))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = measured(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return rows.select(F.col("whole.doc_id").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


_SQL_WORDS = "regexp_extract_all({}, '[^\\x20\\x09-\\x0D]+')"
_SQL_FAILS = f"""(100 * (length(x) - length(translate(x, '{SYMBOLS}!', ''))) > {MAX_SYMBOL_PERCENT} * length(x)
  OR 100 * (length(x) - length(translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', ''))) > {MAX_CAPITAL_PERCENT} * length(x)
  OR length(x) - length(translate(x, '|', '')) > {MAX_BARS}
  OR regexp_matches(lower(x), '{"|".join(BOILERPLATE)}')
  OR (len({_SQL_WORDS.format("x")}) >= {MIN_LINE_WORDS} AND 100 * len(list_distinct({_SQL_WORDS.format("x")})) < {MIN_DISTINCT_PERCENT} * len({_SQL_WORDS.format("x")})))"""
OP6_SQL = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, {_SQL_WORDS.format("t")} AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines FROM d),
g AS (SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM w)),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g) WHERE n > 1),
repeated AS (SELECT doc_id, count(DISTINCT k) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS k FROM twice) GROUP BY doc_id),
m AS (
  SELECT w.doc_id, len(w) AS n_words, length(regexp_replace(t, '[\\x20\\x09-\\x0D]', '', 'g')) AS word_chars,
    length(t) - length(translate(t, '{SYMBOLS}', '')) AS n_symbols, len(lines) - len(list_distinct(lines)) AS n_dup_lines, coalesce(n, 0) AS n_repeat_words,
    coalesce(list_sum(list_transform(lines, lambda x: length(x))), 0) AS line_chars,
    coalesce(list_sum(list_transform(list_filter(list_distinct(lines), lambda x: NOT {_SQL_FAILS}), lambda x: length(x))), 0) AS kept_chars
  FROM w LEFT JOIN repeated ON repeated.doc_id = w.doc_id),
b AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEATED_PERCENT} * n_words AS base_failed FROM m)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
  CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed, NOT base_failed AND 100 * kept_chars >= {MIN_KEPT_PERCENT} * line_chars AS kept
FROM b
"""
