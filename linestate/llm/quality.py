"""Operator 1: quality rules. A table of thresholds becomes one projection of built-in functions: no user functions, no shuffle.

Base measures come first (words, symbols, repeated lines, words in repeated 8-word windows); rules are ratios of measures
between two limits. A document is kept if it passes the base test and every rule. A ratio over zero passes, so that a rule never
speaks about what a text lacks. Null and empty texts have no words and fail the base test. Rows are never dropped.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, let, table

WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "the of and to in is it for on as with that this by at be are was from or an a not "
    "der die das und ist in den von zu mit sich des auf für nicht ein eine als auch dem "
    "le la les de des et en un une du dans que qui pour pas sur est au par plus "
    "el los las del y que en un una por con para su al es se no lo como"
).split()
#: name, numerator, denominator, least, most
RULES = (
    ("word_length", "word_chars", "n_words", 2.0, 16.0),
    ("symbols", "n_symbols", "n_words", None, 0.3),
    ("stop_words", "n_stop_words", "n_latin_words", 0.02, None),
    ("repeated_lines", "n_dup_lines", "n_lines", None, 0.3),
    ("bullet_lines", "n_bullet_lines", "n_lines", None, 0.9),
    ("ellipsis_lines", "n_ellipsis_lines", "n_lines", None, 0.3),
    ("capitals", "n_capital_words", "n_words", None, 0.5),
)
#: Words that begin below this code point are those that the stop words, all Latin, are a share of: other scripts are not held to them.
LATIN = 0x250
CAPITALS, BULLET, ELLIPSIS = r"\A\p{Lu}{2,}[^\p{Ll}]*\z", r"\A[\x20\x09]*(?:[-*•+]|[0-9]{1,3}[.)])[\x20\x09]", r"(?:\.\.\.|…)[\x20\x09-\x0D]*\z"
BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def words_of(text: Column) -> Column:
    """Array of words; a trimmed text has no empty ones but the text without any."""
    trimmed = F.regexp_replace(text, rf"\A{SPACE}|{SPACE}\z", "")
    return F.when(F.length(trimmed) > 0, F.split(trimmed, SPACE)).otherwise(F.array().cast("array<string>"))


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """How many words lie in a window of words that is in the text twice or more."""

    def covered(hashes: Column) -> Column:
        ranked = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def positions(s: Column) -> Column:
            same = F.filter(s, lambda x, k: (F.get(s, k - 1)["h"] == x["h"]) | (F.get(s, k + 1)["h"] == x["h"]))
            return F.sort_array(F.transform(same, lambda x: x["i"]))

        def total(p: Column) -> Column:
            return F.aggregate(F.transform(p, lambda x, k: F.least(F.lit(window), F.coalesce(F.get(p, k + 1) - x, F.lit(window)))), F.lit(0), lambda a, x: a + x)

        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), 0).otherwise(let(let(ranked, positions), total))

    def windows(h: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.greatest(F.size(h) - (window - 1), F.lit(1))), lambda i: F.xxhash64(F.slice(h, i, window)))

    return F.when(F.size(words) <= window, 0).otherwise(let(let(F.transform(words, lambda w: F.xxhash64(w)), windows), covered))


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds every measure the rules name."""
    body = F.coalesce(F.col("row").getField(text), F.lit(""))
    stop = sorted({x for w in STOP_WORDS for x in (w, w.capitalize())})
    lines = let(F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda x: F.struct(F.size(x).alias("n"), (F.size(x) - F.size(F.array_distinct(x))).alias("dup"), F.size(F.filter(x, lambda y: y.rlike(BULLET))).alias("bullets"), F.size(F.filter(x, lambda y: y.rlike(ELLIPSIS))).alias("ellipses")))
    words = let(words_of(body), lambda w: F.struct(F.size(w).alias("n"), F.length(F.array_join(w, "")).alias("chars"), F.size(F.filter(w, lambda x: x.isin(stop))).alias("stop"), F.size(F.filter(w, lambda x: F.ascii(x) < LATIN)).alias("latin"), F.size(F.filter(w, lambda x: x.rlike(CAPITALS))).alias("capitals"), repeated_words(w).alias("repeats")))
    found = docs.select(F.struct("*").alias("row")).select("row", lines.alias("_lines"), words.alias("_words"))
    counts = {"n_words": F.col("_words.n"), "word_chars": F.col("_words.chars"), "n_symbols": F.regexp_count(body, F.lit(r"[#*$%&|<>]")), "n_dup_lines": F.col("_lines.dup"), "n_repeat_words": F.col("_words.repeats"), "n_lines": F.col("_lines.n"), "n_stop_words": F.col("_words.stop"), "n_latin_words": F.col("_words.latin"), "n_bullet_lines": F.col("_lines.bullets"), "n_ellipsis_lines": F.col("_lines.ellipses"), "n_capital_words": F.col("_words.capitals")}
    return found.select(*(F.col("row").getField(x).alias(x) for x in docs.columns if x not in counts), *(v.cast("long").alias(k) for k, v in counts.items()))


def verdict(rules: tuple = RULES) -> Column:
    """The rule table as one boolean expression."""
    tests = []
    for _, above, below, least, most in rules:
        a, b = F.col(above), F.col(below)
        tests += [(b == 0) | (a >= b * least)] * (least is not None) + [(b == 0) | (a <= b * most)] * (most is not None)
    return reduce(lambda x, y: x & y, tests, F.lit(True))


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = measures(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", *BASE, base_failed().alias("base_failed"), (~base_failed() & verdict()).alias("kept"))


def sql_verdict(rules: tuple = RULES) -> str:
    tests = []
    for _, a, b, least, most in rules:
        tests += [f"({b} = 0 OR {a} >= {b} * {least}::DOUBLE)"] * (least is not None) + [f"({b} = 0 OR {a} <= {b} * {most}::DOUBLE)"] * (most is not None)
    return " AND ".join(tests)


_stop = ", ".join(f"'{x}'" for x in sorted({x for w in STOP_WORDS for x in (w, w.capitalize())}))
SQL = rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT rid, doc_id, text, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
  list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
i AS (SELECT rid, unnest(words) AS x, unnest(range(1, len(words) + 1)) AS k FROM w WHERE len(words) > {WINDOW}),
g AS (SELECT rid, k, {" || ' ' || ".join(["x"] + [f"lead(x, {j}) OVER o" for j in range(1, WINDOW)])} AS run FROM i WINDOW o AS (PARTITION BY rid ORDER BY k)),
h AS (SELECT rid, k, count(*) OVER (PARTITION BY rid, run) AS times FROM g WHERE run IS NOT NULL),
c AS (SELECT rid, count(DISTINCT at_) AS n_repeat_words FROM (SELECT rid, unnest(range(k, k + {WINDOW})) AS at_ FROM h WHERE times > 1) AS q GROUP BY rid),
m AS (SELECT doc_id, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars, len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols,
  (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, len(lines) AS n_lines,
  len(list_filter(words, lambda x: x IN ({_stop}))) AS n_stop_words, len(list_filter(words, lambda x: unicode(x) < {LATIN})) AS n_latin_words, len(list_filter(words, lambda x: regexp_matches(x, '{CAPITALS}'))) AS n_capital_words,
  len(list_filter(lines, lambda x: regexp_matches(x, '{BULLET}'))) AS n_bullet_lines, len(list_filter(lines, lambda x: regexp_matches(x, '{ELLIPSIS}'))) AS n_ellipsis_lines
  FROM w LEFT JOIN c USING (rid)),
b AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND {sql_verdict()} AS kept FROM b
"""
