"""Operator 6: removal of repeated lines by overlapping windows of three.

Lines with a word are numbered; every three consecutive ones are a window, known by its hash. One or two consecutive lines of more
than PASSAGE words together are windows as well, so that long passages of few lines and documents of fewer than three lines are not
lost. The first occurrence of a window is the one with the smallest (doc_id, text hash, line number), null doc_ids last; every later one covers
its lines, and covered lines go. Each removed line has an equal line in an earlier occurrence, so by induction every line's text
stays somewhere, or did in a copy of the same text: where a window overlaps its own next occurrence (lines A B A B A B A), the later one
covers lines of the first, and A B is left.

Documents without a window stay whole, as do null and empty texts and lines without a word. Rows with the same doc_id and text count
as one occurrence and are treated alike. Very long texts give one row for each of their windows. An empty table gives no rows; other
columns are kept, whatever their names. Windows are compared by 64-bit hashes. Only windows that repeat are joined back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import let, table

LINES = 3
#: Words above which fewer lines are a window too.
PASSAGE = 50
HAS_WORD = r"[^\x20\x09-\x0D]"


def numbered(text: Column) -> Column:
    """Positions of the lines that have a word."""
    return let(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: F.filter(F.sequence(F.lit(0), F.size(x) - 1), lambda i: F.get(x, i).rlike(HAS_WORD)))


def windows(docs: DataFrame, lines: int = LINES, passage: int = PASSAGE) -> DataFrame:
    """(doc_id, key, at, span, h): key tells apart texts under one doc_id, at counts lines with a word, span is the window's lines."""
    full = F.filter(F.split("text", "\n"), lambda x: x.rlike(HAS_WORD))
    # a line of n words has 2 n - 1 characters at least: only long neighbours are counted
    counted = lambda x: F.transform(x, lambda y, i: F.when(F.length(y) + F.greatest(F.coalesce(F.length(F.get(x, i - 1)), F.lit(0)), F.coalesce(F.length(F.get(x, i + 1)), F.lit(0))) > 2 * passage - 1, F.regexp_count(y, F.lit(HAS_WORD + "+"))).otherwise(0))

    def of(h: Column, n: Column, k: int) -> Column:
        found = F.transform(F.sequence(F.lit(0), F.greatest(F.size(h) - k, F.lit(0))), lambda i: F.struct(i.alias("at"), F.lit(k).alias("span"), F.xxhash64(F.slice(h, i + 1, k)).alias("h"), (F.lit(True) if k == lines else sum((F.get(n, i + j) for j in range(1, k)), F.get(n, i)) > passage).alias("fits")))
        return F.when(F.size(h) >= k, F.filter(found, lambda x: x["fits"])).otherwise(F.array().cast("array<struct<at:int,span:int,h:bigint,fits:boolean>>"))

    slices = let(full, lambda x: let(F.transform(x, lambda y: F.xxhash64(y)), lambda h: let(counted(x), lambda n: F.concat(*(of(h, n, k) for k in range(1, lines + 1))))))
    return docs.where(F.col("text").isNotNull()).select("doc_id", F.xxhash64("text").alias("key"), F.explode(slices).alias("w")).select("doc_id", "key", "w.at", "w.span", "w.h")


def covered(docs: DataFrame, lines: int = LINES, passage: int = PASSAGE) -> DataFrame:
    """(doc_id, key, covered): line numbers under later occurrences, for documents that have some."""
    found = windows(docs, lines, passage)
    place = F.struct(F.col("doc_id").isNull().alias("unknown"), "doc_id", "key", "at")
    firsts = found.groupBy("h").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").select("h", "first")
    later = found.join(firsts, "h").where(place != F.col("first"))
    return later.groupBy("doc_id", "key").agg(F.array_distinct(F.flatten(F.collect_set(F.sequence("at", F.col("at") + F.col("span") - 1)))).alias("covered"))


def deduplicated(docs: DataFrame, lines: int = LINES) -> DataFrame:
    """All rows and columns, with text rewritten and n_lines, n_removed added (in place of columns of these names)."""
    cover = covered(docs.select("doc_id", "text"), lines)
    whole = docs.select(F.struct("*").alias("row"))  # one name, so that no column of docs can clash
    row_id, text = F.col("row.doc_id"), F.col("row.text")
    cover = cover.select(F.col("doc_id").alias("id"), "key", "covered")
    joined = whole.join(cover, row_id.eqNullSafe(F.col("id")) & (F.xxhash64(text) == F.col("key")), "left")
    gone = let(numbered(text), lambda n: F.transform("covered", lambda c: F.get(n, c)))
    kept = let(F.split(text, "\n"), lambda x: F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(x) - 1), gone), lambda i: F.get(x, i)), "\n"))
    n_lines = F.size(F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: x.rlike(HAS_WORD))).cast("long")
    removed = F.when(F.col("covered").isNull(), 0).otherwise(F.size("covered")).cast("long")
    columns = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    return joined.select(*(F.when(F.col("covered").isNotNull(), kept).otherwise(text).alias("text") if c == "text" else F.col("row").getField(c).alias(c) for c in columns), n_lines.alias("n_lines"), removed.alias("n_removed"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = deduplicated(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_lines", F.col("n_removed").cast("long").alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: texts without later occurrences; documents of which nothing is left go."""
    found = deduplicated(docs.select(F.struct("*").alias("row"), "doc_id", "text"))
    kept = found.where((F.col("n_removed") == 0) | F.coalesce(F.col("text"), F.lit("")).rlike(HAS_WORD))
    return kept.select(*(F.col("text") if c == "text" else F.col("row").getField(c).alias(c) for c in docs.columns))


def cte(source: str, out: str) -> str:
    """DuckDB: relation `out` (doc_id, text, n_lines, n_removed, and what else `source` has) as common table expressions."""
    return f"""
{out}_lines AS (SELECT doc_id, text AS whole, i, line, row_number() OVER (PARTITION BY doc_id, whole ORDER BY i) - 1 AS nth
  FROM (SELECT DISTINCT doc_id, text AS whole, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS i, unnest(string_split(text, chr(10))) AS line, text FROM {source} WHERE text IS NOT NULL) AS x
  WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]')),
{out}_ahead AS (SELECT *, lead(line, 1) OVER w AS line2, lead(line, 2) OVER w AS line3, lead(n, 1) OVER w AS n2 FROM (SELECT *, len(regexp_extract_all(line, '[^\\x20\\x09-\\x0D]+')) AS n FROM {out}_lines) AS c WINDOW w AS (PARTITION BY doc_id, whole ORDER BY nth)),
{out}_windows AS (SELECT doc_id, whole, nth, 3 AS span, line || chr(10) || line2 || chr(10) || line3 AS h FROM {out}_ahead WHERE line3 IS NOT NULL
  UNION ALL SELECT doc_id, whole, nth, 2, line || chr(10) || line2 FROM {out}_ahead WHERE n + n2 > {PASSAGE} UNION ALL SELECT doc_id, whole, nth, 1, line FROM {out}_ahead WHERE n > {PASSAGE}),
{out}_later AS (SELECT doc_id, whole, nth, span FROM (SELECT *, row_number() OVER (PARTITION BY h ORDER BY doc_id, whole, nth) AS k FROM {out}_windows) AS z WHERE k > 1),
{out}_gone AS (SELECT DISTINCT l.doc_id, l.whole, l.i FROM {out}_lines AS l JOIN (SELECT doc_id, whole, nth + unnest(range(0, span)) AS nth FROM {out}_later) AS g ON l.doc_id = g.doc_id AND l.whole = g.whole AND l.nth = g.nth),
{out}_lists AS (SELECT doc_id, whole, list(i) AS gone FROM {out}_gone GROUP BY ALL),
{out} AS (SELECT d.* REPLACE (CASE WHEN gone IS NULL THEN text ELSE array_to_string(list_transform(list_filter(range(1, len(string_split(text, chr(10))) + 1), lambda i: NOT list_contains(gone, i)), lambda i: string_split(text, chr(10))[i]), chr(10)) END AS text),
    len(list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')))::BIGINT AS n_lines, coalesce(len(gone), 0)::BIGINT AS n_removed
  FROM {source} AS d LEFT JOIN {out}_lists AS g ON d.doc_id = g.doc_id AND d.text = g.whole)"""


SQL = f"WITH {cte('documents', 'clean')} SELECT doc_id, n_lines, n_removed, sha256(coalesce(text, '')) AS text_sha256 FROM clean"
