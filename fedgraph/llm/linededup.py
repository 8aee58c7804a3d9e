"""Removal of repeated passages by overlapping three-line windows.

Each three consecutive lines of a text are a window. Of the windows that occur more than once
in the whole table, all but the first occurrence, by (doc_id, line), are
removed: the lines that they cover are merged into ranges and taken out. What repeats is
judged on the input, not on what is left.

A window's key is 128 bits of its three lines. Windows are few, about one a line, so they are
counted with partial sums and only those that repeat go back to their
documents; a passage that very many documents share is a join of stored tables, which adaptive execution
splits.

Defined cases: lines end at ``\\n`` and are compared as they are (empty lines too); a text
of fewer than three lines has no window; a null text stays null with no
lines; a null ``doc_id`` comes first; rows that repeat a ``doc_id`` lose the
lines that any of them would lose, as they can't be told apart, and rows equal in text too are one occurrence; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stored

_NULL_ID = -(2**63)


def repeated_line_windows(docs: DataFrame, lines: int = 3) -> DataFrame:
    """(id, at): windows of ``lines`` lines, by number of the first, that occur earlier in the table."""
    split = docs.where(F.col("text").isNotNull()).select("id", F.split("text", "\n").alias("lines"))
    window = lambda i: F.unhex(F.md5(F.array_join(F.slice(F.col("lines"), i + 1, lines), "\n")))
    last = F.size("lines") - lines
    keys = split.where(last >= 0).select("id", F.posexplode(F.transform(F.sequence(F.lit(0), last), window)).alias("at", "key"))
    first = keys.groupBy("key").agg(F.min(F.struct("id", "at")).alias("first"), F.count("*").alias("n")).where("n > 1")
    late = keys.join(stored(first, "first-windows"), "key").where(F.struct("id", "at") > F.col("first"))
    return late.select("id", "at")


def dedup_lines(docs: DataFrame, lines: int = 3) -> DataFrame:
    """doc_id, n_lines, n_removed and kept (the text left) of every row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = rows.withColumn("id", F.coalesce("doc_id", F.lit(_NULL_ID)))
    late = repeated_line_windows(rows, lines)
    starts = late.groupBy("id").agg(F.array_sort(F.collect_set("at")).alias("starts"))
    marked = rows.join(starts, "id", "left").withColumn("lines", F.split("text", "\n"))
    marked = marked.withColumn("starts", F.filter("starts", lambda at: at < F.size("lines")))  # rows of one id may differ in length
    kept = F.when(F.size("starts") > 0, F.array_join(F.flatten(_between("lines", "starts", lines)), "\n")).otherwise(F.col("text"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size("lines")).cast("long")
    ends = F.transform("starts", lambda at, i: F.least(F.coalesce(F.get("starts", i + 1), F.size("lines")), at + lines, F.size("lines")) - at)
    out = F.coalesce(F.aggregate(ends, F.lit(0), lambda a, b: a + b), F.lit(0)).cast("long")
    return marked.select("doc_id", n.alias("n_lines"), out.alias("n_removed"), kept.alias("kept"))


def _between(items: str, starts: str, span: int) -> Column:
    """The stretches of ``items`` outside the windows of ``span`` items at the sorted ``starts``; one pass over both."""
    first = F.slice(items, 1, F.get(starts, F.lit(0)))
    after = lambda at, i: F.slice(items, at + span + 1, F.greatest(F.coalesce(F.get(starts, i + 1), F.size(items)) - at - span, F.lit(0)))
    return F.concat(F.array(first), F.transform(starts, after))


ORACLE = r"""
WITH l AS (
  SELECT doc_id, string_split(text, chr(10)) AS lines FROM documents WHERE text IS NOT NULL
), w AS (
  SELECT doc_id, i AS pos, md5(lines[i + 1] || chr(10) || lines[i + 2] || chr(10) || lines[i + 3]) AS key
  FROM (SELECT doc_id, lines, unnest(range(0, len(lines) - 2)) AS i FROM l)
), late AS (
  SELECT doc_id, pos FROM w QUALIFY row_number() OVER (PARTITION BY key ORDER BY doc_id, pos) > 1
), gone AS (
  SELECT doc_id, list(DISTINCT pos + k) AS gone FROM late, (SELECT unnest([0, 1, 2]) AS k) GROUP BY doc_id
)
SELECT d.doc_id,
       coalesce(len(string_split(d.text, chr(10))), 0)::BIGINT AS n_lines,
       coalesce(len(g.gone), 0)::BIGINT AS n_removed,
       CASE WHEN g.gone IS NULL THEN md5(d.text)
            ELSE md5(coalesce(array_to_string(list_filter(string_split(d.text, chr(10)), lambda x, i: NOT list_contains(g.gone, i - 1)), chr(10)), '')) END AS kept_md5
FROM documents d LEFT JOIN gone g ON d.doc_id = g.doc_id
"""
