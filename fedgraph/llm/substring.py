"""Removal of word windows that repeat across documents, by level-wise doubling.

A window of ``length`` words is removed from every document but the one of
smallest ``doc_id`` that holds it. Shuffling every window of a corpus would move
several times its size, so lengths grow by doubling and only what repeats at
one length is looked at in the next:

1. Of each window of ``length`` words one inner window of a quarter of that length is
   picked, the one whose hash is smallest. Equal windows pick equal parts, so
   a window can repeat only if its pick does. Picks are few: about two in each
   ``3 * length / 4`` words.
2. Where that pick repeats in another document it is extended: the window picks one of twice that length, a half. Only
   where the half repeats too is it extended to the window itself, and that is judged by a key of 96 bits: two hashes
   of words that have nothing in common, each summed to a polynomial of its own. What repeats is known by its key
   alone; unequal windows share one with odds of about 2**-96 a pair.
3. ``longest_repeats`` doubles the windows that repeat again, a pair of
   adjoining ones at a time, until no candidate survives; this finds how long
   the repeated passages are. ``dedup_substrings`` needs no more than step 2.

Texts that are equal as a whole share their windows, so only the first of each
enters; the others hold nothing that isn't in it. A window that very many documents hold is counted by partial
sums, and the join of its occurrences with its first one is a join of two stored tables, which adaptive execution splits.

Defined cases: a null or empty text has no words; a text of fewer than
``length`` words loses nothing; rows of equal ``doc_id`` count as one document
(a repeat inside it is kept), though each loses its own words; rows without ``doc_id`` come before all others, in the
order of a hash of their texts, and ids below -2**62 aren't provided for; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import drop, ship, stored
from .words import Words, hash_spans, parts, split_words, windows

_SECOND = 0xD1342543DE82EF95
_LEAST = -(2**62)


def _smallest(values: np.ndarray, doc: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray]:
    """For each run of ``span`` values of one document: its start and where its smallest value is (the first one)."""
    n = len(values)
    if n < span:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    best, width = np.arange(n), 1
    while width < span:  # doubles the width that each entry covers
        step = min(width, span - width)
        left, right = best[: n - width - step + 1], best[step : n - width + 1]
        best = np.where(values[right] < values[left], right, left)
        width += step
    start = np.flatnonzero(doc[: n - span + 1] == doc[span - 1 :])
    return start, best[start]


def _picks(words: Words, length: int, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, text, position): the inner window of ``size`` words that each window of ``length`` words picks."""
    h, doc, pos = windows(words, size)
    start, at = _smallest(h, doc, length - size + 1)
    return h[at], doc[start], pos[start]


def _wanted(pick: np.ndarray, doc: np.ndarray, lists: pa.ListArray, n: int) -> np.ndarray:
    """Which picks are in their text's list."""
    values, offsets = lists.flatten().to_numpy().view(np.uint64), np.asarray(lists.offsets) - lists.offsets[0].as_py()
    bounds, keep = np.searchsorted(doc, np.arange(n + 1)), np.zeros(len(pick), bool)
    for i in range(n):
        a, b = bounds[i], bounds[i + 1]
        keep[a:b] = np.isin(pick[a:b], values[offsets[i] : offsets[i + 1]])
    return keep


def _shared_picks(found: DataFrame) -> DataFrame:
    """(id, picks): the picks of each document that another one has too; stored."""
    shared = stored(found.groupBy("pick").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high").select("pick"), "shared-picks")
    return stored(found.join(shared, "pick").groupBy("id").agg(F.collect_set("pick").alias("picks")), "wanted")


def candidate_windows(docs: DataFrame, length: int, without: DataFrame | None = None) -> DataFrame:
    """(one, two, id, row, start): the keys of all windows of ``length`` words whose pick another document has too; stored.

    ``docs`` has id, text and row, a hash of the text that tells rows of one id apart; ``without`` holds ids to leave out.
    """
    rows = docs.select("id", "row", "text")
    sizes = [x for x in (length // 4, length // 2) if x] or [length]  # the levels before the last

    def picks(level: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in parts(batches, "text"):
                words = split_words(batch.column("text"))
                h, doc, _ = _picks(words, length, sizes[level])
                keep = np.ones(len(h), bool)
                if level:
                    keep = _wanted(*_picks(words, length, sizes[level - 1])[:2], batch.column("picks"), batch.num_rows)
                h, doc = h[keep], doc[keep]
                if len(h):
                    new = np.r_[True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])]
                    yield pa.RecordBatch.from_arrays([pa.array(h[new].view(np.int64)), pa.array(batch.column("id").to_numpy()[doc[new]])], ["pick", "id"])

        return run

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text"):
            words = split_words(batch.column("text"))
            pick, doc, pos = _picks(words, length, sizes[-1])
            keep = _wanted(pick, doc, batch.column("picks"), batch.num_rows)
            if keep.any():
                one = windows(words, length)[0]
                words.hashes = hash_spans(words.data, words.start, words.end, second=True)
                two = windows(words, length, _SECOND)[0]
                of = [pa.array(batch.column(c).to_numpy()[doc[keep]]) for c in ("id", "row")]
                short = (two[keep] >> np.uint64(32)).astype(np.uint32).view(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(one[keep].view(np.int64)), pa.array(short), *of, pa.array(pos[keep].astype(np.int32))], ["one", "two", "id", "row", "start"])

    wanted = None
    for level in range(len(sizes)):
        # which documents need a look at the next level, and for which picks
        source = rows if wanted is None else rows.join(wanted, "id")
        found = stored(source.mapInArrow(picks(level), "pick long, id long"), "picks")
        before, wanted = wanted, _shared_picks(found.join(without, "id", "left_anti") if without and not level else found)
        drop(found, *([before] if before else []))
    long = stored(rows.join(wanted, "id").mapInArrow(candidates, "one long, two int, id long, row int, start int"), "windows")
    drop(wanted)
    return long


def _again(rows: DataFrame) -> DataFrame:
    """(one, two, low): the keys that two documents have, and the smaller document; stored."""
    first = rows.groupBy("one", "two").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high")
    return stored(first.drop("high"), "first")


def repeated_windows(docs: DataFrame, length: int = 50, without: DataFrame | None = None) -> DataFrame:
    """(id, row, start): windows of ``length`` words that also start in a document of smaller id."""
    long = candidate_windows(docs, length, without)
    return long.join(_again(long), ["one", "two"]).where(F.col("id") > F.col("low")).select("id", "row", "start")


def longest_repeats(docs: DataFrame, length: int = 50) -> DataFrame:
    """(doc_id, longest): the longest of the lengths ``length * 2**i`` at which the document shares a window."""
    ship(docs.sparkSession)
    windows_ = candidate_windows(_known(docs).where(F.col("text").isNotNull()), length)
    levels: list[DataFrame] = []
    size = length
    while True:
        at = stored(windows_.join(_again(windows_), ["one", "two"], "left_semi"), "level")
        if levels and at.isEmpty():
            break
        levels.append(at.select("id", F.lit(size).alias("longest")).distinct())
        right = at.select("id", "row", (F.col("start") - size).alias("start"), F.col("one").alias("one_b"), F.col("two").alias("two_b"))
        windows_ = at.join(right, ["id", "row", "start"]).select("id", "row", "start", F.xxhash64("one", "one_b").alias("one"), F.xxhash64("two_b", "two").alias("two"))
        size *= 2
    out = reduce(lambda a, b: a.unionByName(b), levels).groupBy("id").agg(F.max("longest").alias("longest"))
    return out.select(F.when(F.col("id") >= _LEAST, F.col("id")).alias("doc_id"), "longest")


def _known(docs: DataFrame) -> DataFrame:
    """doc_id, text, id (a number below all others for null, one for each text) and row, a hash of the text."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    unknown = F.lit(-(2**63)) + F.pmod(F.xxhash64("text"), F.lit(2**62))
    return rows.withColumn("id", F.coalesce("doc_id", unknown)).withColumn("row", F.hash("text"))


def dedup_substrings(docs: DataFrame, length: int = 50) -> DataFrame:
    """doc_id, n_words, n_removed, kept (the words left, joined by one space) and kept_sha256 of every row."""
    ship(docs.sparkSession)
    rows = _known(docs)
    keyed = stored(rows.where(F.col("text").isNotNull()).select("id", "row", F.md5("text").alias("key")), "texts")
    first = keyed.groupBy("key").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high")
    copies = stored(keyed.join(stored(first, "shared"), "key").where("id > low").select("id", "row").distinct(), "copies")
    # an id with another text too stays in
    others = keyed.join(copies.select("id").distinct(), "id", "left_semi").join(copies, ["id", "row"], "left_anti")
    without = copies.join(others.select("id"), "id", "left_anti").select("id")
    starts = repeated_windows(rows.where(F.col("text").isNotNull()), length, without)
    starts = starts.groupBy("id", "row").agg(F.collect_set("start").alias("starts")).withColumn("whole", F.lit(False))
    marks = starts.join(copies, ["id", "row"], "left_anti").unionByName(copies.select("id", "row", F.lit(None).cast("array<int>").alias("starts"), F.lit(True).alias("whole")))
    marks = stored(marks, "marks")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text"):
            words = split_words(batch.column("text"), hashed=False)
            starts, whole = batch.column("starts").to_pylist(), batch.column("whole").to_pylist()
            out: list[tuple] = []
            for i in range(batch.num_rows):
                a, b = words.first[i], words.first[i + 1]
                gone = np.zeros(b - a + 1, np.int64)
                if whole[i] and b - a >= length:
                    gone[0], gone[-1] = 1, -1
                elif starts[i]:
                    at = np.array(starts[i])
                    np.add.at(gone, at, 1)
                    np.add.at(gone, at + length, -1)
                keep = np.cumsum(gone[:-1]) == 0
                raw = words.data
                kept = b" ".join([raw[p:q].tobytes() for p, q in zip(words.start[a:b][keep].tolist(), words.end[a:b][keep].tolist(), strict=True)])
                out.append((b - a, b - a - int(keep.sum()), kept, hashlib.sha256(kept).hexdigest()))
            n, gone_n, kept_text, digest = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone_n, pa.int64()), pa.array(kept_text, pa.binary()).cast(pa.string()), pa.array(digest)], ["doc_id", "n_words", "n_removed", "kept", "kept_sha256"])

    marked = rows.join(marks, ["id", "row"], "left").select("doc_id", "text", "starts", "whole")
    return marked.mapInArrow(cut, "doc_id long, n_words long, n_removed long, kept string, kept_sha256 string")


ORACLE = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents
), w AS (
  SELECT doc_id, i AS pos, md5(array_to_string(words[i + 1:i + 50], ' ')) AS key
  FROM (SELECT doc_id, words, unnest(range(0, len(words) - 49)) AS i FROM d)
), late AS (
  SELECT doc_id, pos FROM w QUALIFY doc_id > min(doc_id) OVER (PARTITION BY key)
), gone AS (
  SELECT DISTINCT doc_id, pos + k AS pos FROM late, (SELECT unnest(range(0, 50)) AS k)
), each AS (
  SELECT doc_id, unnest(words) AS word, unnest(range(0, len(words))) AS pos FROM d
), kept AS (
  SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.pos) FILTER (WHERE g.pos IS NULL) AS kept, count(g.pos) AS m
  FROM each e LEFT JOIN gone g ON g.doc_id = e.doc_id AND g.pos = e.pos GROUP BY e.doc_id
)
SELECT d.doc_id, len(words)::BIGINT AS n_words, coalesce(m, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN kept ON kept.doc_id = d.doc_id
"""
