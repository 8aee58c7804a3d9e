"""Near-duplicates by BagMinHash signatures of word-shingle multisets.

A text is the multiset of its windows of five words. An element with count c
covers the unit levels [0, c). Levels are grouped to [0,1), [1,2), [2,4), [4,8)
and so on; each group of an element carries one Poisson process whose rate is
the group's size, and each of its points has a random level and a random
register. Points of levels below c count; a group that c covers in part thins
its points, so two texts share exactly the points of the levels that both have.
A register keeps its earliest point, hence two registers agree with
probability sum(min) / sum(max), the weighted Jaccard similarity. Points come
in order of time, so an element is left as soon as it is later than every
register.

Registers are banded; texts that share a band are candidates, and a candidate
pair counts only if the exact similarity of its multisets reaches the
threshold. Classes are the connected components of those links:

1. texts that are equal as a whole are one node;
2. each text is tried against the smallest id of its buckets, best match first,
   and then against the others that aren't linked to it already;
3. in buckets that still hold several components, the texts outside the largest one are
   compared with all members, exactly and in blocks, and what connects components is linked.

So no bucket is expanded into its pairs. In steps 2 and 3 a candidate pair is verified or known to be linked
already; only in step 2 one whose signatures agree by five standard deviations less than the threshold is set
aside (at a similarity of 0.8: in fewer than 3 of a million pairs, beside the 4 of ten million that no band holds).

Defined cases: equal texts (also empty ones) are one class; a text of one to
four words has one window, all its words; a null text is a class of its own;
rows that repeat a ``doc_id`` get one class between them; rows without ``doc_id`` are documents of
their own, if their texts differ, and come before all others, so a class that one leads has a null
``class_id``; ids below -2**62 aren't provided for; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import drop, ship, stored
from .words import Words, mix, parts, spans, split_words, windows

BANDS, ROWS = 28, 4
_GOLD = np.uint64(0x9E3779B97F4A7C15)
_LEAST = -(2**62)
_GROUP, _GROUP_BYTES = 512, 32 << 20
_FEW_IDS = 250_000


def shingles(words: Words, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of the windows of ``k`` words; a shorter text has one, of all its words."""
    h, doc, _ = windows(words, k)
    count = np.diff(words.first)
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        more = spans(words, words.first[short], count[short]) + count[short].astype(np.uint64)
        h, doc = np.concatenate([h, more]), np.concatenate([doc, short])
    return doc, h


def counted(doc: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, hash, count) of the distinct elements of each text."""
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    return doc[at], h[at], np.diff(np.append(at, len(h)))


def signatures(doc: np.ndarray, h: np.ndarray, count: np.ndarray, n_docs: int, m: int) -> np.ndarray:
    """``m`` registers of 32 bits for each text; those of a text without elements are all ones."""
    groups = np.where(count > 1, np.ceil(np.log2(np.maximum(count, 1))).astype(np.int64) + 1, 1)
    node = np.arange(groups.sum()) - np.repeat(np.cumsum(groups) - groups, groups)
    doc, h, count = (np.repeat(x, groups) for x in (doc, h, count))
    low = np.where(node > 0, 1 << np.maximum(node - 1, 0), 0)
    size = np.maximum(low, 1)
    seed = mix(h + node.astype(np.uint64) * _GOLD)
    best = np.full(n_docs * m, 2**64 - 1, np.uint64)
    time, step = np.zeros(len(seed)), 0
    latest = np.full(n_docs, np.inf, np.float32)
    while len(seed):
        z = mix(seed + np.uint64(step * int(_GOLD) % 2**64))
        time = time - np.log(((z >> np.uint64(11)).astype(np.float64) + 1) * 2.0**-53) / size
        on = time.astype(np.float32) <= latest[doc]
        doc, seed, count, low, size, time, z = (x[on] for x in (doc, seed, count, low, size, time, z))
        point = mix(z ^ _GOLD)
        level = low + ((point >> np.uint64(40)).astype(np.int64) & (size - 1))
        inside = level < count
        register = (point[inside] & np.uint64(0xFFFFFFFF)) % np.uint64(m)
        key = time[inside].astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32) | mix(point[inside]) >> np.uint64(32)
        np.minimum.at(best, doc[inside] * m + register.astype(np.int64), key)
        worst = (best.reshape(n_docs, m).max(axis=1) >> np.uint64(32)).astype(np.uint32).view(np.float32)
        latest = np.where(np.isnan(worst), np.float32(np.inf), worst)
        step += 1
    return (best & np.uint64(0xFFFFFFFF)).astype(np.uint32).reshape(n_docs, m)


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    key = np.zeros((len(sig), bands), np.uint64) + np.arange(1, bands + 1, dtype=np.uint64) * _GOLD
    for r in range(rows):
        key = mix(key + sig[:, r : bands * rows : rows].astype(np.uint64))
    return key


def sign(rows: DataFrame, k: int, bands: int, per_band: int) -> DataFrame:
    """(id, row, sig, bands) of every text that has a word."""
    m = bands * per_band

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text", 1 << 20):
            words = split_words(batch.column("text"))
            some = np.flatnonzero(np.diff(words.first) > 0)
            sig = signatures(*counted(*shingles(words, k)), batch.num_rows, m)[some]
            keys = band_keys(sig, bands, per_band).view(np.int64).ravel()
            yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(some)), batch.column("row").take(pa.array(some)), pa.array([x.tobytes() for x in sig], pa.binary()), pa.ListArray.from_arrays(np.arange(0, len(keys) + 1, bands, dtype=np.int32), keys)], ["id", "row", "sig", "bands"])

    return rows.select("id", "text", "row").mapInArrow(run, "id long, row long, sig binary, bands array<long>")


def similarity(a: pa.Array, b: pa.Array, k: int) -> np.ndarray:
    """Exact weighted Jaccard similarity of the shingle multisets of each pair of texts."""
    (da, ha), (db, hb) = shingles(split_words(a), k), shingles(split_words(b), k)
    doc, h = np.concatenate([da, db]), np.concatenate([ha, hb])
    order = np.lexsort((h, doc))
    doc, h, left = doc[order], h[order], (order < len(ha)).astype(np.int64)
    if not len(h):
        return np.zeros(len(a))
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    ca = np.add.reduceat(left, at)
    cb = np.diff(np.append(at, len(h))) - ca
    low, high = (np.bincount(doc[at], f(ca, cb), len(a)) for f in (np.minimum, np.maximum))
    return np.divide(low, high, out=np.zeros(len(a)), where=high > 0)


def verified(pairs: DataFrame, sigs: DataFrame | None, texts: DataFrame, k: int, threshold: float, margin: float) -> DataFrame:
    """The pairs (a, b) whose texts reach the threshold; signatures, if given, first set aside those far below it."""

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                one, two = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(batch.num_rows, -1) for c in ("sig_a", "sig_b"))
                keep = pa.array((one == two).mean(axis=1) >= threshold - margin)
                yield batch.select(["a", "b"]).filter(keep)

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text_a", 2 << 20):
            keep = similarity(batch.column("text_a"), batch.column("text_b"), k) >= threshold - 1e-12
            yield batch.select(["a", "b"]).filter(pa.array(keep))

    of = lambda df, x, c: df.select(F.col("id").alias(x), F.col(c).alias(f"{c}_{x}"))
    if sigs is not None:
        pairs = pairs.join(of(sigs, "a", "sig"), "a").join(of(sigs, "b", "sig"), "b").select("a", "b", "sig_a", "sig_b").mapInArrow(near, "a long, b long")
    close = stored(pairs, "close")
    some = stored(_of_ids(texts.select("id", "text"), close.select(F.explode(F.array("a", "b")).alias("id"))), "paired-texts")
    both = close.join(of(some, "a", "text"), "a").join(of(some, "b", "text"), "b").select("a", "b", "text_a", "text_b")
    links = stored(both.mapInArrow(exact, "a long, b long"), "links")
    drop(close, some)
    return links


def _of_ids(rows: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows with these ids; up to a counted number of ids the rows, which may be texts, stay where they are."""
    ids = stored(ids.distinct(), "ids")
    return rows.join(F.broadcast(ids) if ids.count() <= _FEW_IDS else ids, "id", "left_semi")


def _elements(texts: DataFrame, ids: DataFrame, k: int) -> DataFrame:
    """(id, elements, size): the shingle multisets of these ids as sets of hashes, one for each occurrence, and their bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text", 1 << 20):
            doc, h, count = counted(*shingles(split_words(batch.column("text")), k))
            nth = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
            each = mix(np.repeat(h, count) + nth.astype(np.uint64) * _GOLD)
            at = np.searchsorted(np.repeat(doc, count), np.arange(batch.num_rows + 1))
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([each[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary()), pa.array(8 * np.diff(at))], ["id", "elements", "size"])

    return _of_ids(texts.select("id", "text"), ids).mapInArrow(run, "id long, elements binary, size long")


def _mixed(keys: DataFrame, buckets: DataFrame, comps: DataFrame) -> DataFrame:
    """(key, id, root, main) of the members of buckets with several components; ``main`` is the largest of them there."""
    members = keys.join(buckets.where("n > 2").select("key"), "key").join(comps, "id", "left").withColumn("root", F.coalesce("root", "id"))
    members = stored(members.select("key", "id", "root"), "members")
    most = members.groupBy("key", "root").agg(F.count("*").alias("n")).groupBy("key").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.count("*").alias("roots"))
    most = stored(most.where("roots > 1").drop("roots"), "mains")
    out = stored(members.join(most, "key"), "mixed")
    drop(members, most)
    return out


def shared_elements(one: list[np.ndarray], two: list[np.ndarray]) -> np.ndarray:
    """How many elements each of the sets ``one`` shares with each of ``two``.

    Elements that many pairs share are columns of a matrix product; the others are counted pair by pair.
    """
    n, m = len(one), len(two)
    kinds, kind = np.unique(np.concatenate([*one, *two]), return_inverse=True)
    owner = np.repeat(np.r_[np.arange(n), np.arange(m)], [len(x) for x in (*one, *two)])
    left = np.arange(len(kind)) < sum(map(len, one))
    a, b = (np.bincount(kind[side], minlength=len(kinds)) for side in (left, ~left))
    common, out = a * b * 32 > n * m, np.zeros((n, m), np.float32)
    order = np.argsort(kind, kind="stable")
    for part in np.array_split(np.flatnonzero(common), -(-int(common.sum()) // 1024) or 1):
        place = np.full(len(kinds), -1)
        place[part] = np.arange(len(part))
        sides = []
        for side, size in ((left, n), (~left, m)):
            some = np.flatnonzero(side & (place[kind] >= 0))
            x = np.zeros((size, len(part)), np.float32)
            x[owner[some], place[kind[some]]] = 1
            sides.append(x)
        out += sides[0] @ sides[1].T
    mine = order[left[order] & (b[kind[order]] > 0) & ~common[kind[order]]]
    theirs = order[~left[order] & (a[kind[order]] > 0) & ~common[kind[order]]]
    begin = np.searchsorted(kind[theirs], kind[mine])
    times = b[kind[mine]]
    ends = np.cumsum(times)
    for i in range(0, int(ends[-1]) if len(ends) else 0, 1 << 21):  # the pairs in pieces
        j = np.arange(i, min(i + (1 << 21), int(ends[-1])))
        at = np.searchsorted(ends, j, "right")
        other = begin[at] + j - (ends - times)[at]
        out += np.bincount(owner[mine[at]] * m + owner[theirs[other]], minlength=n * m).reshape(n, m)
    return out


def spanning_links(near: np.ndarray, mine: np.ndarray, theirs: np.ndarray) -> list[tuple[int, int]]:
    """Of the pairs (i, j) with ``near``, as many as connect the components ``mine`` of the i and ``theirs`` of the j that they connect."""
    roots, label = np.unique(np.concatenate([mine, theirs]), return_inverse=True)
    own, others, label = label[: len(mine)], label[len(mine) :], np.arange(len(roots))
    out = []
    for i in range(len(mine)):
        at = np.flatnonzero(near[i])
        for found, first in zip(*np.unique(label[others[at]], return_index=True), strict=True):
            if found != label[own[i]]:
                out.append((i, int(at[first])))
                label[label == found] = label[own[i]]
    return out


def _across(rows: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """Links (a, b) between the components of each bucket, enough to connect those that any pair of its members links.

    Those outside a bucket's largest component are compared with all members by their whole multisets. They meet
    in blocks of askers and chunks of members, both of bounded rows and bytes, so no task holds a bucket, and a
    group gives fewer links than it has askers.
    """
    rows = stored(rows.join(sets.select("id", "size"), "id"), "sized")
    asking = F.col("root") != F.col("main")
    number = lambda n, size: F.ceil(F.greatest(F.sum(n) / _GROUP, F.sum(size) / _GROUP_BYTES, F.lit(1)))
    deal = stored(rows.groupBy("key").agg(number(F.lit(1), F.col("size")).alias("chunks"), number(asking.cast("int"), F.when(asking, F.col("size"))).alias("blocks")), "deal")
    rows = rows.join(deal, "key")
    each = lambda c: F.explode(F.sequence(F.lit(0).cast("long"), F.col(c) - 1))
    base = rows.select("key", "id", "root", each("blocks").alias("block"), F.pmod(F.xxhash64("id", F.lit(7)), F.col("chunks")).alias("chunk"), F.lit(False).alias("asks"))
    asks = rows.where(asking).select("key", "id", "root", F.pmod(F.xxhash64("id"), F.col("blocks")).alias("block"), each("chunks").alias("chunk"), F.lit(True).alias("asks"))

    def links(group: pd.DataFrame) -> pd.DataFrame:
        one, two = group[group.asks], group[~group.asks]
        out: list[tuple[int, int]] = []
        if len(one) and len(two):
            sets_a, sets_b = ([np.frombuffer(x, np.uint64) for x in side.elements] for side in (one, two))
            both = shared_elements(sets_a, sets_b).astype(np.float64)
            size = lambda sets: np.array([len(x) for x in sets], np.float64)
            near = both >= (threshold - 1e-12) * (size(sets_a)[:, None] + size(sets_b) - both)
            ids = one.id.to_numpy(), two.id.to_numpy()
            out = [(max(x), min(x)) for x in ((int(ids[0][i]), int(ids[1][j])) for i, j in spanning_links(near, one.root.to_numpy(), two.root.to_numpy()))]
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    rows = base.unionByName(asks).join(sets.select("id", "elements"), "id")
    return rows.groupBy("key", "block", "chunk").applyInPandas(links, "a long, b long")


def _id(known: Column | None = None) -> Column:
    """The doc_id, or a number below all of them, one for each text."""
    return F.coalesce(F.col("doc_id").cast("long") if known is None else known, F.lit(-(2**63)) + F.pmod(F.xxhash64(F.col("text").cast("string")), F.lit(2**62)))


def _classes(rows: DataFrame, k: int, threshold: float, bands: int, per_band: int) -> DataFrame:
    """doc_id, id and root, the smallest id of its class, of every row of (doc_id, text, id)."""
    ship(rows.sparkSession)
    margin = 5 * (threshold * (1 - threshold) / (bands * per_band)) ** 0.5
    texts = rows.where(F.col("text").isNotNull())
    keyed = texts.select("id", F.xxhash64("text").alias("row"), F.md5("text").alias("key"))
    first = keyed.groupBy("key").agg(F.min("id").alias("rep"), F.max("id").alias("high")).where("rep < high")
    copies = stored(keyed.join(stored(first, "shared"), "key").where("id > rep").select("id", "row", "rep").distinct(), "copies")

    signed = stored(sign(texts.withColumn("row", F.xxhash64("text")), k, bands, per_band), "signed")
    sigs = stored(signed.join(copies.select("id", "row"), ["id", "row"], "left_anti").drop("row"), "sigs")
    drop(signed)
    keys = sigs.select("id", F.explode("bands").alias("key"))
    buckets = stored(keys.groupBy("key").agg(F.min("id").alias("low"), F.count("*").alias("n")).where("n > 1"), "buckets")
    star = keys.join(buckets.select("key", "low"), "key").where("id != low").groupBy(F.col("id").alias("a"), F.col("low").alias("b")).agg(F.count("*").alias("hits"))
    star = stored(star, "star")
    best = star.groupBy("a").agg(F.max_by("b", F.struct("hits", "b")).alias("b"))
    check = lambda pairs: verified(pairs, sigs, texts, k, threshold, margin)

    # a row that is a copy and another one of its id belong together
    twice = copies.join(sigs.select("id"), "id", "left_semi").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    links = stored(check(best).unionByName(twice), "links")
    comps = components(links)
    root = lambda x: comps.select(F.col("id").alias(x), F.col("root").alias(f"root_{x}"))
    rest = star.select("a", "b").join(best, ["a", "b"], "left_anti").join(root("a"), "a", "left").join(root("b"), "b", "left")
    rest = rest.where(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")
    links = links.unionByName(check(rest))
    comps = components(links)
    mixed = _mixed(keys, buckets, comps)
    if not mixed.isEmpty():
        sets = stored(_elements(texts, mixed.select("id"), k), "elements")
        links = links.unionByName(stored(_across(mixed, sets, threshold), "across"))
        comps = components(links)
        drop(sets)
    drop(sigs, buckets, star, mixed)

    # equal texts follow their representative; a representative follows its component
    out = rows.select("doc_id", "id").join(copies.groupBy("id").agg(F.min("rep").alias("rep")), "id", "left").withColumn("rep", F.coalesce("rep", "id"))
    out = out.join(comps.select(F.col("id").alias("rep"), "root"), "rep", "left")
    return out.select("doc_id", "id", F.coalesce("root", "rep").alias("root"))


def near_duplicates(docs: DataFrame, k: int = 5, threshold: float = 0.8, bands: int = BANDS, per_band: int = ROWS) -> DataFrame:
    """doc_id and class_id (the smallest doc_id of its class) of every row of ``docs`` (doc_id, text)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), _id().alias("id"))
    out = _classes(rows, k, threshold, bands, per_band)
    return out.select("doc_id", F.when(F.col("root") >= _LEAST, F.col("root")).alias("class_id"))


def deduplicated(docs: DataFrame, k: int = 5, threshold: float = 0.8, bands: int = BANDS, per_band: int = ROWS) -> DataFrame:
    """The rows of ``docs`` that are the first of their class, one of each. Here rows that share a ``doc_id`` are
    documents each if their texts differ: no text goes with another one's class."""
    text = F.xxhash64(F.col("text").cast("string"))
    rows = docs.withColumn("dedup_id", _id())
    several = rows.groupBy("dedup_id").agg(F.min(text).alias("dedup_text"), F.max(text).alias("high")).where("dedup_text != high").drop("high")
    several = stored(several, "several")
    if not several.isEmpty():  # all but one of an id are known by their text
        rows = rows.join(several, "dedup_id", "left")
        rows = rows.withColumn("dedup_id", F.when(text != F.col("dedup_text"), _id(F.lit(None))).otherwise(F.col("dedup_id"))).drop("dedup_text")
    plain = rows.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("dedup_id").alias("id"))
    first = stored(_classes(plain, k, threshold, bands, per_band).where("id = root").groupBy(F.col("id").alias("dedup_id")).agg(F.count("*").alias("n")), "kept-ids")
    kept = rows.join(first.where("n = 1").select("dedup_id"), "dedup_id", "left_semi")
    if not first.where("n > 1").isEmpty():  # copies with one id; these rows alone move
        kept = kept.unionByName(rows.join(first.where("n > 1").select("dedup_id"), "dedup_id", "left_semi").dropDuplicates(["dedup_id"]))
    return kept.select(*docs.columns)


#: All pairs that share a window, and everything that they lead to.
ORACLE = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS words FROM documents WHERE text IS NOT NULL
), s AS (
  SELECT doc_id, md5(array_to_string(words[i + 1:i + 5], ' ')) AS h, count(*) AS c
  FROM (SELECT doc_id, words, unnest(range(0, greatest(len(words) - 4, 1))) AS i FROM d WHERE len(words) > 0) GROUP BY ALL
), n AS (
  SELECT doc_id, sum(c) AS n FROM s GROUP BY doc_id
), shared AS (
  SELECT a.doc_id AS a, b.doc_id AS b, sum(least(a.c, b.c)) AS low FROM s a JOIN s b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT a, b FROM shared JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE low >= 0.8 * (x.n + y.n - low)
  UNION SELECT a.doc_id, b.doc_id FROM d a JOIN d b ON a.text = b.text AND a.doc_id < b.doc_id
), both_ways AS (
  SELECT a, b FROM links UNION SELECT b, a FROM links
), reach AS (
  SELECT DISTINCT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM reach r JOIN both_ways l ON r.b = l.a
)
SELECT doc_id, class_id FROM documents JOIN (SELECT a, min(b) AS class_id FROM reach GROUP BY a) ON a = doc_id
"""
