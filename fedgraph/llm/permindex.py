"""Nearest neighbours by a permutation index.

Pivots are a bounded sample of the vectors, drawn by a hash. A vector is
represented by its nearest pivots in order. Postings hold, for each pivot, the vectors that
have it among their nearest and at which rank. A query posts its own
nearest pivots; what meets it in a pivot's list is a candidate, with the footrule
distance: for each pivot of either, how far apart its two ranks are, a missing
one counting as the rank after the last. The best candidates by footrule are
reranked by exact cosine.

Vectors that are equal in all components are one entry that carries its smallest
ids, one more than a query can ask for, so ever so many copies of a vector weigh no more than
one. Lists are dealt in pieces: an entry goes to a shard by its hash, every query to all shards,
each shard gives its own best, and the best of those remain. A shard is searched in blocks of queries.

The candidates to rerank are one share of each shard at every size of the table. Vectors spread evenly over a
sphere of many dimensions, as in the tests, need some hundredths for a recall of 0.9; clustered ones do with a
smaller ``share``. Sending a query only to the lists' own machines would save little on such vectors: the lists of a
quarter of the pivots, with each vector in two, hold 0.93 of the true neighbours and 0.42 of all vectors.

Defined cases: null, zero and non-finite vectors, and those of another length than most,
take no part; fewer candidates than asked for give fewer rows; ties go to the
smaller id; rows that repeat an id with one vector are one; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import ship, stored

PIVOTS, RANKS, SHARE = 384, 96, 0.09
_SHARD, _BLOCK = 8192, 8192


def entries(vectors: DataFrame, keep: int) -> DataFrame:
    """(k1, k2, vector, ids): the distinct sound vectors, each with its ``keep`` smallest ids in order."""
    rows = vectors.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("vector"))
    finite = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = rows.where(F.col("id").isNotNull() & F.col("vector").isNotNull() & finite & F.exists("vector", lambda x: x != 0))
    width = rows.groupBy(F.size("vector").alias("n")).count().orderBy(F.desc("count"), "n").first()
    rows = rows.where(F.size("vector") == (width.n if width else 0)).select("id", "vector", F.xxhash64("vector").alias("k1"), F.xxhash64("vector", F.lit(1)).alias("k2"))
    order = Window.partitionBy("k1", "k2").orderBy("id")
    few = rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= keep)
    return few.groupBy("k1", "k2").agg(F.first("vector").alias("vector"), F.array_sort(F.collect_set("id")).alias("ids"))


def _matrix(lists: pa.Array, kind: type = np.float64) -> np.ndarray:
    return lists.flatten().to_numpy(zero_copy_only=False).astype(kind).reshape(len(lists), -1)


def permutations(unit: np.ndarray, pivots: np.ndarray, ranks: int) -> np.ndarray:
    """The nearest ``ranks`` pivots of each vector, nearest first; ties to the smaller number."""
    near = unit @ pivots.T
    ranks = min(ranks, len(pivots))
    part = np.argpartition(-near, ranks - 1, axis=1)[:, :ranks]
    part.sort(axis=1)
    order = np.argsort(-np.take_along_axis(near, part, 1), axis=1, kind="stable")
    return np.take_along_axis(part, order, 1).astype(np.int16)


def build_index(found: DataFrame, pivots: int = PIVOTS, ranks: int = RANKS) -> DataFrame:
    """The entries with ``perm``, their nearest pivots in order; stored."""
    spark = ship(found.sparkSession)
    drawn = found.withColumn("draw", F.pmod(F.xxhash64("k1", F.lit("pivot")), F.lit(1 << 30)))
    n = found.count()
    few = drawn.where(F.col("draw") < (1 << 30) * min(1.0, (2 * pivots + 100) / max(n, 1)))  # twice as many, so hardly ever too few
    drawn = few if few.count() >= min(pivots, n) else drawn
    sample = drawn.select("vector", "draw", "k1", "k2").orderBy("draw", "k1", "k2").limit(pivots).toArrow()["vector"]
    points = _matrix(sample.combine_chunks()) if len(sample) else np.zeros((1, 1))
    points /= np.linalg.norm(points, axis=1, keepdims=True).clip(1e-300)
    shared = spark.sparkContext.broadcast(points)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                v = _matrix(batch.column("vector"))
                perm = permutations(v / np.linalg.norm(v, axis=1, keepdims=True), shared.value, ranks)
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("k1", "k2", "vector", "ids")), pa.ListArray.from_arrays(np.arange(0, perm.size + 1, perm.shape[1], dtype=np.int32), perm.ravel())], ["k1", "k2", "vector", "ids", "perm"])

    return stored(found.mapInArrow(run, "k1 long, k2 long, vector array<double>, ids array<long>, perm array<short>"), "index")


def search_shard(perm: np.ndarray, v: np.ndarray, q_perm: np.ndarray, q: np.ndarray, share: float, keep: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each query (numbers, scores) of the best ``keep`` entries, and ties with the last, by inverted files and exact cosine."""
    n, ranks = perm.shape
    order = np.argsort(perm.ravel(), kind="stable")
    lists = np.searchsorted(perm.ravel()[order], np.arange(int(max(perm.max(), q_perm.max())) + 2))
    entry, rank = (order // ranks).astype(np.int32), (order % ranks).astype(np.int32)
    norms = np.sqrt((v * v).sum(axis=1))
    want = min(n, max(keep, int(np.ceil(share * n))))
    for p, x in zip(q_perm, q, strict=True):
        spans = [slice(lists[k], lists[k + 1]) for k in p]
        own = np.repeat(np.arange(ranks), [s.stop - s.start for s in spans])
        met = np.concatenate([entry[s] for s in spans])
        # sharing a pivot at ranks a and b lowers the footrule by 2 (ranks - max(a, b))
        gain = np.bincount(met, ranks - np.maximum(own, np.concatenate([rank[s] for s in spans])), n)
        some = np.flatnonzero(gain >= np.partition(gain, n - want)[n - want])
        score = (v[some] * x).sum(axis=1) / (norms[some] * np.sqrt((x * x).sum()))
        best = score >= np.partition(score, max(len(score) - keep, 0))[max(len(score) - keep, 0)]
        yield some[best], score[best]


def nearest(vectors: DataFrame, is_query: Column, k: int = 5, pivots: int = PIVOTS, ranks: int = RANKS, share: float = SHARE) -> DataFrame:
    """query_id, rank (from 1), vec_id and score of the ``k`` nearest of every row for which ``is_query`` holds."""
    keep = k + 1
    spark = vectors.sparkSession
    index = build_index(stored(entries(vectors, keep), "entries"), pivots, ranks)
    asked = vectors.where(is_query).select(F.col("vec_id").cast("long").alias("query_id"), F.col("embedding").cast("array<double>").alias("vector")).where(F.col("vector").isNotNull() & F.col("query_id").isNotNull()).distinct()
    asked = asked.select("query_id", F.xxhash64("vector").alias("k1"), F.xxhash64("vector", F.lit(1)).alias("k2"))
    asks = index.join(asked.select("k1", "k2").distinct(), ["k1", "k2"], "left_semi")
    n, m = index.count(), asks.count()
    tasks = spark.sparkContext.defaultParallelism  # smaller shards, if they would leave cores idle
    shards, blocks = max(1, -(-n // _SHARD), min(2 * tasks, n // 1024)), max(1, -(-m // _BLOCK))
    each = lambda c: F.explode(F.sequence(F.lit(0), F.lit(c - 1)))
    base = index.select(F.pmod("k1", F.lit(shards)).cast("int").alias("shard"), each(blocks).alias("block"), F.lit(False).alias("asks"), "k1", "k2", "vector", "ids", "perm")
    asks = asks.select(each(shards).alias("shard"), F.pmod("k2", F.lit(blocks)).cast("int").alias("block"), F.lit(True).alias("asks"), "k1", "k2", "vector", F.lit(None).cast("array<long>").alias("ids"), "perm")

    def search(group: pd.DataFrame) -> pd.DataFrame:
        one, two = group[group.asks], group[~group.asks]
        out = []
        if len(one) and len(two):
            stack = lambda df, c: np.stack(df[c].to_numpy())
            ids = two.ids.to_numpy()
            found = search_shard(stack(two, "perm"), stack(two, "vector"), stack(one, "perm"), stack(one, "vector"), share, keep)
            for a, b, (at, score) in zip(one.k1, one.k2, found, strict=True):
                rows = sorted((-s, i) for e, s in zip(at, score, strict=True) for i in ids[e])[:keep]
                out += [(a, b, int(i), -float(s)) for s, i in rows]
        return pd.DataFrame(out, columns=["k1", "k2", "vec_id", "score"]).astype({"k1": "int64", "k2": "int64", "vec_id": "int64", "score": "float64"})

    found = base.unionByName(asks).groupBy("shard", "block").applyInPandas(search, "k1 long, k2 long, vec_id long, score double")
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("far"), F.col("vec_id")))), 1, keep)
    lists = found.groupBy("k1", "k2").agg(best.alias("best"))
    rows = asked.join(lists, ["k1", "k2"])
    others = F.slice(F.filter("best", lambda x: x["vec_id"] != F.col("query_id")), 1, k)
    rows = rows.select("query_id", F.posexplode(others).alias("at", "x"))
    return rows.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), (-F.col("x.far")).alias("score"))
