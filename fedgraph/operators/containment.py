"""Pairs of texts of which one contains the other, without comparing all pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def contains_join(left: DataFrame, text: str, right: DataFrame, needle: str, size: int = 40, few: int = 100_000, nested: int = 1_000) -> DataFrame:
    """The rows of both sides for which ``text`` contains ``needle``.

    Up to ``nested`` needles, counted, every text is searched for each: that is the fastest. Beyond, a needle is known by the hash of its first ``size`` characters, or of all if it is shorter; a text has that hash at some
    place if it contains the needle. Hashes meet in an equi-join (broadcast if the needles, counted, are ``few``); what meets is
    verified. A null contains nothing and is in nothing; an empty needle is in every text, so its rows do meet all.
    """
    needles = right.where(F.col(needle).isNotNull()).withColumn("__n", F.least(F.length(needle), F.lit(size)))
    needles = needles.withColumn("__h", F.xxhash64("__n", F.substr(needle, F.lit(1), F.col("__n"))))
    if needles.count() <= nested:
        return left.join(F.broadcast(right.where(F.col(needle).isNotNull())), F.contains(text, needle))
    sizes = sorted(r[0] for r in needles.select("__n").distinct().collect())  # at most ``size`` + 1 of them
    texts = left.where(F.col(text).isNotNull()).withColumn("__t", F.xxhash64(text))
    out = None
    if sizes and sizes[0] == 0:
        out = left.where(F.col(text).isNotNull()).crossJoin(right.where(F.col(needle) == ""))
    long = [n for n in sizes if n]
    if not long:
        return out if out is not None else left.crossJoin(right).where("false")
    # by an array of the characters, as finding the k-th one in a text means reading all before it
    at = lambda n: F.transform(F.sequence(F.lit(1), F.size("__c") - n + 1), lambda k: F.xxhash64(F.lit(n), F.array_join(F.slice("__c", k, n), "")))
    none = F.array().cast("array<bigint>")
    hashes = F.array_distinct(F.concat(*(F.when(F.size("__c") >= n, at(n)).otherwise(none) for n in long)))
    keys = needles.where("__n > 0").select("__h").distinct()
    keys = F.broadcast(keys) if keys.count() <= few else keys
    chars = F.filter(F.split(text, ""), lambda c: c != "")
    hits = texts.select("__t", chars.alias("__c")).select("__t", F.explode(hashes).alias("__h")).join(keys, "__h").select("__t", "__h").distinct()
    met = texts.join(hits, "__t").join(needles.where("__n > 0"), "__h").where(F.contains(text, needle)).drop("__t", "__h", "__n")
    met = met.select(*left.columns, *right.columns)
    return met if out is None else met.unionByName(out)
