"""Equi-joins whose result is far larger than both sides, given out in tiles."""

from __future__ import annotations

from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tiled_join(left: DataFrame, x: str, right: DataFrame, y: str, fan: int = 16, least: int = 1 << 24, run: int = 504, short: int = 16, long: int = 2048, task: int = 1 << 25) -> DataFrame:
    """The rows of both sides with ``x = y``; no column is on both sides.

    If there are ``fan`` times as many as input rows and ``least`` at least, counted by key, the order in which they come says how much
    room they take in a column file. The rows of one key are then put in blocks, of about ``short * run`` on the left and ``long`` on the
    right, and each pair of blocks is given out in tiles: ``run`` left rows, again for each right row. So the right columns have long runs,
    and the left ones repeat after as many values as Parquet's writer packs in one run. A task gets about ``task`` rows, so it meets few
    enough values for a dictionary, and a key with many rows goes to many tasks. Every pair of rows is in one tile.
    """
    types = dict(left.dtypes) | dict(right.dtypes)
    plain = left.join(right.withColumn("__k", F.col(y)), F.col(x) == F.col("__k")).drop("__k")
    if types[x] != types[y] or any(t in d for d in types.values() for t in ("float", "double", "map", "variant")):  # grouped by value, -0.0 would become 0.0
        return plain
    # equal rows once, with their number: so blocks are by hashes of values, and a task that is run again makes the same
    a, b = (df.where(F.col(k).isNotNull()).groupBy(*df.columns).agg(F.count("*").alias("__c")) for df, k in ((left, x), (right, y)))
    sizes = a.groupBy(F.col(x).alias("__k")).agg(F.sum("__c").alias("__n")).join(b.groupBy(F.col(y).alias("__k")).agg(F.sum("__c").alias("__m")), "__k")
    rows, given = sizes.agg(F.sum(F.col("__n").cast("double") * F.col("__m")), F.sum(F.col("__n").cast("double") + F.col("__m"))).first()
    if not rows or rows < max(least, fan * given):
        return plain
    tasks = min(ceil(rows / task), 100_000)
    sizes = sizes.select("__k", F.ceil(F.col("__n") / (short * run)).alias("__as"), F.ceil(F.col("__m") / long).alias("__bs"))
    lefts = _blocks(a, x, sizes, "__as", "__a", short * run).withColumn("__b", F.explode(_upto(F.col("__bs") - 1)))
    rights = _blocks(b, y, sizes, "__bs", "__b", long).withColumn("__a", F.explode(_upto(F.col("__as") - 1)))
    lefts, rights = (df.select("__k", "__a", "__b", F.col("__rows").alias(n)).repartition(tasks, "__k", "__a", "__b") for df, n in ((lefts, "__left"), (rights, "__right")))
    tiles = lefts.join(rights, ["__k", "__a", "__b"])
    cut = F.transform(F.sequence(F.lit(0), F.size("__left") - 1, F.lit(run)), lambda i: F.slice("__left", i + 1, run))
    # coalesce() to as many partitions changes none, but compiled code ends there: it would hold all rows that come of one row
    tiles = tiles.select("__k", "__right", F.explode(cut).alias("__left")).coalesce(tasks)
    out = _unpacked(_unpacked(tiles, "__right", right.columns, y).coalesce(tasks), "__left", left.columns, x)
    key = {x: F.col("__k").alias(x), y: F.col("__k").alias(y)}
    return out.select(*(key.get(c, c) for c in [*left.columns, *right.columns]))


def _upto(last):
    return F.sequence(F.lit(0).cast("long"), last)


def _blocks(rows: DataFrame, key: str, sizes: DataFrame, blocks: str, name: str, width: int) -> DataFrame:
    """The other columns of each key's rows, as arrays of about ``width``; ``blocks`` of ``sizes`` says how many. Equal rows don't all go into one."""
    rest = [c for c in rows.columns if c not in (key, "__c")]
    value = F.lit(True) if not rest else F.col(rest[0]) if len(rest) == 1 else F.struct(*rest)
    parts = rows.withColumn("__i", F.explode(_upto(F.floor((F.col("__c") - 1) / width))))
    parts = parts.withColumn("__c", F.least(F.lit(width), F.col("__c") - F.col("__i") * width).cast("int")).join(sizes, F.col(key) == F.col("__k"))
    at = F.pmod(F.xxhash64(*rest, "__i"), F.col(blocks)).alias(name)
    return parts.groupBy("__k", "__as", "__bs", at).agg(F.flatten(F.collect_list(F.array_repeat(value, F.col("__c")))).alias("__rows"))


def _unpacked(df: DataFrame, rows: str, columns: list[str], key: str) -> DataFrame:
    """A row for each element of an array of ``_blocks``."""
    rest, kept = [c for c in columns if c != key], [c for c in df.columns if c != rows]
    if len(rest) > 1:
        return df.select(*kept, F.inline(rows))
    return df.select(*kept, F.explode(rows).alias(rest[0] if rest else rows))
