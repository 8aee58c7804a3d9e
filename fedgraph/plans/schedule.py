"""Running subqueries: the small ones at once, the delayed ones bound by what was found."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .joinorder import Relation
from .trace import Trace


class RequestHandler:
    """A bounded pool of driver threads; each task is a Spark job, the executors do its work."""

    def __init__(self, spark: SparkSession, slots: int = 4):
        self.spark = spark
        self.slots = slots

    def map(self, tasks: Iterable[Callable]) -> list:
        with ThreadPoolExecutor(self.slots) as pool:
            waiting: list[Future] = [pool.submit(inheritable_thread_target(self.spark)(t)) for t in tasks]
            return [f.result() for f in waiting]


@dataclass
class Kept:
    """Results that stay in memory or on disk as long as a query's result is in use."""

    frames: list[DataFrame] = field(default_factory=list)

    def keep(self, df: DataFrame) -> tuple[DataFrame, int]:
        df = df.persist(StorageLevel.MEMORY_AND_DISK)
        self.frames.append(df)
        return df, df.count()

    @staticmethod
    def size(df: DataFrame) -> int:
        """The bytes of a kept result."""
        return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))

    def release(self) -> None:
        for df in self.frames:
            df.unpersist()
        self.frames.clear()


@dataclass
class Bindings:
    """The distinct values found for each variable, as DataFrames; their numbers are exact."""

    kept: Kept
    frames: dict[str, DataFrame] = field(default_factory=dict)
    counts: dict[str, int] = field(default_factory=dict)

    def update(self, df: DataFrame, names: Iterable[str], wanted: set[str]) -> None:
        """Only variables that a delayed subquery still needs are worth a pass."""
        for v in sorted(set(names) & wanted):
            values = df.select(v).where(F.col(v).isNotNull()).distinct()
            if v in self.frames:
                values = values.join(self.frames[v], v, "left_semi")
            self.frames[v], self.counts[v] = self.kept.keep(values)


def refine_card(estimate: float, names: Iterable[str], bindings: Bindings) -> float:
    """The estimate, but no more than the bindings of any variable that it can join with."""
    return min([estimate, *(bindings.counts[v] for v in names if v in bindings.counts)])


def bind_to(df: DataFrame, names: Iterable[str], bindings: Bindings, small: int = 100_000) -> tuple[DataFrame, int]:
    """The subquery's rows whose values were found; and how many values that is, of the most selective variable.

    Few values are broadcast (their number is known), many are a shuffled semi-join.
    """
    shared = sorted((v for v in names if v in bindings.frames), key=lambda v: bindings.counts[v])
    for v in shared:
        values = bindings.frames[v]
        df = df.join(F.broadcast(values) if bindings.counts[v] <= small else values, v, "left_semi")
    return df, bindings.counts[shared[0]] if shared else 0


def relation(name: str, df: DataFrame, names: Iterable[str], size: int, bindings: Bindings | None = None) -> Relation:
    threads = max(1, min(df.sparkSession.sparkContext.defaultParallelism, size // 10_000 + 1))
    distinct = {v: min(size, bindings.counts[v]) for v in names if bindings and v in bindings.counts}
    return Relation(name, df, size, threads, frozenset(names), distinct)


def bind_in_blocks(df: DataFrame, names: Iterable[str], bindings: Bindings, block_size: int, small: int = 100_000) -> tuple[DataFrame, int]:
    """The bound subquery with the block of each row as ``__block``, and the number of blocks: the values of its most
    selective variable are dealt to them by a hash.

    A block is a value of a column, as an endpoint is: a job for each would move the subquery's tables once a block.
    """
    shared = sorted((v for v in names if v in bindings.frames), key=lambda v: bindings.counts[v])
    if not shared:
        return df.withColumn("__block", F.lit(0)), 1
    v, n = shared[0], max(1, blocks(bindings.counts[shared[0]], block_size))
    for other in shared[1:]:
        df = df.join(bindings.frames[other], other, "left_semi")
    dealt = bindings.frames[v].withColumn("__block", F.pmod(F.xxhash64(v), F.lit(n)).cast("int"))  # distinct, so no row comes twice
    return df.join(F.broadcast(dealt) if bindings.counts[v] <= small else dealt, v), n


def blocks(values: int, block_size: int) -> int:
    return math.ceil(values / block_size)


def note_bound(trace: Trace, endpoints: Iterable[int], values: int, block_size: int) -> None:
    trace.ask("bound", endpoints, max(1, blocks(values, block_size)))
