"""Federations: which endpoint each triple is at.

An endpoint is a value of the column ``ep`` of a placed table. A federation is
a rule that adds that column; there's never one DataFrame an endpoint.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import storage
from .mapping import BY_TABLE, Entity

#: Round trip (ms) and bandwidth (Mbit/s) of seven regions, from a fast to a slow link.
REGIONS = [("r0", 2.0, 1000.0), ("r1", 30.0, 500.0), ("r2", 40.0, 500.0), ("r3", 65.0, 300.0), ("r4", 90.0, 200.0), ("r5", 110.0, 200.0), ("r6", 140.0, 100.0)]


@dataclass
class Federation:
    """``place`` gives a table with its ``ep``; ``split`` gives the endpoint of a single predicate where tables are torn apart."""

    name: str
    spark: SparkSession
    entities: list[Entity]
    endpoints: int
    place: Callable[[str], DataFrame]
    replicated: bool = False
    versions: dict[int, int] = field(default_factory=dict)
    geo: bool = False
    split: Callable[[str, str], Column | None] | None = None
    origin: str = ""  #: where the base tables are
    joined: frozenset[str] = frozenset()  #: tables whose endpoint is found by a join
    indexes: dict = field(default_factory=dict)  #: what a baseline has made before its queries
    _placed: dict[str, DataFrame] = field(default_factory=dict)

    def table(self, name: str) -> DataFrame:
        """A table with its ``ep``. One that is placed by a join is written once: endpoints have their data, no query moves it there."""
        if name not in self._placed:
            place = lambda: self.place(name).sortWithinPartitions("ep")
            self._placed[name] = storage.once(self.spark, self._key(name), name, place) if name in self.joined else self.place(name)
        return self._placed[name]

    def _key(self, table: str) -> tuple:
        return ("placed", self.name, self.origin, table)

    def version(self, ep: int) -> int:
        return self.versions.get(ep, 0)

    def changed(self, ep: int) -> None:
        """An endpoint has new data: what is cached of it no longer holds."""
        self.versions[ep] = self.version(ep) + 1
        self.indexes.clear()
        self._placed.clear()
        for table in self.joined:
            storage.forget(self.spark, self._key(table))

    def link(self, ep: int) -> tuple[float, float]:
        """Round trip (ms) and bandwidth (Mbit/s) of an endpoint."""
        return REGIONS[ep % len(REGIONS)][1:] if self.geo else (0.5, 1000.0)

    def endpoint_table(self) -> DataFrame:
        rows = [(ep, REGIONS[ep % 7][0] if self.geo else "local", *self.link(ep), self.version(ep)) for ep in range(self.endpoints)]
        return self.spark.createDataFrame(rows, "ep int, region string, rtt_ms double, mbps double, version int")

    def materialise(self, path: str) -> Federation:
        """The same federation over stored tables, partitioned by endpoint."""
        for e in self.entities:
            self.table(e.table).write.mode("overwrite").partitionBy("ep").parquet(f"{path}/{e.table}")
        return replace(self, place=lambda t: self.spark.read.parquet(f"{path}/{t}"), joined=frozenset(), indexes={}, _placed={})


def _tables(spark: SparkSession, sf_dir: str) -> Callable[[str], DataFrame]:
    return lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")


_STAR = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"]


def uni(spark: SparkSession, sf_dir: str, k: int, geo: bool = False) -> Federation:
    """``k`` endpoints of one schema: customers by key, orders, lines and events with their customer, the rest by own key."""
    read = _tables(spark, sf_dir)
    mod = lambda c: F.pmod(F.col(c), F.lit(k)).cast("int")
    own = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_custkey", "events": "user_id"}

    def place(t: str) -> DataFrame:
        if t == "lineitem":
            buyer = read("orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("l_buyer"))
            return read(t).join(buyer, "l_orderkey").withColumn("ep", mod("l_buyer"))
        return read(t).withColumn("ep", mod(own[t]))

    return Federation(f"UNI({k})", spark, [BY_TABLE[t] for t in _STAR], k, place, geo=geo, origin=sf_dir, joined=frozenset({"lineitem"}))


def scattered(spark: SparkSession, sf_dir: str, k: int) -> Federation:
    """``k`` endpoints at which hardly anything lies beside what it links to: orders and events by own key, lines by supplier."""
    fed, read = uni(spark, sf_dir, k), _tables(spark, sf_dir)
    own = {"orders": "o_orderkey", "events": "event_id", "lineitem": "l_suppkey"}

    def place(t: str) -> DataFrame:
        if t not in own:
            return fed.place(t)
        rows = fed.place(t).drop("ep") if t == "lineitem" else read(t)
        return rows.withColumn("ep", F.pmod(F.col(own[t]), F.lit(k)).cast("int"))

    return replace(fed, name=f"SCATTERED({k})", place=place, indexes={}, _placed={})


def nat25(spark: SparkSession, sf_dir: str) -> Federation:
    """25 endpoints: customers and suppliers at their nation, orders, lines and events with their customer."""
    read = _tables(spark, sf_dir)
    home = read("customer").select(F.col("c_custkey").alias("cust"), F.col("c_nationkey").alias("ep"))

    def place(t: str) -> DataFrame:
        if t == "customer":
            return read(t).withColumn("ep", F.col("c_nationkey"))
        if t == "supplier":
            return read(t).withColumn("ep", F.col("s_nationkey"))
        if t == "part":
            return read(t).withColumn("ep", F.pmod("p_partkey", F.lit(25)).cast("int"))
        if t == "nation":
            return read(t).withColumn("ep", F.col("n_nationkey"))
        if t == "region":
            first = read("nation").groupBy(F.col("n_regionkey").alias("r_regionkey")).agg(F.min("n_nationkey").alias("ep"))
            return read(t).join(first, "r_regionkey")
        if t == "events":
            return read(t).join(home, F.col("user_id") == F.col("cust")).drop("cust")
        orders = read("orders").join(home, F.col("o_custkey") == F.col("cust")).drop("cust")
        if t == "orders":
            return orders
        return read(t).join(orders.select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("l_buyer"), "ep"), "l_orderkey")

    return Federation("NAT25", spark, [BY_TABLE[t] for t in _STAR], 25, place, origin=sf_dir, joined=frozenset({"orders", "events", "lineitem"}))


def _by_table(name: str, spark: SparkSession, sf_dir: str, ids: dict[str, int], geo: bool = False) -> Federation:
    read = _tables(spark, sf_dir)

    def place(t: str) -> DataFrame:
        df = read(t).withColumn("ep", F.lit(ids[t]))
        if t == "lineitem":
            df = df.withColumn("l_buyer", F.lit(None).cast("long"))  # lines don't know their buyer here
        return df

    return Federation(name, spark, [BY_TABLE[t] for t in ids], max(ids.values()) + 1, place, geo=geo)


#: Endpoint of each table.
TAB13 = {"customer": 0, "orders": 1, "lineitem": 2, "part": 3, "supplier": 4, "nation": 5, "region": 5, "events": 6, "documents": 7, "labels": 8, "embeddings": 9, "pages": 10, "benchmark": 11, "conversations": 12}


def tab13(spark: SparkSession, sf_dir: str, geo: bool = False) -> Federation:
    """One endpoint a table, nation and region together."""
    return _by_table("TAB13", spark, sf_dir, TAB13, geo)


def tab4(spark: SparkSession, sf_dir: str) -> Federation:
    """Documents, labels, pages and embeddings, one endpoint each."""
    return _by_table("TAB4", spark, sf_dir, {"documents": 0, "labels": 1, "pages": 2, "embeddings": 3})


def one(spark: SparkSession, sf_dir: str) -> Federation:
    """All at one endpoint."""
    return replace(uni(spark, sf_dir, 1), name="ONE", indexes={}, _placed={})


def empty(spark: SparkSession, sf_dir: str) -> Federation:
    """No triple at all."""
    fed = uni(spark, sf_dir, 2)
    return replace(fed, name="EMPTY", place=lambda t, f=fed.place: f(t).where("false"), joined=frozenset(), indexes={}, _placed={})


def rep(spark: SparkSession, sf_dir: str, k: int) -> Federation:
    """UNI(k), but nations, regions and parts are at every endpoint, and the links of customers' orders lie one endpoint on for odd keys."""
    fed = uni(spark, sf_dir, k)

    def place(t: str) -> DataFrame:
        if t in ("nation", "region", "part"):
            return fed.place(t).drop("ep").withColumn("ep", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
        if t == "orders":
            return fed.place(t).withColumn("ep", F.pmod(F.col("ep") + F.col("o_orderkey") % 2, F.lit(k)).cast("int"))
        return fed.place(t)

    return replace(fed, name=f"REP({k})", place=place, replicated=True, indexes={}, _placed={})


def triples(spark: SparkSession, rows: list[tuple[int, str, str, str]], name: str = "TRIPLES", replicated: bool = True) -> Federation:
    """A federation of (ep, subject, predicate, object) rows, all terms text; each predicate is a table of its own."""
    table = spark.createDataFrame(sorted(set(rows)), "ep int, s string, p string, o string")
    return triple_table(spark, table, sorted({r[2] for r in rows}), max((r[0] for r in rows), default=0) + 1, name, replicated)


def triple_table(spark: SparkSession, table: DataFrame, names: list[str], endpoints: int, name: str, replicated: bool = True) -> Federation:
    """A federation of a table (ep, s, p, o), all terms text, of these predicates."""
    entities = [Entity(f"t:{p}", "ex", f"t:{p}", "s", {p: ("o", "ex")}) for p in names]
    return Federation(name, spark, entities, endpoints, lambda t: table.where(F.col("p") == t[2:]), replicated)
