"""Scans, joins, aggregates and set operations."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.engine import band_join

Op = tuple[Callable[[SparkSession, str], DataFrame], str | None]
OPS: dict[str, Op] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op(sql: str | None, into: dict[str, Op] = OPS):
    """Registers a function of (t), where ``t(name)`` reads a table, under ``op_<its name>``."""

    def add(f: Callable) -> Callable:
        into[f"op_{f.__name__}"] = (lambda spark, sf_dir: f(lambda name: table(spark, sf_dir, name)), sql)
        return f

    return add


@op("SELECT p_partkey AS k, p_brand AS brand, p_size AS size FROM part")
def scan_project(t):
    return t("part").select(F.col("p_partkey").alias("k"), F.col("p_brand").alias("brand"), F.col("p_size").alias("size"))


@op("SELECT l_orderkey AS o, l_partkey AS p, l_discount AS d FROM lineitem WHERE l_returnflag = 'R' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24")
def filter_compound(t):
    rows = t("lineitem").where((F.col("l_returnflag") == "R") & F.col("l_discount").between(0.05, 0.07) & (F.col("l_quantity") < 24))
    return rows.select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p"), F.col("l_discount").alias("d"))


@op("SELECT p_partkey AS k FROM part LEFT JOIN labels ON doc_id = p_partkey WHERE regexp_matches(p_name, '^red') AND p_size IN (1, 2, 3, 4, 5) AND toxic IS NULL")
def filter_in_like_null(t):
    rows = t("part").join(t("labels"), F.col("doc_id") == F.col("p_partkey"), "left")
    return rows.where(F.col("p_name").rlike("^red") & F.col("p_size").isin(1, 2, 3, 4, 5) & F.col("toxic").isNull()).select(F.col("p_partkey").alias("k"))


_INNER = "SELECT o_orderkey AS o, c_name AS n FROM orders JOIN customer ON c_custkey = o_custkey"


def _inner(hint: str):
    return lambda t: t("orders").join(t("customer").hint(hint), F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("o"), F.col("c_name").alias("n"))


for _name, _hint in (("hash", "shuffle_hash"), ("merge", "merge"), ("broadcast", "broadcast")):
    _f = _inner(_hint)
    _f.__name__ = f"join_inner_{_name}"
    op(_INNER)(_f)


def _outer(how: str):
    def f(t):
        e = t("events").where("event_type = 'error'")
        return t("customer").join(e, F.col("user_id") == F.col("c_custkey") + 1, how).select(F.col("c_custkey").alias("c"), F.col("event_id").alias("e"))

    f.__name__ = f"join_{how}"
    return f


for _how in ("left", "right", "full"):
    op(f"SELECT c_custkey AS c, event_id AS e FROM customer {_how} JOIN (SELECT * FROM events WHERE event_type = 'error') ON user_id = c_custkey + 1")(_outer(_how))


@op("SELECT o_orderkey AS o FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_semi(t):
    return t("orders").join(t("lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi").select(F.col("o_orderkey").alias("o"))


@op("SELECT o_orderkey AS o FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(t):
    return t("orders").join(t("lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left_anti").select(F.col("o_orderkey").alias("o"))


@op("SELECT n_name AS n, r_name AS r FROM nation JOIN region ON n_regionkey <= r_regionkey")
def join_nested_loop(t):
    return t("nation").join(t("region"), F.col("n_regionkey") <= F.col("r_regionkey")).select(F.col("n_name").alias("n"), F.col("r_name").alias("r"))


@op("SELECT a.r_name AS a, b.r_name AS b FROM region a, region b")
def join_cross(t):
    return t("region").select(F.col("r_name").alias("a")).crossJoin(t("region").select(F.col("r_name").alias("b")))


@op("SELECT s_suppkey AS s, c_custkey AS c FROM supplier, customer WHERE abs(s_acctbal - c_acctbal) < 5")
def join_range_band(t):
    return band_join(t("supplier"), "s_acctbal", t("customer"), "c_acctbal", 5).where("abs(s_acctbal - c_acctbal) < 5").select(F.col("s_suppkey").alias("s"), F.col("c_custkey").alias("c"))


@op("SELECT event_id AS e, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.ts < a.ts AND b.ts = (SELECT max(c.ts) FROM events c WHERE c.user_id = a.user_id AND c.ts < a.ts)) AS prev FROM events a WHERE event_type = 'purchase'")
def join_asof(t):
    from pyspark.sql import Window

    before = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    rows = t("events").withColumn("x", F.struct("ts", "event_id")).withColumn("prev", F.max("x").over(before)["event_id"])
    return rows.where("event_type = 'purchase'").select(F.col("event_id").alias("e"), "prev")


@op("WITH s AS (SELECT date_trunc('day', min(ts)) AS lo, max(ts) AS hi FROM events), i AS (SELECT unnest(generate_series(lo, hi, INTERVAL 7 DAY)) AS a FROM s) SELECT CAST(a AS DATE) AS week, count(*) AS n FROM events JOIN i ON ts >= a AND ts < a + INTERVAL 7 DAY GROUP BY a")
def join_interval(t):
    e = t("events")
    weeks = e.agg(F.date_trunc("day", F.min("ts")).alias("lo"), F.max("ts").alias("hi")).select(F.explode(F.expr("sequence(cast(lo as timestamp_ntz), cast(hi as timestamp_ntz), interval 7 days)")).alias("a"))
    rows = e.join(F.broadcast(weeks), (F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("a") + F.expr("interval 7 days")))
    return rows.groupBy("a").agg(F.count("*").alias("n")).select(F.to_date("a").alias("week"), "n")


@op("SELECT a.l_orderkey AS o, a.l_partkey AS p, b.l_partkey AS q FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey")
def join_self(t):
    a, b = (t("lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias(x)) for x in "pq")
    return a.join(b, "o").where("p < q")


@op("SELECT o_orderkey AS o, c_custkey AS c FROM orders JOIN customer ON c_custkey = o_custkey")
def local_vs_global_join(t):
    """Inside an endpoint by (ep, c): the same rows as by c alone, for customers at one endpoint each."""
    o = t("orders").select(F.col("o_orderkey").alias("o"), F.col("o_custkey").alias("c"), F.expr("o_custkey % 4").alias("ep"))
    return o.join(t("customer").select(F.col("c_custkey").alias("c"), F.expr("c_custkey % 4").alias("ep")), ["ep", "c"]).select("o", "c")


@op("SELECT l_returnflag AS f, l_linestatus AS s, count(*) AS n, sum(l_quantity) AS q, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY ALL")
def agg_basic(t):
    q = F.col("l_quantity")
    return t("lineitem").groupBy(F.col("l_returnflag").alias("f"), F.col("l_linestatus").alias("s")).agg(F.count("*").alias("n"), F.sum(q).alias("q"), F.min(q).alias("lo"), F.max(q).alias("hi"), F.round(F.avg(q), 6).alias("mean"))


@op("SELECT o_orderpriority AS p, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1")
def agg_distinct(t):
    return t("orders").groupBy(F.col("o_orderpriority").alias("p")).agg(F.count_distinct("o_custkey").alias("n"))


@op("SELECT o_orderpriority AS p, count(*) FILTER (WHERE o_orderstatus = 'F') AS n FROM orders GROUP BY 1")
def agg_filter(t):
    return t("orders").groupBy(F.col("o_orderpriority").alias("p")).agg(F.count_if(F.col("o_orderstatus") == "F").alias("n"))


@op("SELECT true AS near, count(DISTINCT l_orderkey) AS exact FROM lineitem")
def agg_approx(t):
    """The sketch is within a tenth of the exact count."""
    both = t("lineitem").agg(F.approx_count_distinct("l_orderkey").alias("approx"), F.count_distinct("l_orderkey").alias("exact"))
    return both.select((F.abs(F.col("approx") - F.col("exact")) <= 0.1 * F.col("exact")).alias("near"), "exact")


@op("SELECT c_nationkey AS n, count(*) AS c FROM customer GROUP BY 1 HAVING count(*) > 50")
def agg_having(t):
    return t("customer").groupBy(F.col("c_nationkey").alias("n")).agg(F.count("*").alias("c")).where("c > 50")


@op("SELECT n_regionkey AS r, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def agg_group_concat(t):
    return t("nation").groupBy(F.col("n_regionkey").alias("r")).agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


_SETS = "SELECT o_orderpriority AS p, o_orderstatus AS s, count(*) AS n, grouping_id(o_orderpriority, o_orderstatus) AS g FROM orders GROUP BY "


@op(_SETS + "GROUPING SETS ((o_orderpriority), (o_orderstatus))")
def grouping_sets(t):
    p, s = F.col("o_orderpriority"), F.col("o_orderstatus")
    return t("orders").groupingSets([[p], [s]], p, s).agg(F.count("*").alias("n"), F.grouping_id().alias("g")).select(p.alias("p"), s.alias("s"), "n", "g")


@op(_SETS + "ROLLUP (o_orderpriority, o_orderstatus)")
def rollup(t):
    return t("orders").rollup("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g")).select(F.col("o_orderpriority").alias("p"), F.col("o_orderstatus").alias("s"), "n", "g")


@op(_SETS + "CUBE (o_orderpriority, o_orderstatus)")
def cube(t):
    return t("orders").cube("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g")).select(F.col("o_orderpriority").alias("p"), F.col("o_orderstatus").alias("s"), "n", "g")


@op("SELECT user_id % 4 AS b, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def pivot(t):
    rows = t("events").groupBy((F.col("user_id") % 4).alias("b")).pivot("event_type", ["click", "purchase"]).count()
    return rows.select("b", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("click", "purchase")))


def _keys(t):
    return t("customer").select(F.col("c_nationkey").alias("n")), t("supplier").select(F.col("s_nationkey").alias("n"))


_C, _S = "SELECT c_nationkey AS n FROM customer", "SELECT s_nationkey AS n FROM supplier"


@op(f"{_C} UNION ALL {_S}")
def union_all(t):
    a, b = _keys(t)
    return a.unionByName(b)


@op(f"{_C} UNION {_S}")
def union_distinct(t):
    a, b = _keys(t)
    return a.unionByName(b).distinct()


@op(f"{_C} INTERSECT {_S}")
def intersect(t):
    a, b = _keys(t)
    return a.intersect(b)


@op("SELECT o_custkey AS c FROM orders EXCEPT SELECT user_id FROM events")
def except_distinct(t):
    return t("orders").select(F.col("o_custkey").alias("c")).subtract(t("events").select("user_id"))


@op(f"{_C} EXCEPT ALL {_S}")
def except_all(t):
    a, b = _keys(t)
    return a.exceptAll(b)


@op("SELECT DISTINCT l_returnflag AS f, l_linestatus AS s FROM lineitem")
def distinct(t):
    return t("lineitem").select(F.col("l_returnflag").alias("f"), F.col("l_linestatus").alias("s")).distinct()


@op("SELECT p_partkey AS k, p_retailprice AS x FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10")
def topk(t):
    return t("part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select(F.col("p_partkey").alias("k"), F.col("p_retailprice").alias("x"))


@op("SELECT c_custkey AS c FROM customer ORDER BY c_custkey LIMIT 20 OFFSET 40")
def order_offset(t):
    return t("customer").orderBy("c_custkey").offset(40).limit(20).select(F.col("c_custkey").alias("c"))
