"""Windows, scalar functions, nested values, triples and text."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .containment import contains_join

from .relational import Op, op

OPS: dict[str, Op] = {}


def _op(sql):
    return op(sql, OPS)


def _by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


_OVER_C = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)"
_OVER_U = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"


@_op(f"SELECT o_orderkey AS o, row_number() {_OVER_C} AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) {_OVER_C} AS nt FROM orders")
def window_rank(t):
    w, p = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), W.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t("orders").select(F.col("o_orderkey").alias("o"), F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(4).over(w).alias("nt"))


@_op(f"SELECT event_id AS e, lag(event_id) {_OVER_U} AS a, lead(event_id) {_OVER_U} AS b FROM events")
def window_lag_lead(t):
    return t("events").select(F.col("event_id").alias("e"), F.lag("event_id").over(_by_user()).alias("a"), F.lead("event_id").over(_by_user()).alias("b"))


@_op("SELECT event_id AS e, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 2 PRECEDING), 4) AS s FROM events")
def window_frame_rows(t):
    return t("events").select(F.col("event_id").alias("e"), F.round(F.sum("value").over(_by_user().rowsBetween(-2, 0)), 4).alias("s"))


@_op("SELECT event_id AS e, count(*) OVER (PARTITION BY user_id ORDER BY epoch(date_trunc('second', ts)) RANGE 3600 PRECEDING) AS n FROM events")
def window_frame_range(t):
    w = W.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)
    return t("events").withColumn("sec", F.unix_timestamp(F.date_trunc("second", "ts").cast("timestamp"))).select(F.col("event_id").alias("e"), F.count("*").over(w).alias("n"))


@_op("SELECT o_custkey AS c, min(o_orderdate) AS a, max(o_orderdate) AS b FROM orders GROUP BY 1")
def window_first_last(t):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return t("orders").select(F.col("o_custkey").alias("c"), F.first("o_orderdate").over(w).alias("a"), F.last("o_orderdate").over(w).alias("b")).distinct()


@_op(f"SELECT o_custkey AS c, o_orderkey AS o FROM orders QUALIFY row_number() {_OVER_C} <= 3")
def topk_per_group(t):
    w = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t("orders").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select(F.col("o_custkey").alias("c"), F.col("o_orderkey").alias("o"))


@_op("SELECT p_partkey AS k, upper(p_name) AS u, substr(p_name, 2, 3) AS s, concat_ws('-', p_brand, p_type) AS c, len(string_split(p_name, ' ')) AS w, length(p_name) AS l, replace(p_name, 'a', 'e') AS r, regexp_extract(p_brand, '([0-9]+)', 1) AS x FROM part")
def string(t):
    n = F.col("p_name")
    return t("part").select(F.col("p_partkey").alias("k"), F.upper(n).alias("u"), F.substring(n, 2, 3).alias("s"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.size(F.split(n, " ")).alias("w"), F.length(n).alias("l"), F.replace(n, F.lit("a"), F.lit("e")).alias("r"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("x"))


@_op("SELECT page_id AS p, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path, regexp_extract(url, '[?]([^#]*)', 1) AS query FROM pages")
def url(t):
    u = F.col("url")
    return t("pages").select(F.col("page_id").alias("p"), F.regexp_extract(u, "://([^/?#]*)", 1).alias("host"), F.regexp_extract(u, "://[^/?#]*([^?#]*)", 1).alias("path"), F.regexp_extract(u, "[?]([^#]*)", 1).alias("query"))


@_op("SELECT page_id AS p, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
def html_title(t):
    return t("pages").select(F.col("page_id").alias("p"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


@_op("SELECT o_orderkey AS o, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate) AS f, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS d, o_orderdate + INTERVAL 3 DAY AS z FROM orders")
def date(t):
    x = F.col("o_orderdate")
    return t("orders").select(F.col("o_orderkey").alias("o"), F.year(x).alias("y"), F.month(x).alias("m"), F.date_trunc("month", x).cast("timestamp_ntz").alias("f"), F.datediff(x, F.lit("1992-01-01").cast("date")).alias("d"), (x + F.expr("interval 3 days")).alias("z"))


@_op("SELECT l_orderkey AS o, round(l_quantity, 0) AS r, ceil(l_discount) AS c, floor(l_discount) AS f, abs(l_quantity - 25) AS a, greatest(l_quantity, 10) AS g, least(l_quantity, 10) AS s, (l_orderkey * 7) % 5 AS m FROM lineitem")
def math(t):
    q = F.col("l_quantity")
    return t("lineitem").select(F.col("l_orderkey").alias("o"), F.round(q, 0).alias("r"), F.ceil("l_discount").alias("c"), F.floor("l_discount").alias("f"), F.abs(q - 25).alias("a"), F.greatest(q, F.lit(10.0)).alias("g"), F.least(q, F.lit(10.0)).alias("s"), F.pmod(F.col("l_orderkey") * 7, F.lit(5)).alias("m"))


@_op("SELECT event_id AS e, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS s, CAST(json_extract_string(props, '$.k') AS INT) AS v FROM events")
def json(t):
    p = F.col("props")
    return t("events").select(F.col("event_id").alias("e"), F.get_json_object(p, "$.k").cast("int").alias("k"), F.from_json(p, "k int")["k"].alias("s"), F.variant_get(F.parse_json(p), "$.k", "int").alias("v"))


@_op("SELECT vec_id AS v, len(embedding) AS n, embedding[1] AS a, embedding[2:3] AS s, list_max(embedding) AS m FROM embeddings")
def array(t):
    e = F.col("embedding")
    return t("embeddings").select(F.col("vec_id").alias("v"), F.size(e).alias("n"), F.element_at(e, 1).alias("a"), F.slice(e, 2, 2).alias("s"), F.array_max(e).alias("m"))


@_op("SELECT vec_id AS v, generate_subscripts(embedding, 1) - 1 AS i, unnest(embedding) AS x FROM embeddings")
def array_explode(t):
    return t("embeddings").select(F.col("vec_id").alias("v"), F.posexplode("embedding").alias("i", "x"))


@_op("SELECT user_id AS u, event_type AS k, count(*) AS n FROM events GROUP BY 1, 2")
def map(t):
    counts = t("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select(F.col("user_id").alias("u"), F.explode("m").alias("k", "n"))


_TRIPLES = "SELECT 'nat/' || n_nationkey AS s, 'rdfs:label' AS p, n_name AS o FROM nation UNION ALL SELECT 'nat/' || n_nationkey, 'n:region', 'reg/' || n_regionkey FROM nation"


def _triples(t):
    n = t("nation").select(F.concat(F.lit("nat/"), F.col("n_nationkey").cast("string")).alias("s"), F.col("n_name").alias("rdfs:label"), F.concat(F.lit("reg/"), F.col("n_regionkey").cast("string")).alias("n:region"))
    return n.unpivot("s", ["rdfs:label", "n:region"], "p", "o")


@_op(_TRIPLES)
def unpivot_triples(t):
    return _triples(t)


@_op("SELECT n_nationkey AS k, n_name AS name, n_regionkey AS r FROM nation")
def triples_to_rows(t):
    rows = _triples(t).groupBy("s").pivot("p", ["rdfs:label", "n:region"]).agg(F.first("o"))
    return rows.select(F.substring_index("s", "/", -1).cast("int").alias("k"), F.col("`rdfs:label`").alias("name"), F.substring_index("n:region", "/", -1).cast("int").alias("r"))


@_op("SELECT o_orderstatus AS s, sum(CAST(o_totalprice AS DECIMAL(18,2))) AS total, count(*) FILTER (WHERE o_totalprice > 100000) AS big FROM orders GROUP BY 1")
def case_cast(t):
    big = F.when(F.col("o_totalprice") > 100000, 1).otherwise(0)
    return t("orders").groupBy(F.col("o_orderstatus").alias("s")).agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).alias("total"), F.sum(big).alias("big"))


@_op("SELECT doc_id AS d, item_id AS i FROM documents d, benchmark b WHERE contains(d.text, b.text)")
def containment(t):
    """Items that documents contain word for word."""
    docs, items = t("documents").select(F.col("doc_id").alias("d"), "text"), t("benchmark").where(F.length("text") > 0).select(F.col("item_id").alias("i"), F.col("text").alias("x"))
    return contains_join(docs, "text", items, "x").select("d", "i")


@_op("SELECT q.vec_id AS q, v.vec_id AS v FROM embeddings q, embeddings v WHERE q.vec_id = 0 AND v.vec_id <> 0 ORDER BY list_inner_product(CAST(q.embedding AS DOUBLE[]), CAST(v.embedding AS DOUBLE[])) / sqrt(list_inner_product(CAST(v.embedding AS DOUBLE[]), CAST(v.embedding AS DOUBLE[]))) DESC LIMIT 10")
def cosine_topk(t):
    """The ten nearest of one vector, by expressions."""
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    e = t("embeddings")
    q = e.where("vec_id = 0").select(F.col("vec_id").alias("q"), F.col("embedding").alias("a"))
    rows = e.where("vec_id <> 0").join(F.broadcast(q))
    return rows.orderBy(F.desc(dot(F.col("a"), F.col("embedding")) / F.sqrt(dot(F.col("embedding"), F.col("embedding")))), "vec_id").limit(10).select("q", F.col("vec_id").alias("v"))
