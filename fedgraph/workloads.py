"""The experiment workloads: a federation, a query and plain SQL on the base tables that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .plans.engine import Engine, Result
from .sources import federation as fed


@dataclass(frozen=True)
class Workload:
    name: str
    place: Callable[[SparkSession, str], fed.Federation]
    sparql: str
    sql: str
    category: str

    def run(self, spark: SparkSession, sf_dir: str, engine: Engine | None = None, **options) -> Result:
        return (engine or Engine(self.place(spark, sf_dir))).sparql(self.sparql, **options)

    def frame(self, spark: SparkSession, sf_dir: str, **options) -> DataFrame:
        return self.run(spark, sf_dir, **options).df


def _uni(k: int, geo: bool = False):
    return lambda s, d: fed.uni(s, d, k, geo)


_GEO13 = lambda s, d: fed.tab13(s, d, geo=True)
_C2 = "?l lab:doc ?d ; lab:quality ?q . ?v owl:sameAs ?d ; v:label ?k ."
_C2_SQL = "FROM labels l JOIN documents d ON d.doc_id = l.doc_id JOIN embeddings e ON e.vec_id = d.doc_id"
_OPT = "OPTIONAL { ?g rdfs:seeAlso ?d ; pg:html ?h }"
_OPT_SQL = "LEFT JOIN pages p ON p.page_id = d.doc_id"
_LOCAL = "?d d:lang ?g2 ."
_F, _F_SQL = '?d d:lang "en" ; d:nchars ?z . FILTER(?z < 500)', "WHERE d.lang = 'en' AND d.n_chars < 500"
_UQ2 = '?l l:order ?o ; l:buyer ?c ; l:returnflag "R" ; l:quantity ?q ; l:linenumber ?n . ?o o:customer ?c .'
_UQ2_SQL = "FROM lineitem l JOIN orders o ON o.o_orderkey = l.l_orderkey"


def _w(name: str, place, sparql: str, sql: str, category: str) -> Workload:
    return Workload(name, place, sparql, sql, category)


WORKLOADS = [
    # two classes, two links over four endpoints; F: filter, B: big literal, O: optional
    _w("C2P2", fed.tab4, f"SELECT ?d ?q ?k {{ {_C2} ?d d:lang ?x }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k {_C2_SQL}", "Q"),
    _w("C2P2F", fed.tab4, f"SELECT ?d ?q ?k {{ {_C2} {_F} }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k {_C2_SQL} {_F_SQL}", "Q"),
    _w("C2P2B", fed.tab4, f"SELECT ?d ?q ?k ?t {{ {_C2} ?d d:text ?t }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k, d.text AS t {_C2_SQL}", "Q"),
    _w("C2P2BF", fed.tab4, f"SELECT ?d ?q ?k ?t {{ {_C2} ?d d:text ?t . {_F} }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k, d.text AS t {_C2_SQL} {_F_SQL}", "Q"),
    _w("C2P2BO", fed.tab4, f"SELECT ?d ?q ?k ?t ?h {{ {_C2} ?d d:text ?t . {_OPT} }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k, d.text AS t, p.html AS h {_C2_SQL} {_OPT_SQL}", "Q"),
    _w("C2P2BOF", fed.tab4, f"SELECT ?d ?q ?k ?t ?h {{ {_C2} ?d d:text ?t . {_F} {_OPT} }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k, d.text AS t, p.html AS h {_C2_SQL} {_OPT_SQL} {_F_SQL}", "Q"),
    _w("C2P2OF", fed.tab4, f"SELECT ?d ?q ?k ?h {{ {_C2} {_F} {_OPT} }}", f"SELECT d.doc_id AS d, l.quality AS q, e.label AS k, p.html AS h {_C2_SQL} {_OPT_SQL} {_F_SQL}", "Q"),
    # endpoints of one schema
    _w("UQ1", _uni(4), 'SELECT ?o ?c ?e { ?o o:customer ?c ; o:priority "1-URGENT" . ?c a Customer . ?e e:user ?c ; e:type "purchase" }', "SELECT o_orderkey AS o, o_custkey AS c, event_id AS e FROM orders JOIN events ON user_id = o_custkey WHERE o_orderpriority = '1-URGENT' AND event_type = 'purchase'", "U"),
    _w("UQ2", _uni(4), f"SELECT ?o ?c ?q ?n {{ {_UQ2} }}", f"SELECT o.o_orderkey AS o, o.o_custkey AS c, l.l_quantity AS q, l.l_linenumber AS n {_UQ2_SQL} WHERE l.l_returnflag = 'R'", "U"),
    _w("UQ3", fed.nat25, "SELECT ?c { ?c c:nation nat:3 . ?c a Customer }", "SELECT c_custkey AS c FROM customer WHERE c_nationkey = 3", "U"),
    _w("UQ3_order", _uni(4), "SELECT ?o { ?o o:customer cust:0 . ?o a Order }", "SELECT o_orderkey AS o FROM orders WHERE o_custkey = 0", "U"),
    _w("UQ4", _uni(4), f"SELECT ?o ?c ?q ?n ?s ?m {{ {_UQ2} ?l l:supplier ?s . ?s rdfs:label ?m }}", f"SELECT o.o_orderkey AS o, o.o_custkey AS c, l.l_quantity AS q, l.l_linenumber AS n, s.s_suppkey AS s, s.s_name AS m {_UQ2_SQL} JOIN supplier s ON s.s_suppkey = l.l_suppkey WHERE l.l_returnflag = 'R'", "U"),
    # simple
    _w("S1", fed.tab13, "SELECT ?c ?n ?m { ?c c:nation nat:3 ; rdfs:label ?n . nat:3 rdfs:label ?m }", "SELECT c_custkey AS c, c_name AS n, n_name AS m FROM customer, nation WHERE c_nationkey = 3 AND n_nationkey = 3", "S"),
    _w("S2", fed.tab13, "SELECT ?n ?r ?m { supp:5 s:nation ?n . ?n n:region ?r . ?r rdfs:label ?m }", "SELECT s_nationkey AS n, n_regionkey AS r, r_name AS m FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey WHERE s_suppkey = 5", "S"),
    _w("S3", fed.tab13, "SELECT ?c ?n { ord:7 o:customer ?c . ?c rdfs:label ?n }", "SELECT o_custkey AS c, c_name AS n FROM orders JOIN customer ON c_custkey = o_custkey WHERE o_orderkey = 7", "S"),
    _w("S4", fed.tab13, "SELECT ?o ?q ?n { ?l l:part part:10 ; l:order ?o ; l:quantity ?q . part:10 rdfs:label ?n }", "SELECT l_orderkey AS o, l_quantity AS q, p_name AS n FROM lineitem, part WHERE l_partkey = 10 AND p_partkey = 10", "S"),
    _w("S5", fed.tab13, 'SELECT ?d ?z { ?b lab:doc ?d ; lab:toxic 1 . ?d d:lang "es" ; d:nchars ?z }', "SELECT d.doc_id AS d, d.n_chars AS z FROM labels l JOIN documents d ON d.doc_id = l.doc_id WHERE l.toxic = 1 AND d.lang = 'es'", "S"),
    _w("S6", fed.tab13, 'SELECT ?e ?c ?n { ?e e:type "signup" ; e:value ?v ; e:user ?c . ?c rdfs:label ?n . FILTER(?v > 200) }', "SELECT event_id AS e, user_id AS c, c_name AS n FROM events JOIN customer ON c_custkey = user_id WHERE event_type = 'signup' AND value > 200", "S"),
    _w("S7", fed.tab13, 'SELECT ?v ?d ?s { ?v v:label 1 ; owl:sameAs ?d . ?d d:lang "de" ; d:source ?s }', "SELECT vec_id AS v, doc_id AS d, source AS s FROM embeddings JOIN documents ON doc_id = vec_id WHERE label = 1 AND lang = 'de'", "S"),
    _w("S8", fed.tab13, 'SELECT ?p ?u ?d { ?p rdfs:seeAlso ?d ; pg:url ?u . ?d d:lang "fr" }', "SELECT page_id AS p, url AS u, doc_id AS d FROM pages JOIN documents ON doc_id = page_id WHERE lang = 'fr'", "S"),
    _w("S9", fed.tab13, 'SELECT ?s ?n ?r { ?s s:nation ?n . ?n n:region ?r . ?r rdfs:label "ASIA" }', "SELECT s_suppkey AS s, s_nationkey AS n, n_regionkey AS r FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA'", "S"),
    _w("S10", fed.tab13, 'SELECT ?o ?c ?m { ?o o:priority "1-URGENT" ; o:customer ?c . ?c c:segment "BUILDING" ; c:nation ?n . ?n rdfs:label ?m }', "SELECT o_orderkey AS o, c_custkey AS c, n_name AS m FROM orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey WHERE o_orderpriority = '1-URGENT' AND c_mktsegment = 'BUILDING'", "S"),
    _w("S11", fed.tab13, 'SELECT ?d ?x ?g { ?t t:role "assistant" ; t:no 1 ; t:text ?x ; t:conv ?d . ?d d:lang ?g }', "SELECT doc_id AS d, c.text AS x, lang AS g FROM conversations c JOIN documents d ON d.doc_id = c.conv_id WHERE role = 'assistant' AND turn = 1", "S"),
    _w("S12", fed.tab13, 'SELECT ?p ?o ?q { ?p p:type ?y ; p:size 15 . ?l l:part ?p ; l:returnflag "R" ; l:order ?o ; l:quantity ?q . FILTER(STRSTARTS(?y, "ECONOMY")) }', "SELECT p_partkey AS p, l_orderkey AS o, l_quantity AS q FROM part JOIN lineitem ON l_partkey = p_partkey WHERE p_type LIKE 'ECONOMY%' AND p_size = 15 AND l_returnflag = 'R'", "S"),
    _w("S13", fed.tab13, 'SELECT ?o ?s ?q { ?l l:returnflag "A" ; l:supplier ?s ; l:order ?o ; l:quantity ?q . ?s s:nation nat:2 . ?o o:status "F" }', "SELECT o_orderkey AS o, s_suppkey AS s, l_quantity AS q FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey WHERE l_returnflag = 'A' AND s_nationkey = 2 AND o_orderstatus = 'F'", "S"),
    _w("S14", fed.tab13, 'SELECT ?o ?c ?e { ?o o:customer ?c . ?c c:segment "MACHINERY" . ?e e:user ?c ; e:type "purchase" ; e:value ?v . FILTER(?v > 100) }', "SELECT o_orderkey AS o, c_custkey AS c, event_id AS e FROM orders JOIN customer ON c_custkey = o_custkey JOIN events ON user_id = c_custkey WHERE c_mktsegment = 'MACHINERY' AND event_type = 'purchase' AND value > 100", "S"),
    # complex
    _w("C1", fed.tab13, 'SELECT ?o ?c ?s ?n { ?l l:order ?o ; l:supplier ?s . ?o o:customer ?c ; o:date ?t . ?c c:nation ?n . ?s s:nation ?n . ?n n:region ?r . ?r rdfs:label "ASIA" . FILTER(YEAR(?t) = 1996) }', "SELECT o_orderkey AS o, c_custkey AS c, s_suppkey AS s, n_nationkey AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey AND s_nationkey = c_nationkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA' AND year(o_orderdate) = 1996", "C"),
    _w("C2", fed.tab13, 'SELECT ?p ?s ?m { ?p p:brand "Brand#2" ; p:size 11 . ?l l:part ?p ; l:returnflag "R" ; l:supplier ?s . ?s rdfs:label ?m }', "SELECT p_partkey AS p, s_suppkey AS s, s_name AS m FROM part JOIN lineitem ON l_partkey = p_partkey JOIN supplier ON s_suppkey = l_suppkey WHERE p_brand = 'Brand#2' AND p_size = 11 AND l_returnflag = 'R'", "C"),
    _w("C3", fed.tab13, 'SELECT ?c ?e { ?c c:nation nat:3 . OPTIONAL { ?e e:user ?c ; e:type "error" } }', "SELECT c_custkey AS c, event_id AS e FROM customer LEFT JOIN events ON user_id = c_custkey AND event_type = 'error' WHERE c_nationkey = 3", "C"),
    _w("C4", fed.tab13, "SELECT ?o ?n ?p ?s ?x ?b ?m { ?l l:order ?o ; l:linenumber ?n ; l:part ?p ; l:supplier ?s ; l:extendedprice ?x ; l:shipdate ?d . ?p p:brand ?b . ?s rdfs:label ?m } ORDER BY ?o ?n ?p ?s ?x ?d LIMIT 50", "SELECT l_orderkey AS o, l_linenumber AS n, l_partkey AS p, l_suppkey AS s, l_extendedprice AS x, p_brand AS b, s_name AS m FROM lineitem JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate LIMIT 50", "C"),
    _w("C5", fed.tab13, "SELECT ?d ?i { ?d d:text ?t . ?i b:text ?x . FILTER(CONTAINS(?t, ?x)) }", "SELECT doc_id AS d, item_id AS i FROM documents d, benchmark b WHERE contains(d.text, b.text)", "C"),
    _w("C6", fed.tab13, "SELECT DISTINCT ?b ?n { ?l l:part ?p ; l:supplier ?s . ?p p:brand ?b . ?s s:nation ?n }", "SELECT DISTINCT p_brand AS b, s_nationkey AS n FROM lineitem JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey", "C"),
    _w("C7", fed.tab13, "SELECT ?m { { ?c c:nation nat:7 ; rdfs:label ?m } UNION { ?s s:nation nat:7 ; rdfs:label ?m } }", "SELECT c_name AS m FROM customer WHERE c_nationkey = 7 UNION ALL SELECT s_name FROM supplier WHERE s_nationkey = 7", "C"),
    _w("C8", fed.tab13, 'SELECT ?p ?n ?m { ?p p:brand ?b ; rdfs:label ?n . FILTER(REGEX(?n, "^red")) OPTIONAL { ?l l:part ?p ; l:discount ?x ; l:supplier ?s . ?s rdfs:label ?m . FILTER(?x > 0.08) } }', "SELECT p_partkey AS p, p_name AS n, s_name AS m FROM part LEFT JOIN (lineitem JOIN supplier ON s_suppkey = l_suppkey AND l_discount > 0.08) ON l_partkey = p_partkey WHERE regexp_matches(p_name, '^red')", "C"),
    _w("C9", fed.tab13, 'SELECT ?o ?c ?s ?p { ?l l:order ?o ; l:part ?p ; l:supplier ?s . ?o o:customer ?c . ?c c:nation ?n . ?n n:region ?r . ?r rdfs:label "EUROPE" . ?s s:nation ?n2 . ?n2 n:region ?r2 . ?r2 rdfs:label "ASIA" . ?p p:size ?z . FILTER(?z < 5) }', "SELECT o_orderkey AS o, c_custkey AS c, s_suppkey AS s, p_partkey AS p FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation n ON n.n_nationkey = c_nationkey JOIN region r ON r.r_regionkey = n.n_regionkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation n2 ON n2.n_nationkey = s_nationkey JOIN region r2 ON r2.r_regionkey = n2.n_regionkey JOIN part ON p_partkey = l_partkey WHERE r.r_name = 'EUROPE' AND r2.r_name = 'ASIA' AND p_size < 5", "C"),
    _w("C10", fed.tab13, "SELECT ?o ?p { ?o ?p ?x . ?o o:customer cust:3 }", "SELECT o_orderkey AS o, unnest(['o:status', 'o:totalprice', 'o:date', 'o:priority', 'o:customer']) AS p FROM orders WHERE o_custkey = 3", "C"),
    # large
    _w("B1", fed.tab13, 'SELECT ?o ?p ?s { { ?l l:returnflag "A" ; l:order ?o ; l:part ?p ; l:supplier ?s . ?p p:size ?z . ?s s:nation ?n } UNION { ?l l:returnflag "R" ; l:order ?o ; l:part ?p ; l:supplier ?s . ?p p:size ?z . ?s s:nation ?n } }', "SELECT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem WHERE l_returnflag IN ('A', 'R')", "B"),
    _w("B2", fed.tab13, "SELECT ?o ?c ?q ?n { ?l l:order ?o ; l:quantity ?q . ?o o:customer ?c . ?c rdfs:label ?n }", "SELECT l_orderkey AS o, o_custkey AS c, l_quantity AS q, c_name AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey", "B"),
    _w("B3", fed.tab13, "SELECT ?e ?c ?o { ?e e:user ?c . ?c c:segment ?g . ?o o:customer ?c }", "SELECT event_id AS e, user_id AS c, o_orderkey AS o FROM events JOIN orders ON o_custkey = user_id", "B"),
    _w("B4", fed.tab13, "SELECT ?o ?x ?y { ?a l:order ?o ; l:extendedprice ?x . ?b l:order ?o ; l:extendedprice ?y }", "SELECT a.l_orderkey AS o, a.l_extendedprice AS x, b.l_extendedprice AS y FROM lineitem a JOIN lineitem b ON b.l_orderkey = a.l_orderkey", "B"),
    _w("B5", fed.tab13, "SELECT ?s ?c { ?s s:acctbal ?x . ?c c:acctbal ?y . FILTER(ABS(?x - ?y) < 5) }", "SELECT s_suppkey AS s, c_custkey AS c FROM supplier, customer WHERE abs(s_acctbal - c_acctbal) < 5", "B"),
    _w("B6", fed.tab13, 'SELECT ?p ?e { ?p p:type ?t ; p:size ?z . ?e e:k ?k . FILTER(?z = ?k && STRSTARTS(?t, "PROMO")) }', "SELECT p_partkey AS p, event_id AS e FROM part JOIN events ON p_size = CAST(json_extract_string(props, '$.k') AS INT) WHERE p_type LIKE 'PROMO%'", "B"),
    _w("B7", fed.tab13, "SELECT ?d ?t ?q ?k ?h { ?d d:text ?t . OPTIONAL { ?b lab:doc ?d ; lab:quality ?q } OPTIONAL { ?v owl:sameAs ?d ; v:label ?k } OPTIONAL { ?g rdfs:seeAlso ?d ; pg:html ?h } }", "SELECT d.doc_id AS d, d.text AS t, l.quality AS q, e.label AS k, p.html AS h FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id LEFT JOIN embeddings e ON e.vec_id = d.doc_id LEFT JOIN pages p ON p.page_id = d.doc_id", "B"),
    _w("B8", fed.tab13, "SELECT ?o ?c ?p ?s ?m ?k { ?l l:order ?o ; l:part ?p ; l:supplier ?s . ?o o:customer ?c . ?c c:nation ?n . ?s s:nation ?n2 . ?n rdfs:label ?m . ?n2 rdfs:label ?k . ?p p:brand ?b }", "SELECT l_orderkey AS o, o_custkey AS c, l_partkey AS p, l_suppkey AS s, n.n_name AS m, n2.n_name AS k FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation n ON n.n_nationkey = c_nationkey JOIN nation n2 ON n2.n_nationkey = s_nationkey", "B"),
    # log queries over sixteen remote endpoints
    _w("R1", _uni(16, True), "SELECT ?p ?o { cust:3 ?p ?o }", "SELECT unnest(['rdfs:label', 'c:acctbal', 'c:segment', 'c:nation']) AS p, unnest([c_name, CAST(c_acctbal AS VARCHAR), c_mktsegment, 'nat/' || c_nationkey]) AS o FROM customer WHERE c_custkey = 3", "R"),
    _w("R2", _uni(16, True), "SELECT ?o ?c ?m { ?l l:part part:10 ; l:order ?o . ?o o:customer ?c . ?c c:nation ?n . ?n n:region ?r . ?r rdfs:label ?m }", "SELECT o_orderkey AS o, c_custkey AS c, r_name AS m FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE l_partkey = 10", "R"),
    _w("R3", _uni(16, True), "SELECT ?s ?b ?o { ?s s:acctbal ?b . FILTER(?b > 5000) OPTIONAL { ?l l:supplier ?s ; l:discount ?x ; l:quantity ?q ; l:order ?o . FILTER(?x > 0.09 && ?q >= 49) } }", "SELECT s_suppkey AS s, s_acctbal AS b, l_orderkey AS o FROM supplier LEFT JOIN lineitem ON l_suppkey = s_suppkey AND l_discount > 0.09 AND l_quantity >= 49 WHERE s_acctbal > 5000", "R"),
    _w("R4", _uni(16, True), 'SELECT ?e ?n { { ?e e:type "click" ; e:value ?v ; e:user ?c . ?c rdfs:label ?n . FILTER(?v > 150) } UNION { ?e e:type "error" ; e:value ?v ; e:user ?c . ?c rdfs:label ?n . FILTER(?v > 150) } }', "SELECT event_id AS e, c_name AS n FROM events JOIN customer ON c_custkey = user_id WHERE event_type IN ('click', 'error') AND value > 150", "R"),
    _w("R5", _GEO13, 'SELECT ?d ?g { ?d d:source "src0" ; d:lang ?g . ?b lab:doc ?d ; lab:quality 1 }', "SELECT d.doc_id AS d, lang AS g FROM documents d JOIN labels l ON l.doc_id = d.doc_id WHERE source = 'src0' AND quality = 1", "R"),
]
BY_NAME = {w.name: w for w in WORKLOADS}
