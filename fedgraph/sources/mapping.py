"""How tables read as triples: every row is a subject, every column a predicate."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Entity:
    """Rows of a table. ``key`` and the objects are SQL over its columns; an object's domain is None for literals."""

    table: str
    domain: str
    cls: str
    key: str
    objects: dict[str, tuple[str, str | None]]

    def subject(self) -> Column:
        return F.expr(self.key)

    def object(self, predicate: str) -> Column:
        return F.expr(self.objects[predicate][0])

    def __hash__(self) -> int:
        return hash(self.table)


def _entity(table: str, domain: str, cls: str, key: str, literals: dict[str, str], links: dict[str, tuple[str, str]] | None = None) -> Entity:
    return Entity(table, domain, cls, key, {p: (c, None) for p, c in literals.items()} | (links or {}))


#: Lines have no shorter key: order and number repeat.
LINE_KEY = "struct(l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate)"

ENTITIES = [
    _entity("region", "reg", "Region", "r_regionkey", {"rdfs:label": "r_name"}),
    _entity("nation", "nat", "Nation", "n_nationkey", {"rdfs:label": "n_name"}, {"n:region": ("n_regionkey", "reg")}),
    _entity("customer", "cust", "Customer", "c_custkey", {"rdfs:label": "c_name", "c:acctbal": "c_acctbal", "c:segment": "c_mktsegment"}, {"c:nation": ("c_nationkey", "nat")}),
    _entity("supplier", "supp", "Supplier", "s_suppkey", {"rdfs:label": "s_name", "s:acctbal": "s_acctbal"}, {"s:nation": ("s_nationkey", "nat")}),
    _entity("part", "part", "Part", "p_partkey", {"rdfs:label": "p_name", "p:brand": "p_brand", "p:type": "p_type", "p:size": "p_size", "p:retailprice": "p_retailprice"}),
    _entity("orders", "ord", "Order", "o_orderkey", {"o:status": "o_orderstatus", "o:totalprice": "o_totalprice", "o:date": "o_orderdate", "o:priority": "o_orderpriority"}, {"o:customer": ("o_custkey", "cust")}),
    _entity("lineitem", "line", "Line", LINE_KEY, {f"l:{c}": f"l_{c}" for c in ("quantity", "extendedprice", "discount", "tax", "returnflag", "linestatus", "shipdate", "linenumber")}, {"l:order": ("l_orderkey", "ord"), "l:part": ("l_partkey", "part"), "l:supplier": ("l_suppkey", "supp"), "l:buyer": ("l_buyer", "cust")}),
    _entity("events", "evt", "Event", "event_id", {"e:ts": "ts", "e:type": "event_type", "e:value": "value", "e:k": "cast(get_json_object(props, '$.k') as int)"}, {"e:user": ("user_id", "cust")}),
    _entity("documents", "doc", "Document", "doc_id", {"d:text": "text", "d:lang": "lang", "d:source": "source", "d:nchars": "n_chars"}),
    _entity("labels", "lab", "Label", "doc_id", {"lab:quality": "quality", "lab:toxic": "toxic"}, {"lab:doc": ("doc_id", "doc")}),
    _entity("embeddings", "vec", "Vector", "vec_id", {"v:label": "label", "v:embedding": "embedding"}, {"owl:sameAs": ("vec_id", "doc")}),
    _entity("pages", "page", "Page", "page_id", {"pg:url": "url", "pg:html": "html"}, {"rdfs:seeAlso": ("page_id", "doc")}),
    _entity("benchmark", "item", "Item", "item_id", {"b:text": "text"}),
    _entity("conversations", "turn", "Turn", "struct(conv_id, turn)", {"t:role": "role", "t:text": "text", "t:no": "turn"}, {"t:conv": ("conv_id", "doc")}),
]
BY_TABLE = {e.table: e for e in ENTITIES}
