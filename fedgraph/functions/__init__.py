"""Column functions: SPARQL expressions, terms as text."""

from __future__ import annotations

from collections.abc import Callable, Mapping

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.algebra import Expr

_CALLS: dict[str, Callable[..., Column]] = {
    "=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b,
    "&&": lambda a, b: a & b, "||": lambda a, b: a | b, "!": lambda a: ~a, "neg": lambda a: -a, "in": lambda a, *b: a.isin(*b),
    "+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": lambda a, b: a / b,
    "bound": lambda a: a.isNotNull(), "regex": lambda a, b: F.regexp_like(a, b), "contains": lambda a, b: F.contains(a, b), "strstarts": lambda a, b: F.startswith(a, b), "strends": lambda a, b: F.endswith(a, b),
    "strlen": F.length, "ucase": F.upper, "lcase": F.lower, "substr": lambda a, i, n=2**31 - 1: F.substring(a, i, n), "concat": F.concat, "replace": lambda a, b, c: F.regexp_replace(a, b, c), "str": lambda a: a.cast("string"), "encode_for_uri": F.url_encode,
    "abs": F.abs, "ceil": F.ceil, "floor": F.floor, "round": F.round, "year": F.year, "month": F.month, "day": F.dayofmonth, "hours": F.hour, "md5": F.md5, "sha256": lambda a: F.sha2(a, 256), "coalesce": F.coalesce, "if": lambda c, a, b: F.when(c, a).otherwise(b),
    "isnumeric": lambda a: F.try_to_number(a.cast("string"), F.lit("S999999999999.999999")).isNotNull(), "sameterm": lambda a, b: a.eqNullSafe(b),
    "count": F.count, "count_distinct": F.count_distinct, "sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "sample": lambda a: F.first(a, ignorenulls=True), "group_concat": lambda a, sep=None: F.array_join(F.array_sort(F.collect_list(a)), " "),
}


def to_column(e: Expr, columns: Mapping[str, Column] | None = None) -> Column:
    """The expression over columns named as its variables."""
    if e.op == "var":
        return columns[e.args[0]] if columns else F.col(e.args[0])
    if e.op == "lit":
        return F.lit(e.args[0])
    if e.op not in _CALLS:
        raise ValueError(f"unknown function {e.op}")
    return _CALLS[e.op](*(to_column(a, columns) for a in e.args))


def term_text(domain: str | None, key: Column) -> Column:
    """An entity as ``domain/key``; a literal as its text."""
    return F.concat(F.lit(f"{domain}/"), key.cast("string")) if domain else key.cast("string")


def term_kind(text: Column) -> Column:
    """``iri`` for ``domain/key``, else ``literal``."""
    return F.when(text.rlike(r"^[a-z]+/\S+$"), "iri").otherwise("literal")
