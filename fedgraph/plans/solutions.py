"""Joins of solutions in which a variable may be unbound (null).

Two solutions are compatible if each shared variable is equal or unbound in one of them. Variables that
both sides always bind are plain join keys; the others are tested on top of those. Without any plain key the rows are
split by whether they bind a variable, so that those that do still meet in an equi-join.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import to_column
from .algebra import Expr
from .views import join_on


class Solutions:
    """Rows with one column a variable; ``maybe`` are the variables that a row may leave unbound."""

    def __init__(self, df: DataFrame, names: Iterable[str], maybe: Iterable[str] = ()):
        self.df, self.names, self.maybe = df, set(names), set(maybe)

    def where(self, filters: Iterable[Expr]) -> Solutions:
        df = self.df
        for f in filters:
            df = df.where(condition(f, {v: F.col(v) for v in self.names}))
        return Solutions(df, self.names, self.maybe)

    def project(self, names: Iterable[str]) -> Solutions:
        keep = sorted(self.names & set(names))
        return Solutions(self.df.select(*keep), keep, self.maybe & set(keep))


def condition(f: Expr, columns: dict[str, Column]) -> Column:
    """A filter; a variable that no row binds is null."""
    return to_column(f, {v: columns.get(v, F.lit(None)) for v in f.vars()})


def union(parts: list[Solutions]) -> Solutions:
    names = set().union(*(p.names for p in parts))
    df = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (p.df for p in parts))
    return Solutions(df, names, {v for v in names if any(v not in p.names or v in p.maybe for p in parts)})


def _theirs(v: str) -> str:
    return f"__r_{v}"


def _meet(a: Solutions, b: Solutions, filters: list[Expr], how: str, extra: Column | None = None) -> DataFrame:
    """All columns of both, shared ones of ``b`` under other names, joined where they are compatible and the filters hold."""
    shared = a.names & b.names
    loose = sorted(shared & (a.maybe | b.maybe))
    right = b.df.select(*(F.col(v).alias(_theirs(v)) if v in shared else F.col(v) for v in sorted(b.names)))
    columns = {v: F.col(v) for v in a.names | b.names} | {v: F.coalesce(F.col(v), F.col(_theirs(v))) for v in loose}
    tests = [condition(f, columns) for f in filters] + ([extra] if extra is not None else [])
    equal = [F.col(v) == F.col(_theirs(v)) for v in sorted(shared - set(loose))]

    def join(x: DataFrame, y: DataFrame, sure: list[Column], left: list[str]) -> DataFrame:
        either = [F.col(v).isNull() | F.col(_theirs(v)).isNull() | (F.col(v) == F.col(_theirs(v))) for v in left]
        return x.join(y, reduce(lambda c, d: c & d, [*sure, *either, *tests], F.lit(True)), how)

    def split(x: DataFrame, y: DataFrame, left: list[str]) -> list[DataFrame]:
        if not left:
            return [join(x, y, [], [])]
        v, rest = left[0], left[1:]
        mine, other = F.col(v), F.col(_theirs(v))
        both = join(x.where(mine.isNotNull()), y.where(other.isNotNull()), [mine == other], rest)
        return [both, *split(x.where(mine.isNull()), y, rest), *split(x.where(mine.isNotNull()), y.where(other.isNull()), rest)]

    if equal or not loose:
        return join(a.df, right, equal, loose)
    return reduce(lambda x, y: x.unionByName(y), split(a.df, right, loose))


def _merged(df: DataFrame, a: Solutions, b: Solutions) -> DataFrame:
    """One column a variable: the value of whichever side binds it."""
    loose = a.names & b.names & (a.maybe | b.maybe)
    return df.select(*(F.coalesce(F.col(v), F.col(_theirs(v))).alias(v) if v in loose else F.col(v) for v in sorted(a.names | b.names)))


def inner(a: Solutions, b: Solutions, hint: str | None = None) -> Solutions:
    shared = a.names & b.names
    names, maybe = a.names | b.names, (a.maybe - b.names) | (b.maybe - a.names) | (a.maybe & b.maybe)
    if not shared & (a.maybe | b.maybe):
        return Solutions(join_on(a.df, b.df, sorted(shared), hint=hint), names, maybe)
    return Solutions(_merged(_meet(a, b, [], "inner"), a, b), names, maybe)


def _matched(a: Solutions, b: Solutions, filters: list[Expr], extra: Column | None = None) -> tuple[DataFrame, list[str]]:
    """The distinct values, as ``__k_`` columns, of what decides on a match in ``a``, of its rows that have one in ``b``."""
    used = set().union(set(), *(f.vars() for f in filters))
    keys = sorted(a.names & (b.names | used))
    mine = a.df.select(*keys).distinct().select(*keys, *(F.col(v).alias(f"__k_{v}") for v in keys))
    found = _meet(Solutions(mine, keys, a.maybe & set(keys)), b.project(set(keys) | used), filters, "inner", extra)
    return found.select(*(f"__k_{v}" for v in keys)).distinct(), keys


def _keep(a: Solutions, matched: DataFrame, keys: list[str], how: str) -> DataFrame:
    return a.df.join(matched, reduce(lambda c, d: c & d, (a.df[v].eqNullSafe(matched[f"__k_{v}"]) for v in keys), F.lit(True)), how)


def optional(a: Solutions, b: Solutions, filters: list[Expr]) -> Solutions:
    """Every row of ``a``, with what is compatible in ``b`` and passes the filters, if anything."""
    shared = a.names & b.names
    loose = shared & (a.maybe | b.maybe)
    names, maybe = a.names | b.names, a.maybe | b.maybe | (b.names - a.names)
    maybe -= a.names - a.maybe
    if not loose and not filters and shared:
        return Solutions(join_on(a.df, b.df, sorted(shared), "left"), names, maybe)
    if shared - loose or not shared:
        return Solutions(_merged(_meet(a, b, filters, "left"), a, b), names, maybe)
    found = _merged(_meet(a, b, filters, "inner"), a, b)
    alone = _keep(a, *_matched(a, b, filters), "left_anti")
    return Solutions(found.unionByName(alone, allowMissingColumns=True), names, maybe)


def exists(a: Solutions, b: Solutions, filters: list[Expr], positive: bool) -> Solutions:
    """The rows of ``a`` for which ``b`` has, or hasn't, a compatible row that passes the filters."""
    how, shared = "left_semi" if positive else "left_anti", a.names & b.names
    if not filters and not shared:
        df = a.df.join(b.df.select(F.lit(1).alias("__any")).limit(1), F.lit(True), how)
    elif not filters and not shared & (a.maybe | b.maybe):
        df = a.df.join(b.df.select(*sorted(shared)).distinct(), sorted(shared), how)
    else:
        df = _keep(a, *_matched(a, b, filters), how)
    return Solutions(df, a.names, a.maybe)


def minus(a: Solutions, b: Solutions) -> Solutions:
    """The rows of ``a`` without a compatible row in ``b`` that binds one of its variables too."""
    shared = a.names & b.names
    loose = shared & (a.maybe | b.maybe)
    if not shared:
        return a
    if not loose:
        return exists(a, b, [], False)
    touch = None if shared - loose else reduce(lambda c, d: c | d, (F.col(v).isNotNull() & F.col(_theirs(v)).isNotNull() for v in sorted(loose)))
    return Solutions(_keep(a, *_matched(a, b.project(shared), [], touch), "left_anti"), a.names, a.maybe)
