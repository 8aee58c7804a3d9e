"""Patterns bound to a federation, and the DataFrames behind them.

A pattern's view has the endpoint and one column a variable. Patterns of one
subject in one table are a star: one projection of the table, without a join.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import term_text, to_column
from ..sources.federation import Federation
from ..sources.mapping import Entity
from .algebra import Const, Expr, Pattern, Term, Var


@dataclass
class Bound:
    """The patterns of a group, the entities that each can match, and how each variable is written."""

    fed: Federation
    patterns: list[Pattern]
    entities: list[list[Entity]]
    text: set[str]  #: variables over several domains: written as text
    filters: list[Expr]

    def of(self, i: int) -> list[Expr]:
        """The filters that need variables of pattern i only."""
        own = set(self.patterns[i].vars())
        return [f for f in self.filters if f.vars() and f.vars() <= own]


def _has(e: Entity, p: Pattern) -> bool:
    if isinstance(p.p, Var):
        return True
    if p.p == "rdf:type":
        return isinstance(p.o, Var) or p.o.value == e.cls
    return p.p in e.objects


def _object_domains(e: Entity, p: Pattern) -> set[str | None]:
    if isinstance(p.p, Var):
        return {d for _, d in e.objects.values()}
    return {None} if p.p == "rdf:type" else {e.objects[p.p][1]}


def bind(fed: Federation, patterns: list[Pattern], filters: list[Expr] = (), hints: dict[str, set] | None = None) -> Bound:
    """Which entities each pattern can match, by predicate and by the domains that its variables can have."""
    options = [[e for e in fed.entities if _has(e, p)] for p in patterns]
    domains: dict[str, set] = dict(hints or {})
    while True:
        before = [len(o) for o in options], {v: len(d) for v, d in domains.items()}
        for i, p in enumerate(patterns):
            ok = []
            for e in options[i]:
                s_ok = e.domain in domains.get(p.s.name, {e.domain}) if isinstance(p.s, Var) else p.s.domain == e.domain
                objects = _object_domains(e, p)
                o_ok = bool(objects & domains.get(p.o.name, objects)) if isinstance(p.o, Var) else isinstance(p.p, Var) or p.p == "rdf:type" or p.o.domain in objects
                if s_ok and o_ok:
                    ok.append(e)
            options[i] = ok
            if isinstance(p.s, Var):
                mine = {e.domain for e in ok}
                domains[p.s.name] = domains.get(p.s.name, mine) & mine
            if isinstance(p.o, Var):
                mine = set().union(*(_object_domains(e, p) for e in ok)) if ok else set()
                domains[p.o.name] = domains.get(p.o.name, mine) & mine
        if before == ([len(o) for o in options], {v: len(d) for v, d in domains.items()}):
            break
    text = {v for v, d in domains.items() if len(d) > 1} | {p.o.name for p in patterns if isinstance(p.p, Var) and isinstance(p.o, Var)}
    return Bound(fed, list(patterns), options, text, list(filters))


def _write(b: Bound, t: Term, column: Column, domain: str | None) -> Column:
    return term_text(domain, column) if isinstance(t, Var) and t.name in b.text else column


def _parts(b: Bound, i: int, e: Entity) -> list[tuple[Column, Column, Column]]:
    """(subject, predicate name, object) of pattern i over an entity's table: one for each predicate it can be."""
    p = b.patterns[i]
    s = _write(b, p.s, e.subject(), e.domain)
    if isinstance(p.p, Var):
        return [(s, F.lit(name), _write(b, p.o, e.object(name), domain)) for name, (_, domain) in e.objects.items()]
    if p.p == "rdf:type":
        return [(s, F.lit("rdf:type"), F.lit(e.cls))]
    return [(s, F.lit(p.p), _write(b, p.o, e.object(p.p), e.objects[p.p][1]))]


def _match(b: Bound, i: int, e: Entity, s: Column, name: Column, o: Column, constants: bool = True, filters: bool = True) -> tuple[Column, dict[str, Column]]:
    """The condition under which a row matches pattern i, and the columns of its variables."""
    p = b.patterns[i]
    found: dict[str, Column] = {}
    test = s.isNotNull() & o.isNotNull()
    for t, c in ((p.s, s), (p.p if isinstance(p.p, Var) else None, name), (p.o, o)):
        if isinstance(t, Var):
            if t.name in found:
                test &= found[t.name] == c
            else:
                found[t.name] = c
        elif isinstance(t, Const) and constants and t.domain != "class":
            value = f"{t.domain}/{t.value}" if t.domain and isinstance(p.p, Var) and t is p.o else t.value
            test &= c == F.lit(value)
    if filters:
        for f in b.of(i):
            test &= to_column(f, found)
    return test, found


def view(b: Bound, i: int) -> DataFrame:
    """ep and the variables of pattern i."""
    out = []
    for e in b.entities[i]:
        table = b.fed.table(e.table)
        for s, name, o in _parts(b, i, e):
            test, found = _match(b, i, e, s, name, o)
            out.append(table.where(test).select("ep", *(c.alias(v) for v, c in found.items())))
    if not out:
        columns = ", ".join(f"{v} string" for v in b.patterns[i].vars())
        return b.fed.spark.createDataFrame([], "ep int" + (f", {columns}" if columns else ""))
    df = reduce(lambda x, y: x.unionByName(y), out)
    return df.distinct() if b.fed.replicated and len(out) > 1 else df


def stars(b: Bound, members: list[int]) -> list[list[int]]:
    """Groups of patterns of one subject variable in one table; each is one projection."""
    groups: dict[tuple, list[int]] = {}
    for i in members:
        p = b.patterns[i]
        plain = len(b.entities[i]) == 1 and isinstance(p.s, Var) and not isinstance(p.p, Var)
        groups.setdefault((p.s.name, b.entities[i][0].table) if plain else ("alone", i), []).append(i)
    return list(groups.values())


def star_view(b: Bound, group: list[int]) -> DataFrame:
    """ep and the variables of the patterns of a star."""
    if len(group) == 1:
        return view(b, group[0])
    e = b.entities[group[0]][0]
    test, columns = F.lit(True), {}
    for i in group:
        (part,) = _parts(b, i, e)
        own, found = _match(b, i, e, *part)
        test &= own
        for v, c in found.items():
            if v in columns and b.patterns[group[0]].s != Var(v):
                test &= columns[v] == c
            columns.setdefault(v, c)
    return b.fed.table(e.table).where(test).select("ep", *(c.alias(v) for v, c in columns.items()))


def join_on(a: DataFrame, b: DataFrame, keys: list[str], how: str = "inner", hint: str | None = None) -> DataFrame:
    """An equi-join, or a cross join if nothing is shared."""
    if hint:
        b = b.hint(hint)
    return a.join(b, keys, how) if keys else a.crossJoin(b)


def local_join(b: Bound, members: list[int]) -> DataFrame:
    """All patterns of a subquery joined inside each endpoint: every join key has ``ep`` in it."""
    todo = [(g, set().union(*(b.patterns[i].vars() for i in g))) for g in stars(b, members)]
    group, seen = todo.pop(0)
    df = star_view(b, group)
    while todo:
        at = next((k for k, (_, v) in enumerate(todo) if v & seen), 0)
        group, own = todo.pop(at)
        df = df.join(star_view(b, group), ["ep", *sorted(own & seen)])
        seen |= own
    return df


def variables(b: Bound, members) -> list[str]:
    return sorted(set().union(*(b.patterns[i].vars() for i in members)))
