"""Queries as data: terms, triple patterns, groups and expressions."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any


@dataclass(frozen=True)
class Var:
    name: str

    def __str__(self) -> str:
        return f"?{self.name}"


@dataclass(frozen=True)
class Const:
    """A literal, or with a domain the key of an entity (``cust/17``)."""

    value: Any
    domain: str | None = None

    def __str__(self) -> str:
        return f"{self.domain}/{self.value}" if self.domain else repr(self.value)


Term = Var | Const


@dataclass(frozen=True)
class Pattern:
    """A triple pattern. ``p`` is the name of a predicate or a variable; a class is a constant object of ``rdf:type``."""

    s: Term
    p: str | Var
    o: Term

    def vars(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(t.name for t in (self.s, self.p, self.o) if isinstance(t, Var)))

    def role(self, var: str) -> str:
        """Where a variable stands: subj, obj or pred (the first that holds)."""
        return "subj" if self.s == Var(var) else "obj" if self.o == Var(var) else "pred"

    def __str__(self) -> str:
        return f"{self.s} {self.p} {self.o}"


@dataclass(frozen=True)
class Expr:
    """An operator or function with arguments; ``var`` and ``lit`` are the leaves."""

    op: str
    args: tuple = ()

    def vars(self) -> set[str]:
        if self.op == "var":
            return {self.args[0]}
        return set().union(*(a.vars() for a in self.args if isinstance(a, Expr))) if self.args else set()

    def conjuncts(self) -> list[Expr]:
        return [c for a in self.args for c in a.conjuncts()] if self.op == "&&" else [self]


@dataclass
class Group:
    patterns: list[Pattern] = field(default_factory=list)
    filters: list[Expr] = field(default_factory=list)
    optionals: list[Group] = field(default_factory=list)
    unions: list[list[Group]] = field(default_factory=list)
    minus: list[Group] = field(default_factory=list)
    exists: list[tuple[bool, Group]] = field(default_factory=list)  #: (wanted or not, group)
    binds: list[tuple[str, Expr]] = field(default_factory=list)
    values: list[tuple[tuple[str, ...], list[tuple]]] = field(default_factory=list)


@dataclass
class Query:
    group: Group
    select: list[str] | None = None  #: None: all variables
    aggregates: dict[str, Expr] = field(default_factory=dict)
    group_by: list[str] = field(default_factory=list)
    having: list[Expr] = field(default_factory=list)
    distinct: bool = False
    order: list[tuple[str, bool]] = field(default_factory=list)  #: (variable, ascending)
    limit: int | None = None
    offset: int = 0
    ask: bool = False

    # a builder of the same IR: Query.where(...).filter(...).take(10)
    @staticmethod
    def where(*patterns: tuple | Pattern) -> Query:
        return Query(Group([p if isinstance(p, Pattern) else Pattern(term(p[0]), p[1] if not str(p[1]).startswith("?") else Var(p[1][1:]), term(p[2])) for p in patterns]))

    def filter(self, text: str) -> Query:
        from .sparql import parse_expression

        self.group.filters += parse_expression(text).conjuncts()
        return self

    def optional(self, *patterns: tuple) -> Query:
        self.group.optionals.append(Query.where(*patterns).group)
        return self

    def project(self, *names: str) -> Query:
        self.select = list(names)
        return self

    def take(self, n: int) -> Query:
        self.limit = n
        return self


def term(x: Any) -> Term:
    """``"?x"`` is a variable, ``("cust", 3)`` an entity, all else a literal."""
    if isinstance(x, (Var, Const)):
        return x
    if isinstance(x, str) and x.startswith("?"):
        return Var(x[1:])
    if isinstance(x, tuple):
        return Const(x[1], x[0])
    return Const(x)


def components(patterns: list[Pattern]) -> list[list[int]]:
    """Indexes of the patterns of each connected part of the query graph; constants connect nothing."""
    left, out = set(range(len(patterns))), []
    while left:
        part, todo = set(), {min(left)}
        while todo:
            i = todo.pop()
            part.add(i)
            todo |= {j for j in left - part if set(patterns[i].vars()) & set(patterns[j].vars())}
        left -= part
        out.append(sorted(part))
    return out
