"""Which pairs of patterns can't be joined inside each endpoint.

For each set of variables that two patterns share, every value seen gets a mask a
endpoint: one bit for each pattern that has it there. One aggregation by
(endpoint, value) so answers all checks of the variable.

``paper`` mode compares, at each endpoint, the values of one pattern with those of the
other: object against subject one way, equal roles both ways; constants of
the pattern that is looked up are freed, and type patterns restrict the values. ``exact``
mode asks whether some value has one pattern at one endpoint and the other at another
one: a second aggregation, by value. With n_i and n_j endpoints that have
each and n_ij that have both, that is n_i * n_j > n_ij. ``strict`` mode also calls a pair global if a value that both have is
at several endpoints of either, whether or not that can add answers.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from itertools import combinations

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .algebra import Var
from .cache import PlanCache
from .sources import Counts
from .trace import Trace
from .views import Bound, _match, _parts, stars, view

Pairs = dict[str, set[frozenset[int]]]


def join_entities(b: Bound) -> dict[str, dict[str, list[int]]]:
    """{variable: {role: patterns}} of the variables of more than one pattern."""
    found: dict[str, dict[str, list[int]]] = defaultdict(lambda: {"subj": [], "obj": [], "pred": []})
    for i, p in enumerate(b.patterns):
        for v in p.vars():
            found[v][p.role(v)].append(i)
    return {v: r for v, r in found.items() if sum(map(len, r.values())) > 1}


def gjv_by_sources(b: Bound, counts: Counts) -> Pairs:
    """Pairs whose lists of endpoints differ: global without a check."""
    out: Pairs = defaultdict(set)
    for v, roles in join_entities(b).items():
        for i, j in combinations(sorted(sum(roles.values(), [])), 2):
            if set(counts[i]) != set(counts[j]):
                out[v].add(frozenset((i, j)))
    return out


def _in_star(b: Bound, i: int) -> list[int]:
    """The other patterns on the rows of pattern i: a row that fails one of them answers nothing."""
    return next((g for g in stars(b, range(len(b.patterns))) if i in g and len(b.entities[i]) == 1), [i])


def _smallest(b: Bound, counts: Counts, members: list[int], most: int = 100_000) -> int | None:
    """The member with the fewest rows by the counts of its star, if those are few."""
    least = {i: min(sum(counts[k].values()) for k in _in_star(b, i)) for i in members}
    i = min(members, key=least.__getitem__)
    return i if least[i] <= most else None


def masks(b: Bound, names: tuple[str, ...], members: Iterable[int], free: bool = False, counts: Counts | None = None) -> DataFrame:
    """(ep, v, mask): for each value of the variables the patterns that have it at the endpoint.

    Bit k is the k-th member; with ``free`` bit 16 + k tells of the member without its constants. With ``counts`` values
    that no answer can have are left out: a pattern's rows must pass the other patterns on their subject, and
    all members must have the value, so it is one of those of the smallest member (broadcast, its counted rows are few).
    """
    members = list(members)
    few = _smallest(b, counts, members) if counts and len(members) > 1 else None
    per_table: dict[tuple, list] = defaultdict(list)
    for k, i in enumerate(members):
        for e in b.entities[i]:
            for n, part in enumerate(_parts(b, i, e)):
                test, found = _match(b, i, e, *part)
                for k_ in _in_star(b, i) if counts else []:
                    test &= _match(b, k_, e, *_parts(b, k_, e)[0])[0]
                own = [F.when(test, F.lit(1 << k)).otherwise(F.lit(0))]
                if free:
                    loose, _ = _match(b, i, e, *part, constants=False, filters=False)
                    own.append(F.when(loose, F.lit(1 << (16 + k))).otherwise(F.lit(0)))
                where = tuple(b.patterns[i].role(v) + (str(n) if b.patterns[i].role(v) != "subj" else "") + ("" if b.patterns[i].role(v) == "subj" else str(i)) for v in names)
                per_table[e.table, where].append((own, tuple(found[v] for v in names)))
    out = []
    for (t, _), rows in per_table.items():
        bits = [x for own, _ in rows for x in own]
        value = F.struct(*(c.alias(v) for c, v in zip(rows[0][1], names, strict=True)))
        out.append(b.fed.table(t).select("ep", value.alias("v"), reduce(lambda x, y: x.bitwiseOR(y), bits).alias("mask")).where("mask > 0"))
    df = reduce(lambda x, y: x.unionByName(y), out)
    if few is not None:
        df = df.join(F.broadcast(masks(b, names, [few], counts=counts).select("v").distinct()), "v", "left_semi")
    return df.groupBy("ep", "v").agg(F.bit_or("mask").alias("mask"))


def _has(k: int):
    return F.col("mask").bitwiseAND(F.lit(1 << k)) > 0


def _violations(b: Bound, names: tuple[str, ...], members: list[int], pairs: list[tuple[int, int]], mode: str, counts: Counts | None = None, by_type: bool = True) -> set[frozenset[int]]:
    at = {i: k for k, i in enumerate(members)}
    table = masks(b, names, members, free=mode == "paper", counts=None if mode == "paper" else counts)
    if mode != "paper":
        used = sorted({i for p in pairs for i in p})
        sums = table.groupBy("v").agg(*(F.count_if(_has(at[i])).alias(f"n{i}") for i in used), *(F.count_if(_has(at[i]) & _has(at[j])).alias(f"n{i}_{j}") for i, j in pairs))
        many = lambda i, j: F.col(f"n{i}") * F.col(f"n{j}") > (F.col(f"n{i}_{j}") if mode == "exact" else F.lit(1))
        apart = lambda i, j: many(i, j) if mode == "exact" else many(i, j) | (F.col(f"n{i}") * F.col(f"n{j}") > F.col(f"n{i}_{j}"))
        row = sums.agg(*(F.coalesce(F.max(apart(i, j)), F.lit(False)).alias(f"p{k}") for k, (i, j) in enumerate(pairs))).first()
    else:
        tests = []
        for i, j in pairs:
            ri, rj = (b.patterns[x].role(names[0]) for x in (i, j))
            forward = _has(at[i]) & ~_has(16 + at[j])
            back = _has(at[j]) & ~_has(16 + at[i])
            types = [_has(16 + at[k]) for k in members if by_type and b.patterns[k].p == "rdf:type" and b.patterns[k].s == Var(names[0]) and k not in (i, j)]
            test = forward if (ri, rj) == ("obj", "subj") else back if (ri, rj) == ("subj", "obj") else forward | back
            for t in types:
                test &= t
            tests.append(test)
        row = table.agg(*(F.coalesce(F.bool_or(t), F.lit(False)).alias(f"p{k}") for k, t in enumerate(tests))).first()
    return {frozenset(p) for k, p in enumerate(pairs) if row[k]}


def check_pair(b: Bound, i: int, j: int, var: str) -> DataFrame:
    """(ep, v): values of ``var`` in pattern i without pattern j at the endpoint, by an anti-join: the plain form of a check."""
    left, right = (view(b, x).select("ep", F.col(var).alias("v")) for x in (i, j))
    return left.distinct().join(right.distinct(), ["ep", "v"], "left_anti")


def detect_gjv(b: Bound, counts: Counts, trace: Trace, cache: PlanCache, mode: str = "exact", scope: str = "pair", slots: int = 4, by_type: bool = True) -> Pairs:
    """{variable: pairs} of the global join variables.

    One job a variable, several at once. Pairs at one common endpoint are local without a check.
    """
    with trace.phase("analysis"):
        out = gjv_by_sources(b, counts)
        roles = join_entities(b)
        tasks: dict[tuple[str, ...], list[tuple[int, int]]] = defaultdict(list)
        for v, r in roles.items():
            own = sorted(sum(r.values(), []))
            mixed = bool(r["subj"]) and bool(r["obj"])
            trace.check_bound += len(b.patterns) ** 2
            for i, j in combinations(own, 2):
                if frozenset((i, j)) in out[v] or len(counts[i]) < 2:
                    continue
                if mode == "paper" and mixed and b.patterns[i].role(v) == b.patterns[j].role(v):
                    continue
                both = tuple(sorted(set(b.patterns[i].vars()) & set(b.patterns[j].vars())))
                tasks[(v,) if mode == "paper" else both].append((i, j))
        tasks = {k: sorted(set(p)) for k, p in tasks.items()}
        versions = tuple(b.fed.version(ep) for ep in range(b.fed.endpoints))

        def run(task: tuple[tuple[str, ...], list[tuple[int, int]]]) -> tuple[tuple[str, ...], set[frozenset[int]]]:
            names, pairs = task
            every = {i for v in names for i in sum(roles[v].values(), [])} if mode == "paper" else set()
            members = sorted({i for p in pairs for i in p} | every)
            key = (b.fed.name, mode, by_type, names, tuple(sorted(str(p) for p in b.patterns)) if mode != "paper" else (), str(b.filters) if mode != "paper" else "", tuple((str(b.patterns[i]), str(b.patterns[j]), str(b.of(i)), str(b.of(j))) for i, j in pairs))
            kept = cache.get("checks", key, versions)
            if kept is None:
                bad = _violations(b, names, members, pairs, mode, counts, by_type)
                kept = {k for k, p in enumerate(pairs) if frozenset(p) in bad}
                cache.put("checks", key, versions, kept)
                trace.checks += len(pairs)
                for i, _ in pairs:
                    trace.ask("check", counts[i])
            return names, {frozenset(pairs[k]) for k in kept}

        with ThreadPoolExecutor(slots) as pool:
            for names, bad in pool.map(inheritable_thread_target(b.fed.spark)(run), tasks.items()):
                for pair in bad:
                    for v in names:
                        out[v].add(pair)
        if scope == "variable":
            for v in [v for v in out if out[v]]:
                out[v] |= {frozenset(p) for p in combinations(sorted(sum(roles[v].values(), [])), 2)}
    return {v: p for v, p in out.items() if p}
