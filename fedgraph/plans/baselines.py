"""The strategies that the method is compared with."""

from __future__ import annotations

from functools import reduce
from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import storage
from ..sources.federation import Federation
from . import schedule, sources
from .algebra import Const
from .views import Bound, join_on, local_join, variables, view


def run(r, b: Bound, needed: set[str] | None, limit: int | None = None) -> DataFrame:
    """``r`` is the run of a query, whose options name the baseline."""
    if r.o.executor == "stat_index":
        counts = sources.stored_counts(b, stat_index(b.fed, r.trace))
    else:
        counts = sources.select_sources(b, r.trace, r.cache, r.o.source_strategy)
    out = [v for v in variables(b, range(len(b.patterns))) if needed is None or v in needed]
    if r.o.executor == "summary":
        counts = prune_sources(r, b, counts)
    with r.trace.phase("execution"):
        if r.o.executor == "central":
            return r._final(central_join(r, b, counts), b, out)
        rank = {i: sum(c.values()) for i, c in counts.items()} if r.o.executor == "stat_index" else None
        if limit is not None and r.o.limit == "early":
            return early_limit(r, b, counts, rank, limit, out)
        return r._final(bound_join(r, b, counts, rank), b, out)


def early_limit(r, b: Bound, counts, rank: dict[int, float] | None, limit: int, out: list[str]) -> DataFrame:
    """The bound join over ever more rows of its first group, until there are enough answers or no more rows.

    Which rows the first group takes is open, so the answers that were counted are written: worked out again, from
    other rows, they could be fewer.
    """
    take = max(limit, r.o.block_size)
    while True:
        df, path = r._final(bound_join(r, b, counts, rank, take), b, out), storage.new_path(b.fed.spark, "answers")
        df.limit(limit).write.parquet(path)
        found = b.fed.spark.read.schema(df.schema).parquet(path)
        if found.count() >= limit or r.trace.plan["first group"] < take:
            return found
        take *= 10


def central_join(r, b: Bound, counts) -> DataFrame:
    """Every pattern from every endpoint, joined at the centre."""
    df, seen, todo = None, set(), list(range(len(b.patterns)))
    while todo:
        i = next((i for i in todo if set(b.patterns[i].vars()) & seen), todo[0])
        todo.remove(i)
        r.trace.ask("subquery", counts[i])
        r.trace.shipped[str(i)] += sum(counts[i].values())
        rows, own = view(b, i).drop("ep"), set(b.patterns[i].vars())
        rows = rows.distinct() if b.fed.replicated else rows
        df, seen = rows if df is None else join_on(df, rows, sorted(seen & own)), seen | own
    return df


def exclusive_groups(b: Bound, counts) -> list[list[int]]:
    """Patterns that one and the same endpoint alone can answer go together; each other one goes alone."""
    alone = {i: next(iter(counts[i])) for i in counts if len(counts[i]) == 1}
    groups: dict = {}
    for i in range(len(b.patterns)):
        groups.setdefault(("ep", alone[i]) if i in alone else ("tp", i), []).append(i)
    out = []
    for members in groups.values():  # a group must hang together
        todo = list(members)
        while todo:
            part, own = [todo.pop(0)], None
            own = set(b.patterns[part[0]].vars())
            while (j := next((j for j in todo if set(b.patterns[j].vars()) & own), None)) is not None:
                todo.remove(j)
                part.append(j)
                own |= set(b.patterns[j].vars())
            out.append(sorted(part))
    return out


def bound_join(r, b: Bound, counts, rank: dict[int, float] | None, take: int | None = None) -> DataFrame:
    """One group after another with the values found so far, in blocks; strictly serial. ``take``: rows of the first group."""
    todo = exclusive_groups(b, counts)
    weight = lambda g: sum(isinstance(t, Const) for i in g for t in (b.patterns[i].s, b.patterns[i].o)) + len(g) / 100
    df, seen, size = None, set(), 0
    while todo:
        linked = [g for g in todo if set(variables(b, g)) & seen] or todo
        if rank is not None:
            group = min(linked, key=lambda g: (min(rank.get(i, 0) for i in g), g))
        else:
            group = max(linked, key=lambda g: (len(set(variables(b, g)) & seen), weight(g), [-i for i in g]))
        todo.remove(group)
        own = set(variables(b, group))
        eps = sorted(set().union(*(counts[i] for i in group)))
        rows = local_join(b, group).drop("ep")
        rows = rows.distinct() if b.fed.replicated else rows
        keys = sorted(own & seen)
        if df is None:
            r.trace.ask("subquery", eps)
            df, size = r.kept.keep(rows if take is None else rows.limit(take))
            r.trace.plan["first group"] = size
        else:
            schedule.note_bound(r.trace, eps, size, r.o.block_size)
            if keys:
                rows = rows.join(df.select(*keys).distinct(), keys, "left_semi")
            df, size = r.kept.keep(join_on(df, rows, keys))
        r.trace.shipped[str(group)] += size
        r.trace.moved[str(group)] += r.kept.size(df)
        r.trace.cards[str(group)] = size
        seen |= own
    return df


def build_stat_index(fed: Federation) -> DataFrame:
    """(cls, predicate, ep, n, subjects, objects) of every class and predicate at every endpoint, by one pass over each table."""
    out = []
    for e in fed.entities:
        kinds = ["rdf:type", *e.objects]
        value = {p: F.lit(e.cls) if p == "rdf:type" else e.object(p) for p in kinds}
        sums = [F.approx_count_distinct(F.hash(e.subject())).alias("subjects")]
        sums += [x for k, p in enumerate(kinds) for x in (F.count(value[p]).alias(f"n{k}"), F.approx_count_distinct(F.hash(value[p])).alias(f"o{k}"))]
        rows = F.array(*(F.struct(F.lit(p).alias("predicate"), F.col(f"n{k}").alias("n"), F.least("subjects", f"n{k}").alias("subjects"), F.least(f"o{k}", f"n{k}").alias("objects")) for k, p in enumerate(kinds)))
        out.append(fed.table(e.table).groupBy("ep").agg(*sums).select(F.lit(e.cls).alias("cls"), "ep", F.inline(rows)))
    return reduce(lambda x, y: x.unionByName(y), out).select("cls", "predicate", "ep", "n", "subjects", "objects")


def stat_index(fed: Federation, trace) -> list:
    """The index's rows, at most predicates times endpoints; made once for a federation, before its first query."""
    if "statistics" not in fed.indexes:
        began = perf_counter()
        fed.indexes["statistics"] = build_stat_index(fed).collect()
        trace.preprocess_s += perf_counter() - began
    return fed.indexes["statistics"]


def build_summary(b: Bound, var: str, i: int, buckets: int = 1024) -> DataFrame:
    """(ep, keys): the buckets of the hashes of a variable's values in a pattern at each endpoint; bounded in size."""
    return view(b, i).groupBy("ep").agg(F.collect_set(F.pmod(F.hash(var), F.lit(buckets))).alias("keys"))


def summary(r, b: Bound, var: str, i: int) -> dict[int, set]:
    """The summary of a pattern's variable; kept with the federation."""
    key = ("summary", b.patterns[i].role(var), str(b.patterns[i]).replace(f"?{var}", "?"), str(b.of(i)))
    if key not in b.fed.indexes:
        began = perf_counter()
        b.fed.indexes[key] = {row.ep: set(row["keys"]) for row in build_summary(b, var, i).collect()}
        r.trace.preprocess_s += perf_counter() - began
    return b.fed.indexes[key]


def prune_sources(r, b: Bound, counts):
    """Endpoints whose summary of a join variable meets nobody else's summary can't contribute to the join."""
    out = {i: dict(c) for i, c in counts.items()}
    names = [v for v in variables(b, out) if sum(v in p.vars() for p in b.patterns) > 1]
    for v in names:
        held = {i: summary(r, b, v, i) for i, p in enumerate(b.patterns) if v in p.vars()}
        for i, per in held.items():
            others = [set().union(set(), *x.values()) for j, x in held.items() if j != i]
            for ep, keys in per.items():
                if ep in out[i] and any(not keys & o for o in others):
                    del out[i][ep]
    return {i: c or counts[i] for i, c in out.items()}
