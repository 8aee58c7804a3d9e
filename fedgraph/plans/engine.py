"""Queries end to end: sources, locality, grouping, scheduling, joins, modifiers."""

from __future__ import annotations

import weakref
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import to_column
from ..operators.containment import contains_join
from ..operators.tiles import tiled_join
from ..sources.federation import Federation
from . import cardinality, decompose, joinorder, locality, schedule, solutions, sources
from .algebra import Const, Expr, Group, Query, Var, components
from .cache import PlanCache
from .solutions import Solutions, condition
from .sparql import parse
from .trace import Trace
from .views import Bound, bind, join_on, local_join, variables


@dataclass(frozen=True)
class Options:
    """Variants. ``executor``: full, decompose_only, all_concurrent, all_sequential, independent, or the baselines
    central, bound_join, stat_index, summary."""

    executor: str = "full"
    locality: str = "exact"  #: exact, strict or paper
    restrict_types: bool = True  #: paper mode: type patterns narrow the values that are checked
    counts: str = "live"  #: live, or stored: from a statistics index made beforehand
    delay_generic: bool = False  #: generic subqueries are delayed whatever their estimate, unless they are the smallest
    scope: str = "pair"  #: pair or variable
    threshold: str = "mu+sigma"  #: mu, mu+sigma, mu+2sigma, outliers
    criteria: str = "both"  #: cardinality, endpoints, both
    sample_sd: bool = False
    root: str = "best"  #: best, worst or a variable
    enumerate_orders: bool = False
    source_strategy: str = "fused"  #: fused or probe
    push_filters: bool = True  #: filters count in the estimates
    refine: bool = True  #: sources of fully variable subqueries again, with bindings
    early_join: bool = True
    block_size: int = 1000
    blocks: str = "counted"  #: counted: one semi-join, whose blocks are counted as requests; run: each row is bound in its block, all blocks in one job
    join_order: str = "dp"  #: dp, greedy, textual
    limit: str = "after"  #: after or early
    slots: int = 4
    recombine: bool = True  #: paper mode, replicated data: join a subquery's results across endpoints again
    submit: str = "auto"  #: jobs; single_dag: nothing is run before the result is asked for; auto: that, if no pattern is selective


@dataclass
class Result:
    df: DataFrame
    trace: Trace
    query: Query
    kept: schedule.Kept = field(default_factory=schedule.Kept)

    def close(self) -> None:
        """Lets go of what the subqueries kept; the result is worked out again if it is asked for."""
        self.kept.release()

    def explain(self) -> str:
        """The planner's decisions and Spark's plan."""
        lines = [f"{k}: {v}" for k, v in self.trace.plan.items()]
        lines += [f"requests: {dict(self.trace.requests)}", f"checks: {self.trace.checks} of at most {self.trace.check_bound}"]
        plan = self.df._jdf.queryExecution().toString()
        return "\n".join([*lines, plan])


@dataclass
class Engine:
    fed: Federation
    options: Options = field(default_factory=Options)
    cache: PlanCache = field(default_factory=PlanCache)

    def sparql(self, text: str, **options) -> Result:
        return self.run(parse(text), **options)

    def run(self, query: Query, **options) -> Result:
        """Plans and runs. What the subqueries kept is let go when nobody holds the result any more."""
        run = _Run(self.fed, replace(self.options, **options), self.cache, schedule.Kept(), Trace())
        limit = query.limit + query.offset if query.limit is not None and not (query.order or query.aggregates or query.group_by or query.distinct) else None
        found, _ = run.group(query.group, _needed(query), limit=limit)
        df = _modifiers(query, found.df)
        weakref.finalize(df, run.kept.release).atexit = False
        return Result(df, run.trace, query, run.kept)


def _needed(q: Query) -> set[str] | None:
    """The variables that the query needs above its group; None: all."""
    if q.select is None and not q.ask:
        return None
    names = {v for v in q.select or [] if v not in q.aggregates} | set(q.group_by) | {v for v, _ in q.order if v not in q.aggregates}
    return names | set().union(set(), *(e.vars() for e in q.aggregates.values()), *(e.vars() for e in q.having))


def _modifiers(q: Query, df: DataFrame) -> DataFrame:
    if q.ask:
        return df.select(F.lit(1).alias("x")).limit(1).agg((F.count("*") > 0).alias("answer"))
    if q.group_by or any(_is_aggregate(e) for e in q.aggregates.values()):
        df = df.groupBy(*q.group_by).agg(*(to_column(e).alias(n) for n, e in q.aggregates.items()))
        for h in q.having:
            df = df.where(to_column(h))
    else:
        for n, e in q.aggregates.items():
            df = df.withColumn(n, to_column(e))
    if q.select is not None:
        for v in q.select:
            if v not in df.columns:
                df = df.withColumn(v, F.lit(None).cast("string"))
        extra = [v for v, _ in q.order if v not in q.select]
        df = df.select(*q.select, *(extra if not q.distinct else []))
    if q.distinct:
        df = df.distinct()
    if q.order:
        df = df.orderBy(*(F.col(v).asc_nulls_first() if up else F.col(v).desc_nulls_last() for v, up in q.order))
    if q.offset:
        df = df.offset(q.offset)
    if q.limit is not None:
        df = df.limit(q.limit)
    return df.select(*q.select) if q.select is not None else df


def _is_aggregate(e: Expr) -> bool:
    return e.op in ("count", "count_distinct", "sum", "avg", "min", "max", "sample", "group_concat") or any(isinstance(a, Expr) and _is_aggregate(a) for a in e.args)


@dataclass
class _Run:
    fed: Federation
    o: Options
    cache: PlanCache
    kept: schedule.Kept
    trace: Trace

    # -- groups ---------------------------------------------------------------------------------

    def group(self, g: Group, needed: set[str] | None, hints: dict[str, set] | None = None, limit: int | None = None, inside: bool = False) -> tuple[Solutions, list[Expr]]:
        """The solutions of a group. A filter goes as deep as its variables allow.

        With ``inside`` the filters over variables that the group doesn't have are given back: they hold of the
        solutions that the group is joined with.
        """
        inner = [*g.optionals, *g.minus, *(x for _, x in g.exists), *(x for u in g.unions for x in u)]
        above = None if needed is None else needed | set().union(set(), *(f.vars() for f in g.filters), *(e.vars() for _, e in g.binds), *(_all_vars(x) for x in inner), *(set(n) for n, _ in g.values))
        filters = [c for f in g.filters for c in f.conjuncts()]
        out, done = None, set()

        def meet(found: Solutions) -> Solutions:
            return found if out is None else solutions.inner(out, found)

        if g.patterns:
            own = set().union(*(p.vars() for p in g.patterns))
            deep = [f for f in filters if f.vars() <= own and not _outer(f)]
            lone = limit if not inner and len(deep) == len(filters) and self.o.limit == "early" else None
            df = self.basic(g.patterns, deep, above, hints, lone)
            out, done = Solutions(df, df.columns), {id(f) for f in deep}
        for names, rows in g.values:
            table = self.fed.spark.createDataFrame([tuple(r) for r in rows], list(names))
            out = meet(Solutions(F.broadcast(table), names, {v for i, v in enumerate(names) if any(r[i] is None for r in rows)}))
        for branches in g.unions:
            out = meet(solutions.union([self.group(x, above, hints)[0] for x in branches]))
        if out is None:
            out = Solutions(self.fed.spark.range(1).select(), ())
        for opt in g.optionals:
            domains = _domains(bind(self.fed, g.patterns))
            right, later = self.group(opt, None if above is None else above | out.names, domains, inside=True)
            keys = sorted((out.names - out.maybe) & (right.names - right.maybe))
            if keys and self.o.executor == "full":  # only the optional side is bound: outer rows stay
                right = Solutions(right.df.join(out.df.select(*keys).distinct(), keys, "left_semi"), right.names, right.maybe)
            out = solutions.optional(out, right, later)
        for v, e in g.binds:
            out = Solutions(out.df.withColumn(v, condition(e, {x: F.col(x) for x in out.names})), out.names | {v}, out.maybe | {v})
        todo = [f for f in filters if id(f) not in done]
        later = [f for f in todo if inside and not f.vars() <= out.names]
        out = out.where(f for f in todo if not any(f is x for x in later))
        for wanted, x in g.exists:
            right, own = self.group(x, None if above is None else above | out.names, None, inside=True)
            out = solutions.exists(out, right, own, wanted)
        for m in g.minus:
            out = solutions.minus(out, self.group(m, out.names)[0])
        return out, later

    def basic(self, patterns, filters: list[Expr], needed: set[str] | None, hints=None, limit: int | None = None) -> DataFrame:
        """A conjunction of patterns: its connected parts alone, then linked by the filters across them."""
        parts = components(patterns)
        results: list[tuple[DataFrame, set[str]]] = []
        across = [f for f in filters if not any(f.vars() <= set().union(*(patterns[i].vars() for i in p)) for p in parts)]
        keep = None if needed is None else needed | set().union(set(), *(f.vars() for f in across))
        for p in parts:
            own = [patterns[i] for i in p]
            names = set().union(*(x.vars() for x in own))
            results.append((self.connected(own, [f for f in filters if f.vars() and f.vars() <= names], keep, hints, limit if len(parts) == 1 else None), names))
        df, names = results[0]
        for other, own in results[1:]:
            ready = [f for f in across if f.vars() <= names | own]
            df = connect(df, names, other, own, ready)
            across = [f for f in across if f not in ready]
            names = names | own
        return df

    # -- a connected conjunction ----------------------------------------------------------------

    def connected(self, patterns, filters: list[Expr], needed: set[str] | None, hints=None, limit: int | None = None) -> DataFrame:
        b = bind(self.fed, patterns, filters, hints)
        o = self.o
        if o.executor in ("central", "bound_join", "stat_index", "summary"):
            from . import baselines

            return baselines.run(self, b, needed, limit)
        if o.counts == "stored":
            from . import baselines

            counts = sources.stored_counts(b, baselines.stat_index(self.fed, self.trace))
        else:
            counts = sources.select_sources(b, self.trace, self.cache, o.source_strategy, o.push_filters)
        everything = variables(b, range(len(patterns)))
        out = [v for v in everything if needed is None or v in needed]
        if any(not counts[i] for i in counts):  # a pattern that nobody answers
            self.trace.plan.setdefault("subqueries", []).append([])
            return self._final(local_join(b, list(range(len(patterns)))).drop("ep").where("false"), b, out)
        if o.executor == "independent":
            return self._final(local_join(b, list(range(len(patterns)))).drop("ep"), b, out)
        gjv = locality.detect_gjv(b, counts, self.trace, self.cache, o.locality, o.scope, o.slots, o.restrict_types)
        g = decompose.Grouping(b, counts, gjv)
        cost = lambda parts: sum(cardinality.card_subquery(b, counts, p, self._projected(b, p, parts, out)) for p in parts)
        parts, looked = decompose.decompose(g, cost, o.root, o.enumerate_orders)
        cards = [float(cardinality.card_subquery(b, counts, p, self._projected(b, p, parts, out))) for p in parts]
        eps = [sorted(set().union(*(counts[i] for i in p))) for p in parts]
        late = set()
        if o.executor == "full":
            generic = [k for k, p in enumerate(parts) if o.delay_generic and cardinality.is_generic(b, p)]
            late = cardinality.choose_delayed(cards, [len(e) for e in eps], o.threshold, o.criteria, o.sample_sd, generic)
        elif o.executor == "all_sequential":
            late = set(range(len(parts))) - {min(range(len(parts)), key=cards.__getitem__)}
        self.trace.plan.setdefault("gjv", {}).update({v: sorted(sorted(x) for x in p) for v, p in gjv.items()})
        self.trace.plan.setdefault("subqueries", []).append([sorted(p) for p in parts])
        self.trace.plan["candidates"] = self.trace.plan.get("candidates", 0) + looked
        self.trace.plan.setdefault("delayed", []).append(sorted(late))
        self.trace.plan.setdefault("estimates", []).append(cards)
        with self.trace.phase("execution"):
            if len(parts) == 1:
                self.trace.ask("subquery", eps[0])
                return self._final(self._subquery(b, parts[0], everything), b, out)
            if limit is not None or o.submit == "single_dag" or (o.submit == "auto" and o.executor == "full" and not _selective(b)):
                return self._lazy(b, parts, cards, late, eps, out)
            return self._scheduled(b, parts, cards, late, eps, out)

    def _projected(self, b: Bound, part, parts, out: list[str]) -> list[str]:
        """What a subquery must return: what is asked for and what it shares with others."""
        own = set(variables(b, part))
        others = set().union(set(), *(variables(b, p) for p in parts if p != part), *(f.vars() for f in b.filters if not f.vars() <= own))
        return sorted(own & (others | set(out))) or sorted(own)[:1]

    def _subquery(self, b: Bound, part, names: list[str], at: list[int] | None = None) -> DataFrame:
        """A subquery at all its endpoints, or at those given, without ``ep``: what is shipped."""
        df = local_join(b, sorted(part))
        if at is not None:
            df = df.where(F.col("ep").isin(at))
        own = set(variables(b, part))
        for f in b.filters:
            if f.vars() <= own and not any(f.vars() <= set(b.patterns[i].vars()) for i in part):
                df = df.where(to_column(f))
        if self.fed.replicated:
            df = recombine(b, sorted(part), df) if self.o.locality == "paper" and self.o.recombine else df.drop("ep").distinct()
        return df.select(*(v for v in names if v in own))

    def _final(self, df: DataFrame, b: Bound, out: list[str]) -> DataFrame:
        own = set(df.columns)
        for f in b.filters:
            if f.vars() <= own and not any(f.vars() <= set(p.vars()) for p in b.patterns):
                df = df.where(to_column(f))
        return df.select(*out)

    def _lazy(self, b: Bound, parts, cards, late, eps, out: list[str]) -> DataFrame:
        """One plan for all: order by estimates, semi-joins left to Spark's runtime filters."""
        rels = []
        for p, c, e in zip(parts, cards, eps, strict=True):
            names = self._projected(b, p, parts, out)
            self.trace.ask("subquery", e)
            rels.append(joinorder.Relation(str(sorted(p)), self._subquery(b, p, names), int(c), 1, frozenset(names), {}))
        order, _ = joinorder.order_joins(rels, self.o.join_order)
        seen, df = rels[order[0]].vars, rels[order[0]].df
        for k in order[1:]:
            df = join_on(df, rels[k].df, sorted(seen & rels[k].vars))
            seen |= rels[k].vars
        return self._final(df, b, out)

    def _scheduled(self, b: Bound, parts, cards, late, eps, out: list[str]) -> DataFrame:
        """First wave at once; then the delayed ones, the most selective first, bound by what was found."""
        o, trace = self.o, self.trace
        names = [self._projected(b, p, parts, out) for p in parts]
        ready = [k for k in range(len(parts)) if k not in late]
        frames = schedule.RequestHandler(self.fed.spark, o.slots).map([lambda k=k: self.kept.keep(self._subquery(b, parts[k], names[k])) for k in ready])
        results: dict[int, tuple[DataFrame, int]] = dict(zip(ready, frames, strict=True))
        for k in ready:
            trace.ask("subquery", eps[k])
            self._note(k, parts, cards[k], *results[k])
        wanted = set().union(set(), *(names[k] for k in late))
        found = schedule.Bindings(self.kept)
        if late and o.early_join and len(ready) > 1:
            for df, own in self._early(ready, results, names):
                found.update(df, own, wanted)
        else:
            for k in ready:
                found.update(results[k][0], names[k], wanted)
        todo = set(late)
        while todo:
            unlinked = lambda k: not any(v in found.frames for v in names[k])
            k = min(todo, key=lambda k: (schedule.refine_card(cards[k], names[k], found), unlinked(k), k))  # a small one goes first, bound or not
            todo.discard(k)
            at, narrowed = eps[k], None
            keys = sorted((v for v in names[k] if v in found.frames), key=lambda v: found.counts[v])[:1]
            if o.refine and keys and sources.fully_variable(b, parts[k]):
                at = narrowed = sources.refine_sources(local_join(b, sorted(parts[k])), found.frames[keys[0]], keys)
                trace.ask("ask", eps[k])
                trace.plan.setdefault("refined", []).append((len(eps[k]), len(at)))
            subquery = self._subquery(b, parts[k], names[k], narrowed)
            df, values = schedule.bind_to(subquery, names[k], found)
            if o.blocks == "run" and values:
                df, n = schedule.bind_in_blocks(subquery, names[k], found, o.block_size)
                df, size = self.kept.keep(df)
                trace.plan.setdefault("block runs", []).append(n)
                trace.plan.setdefault("largest block", []).append(df.groupBy("__block").count().agg(F.max("count")).first()[0] or 0)
                results[k] = df.drop("__block"), size
            else:
                results[k] = self.kept.keep(df)
            schedule.note_bound(trace, at, values, o.block_size) if values else trace.ask("subquery", at)
            self._note(k, parts, None if values else cards[k], *results[k])
            found.update(results[k][0], names[k], set().union(set(), *(names[j] for j in todo)))
        rels = [schedule.relation(str(sorted(parts[k])), results[k][0], names[k], results[k][1], found) for k in sorted(results)]
        order, cost = joinorder.order_joins(rels, o.join_order)
        trace.plan["join order"] = [rels[k].name for k in order]
        trace.plan["join cost"] = cost
        return self._final(joinorder.join_in_order(rels, order), b, out)

    def _early(self, ready, results, names) -> list[tuple[DataFrame, set[str]]]:
        """Results of the first wave joined where they share variables; their bindings are fewer then."""
        todo, out = list(ready), []
        while todo:
            k = todo.pop(0)
            df, own = results[k][0], set(names[k])
            while (j := next((j for j in todo if own & set(names[j])), None)) is not None:
                df, own = join_on(df, results[j][0], sorted(own & set(names[j]))), own | set(names[j])
                todo.remove(j)
            out.append((df, own))
        return out

    def _note(self, k: int, parts, estimate: float | None, df: DataFrame, actual: int) -> None:
        """What a subquery gave; its estimate is compared if it ran without bindings, as it was estimated."""
        name = str(sorted(parts[k]))
        self.trace.moved[name] += self.kept.size(df)
        self.trace.shipped[name] += actual
        self.trace.cards[name] = actual
        if estimate is not None:
            self.trace.estimates.append((name, len(parts[k]), estimate, actual))


def _all_vars(g: Group) -> set[str]:
    own = set().union(set(), *(p.vars() for p in g.patterns), *(f.vars() for f in g.filters), *(e.vars() for _, e in g.binds), *(set(n) for n, _ in g.values))
    return own.union(*(_all_vars(x) for x in [*g.optionals, *g.minus, *(y for _, y in g.exists), *(y for u in g.unions for y in u)]))


def _outer(f: Expr) -> bool:
    return f.op in ("bound", "coalesce") or any(isinstance(a, Expr) and _outer(a) for a in f.args)


def _selective(b: Bound) -> bool:
    """Whether a constant or a filter narrows any pattern: else bindings found first narrow nothing."""
    return bool(b.filters) or any(isinstance(t, Const) and t.domain != "class" for p in b.patterns for t in (p.s, p.o))


def _domains(b: Bound) -> dict[str, set]:
    """Domains of the variables in subject position or linked to, to narrow an optional part."""
    out: dict[str, set] = {}
    for p, entities in zip(b.patterns, b.entities, strict=True):
        if isinstance(p.s, Var):
            out[p.s.name] = out.get(p.s.name, {e.domain for e in entities}) & {e.domain for e in entities}
        if isinstance(p.o, Var) and not isinstance(p.p, Var) and p.p != "rdf:type":
            mine = {e.objects[p.p][1] for e in entities}
            out[p.o.name] = out.get(p.o.name, mine) & mine
    return out


def recombine(b: Bound, part: list[int], local: DataFrame) -> DataFrame:
    """Results of one subquery joined across endpoints: each pattern's share of them, then joins on the variables alone."""
    df, seen = None, set()
    todo = list(part)
    while todo:
        i = next((i for i in todo if set(b.patterns[i].vars()) & seen), todo[0])
        todo.remove(i)
        own = sorted(b.patterns[i].vars())
        share = local.select(*own).distinct()
        df = share if df is None else join_on(df, share, sorted(seen & set(own)))
        seen |= set(own)
    return df


def connect(left: DataFrame, a: set[str], right: DataFrame, b: set[str], filters: list[Expr]) -> DataFrame:
    """Two unconnected parts by the filters across them: an equality is an equi-join (in tiles if its result is far larger than both), a band a join by buckets,
    a contained text one by hashes of its beginning, all else a nested loop."""
    for f in filters:
        if f.op == "=" and all(x.op == "var" for x in f.args):
            x, y = (e.args[0] for e in f.args)
            x, y = (x, y) if x in a else (y, x)
            return _where(tiled_join(left, x, right, y), [g for g in filters if g is not f])
        band = _band(f)
        if band and {band[0]} <= a | b and {band[1]} <= a | b:
            x, y, width = band
            x, y = (x, y) if x in a else (y, x)
            return _where(band_join(left, x, right, y, width), filters)
        if f.op == "contains" and all(x.op == "var" for x in f.args):
            x, y = (e.args[0] for e in f.args)
            out = contains_join(left, x, right, y) if x in a and y in b else contains_join(right, x, left, y)
            return _where(out, [g for g in filters if g is not f])
    return _where(left.crossJoin(right), filters)


def _where(df: DataFrame, filters: list[Expr]) -> DataFrame:
    for f in filters:
        df = df.where(to_column(f))
    return df


def _band(f: Expr) -> tuple[str, str, float] | None:
    if f.op in ("<", "<=") and f.args[0].op == "abs" and f.args[1].op == "lit":
        d = f.args[0].args[0]
        if d.op == "-" and all(x.op == "var" for x in d.args):
            return d.args[0].args[0], d.args[1].args[0], float(f.args[1].args[0])
    return None


def band_join(left: DataFrame, x: str, right: DataFrame, y: str, width: float) -> DataFrame:
    """Pairs with ``|x - y|`` up to the width (and somewhat over: check again): both sides by bucket, one in three buckets."""
    bucket = lambda c: F.floor(F.col(c) / F.lit(float(width)))
    near = right.withColumn("__b", F.explode(F.array(*(bucket(y) + i for i in (-1, 0, 1)))))
    return left.withColumn("__b", bucket(x)).join(near, "__b").drop("__b")
