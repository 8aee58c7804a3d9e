"""Source selection and counts: which endpoints match each pattern, and how often."""

from __future__ import annotations

from collections import defaultdict
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .algebra import Const, Var
from .cache import PlanCache
from .trace import Trace
from .views import Bound, _match, _parts, view

Counts = dict[int, dict[int, int]]


def count_frame(b: Bound, filters: bool = True) -> DataFrame:
    """(tp, ep, n) of all patterns: one pass over each table, whatever the number of patterns on it."""
    per_table: dict[str, list] = defaultdict(list)
    for i in range(len(b.patterns)):
        for e in b.entities[i]:
            for part in _parts(b, i, e):
                per_table[e.table].append((i, _match(b, i, e, *part, filters=filters)[0]))
    out = []
    for t, tests in per_table.items():
        sums = b.fed.table(t).groupBy("ep").agg(*(F.count_if(test).alias(f"n{k}") for k, (_, test) in enumerate(tests)))
        rows = F.array(*(F.struct(F.lit(i).alias("tp"), F.col(f"n{k}").alias("n")) for k, (i, _) in enumerate(tests)))
        out.append(sums.select("ep", F.inline(rows)).select("tp", "ep", "n"))
    if not out:
        return b.fed.spark.createDataFrame([], "tp int, ep int, n long")
    return reduce(lambda x, y: x.unionByName(y), out).groupBy("tp", "ep").agg(F.sum("n").alias("n")).where("n > 0")


def select_sources(b: Bound, trace: Trace, cache: PlanCache, strategy: str = "fused", filters: bool = True) -> Counts:
    """{pattern: {endpoint: matches}}. ``fused`` counts in one job; ``probe`` asks for existence first, then counts."""
    versions = tuple(b.fed.version(ep) for ep in range(b.fed.endpoints))
    key = (b.fed.name, strategy, filters, tuple(f"{p} {[str(f) for f in b.of(i)]}" for i, p in enumerate(b.patterns)))
    kept = cache.get("sources", key, versions)
    if kept is not None:
        return kept
    with trace.phase("sources"):
        if strategy == "probe":
            seen = reduce(lambda x, y: x.unionByName(y), (view(b, i).select(F.lit(i).alias("tp"), "ep").distinct() for i in range(len(b.patterns))))
            asked = {(r.tp, r.ep) for r in seen.collect()}
            rows = [r for r in count_frame(b, filters).collect() if (r.tp, r.ep) in asked]
        else:
            rows = count_frame(b, filters).collect()  # at most patterns x endpoints rows
        counts: Counts = {i: {} for i in range(len(b.patterns))}
        for r in rows:
            counts[r.tp][r.ep] = r.n
    trace.ask("ask", range(b.fed.endpoints), len(b.patterns))
    for i in counts:
        trace.ask("count", counts[i])
    cache.put("sources", key, versions, counts)
    return counts


def stored_counts(b: Bound, index: list) -> Counts:
    """Counts by a statistics index instead of a pass over the data; a constant takes its share of the distinct values."""
    out: Counts = {}
    for i, p in enumerate(b.patterns):
        out[i] = defaultdict(int)
        for e in b.entities[i]:
            for row in index:
                if row.cls == e.cls and (row.predicate == p.p or isinstance(p.p, Var)) and row.n:
                    n = float(row.n)
                    n /= max(row.subjects, 1) if isinstance(p.s, Const) else 1
                    n /= max(row.objects, 1) if isinstance(p.o, Const) and p.o.domain != "class" else 1
                    out[i][row.ep] += max(1, round(n))
        out[i] = dict(out[i])
    return out


def refine_sources(df: DataFrame, bindings: DataFrame, keys: list[str]) -> list[int]:
    """The endpoints at which a subquery with all positions variable has a match for the bindings."""
    return sorted(r.ep for r in df.join(bindings, keys, "left_semi").select("ep").distinct().collect())


def fully_variable(b: Bound, members) -> bool:
    return any(all(isinstance(t, Var) for t in (b.patterns[i].s, b.patterns[i].p, b.patterns[i].o)) for i in members)
