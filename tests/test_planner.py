"""Arithmetic and grouping, without Spark."""

from itertools import permutations

import pytest
from fedgraph.plans import cardinality as c
from fedgraph.plans.algebra import Pattern, Query, Var, components, term
from fedgraph.plans.joinorder import Relation, join_cost, order_joins, total_cost
from fedgraph.plans.sparql import SparqlError, parse
from fedgraph.plans.trace import Trace, network_seconds, q_error
from fedgraph.plans.views import Bound


def bound(*patterns):
    return Bound(None, [Pattern(term(s), p, term(o)) for s, p, o in patterns], [], set(), [])


def test_cardinality_of_two_patterns():
    b = bound(("?x", "p", "?v"), ("?v", "q", "?y"))
    counts = {0: {1: 10, 2: 4}, 1: {1: 3, 2: 9}}
    assert c.card_var(b, counts, [0, 1], "v") == 7
    assert c.card_var(b, counts, [0, 1], "x") == 14
    assert c.card_subquery(b, counts, [0, 1], ["v", "x"]) == 14
    assert c.card_subquery(b, counts, [0, 1], ["v"]) == 7


@pytest.mark.parametrize(("values", "out"), [([10, 11, 9, 10, 12, 10, 1000], [6]), ([5, 5, 5], []), ([1, 2], []), ([], [])])
def test_chauvenet(values, out):
    assert c.chauvenet(values)[1] == out


@pytest.mark.parametrize(("values", "late"), [([1, 1, 100], {2}), ([7, 7], set()), ([1, 100], {1}), ([5], set())])
def test_delayed(values, late):
    assert c.delayed([float(x) for x in values]) == late


def test_thresholds_delay_fewer_and_fewer():
    values = [1.0, 2, 3, 4, 50, 60, 100]
    sizes = [len(c.delayed(values, t)) for t in ("mu", "mu+sigma", "mu+2sigma", "outliers")]
    assert sizes == sorted(sizes, reverse=True)


def test_q_error():
    assert [q_error(*x) for x in ((10, 10), (20, 10), (5, 10), (0, 0))] == [1, 2, 2, 1]
    assert q_error(0, 3) == float("inf")


def test_join_cost():
    assert join_cost(100, 4, 1000, 8) == 150


def test_dp_is_never_worse():
    rels = [Relation(str(k), None, s, 2, frozenset(v), {}) for k, (s, v) in enumerate([(1000, "ab"), (10, "bc"), (500, "cd"), (3, "d"), (80, "ae")])]
    _, best = order_joins(rels)
    assert best <= min(order_joins(rels, m)[1] for m in ("greedy", "textual")) + 1e-9
    assert best <= min(total_cost(rels, list(p)) for p in permutations(range(5))) + 1e-6


def test_parser():
    q = parse('PREFIX x: <u> SELECT DISTINCT ?a (COUNT(?b) AS ?n) WHERE { ?a a Customer ; c:nation nat:3 , nat:4 . OPTIONAL { ?a x:p "t" } FILTER(?b > 3 && CONTAINS(?c, "d.e")) } GROUP BY ?a HAVING (?n > 1) ORDER BY DESC(?n) LIMIT 5 OFFSET 2')
    assert len(q.group.patterns) == 3 and q.distinct and q.limit == 5 and q.offset == 2 and q.order == [("n", False)]
    assert len(q.group.filters) == 2 and len(q.group.optionals) == 1 and q.group_by == ["a"]
    assert q.group.patterns[1].o.domain == "nat"
    with pytest.raises(SparqlError):
        parse("SELECT ?a { ?a ")


def test_builder_and_components():
    q = Query.where(("?a", "p", "?b"), ("?c", "q", ("nat", 3)), ("?b", "r", ("nat", 3))).filter("?b > 1").take(3)
    assert components(q.group.patterns) == [[0, 2], [1]] and q.limit == 3
    assert q.group.patterns[0].s == Var("a")


def test_network_time():
    t = Trace()
    t.ask("ask", [0, 1], 2)
    assert network_seconds(t, {0: (100.0, 1000.0), 1: (10.0, 1000.0)}) == pytest.approx(0.2)


def test_orders_avoid_products():
    # two small unconnected relations first would look cheap
    rels = [Relation(str(k), None, s, 2, frozenset(v), {}) for k, (s, v) in enumerate([(5, "n"), (5, "m"), (100, "sm"), (60_000, "osp"), (300, "cn"), (15_000, "oc")])]
    for method in ("dp", "greedy"):
        order, _ = order_joins(rels, method)
        seen = rels[order[0]].vars
        for k in order[1:]:
            assert seen & rels[k].vars, (method, order)
            seen |= rels[k].vars


def test_exists_and_minus_are_parsed_apart():
    g = parse("SELECT ?a { ?a x:p ?b FILTER EXISTS { ?a x:q ?c } FILTER NOT EXISTS { ?a x:r ?c } MINUS { ?a x:s ?c } }").group
    assert [wanted for wanted, _ in g.exists] == [True, False] and len(g.minus) == 1


def test_generic_subqueries_wait_unless_smallest():
    assert c.choose_delayed([10.0, 20, 30], [1, 1, 1], "outliers") == set()
    assert c.choose_delayed([10.0, 20, 30], [1, 1, 1], "outliers", generic=[0, 1]) == {1}


def test_outcomes_and_summary():
    from fedgraph.experiments import METHODS, outcome_of, summary
    from fedgraph.plans.trace import Outcome

    assert outcome_of(RuntimeError("java.lang.OutOfMemoryError: heap"), False) is Outcome.MEMORY
    assert outcome_of(RuntimeError("x"), True) is Outcome.TIMEOUT and outcome_of(SparqlError("x"), False) is Outcome.UNSUPPORTED and outcome_of(RuntimeError("x"), False) is Outcome.ERROR
    ok = {"workload": "UQ1", "category": "U", "outcome": "ok", "sec": 1.5, "rows": 3, "requests": 10, "rows_shipped": 3, "bytes_shipped": 300, "far_network_s": 0.5, "phases": {}}
    rows = [{"experiment": "methods", "variant": k} | ok for k in METHODS] + [{"experiment": "methods", "variant": "bound_join", "workload": "S1", "category": "S", "outcome": "timeout", "sec": 9.0}]
    text = summary(rows, "title")
    assert "| UQ1 | 1.5" in text and "timeout" in text
