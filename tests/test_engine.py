import random

import pytest

from ruleloom.lang.ast import RuleError
from ruleloom.operators.engine import Options, ask, solve
from tests.test_language import PATHS

RULES = PATHS + "lonely(n=x) <- node(n=x) & not path(src=x)\n"


def graph(n=25, m=40, seed=1):
    rng = random.Random(seed)
    return sorted({(rng.randrange(n), rng.randrange(n)) for _ in range(m)})


def closure(edges):
    out = set(edges)
    while True:
        more = {(a, d) for a, b in out for c, d in edges if b == c} - out
        if not more:
            return out
        out |= more


@pytest.mark.parametrize("options", [{}, {"local_rows": 0}, {"local_rows": 0, "index_rows": 0}, {"mode": "naive"}, {"loop": "nested"}, {"passes": frozenset()}, {"local_rows": 0, "compact_after": 2}])
def test_closure_and_negation(spark, options):
    edges = graph()
    inputs = {"edge": spark.createDataFrame(edges + edges[:3], "src long, dst long"), "node": spark.range(25).withColumnRenamed("id", "n")}
    result = solve(spark, RULES, inputs, Options(**options))
    want = closure(edges)
    assert {(r.src, r.dst) for r in result["path"].collect()} == want
    assert {r.n for r in result["lonely"].collect()} == set(range(25)) - {a for a, _ in want}
    assert result.stats.rows["path"] == len(want)


@pytest.mark.parametrize("policy", ["all", "nonrecursive", "off"])
def test_ask(spark, policy):
    edges = graph()
    inputs = {"edge": spark.createDataFrame(edges, "src long, dst long"), "node": spark.range(25).withColumnRenamed("id", "n")}
    got = ask(spark, RULES, inputs, "path(src=3)", policy)
    assert {(r.src, r.dst) for r in got.collect()} == {p for p in closure(edges) if p[0] == 3}


def test_guards(spark):
    inputs = {"edge": spark.createDataFrame(graph(), "src long, dst long"), "node": spark.range(25).withColumnRenamed("id", "n")}
    with pytest.raises(RuleError, match="passed"):
        solve(spark, RULES, inputs, Options(max_rows=50))
    with pytest.raises(RuleError, match="no rows given"):
        solve(spark, RULES, {"edge": inputs["edge"]})
    empty = {"edge": inputs["edge"].limit(0), "node": inputs["node"]}
    assert solve(spark, RULES, empty)["path"].count() == 0


def test_mutual_recursion_and_constants(spark):
    text = """
domain N long; domain S string
relation e(a: N, b: N, kind: S) input
relation even(n: N) output
relation odd(n: N) output
even(n=x) <- e(a=x, kind='zero')
odd(n=y) <- even(n=x) & e(a=x, b=y, kind='next')
even(n=y) <- odd(n=x) & e(a=x, b=y, kind='next')
"""
    rows = [(0, 0, "zero")] + [(i, i + 1, "next") for i in range(9)]
    out = solve(spark, text, {"e": spark.createDataFrame(rows, "a long, b long, kind string")})
    assert {r.n for r in out["even"].collect()} == {0, 2, 4, 6, 8} and {r.n for r in out["odd"].collect()} == {1, 3, 5, 7, 9}


def test_totals_are_not_exchanged(spark, sf):
    """Rounds deal out what they derive; totals and inputs of the loop stay in their buckets."""
    from ruleloom.analyses.points_to import _call_inputs, _heap_inputs, points_to, static_program
    from ruleloom.operators.engine import Engine
    from ruleloom.plans.explain import exchanged_scans
    from ruleloom.sources.program import program_facts

    facts = program_facts(spark, sf)
    edges = facts.inputs("call_site")["call_site"].selectExpr("b", "callee as m")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        engine = Engine(spark, static_program(), Options(local_rows=0, index_rows=0, trace=True))
        result = engine.run(_heap_inputs(facts) | _call_inputs(facts) | {"call_edge": edges})
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    rounds = [(plan, deltas) for head, plan, deltas in engine.plans if deltas]
    assert len(rounds) > 10 and engine.stats.indexed
    for plan, deltas in rounds:
        assert exchanged_scans(plan) <= deltas
    same = points_to(spark, sf)
    for name in ("points_to", "heap_edge"):
        assert result[name].exceptAll(same[name]).isEmpty() and same[name].exceptAll(result[name]).isEmpty()
    assert same.stats.local == 1 and same.stats.rounds == engine.stats.rounds


def test_one_task_gives_up_beyond_its_limit(spark):
    inputs = {"edge": spark.createDataFrame(graph(), "src long, dst long"), "node": spark.range(25).withColumnRenamed("id", "n")}
    result = solve(spark, RULES, inputs, Options(local_rows=100, local_growth=1))
    assert result.stats.local == 0
    assert {(r.src, r.dst) for r in result["path"].collect()} == closure(graph())


@pytest.mark.parametrize("local", [0, 1_000_000])
def test_loops_with_comparison_negation_strings_and_constants(spark, local):
    text = """
domain N long; domain S string
relation e(a: N, b: N, kind: S) input
relation shut(n: N) input
relation seen(n: N, kind: S) output
seen(n=x, kind='start') <- e(a=x, b=x)
seen(n=y, kind=k) <- seen(n=x) & e(a=x, b=y, kind=k) & not shut(n=y) & x < y & k != 'bad'
"""
    rows = [(0, 0, "loop"), (0, 1, "a"), (1, 2, "b"), (1, 3, "bad"), (2, 4, "a"), (4, 5, "a"), (5, 2, "a"), (5, 6, "b")]
    inputs = {"e": spark.createDataFrame(rows, "a long, b long, kind string"), "shut": spark.createDataFrame([(6,)], "n long")}
    out = solve(spark, text, inputs, Options(local_rows=local))
    assert {tuple(r) for r in out["seen"].collect()} == {(0, "start"), (1, "a"), (2, "b"), (4, "a"), (5, "a")}
    assert out.stats.local == (1 if local else 0)
