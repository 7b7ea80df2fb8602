"""Invariants of the analyses on the smallest tables."""

from ruleloom import baselines
from ruleloom.analyses import clients
from ruleloom.analyses.points_to import points_to, points_to_cloned
from ruleloom.operators.intervals import expanded, points_to_intervals, projected
from ruleloom.queries import measures, patterns, streams


def rows(df):
    return {tuple(r) for r in df.collect()}


def test_holder_program(spark):
    assert rows(measures.holder_ci(spark, "")) == {(4, 3), (4, 4), (5, 3), (5, 4)}
    assert rows(measures.holder_cs(spark, "")) == {(4, 3), (5, 4)}


def test_points_to_agrees_with_other_ways(spark, sf):
    got = rows(points_to(spark, sf)["points_to"].select("var", "obj"))
    assert got == rows(baselines.points_to_direct(spark, sf).select("var", "obj")) == baselines.tuple_engine(spark, sf)[0]
    assert rows(baselines.inclusion_without_heap(spark, sf).select("var", "obj")) <= rows(baselines.unify_points_to(spark, sf).select("var", "obj"))


def test_contexts_only_sharpen(spark, sf):
    ci = rows(points_to(spark, sf)["points_to"].select("var", "obj"))
    result = points_to_intervals(spark, sf)
    assert rows(projected(result).select("var", "obj")) <= ci
    assert rows(expanded(result).select("ctx", "var", "obj")) == rows(points_to_cloned(spark, sf)["ctx_points_to"].select("ctx", "var", "obj"))
    assert rows(projected(result).select("var", "obj")) <= rows(baselines.points_to_call_strings(spark, sf).select("var", "obj")) <= ci


def test_summaries_equal_cloning(spark, sf):
    assert rows(baselines.summary_points_to(spark, sf)["ctx_points_to"].select("ctx", "var", "obj")) == rows(baselines.cloned_without_heap(spark, sf).select("ctx", "var", "obj"))


def test_clients(spark, sf):
    e = clients.escape(spark, sf)
    created, escaped, local = (rows(e[n].select("t", "obj")) for n in ("created", "escaped", "thread_local"))
    assert escaped | local == created and not escaped & local
    cs, ci = (rows(clients.taint(spark, sf, b)["report"].select("class", "b", "obj")) for b in ("cs", "ci"))
    assert cs <= ci
    direct = rows(clients.taint(spark, sf, "cs", clients.SPECS, False)["report"].select("class", "b", "obj"))
    assert direct <= cs
    sound, local = (rows(clients.format_string_bugs(spark, sf, x).select("b", "obj")) for x in (False, True))
    assert local <= sound
    shares = [clients.types_report(spark, sf, b).first().percent for b in ("ci", "projected")]
    assert shares[1] <= shares[0]


def test_patterns_and_streams(spark, sf):
    assert patterns.static_covers(spark, sf).first().missed == 0
    batch = rows(patterns.QUERIES["trace_sequence"](spark, sf).select("user_id", "event_id"))
    assert batch == rows(streams.pattern(spark, sf).select("user_id", "event_id"))
