import random

from pyspark.sql import functions as F

from ruleloom.operators.contexts import components, number_contexts
from ruleloom.operators.intervals import complement, difference, normalise, overlap_join
from ruleloom.plans.strata import strong_components


def calls(spark, rows):
    return spark.createDataFrame(rows, "b long, caller long, callee long")


def test_recursion_keeps_the_context(spark):
    n = number_contexts(calls(spark, [(1, 0, 1), (2, 0, 1), (3, 1, 2), (4, 2, 1), (5, 2, 3)]))
    assert {r.m: int(r.n) for r in n.methods.collect()} == {0: 1, 1: 2, 2: 2, 3: 2}
    offsets = {r.b: (int(r.offset), r.inside) for r in n.sites.collect()}
    assert offsets == {1: (0, False), 2: (1, False), 3: (0, True), 4: (0, True), 5: (0, False)}


def test_ladder_and_cap(spark):
    rows = [(2 * k + i, k, k + 1) for k in range(6) for i in range(2)]
    assert {r.m: int(r.n) for r in number_contexts(calls(spark, rows)).methods.collect()} == {k: 2**k for k in range(7)}
    assert max(int(r.n) for r in number_contexts(calls(spark, rows), cap=5).methods.collect()) == 5


def test_ranges_tile(spark):
    rng = random.Random(4)
    rows = [(i, a, b) for i, (a, b) in enumerate((rng.randrange(12), rng.randrange(12)) for _ in range(30)) if a < b]
    n = number_contexts(calls(spark, rows))
    size = {r.m: int(r.n) for r in n.methods.collect()}
    for m in size:
        ranges = sorted((int(r.offset), int(r.offset) + int(r.n)) for r in n.sites.collect() if r.callee == m)
        if ranges:
            assert ranges[0][0] == 0 and ranges[-1][1] == size[m] and all(a[1] == b[0] for a, b in zip(ranges, ranges[1:]))


def test_components_match(spark):
    rng = random.Random(7)
    rows = sorted({(rng.randrange(20), rng.randrange(20)) for _ in range(32)})
    edges: dict[str, set[str]] = {}
    for a, b in rows:
        edges.setdefault(str(a), set()).add(str(b))
        edges.setdefault(str(b), set())
    want = {frozenset(map(int, c)) for c in strong_components(edges)}
    got: dict[int, set[int]] = {}
    for r in components(spark.createDataFrame(rows, "caller long, callee long")).collect():
        got.setdefault(r.comp, set()).add(r.m)
    assert {frozenset(g) for g in got.values()} == want


def test_interval_algebra(spark):
    rng = random.Random(2)

    def some(n):
        out = []
        for _ in range(n):
            lo = rng.randrange(40)
            out.append((rng.randrange(3), lo, lo + rng.randrange(8)))
        return out

    def cells(rows):
        return {(k, x) for k, lo, hi in rows for x in range(lo, hi + 1)}

    frame = lambda rows: spark.createDataFrame(rows, "k long, lo long, hi long")
    read = lambda df: [(r.k, r.lo, r.hi) for r in df.collect()]
    for _ in range(3):
        a, b = some(12), some(10)
        norm = read(normalise(frame(a), ["k"]))
        assert cells(norm) == cells(a)
        by = sorted(norm)
        assert all(x[0] != y[0] or x[2] + 1 < y[1] for x, y in zip(by, by[1:]))
        diff = read(difference(normalise(frame(a), ["k"]), frame(b), ["k"]))
        assert cells(diff) == cells(a) - cells(b)
        inside = [r for r in a if r[2] < 40]
        gaps = read(complement(frame(inside).withColumn("size", F.lit(40).cast("long")), ["k"], "size"))
        assert cells(gaps) == {(k, x) for k in {r[0] for r in inside} for x in range(40)} - cells(inside)
        for width in (None, 5):
            met = overlap_join(frame(a).withColumnRenamed("k", "key"), frame(b).withColumnRenamed("k", "key"), ["key"], width)
            want = sorted((k, max(lo, x), min(hi, y)) for k, lo, hi in a for j, x, y in b if j == k and lo <= y and x <= hi)
            assert sorted((r.key, r.lo, r.hi) for r in met.collect()) == want


def test_intervals_are_kept_apart_and_whole():
    """Against sets: new pieces, and disjoint intervals that don't touch."""
    import random

    from ruleloom.operators.intervals import _add

    rng = random.Random(4)
    for _ in range(200):
        held, seen = [], set()
        for _ in range(12):
            lo = rng.randrange(30)
            hi = lo + rng.randrange(6)
            new = {x for a, b in _add(held, lo, hi) for x in range(a, b + 1)}
            assert new == set(range(lo, hi + 1)) - seen
            seen |= new
            assert {x for a, b in held for x in range(a, b + 1)} == seen
            assert all(b + 1 < c for (_, b), (c, _) in zip(held, held[1:], strict=False))


def test_intervals_in_tasks_and_by_rounds(spark, sf, monkeypatch):
    """Work lists in tasks find what distributed rounds find; too many intervals go to rounds."""
    from ruleloom.operators import intervals
    from ruleloom.operators.contexts import method_contexts, numbered_calls
    from ruleloom.sources.program import program_facts

    facts, numbers = program_facts(spark, sf), numbered_calls(spark, sf)
    own = facts.inputs("alloc", "copy_edge", "field_store", "field_load", "call_arg", "call_result", "formal", "return_var")
    results = []
    for name, most in ((None, 0), ("PART_INTERVALS", 3)):
        with monkeypatch.context() as m:
            if name:
                m.setattr(intervals, name, most)
            got = intervals.solve_intervals(own, numbers, method_contexts(facts, numbers))
            assert (got.rounds == 1) == (name is None)
            results.append((sorted(map(tuple, got.ctx_points_to.select("var", "obj", "lo", "hi").collect())), sorted(map(tuple, got.heap_edge.select("obj", "field", "target").collect()))))
    assert results[0] == results[1] and results[0][0]


def test_numbers_in_tasks_and_by_rounds(spark, monkeypatch):
    """Tasks number whole parts of a graph with recursion as rounds of jobs do, with cap and roots, beyond 64 bits too."""
    from ruleloom.operators import contexts, parts

    rng = random.Random(11)
    rows = [(i, a, b) for i, (a, b) in enumerate((rng.randrange(30), rng.randrange(30)) for _ in range(38))]
    rows += [(100 + i, 100 + a, 100 + b) for i, (_, a, b) in enumerate(rows)] + [(500 + 2 * k + i, 500 + k, 501 + k) for k in range(3) for i in range(2)]
    roots = spark.createDataFrame([(m,) for m in (3, 105, 501, 999)], "m long")
    seen = lambda n: (sorted(map(tuple, n.methods.collect())), sorted(map(tuple, n.sites.select("b", "caller", "callee", "offset", "n", "inside").collect())), n.rounds)
    for options in ({}, {"cap": 3, "roots": roots}):
        with monkeypatch.context() as m:
            m.setattr(parts, "TASK_ROWS", 20)
            m.setattr(contexts, "_by_rounds", lambda *a: 1 / 0)
            got = seen(number_contexts(calls(spark, rows), **options))
        with monkeypatch.context() as m:
            m.setattr(contexts, "PART_CALLS", 2)
            assert got == seen(number_contexts(calls(spark, rows), **options))
    ladder = calls(spark, [(2 * k + i, k, k + 1) for k in range(90) for i in range(2)])
    found = number_contexts(ladder)
    assert {r.m: int(r.n) for r in found.methods.collect()} == {k: 2**k for k in range(91)}
    assert {r.b: int(r.offset) for r in found.sites.collect()} == {2 * k + i: i * 2**k for k in range(90) for i in range(2)}


def test_diagrams_of_a_task_share_one_manager(spark, monkeypatch):
    """No group of rows for each fact; numbers beyond 16 bits keep all theirs; a full manager gives way to a new one."""
    from types import SimpleNamespace

    from ruleloom.analyses import contextual

    rng = random.Random(5)
    rows = []
    for fact in range(300):
        at = rng.randrange(3) * 60_000
        for _ in range(rng.randrange(1, 6)):
            lo = at + rng.randrange(2, 900)
            at = lo + rng.randrange(700)
            rows.append((fact // 7, fact, lo, at))
    want = {}
    for var, obj, lo, hi in rows:
        want[var, obj] = want.get((var, obj), 0) + hi - lo + 1
    rng.shuffle(rows)
    monkeypatch.setattr(contextual, "points_to_intervals", lambda *a: SimpleNamespace(ctx_points_to=spark.createDataFrame(rows, "var long, obj long, lo long, hi long")))
    found = []
    for nodes in (200_000, 50):
        monkeypatch.setattr(contextual, "TASK_NODES", nodes)
        df = contextual.contexts_as_diagrams(spark, "")
        assert "FlatMapGroupsIn" not in df._jdf.queryExecution().toString()
        found.append(sorted(map(tuple, df.collect())))
    assert found[0] == found[1] and {(v, o): n for v, o, _, n in found[0]} == want and len(found[0]) == 300
