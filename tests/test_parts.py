import numpy as np

from ruleloom.analyses.points_to import heap_program
from ruleloom.operators import parts
from ruleloom.operators.engine import Options, solve
from ruleloom.plans.strata import stratify

FACTS = {
    "alloc": ([(0, 1), (1, 2), (2, 3), (3, 4)], "var long, obj long"),
    "copy_edge": ([(8, 0), (8, 1), (4, 10)], "dst long, src long"),
    "field_store": ([(0, "f", 2), (1, "f", 3)], "base long, field string, src long"),
    "field_load": ([(10, "f", 8)], "dst long, field string, base long"),
}


def _copies(spark, n, chain=False):
    """The same facts n times with shifted numbers; with chain, each copy of them hands a variable on to the next."""
    out = {}
    for name, (rows, schema) in FACTS.items():
        many = [tuple(x if isinstance(x, str) else x + 100 * k for x in row) for k in range(n) for row in rows]
        if chain and name == "copy_edge":
            many += [(100 * k + 100, 100 * k + 4) for k in range(n - 1)]
        out[name] = spark.createDataFrame(many, schema)
    return out


def test_linked():
    a, b = np.array([5, 7, 1, 9]), np.array([7, 3, 1, 8])
    assert dict(zip(*(x.tolist() for x in parts.linked(a, b)), strict=True)) == {5: 3, 7: 3, 3: 3, 1: 1, 9: 8, 8: 8}


def test_components_across_partitions(spark, monkeypatch):
    """A chain whose links lie in many partitions is one component, also where one task takes few links."""
    for links in (4_000_000, 100):
        monkeypatch.setattr(parts, "LINKS", links)
        pairs = spark.range(0, 999).selectExpr("id as a", "id + 1 as b").union(spark.range(2000, 2010).selectExpr("id as a", "id as b")).repartition(7)
        got = {r.v: r.label for r in parts.components(pairs).collect()}
        assert got == {v: 0 for v in range(1000)} | {v: v for v in range(2000, 2010)}


def test_heads_link_nothing():
    """Stores join two facts about objects through variables; domains without variables would part them."""
    program = heap_program()
    rules = [r for s in stratify(program) for r in s.recursive]
    heads = {r.head.relation for r in rules}
    for values in ({"Var": 1, "Obj": 2, "Field": 3}, {"Var": 3, "Obj": 2, "Field": 1}):
        assert "Var" in parts.linking_domains(program, rules, heads, values)
    assert parts.linking_domains(program, rules, heads, {"Field": 0, "Var": 5, "Obj": 5}) == {"Var", "Obj"}


def test_copies_of_calls_need_no_points_to(spark, sf, monkeypatch):
    from ruleloom.analyses import points_to as p

    whole = sorted(map(tuple, p.points_to(spark, sf)["param_copy"].collect()))
    monkeypatch.setattr(p, "points_to", lambda *a: None)
    assert sorted(map(tuple, p.parameter_copies(spark, sf).collect())) == whole


def test_same_rows_in_parts(spark, monkeypatch):
    """Loops beyond local_rows run part by part in tasks; one part beyond it is left to distributed rounds."""
    monkeypatch.setattr(parts, "TASK_ROWS", 60)
    rows = lambda r: {n: sorted(map(tuple, r[n].collect())) for n in ("points_to", "heap_edge")}
    for chain, tasks in ((False, 1), (True, 0)):
        facts = _copies(spark, 20, chain)
        got = solve(spark, heap_program(), facts, Options(local_rows=120))
        assert got.stats.local == tasks
        assert rows(got) == rows(solve(spark, heap_program(), facts))


def test_indexes_grow_with_their_table():
    from ruleloom.operators.local_rounds import _Table

    rng = np.random.default_rng(3)
    some = lambda n: [rng.integers(0, 9, n), rng.integers(0, 7, n)]
    table, keys = _Table(some(40), [9, 7]), ((0,), (1,), (0, 1))
    for n in (5, 0, 30):
        for at in keys:
            table.index(at)
        table = table.grown(some(n))
        assert set(table.indexes) == set(keys)
        for at in keys:
            have, fresh = table.index(at), _Table(table.columns, table.sizes).index(at)
            assert np.array_equal(have[0], fresh[0]) and np.array_equal(have[1], fresh[1])


def test_joined_inputs_link_parts(spark, monkeypatch):
    """Types and names that all copies share part nothing: sites meet the methods that they may call."""
    from ruleloom.analyses.points_to import on_the_fly_program

    monkeypatch.setattr(parts, "TASK_ROWS", 60)
    copies = _copies(spark, 20)
    make = lambda schema, *rows: spark.createDataFrame([tuple(x if isinstance(x, str) or x < 0 else x + 100 * k for x in row) for k in range(20) for row in rows], schema).replace(-1, 1)
    facts = copies | {
        "static_site": make("b long, m long", (50, 60)),
        "virtual_site": make("b long, name string", (51, "n")).selectExpr("b", "concat(name, cast(b div 100 as string)) as name"),
        "declares": make("class long, name string, m long", (-1, "n", 61)).selectExpr("class", "concat(name, cast(m div 100 as string)) as name", "m"),
        "extends": spark.createDataFrame([(1, 2)], "type long, super long"),
        "obj_type": make("obj long, type long", (1, -1), (3, -1)),
        "call_arg": make("b long, pos long, var long", (50, 20_000_000, 2), (51, 0, 0)).replace(20_000_000, 0).selectExpr("b", "0L as pos", "var"),
        "call_result": make("b long, var long", (51, 7)),
        "formal": make("m long, pos long, var long", (60, 0, 11), (61, 0, 12)).selectExpr("m", "0L as pos", "var"),
        "return_var": make("m long, var long", (61, 12)),
    }
    rows = lambda r: {n: sorted(map(tuple, r[n].collect())) for n in ("points_to", "call_edge")}
    got = solve(spark, on_the_fly_program(), facts, Options(local_rows=250))
    want = solve(spark, on_the_fly_program(), facts)
    assert rows(got) == rows(want) and len(rows(want)["call_edge"]) == 40
    assert got.stats.local == want.stats.local


def test_loops_keep_last_values_as_bits(monkeypatch):
    """Stores and loads meet edges that are joined first, and many values of one key are few rows; same facts as by sets."""
    from ruleloom.lang.parser import parse_program
    from ruleloom.operators import local_rounds
    from ruleloom.analyses.points_to import HEAP

    more = """
    relation obj_type(obj: Obj, type: Type) input
    relation typed(var: Var, type: Type) output
    relation alias(a: Var, b: Var) output
    typed(var=v, type=t) <- points_to(var=v, obj=o) & obj_type(obj=o, type=t)
    alias(a=v, b=w) <- points_to(var=v, obj=o) & points_to(var=w, obj=o)
    """
    program = parse_program(HEAP + more)
    heads = {"points_to", "heap_edge", "typed", "alias"}
    rules = [r for r in program.rules if any(a.relation in heads for a in r.atoms)]
    monkeypatch.setattr(local_rounds, "MANY", 40)
    monkeypatch.setattr(local_rounds, "STEP", 64)
    rng = np.random.default_rng(7)
    some = lambda n, *sizes: [rng.integers(0, s, n) for s in sizes]
    facts = {"copy_edge": some(30, 25, 25), "field_store": some(20, 25, 2, 25), "field_load": some(20, 25, 2, 25), "points_to": [rng.integers(0, 25, 300), np.arange(300)], "obj_type": [np.arange(300), np.arange(300) % 5]}
    limits = {"Var": 25, "Obj": 300, "Field": 2, "Type": 5}
    sizes = lambda p, n: [limits[d] for _, d in p.relations[n].attributes]
    own, inside, every = local_rounds.met_first(program, rules, heads)
    none = lambda p, n: [np.zeros(0, np.int64) for _ in sizes(p, n)]
    table = lambda n: local_rounds._Table(facts.get(n) or none(own, n), sizes(own, n))
    names = {a.relation for r in inside for a in r.atoms} | every
    loop = local_rounds._Loop(own, inside, every, {n: table(n) for n in names}, lambda d, v: v, {d: np.arange(n) for d, n in limits.items()}, 10**6)
    assert loop.packed == {"points_to", "heap_edge"} and loop.run() and loop.ordered
    rows = lambda n: set(zip(*(c.tolist() for c in facts[n]), strict=True))
    points, heap, held = rows("points_to"), set(), -1
    while held != len(points) + len(heap):
        held = len(points) + len(heap)
        by = {}
        for v, o in points:
            by.setdefault(v, set()).add(o)
        points |= {(d, o) for d, s in rows("copy_edge") for o in by.get(s, ())}
        heap |= {(h, f, o) for b, f, s in rows("field_store") for h in by.get(b, ()) for o in by.get(s, ())}
        cells = {}
        for h, f, o in heap:
            cells.setdefault((h, f), set()).add(o)
        points |= {(d, o) for d, f, b in rows("field_load") for h in by.get(b, ()) for o in cells.get((h, f), ())}
    want = {"points_to": points, "heap_edge": heap, "typed": {(v, o % 5) for v, o in points}, "alias": {(v, w) for v, o in points for w in by if o in by[w]}}
    got = {n: [] for n in heads}
    for n, columns in loop.results(sorted(heads), {n: len(facts[n][0]) if n in facts else 0 for n in heads}):
        got[n] += zip(*(c.tolist() for c in columns), strict=True)
    for n in heads:
        assert len(got[n]) == len(set(got[n])) and set(got[n]) == want[n] - (rows(n) if n in facts else set()), n
    assert len(points) > 8 * loop.total["points_to"].rows
