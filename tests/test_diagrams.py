import random
from itertools import product

from ruleloom.dd import orders, table
from ruleloom.dd.local import Manager


def test_worked_example(spark):
    from ruleloom.queries.diagrams import nodes_of_orders

    five = spark.createDataFrame([(1, 1), (2, 0), (2, 1), (3, 0), (3, 1)], "d1 long, d2 long")
    assert {r.bit_order: r.nodes for r in nodes_of_orders(five).collect()} == {"123": 3, "213": 4}


def test_local_operations_against_sets():
    rng = random.Random(6)
    m = Manager(6)
    for _ in range(10):
        x, y = ({v for v in range(64) if rng.random() < 0.4} for _ in range(2))
        a, b = m.build(x), m.build(y)
        assert set(m.vectors(m.apply("and", a, b))) == x & y and m.apply("or", a, b) == m.build(x | y)
        assert m.apply("diff", a, b) == m.build(x - y) and m.count(a) == len(x)
        assert all(m.contains(a, v) == (v in x) for v in range(64))
        gone = frozenset([1, 4])
        free = [0, 2, 3, 5]
        short = lambda v: sum((v >> (5 - k) & 1) << (3 - i) for i, k in enumerate(free))  # noqa: E731, B023
        assert set(m.vectors(m.exist(a, gone), free)) == {short(v) for v in x}
        assert m.relprod(a, b, gone) == m.exist(m.apply("and", a, b), gone)
        assert set(m.vectors(m.restrict(a, {1: 1, 4: 0}), free)) == {short(v) for v in x if v >> 4 & 1 and not v >> 1 & 1}
        swap = {0: 5, 5: 0}
        flip = lambda v: (v & 0b011110) | (v >> 5 & 1) | (v & 1) << 5
        assert set(m.vectors(m.replace(a, swap))) == {flip(v) for v in x}


def test_table_matches_local(spark):
    rng = random.Random(3)
    rows = sorted({(rng.randrange(8), rng.randrange(4)) for _ in range(18)})
    sizes = {"a": 3, "b": 2}
    for order in orders.enumerate_orders(("a", "b")):
        d = table.build(spark.createDataFrame(rows, "a long, b long"), sizes, order)
        assert sorted((r.a, r.b) for r in table.decode(d).collect()) == rows
        assert d.size() == orders.node_cost(spark.createDataFrame(rows, "a long, b long"), sizes)(order)
    other = sorted({(rng.randrange(8), rng.randrange(4)) for _ in range(12)})
    e = table.build(spark.createDataFrame(other, "a long, b long"), sizes, d.order)
    both = table.combine("or", d, e)
    assert sorted((r.a, r.b) for r in table.decode(both).collect()) == sorted({*rows, *other})
    assert both.root == table.build(spark.createDataFrame(rows + other, "a long, b long"), sizes, d.order).root


def test_orders():
    assert [orders.count(n) for n in range(1, 10)] == [1, 3, 13, 75, 541, 4683, 47293, 545835, 7087261]
    for n in range(1, 5):
        found = list(orders.enumerate_orders(tuple("abcd"[:n])))
        assert len(found) == len(set(found)) == orders.count(n)


def test_learned_order_is_good(spark):
    rows = [(x, y, z, (x ^ z) & 3) for x, y, z in product(range(4), range(4), range(4)) if (x + y) % 3 == 0]
    cost = orders.node_cost(spark.createDataFrame(rows, "a long, b long, c long, d long"), dict.fromkeys("abcd", 2))
    names = tuple("abcd")
    best, learned = orders.exhaustive(names, cost), orders.learn(names, cost, budget=24)
    draws = sorted(orders.random_search(names, cost, 24, seed=s).cost for s in range(5))
    assert best.cost <= learned.cost <= draws[len(draws) // 2] and len(learned.tried) <= 24
    assert best.cost <= orders.fixed((("a",), ("b",), ("c",), ("d",)), cost).cost
    episodes = orders.Episodes(threshold=1.0)
    assert episodes.observe("r", 0.5, names, cost) is None and episodes.observe("r", 2.0, names, cost).cost >= best.cost


def test_queries_encode_whole_relations(spark, sf):
    from ruleloom.queries import diagrams

    x, y = ({(r.a, r.b) for r in diagrams.whole_relation(spark, sf, n).collect()} for n in "xy")
    edges = {(r.dst, r.src) for r in diagrams.program_facts(spark, sf).inputs("copy_edge")["copy_edge"].collect()}
    assert x == edges and max(max(t) for t in x) >= 1024 and len(y) > 10
    run = lambda name: {tuple(r) for r in diagrams.QUERIES[name](spark, sf).collect()}
    assert run("dd_roundtrip") == x and run("dd_or") == x | y and run("dd_diff") == x - y
    assert run("dd_and") == x & y
    least = min(a for a, _ in x)
    assert run("dd_local_operations") == {("relprod", a, d) for a, b in x for c, d in y if b == c} | {("restrict", least, b) for a, b in x if a == least} | {("replace", *t) for t in y}


def test_order_search_reads_the_whole_relation(spark, sf, monkeypatch):
    from ruleloom.queries import diagrams

    rel, sizes = diagrams.load_relation(spark, sf)
    stmt = diagrams.program_facts(spark, sf).stmt.filter("rf = 'R' AND ls = 'O'")
    assert rel.select("m").distinct().count() == stmt.select("m").distinct().count() and rel.filter("m >= 64").count() > 0
    assert all(rel.filter(f"{c} >= {1 << n}").count() == 0 for c, n in sizes.items())
    order = tuple((c,) for c in sizes)
    want = diagrams.order_cost(rel, sizes)(order)
    monkeypatch.setattr(diagrams, "COUNT_ROWS", 10)
    assert diagrams.order_cost(rel, sizes)(order) == want


def test_table_products_against_sets(spark):
    rng = random.Random(8)
    sizes, order = {"a": 2, "b": 2}, (("a",), ("b",))
    make = lambda rows, s, o: table.build(spark.createDataFrame(rows, ", ".join(f"{c} long" for c in s)), s, o)
    rows = lambda d: {tuple(r[c] for c in sorted(d.sizes)) for r in table.decode(d).collect()}
    x = sorted({(rng.randrange(4), rng.randrange(4)) for _ in range(6)})
    y = sorted({(rng.randrange(4), rng.randrange(4)) for _ in range(6)})
    dx = make(x, sizes, order)
    for gone, keep in (("b", 0), ("a", 1)):
        d = table.exist(dx, {gone})
        want = sorted({(t[keep],) for t in x})
        assert rows(d) == set(want) and d.root == make(want, d.sizes, d.order).root
    dy = table.renamed(make(y, sizes, order), {"a": "b", "b": "c"})
    product = table.relprod(dx, dy, {"b"}, (("a",), ("b",), ("c",)))
    assert rows(product) == {(a, d) for a, b in x for c, d in y if b == c}
    assert rows(table.restrict(dx, {"a": x[0][0]})) == {(b,) for a, b in x if a == x[0][0]}


def test_domain_numbers_are_dense(spark):
    from ruleloom.sources.numbering import number_domain

    values = ["b", None, "a", "c", "a", "é"]
    assert {r.label: r.id for r in number_domain(spark.createDataFrame([(v,) for v in values], "s string"), "s").collect()} == {"a": 0, "b": 1, "c": 2, "é": 3}
    assert number_domain(spark.createDataFrame([], "s string"), "s").collect() == []


def test_diagram_points_to_equals_the_rules(spark, sf):
    from ruleloom import baselines
    from ruleloom.analyses.points_to import points_to

    assert baselines.dd_direct_points_to(spark, sf) == {(r["var"], r.obj) for r in points_to(spark, sf)["points_to"].collect()}
