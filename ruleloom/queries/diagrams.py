"""Boolean encodings, decision diagrams, orders, assignment."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..analyses.points_to import static_program
from ..dd import orders, table
from ..plans.assignment import assign_partitioning, assign_variables
from ..sources.program import program_facts, remembered
from ..sources.scratch import Written, read_sized
from .sql import rec

QUERIES, SQL = {}, {}
TOY_SIZES = {"d1": 2, "d2": 1}


def _add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def line_groups(spark, sf):
    """(d1, d2): line numbers modulo 4, but 0, and parities of quantities that more line items have than the mean of
    such groups."""
    lines = read_sized(spark, f"{sf}/lineitem.parquet").select((F.col("l_linenumber") % 4).cast("long").alias("d1"), (F.col("l_quantity").cast("int") % 2).cast("long").alias("d2"))
    groups = lines.filter("d1 <> 0").groupBy("d1", "d2").agg(F.count(F.lit(1)).alias("n"))
    every = groups.agg(F.count(F.lit(1)).alias("groups"), F.sum("n").alias("lines"))
    return groups.crossJoin(F.broadcast(every)).filter("n * groups > lines").select("d1", "d2")


_LINE_GROUPS = """c AS (SELECT l_linenumber % 4 AS d1, CAST(l_quantity AS INTEGER) % 2 AS d2, count(*) AS n FROM lineitem WHERE l_linenumber % 4 <> 0 GROUP BY ALL
), r AS (SELECT d1, d2 FROM c WHERE n * (SELECT count(*) FROM c) > (SELECT sum(n) FROM c))"""
_add(
    "toy_truth_table",
    lambda s, sf: table.truth_table(line_groups(s, sf), TOY_SIZES, (("d1",), ("d2",))).select("v", F.col("f").cast("long").alias("f")),
    f"WITH {_LINE_GROUPS} SELECT CAST(v AS BIGINT) AS v, CAST(CASE WHEN v IN (SELECT d1 * 2 + d2 FROM r) THEN 1 ELSE 0 END AS BIGINT) AS f FROM range(8) t(v)",
)


def nodes_of_orders(rel):
    """Nodes of (d1, d2) with bits 1, 2, 3 and with bits 2, 1, 3."""
    bits = rel.select(F.shiftright("d1", 1).alias("b1"), (F.col("d1") % 2).alias("b2"), F.col("d2").alias("b3"))
    sizes = {"b1": 1, "b2": 1, "b3": 1}
    rows = [(o, table.build(bits, sizes, tuple((f"b{c}",) for c in o)).size()) for o in ("123", "213")]
    return rel.sparkSession.createDataFrame(rows, "bit_order string, nodes long")


_add(
    "dd_nodes_two_orders",
    lambda s, sf: nodes_of_orders(Written(line_groups(s, sf), "line-groups").df),
    f"""WITH {_LINE_GROUPS}, o AS (SELECT '123' AS bit_order, CAST(d1 * 2 + d2 AS BIGINT) AS v FROM r UNION ALL SELECT '213', CAST(d1 % 2 * 4 + d1 // 2 * 2 + d2 AS BIGINT) FROM r
), s AS (SELECT bit_order, l, v, CAST(2 - l AS INTEGER) AS k FROM o, range(3) t(l)), g AS (
  SELECT bit_order, l, v >> (k + 1) AS p, list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 0)) AS lo,
    list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 1)) AS hi FROM s GROUP BY 1, 2, 3)
SELECT bit_order, count(*) AS nodes FROM (SELECT DISTINCT bit_order, l, lo, hi FROM g WHERE lo IS DISTINCT FROM hi) GROUP BY bit_order""",
)
ORDER = (("a",), ("b",))


def whole_relation(spark, sf, name: str):
    """copy_edge (x) or the copies of calls (y) as (a, b), every tuple with its own ids."""
    if name == "x":
        return program_facts(spark, sf).inputs("copy_edge")["copy_edge"].select(F.col("dst").alias("a"), F.col("src").alias("b")).distinct()
    own = program_facts(spark, sf).inputs("call_site", "call_arg", "call_result", "formal", "return_var")
    sites = own["call_site"].select("b", F.col("callee").alias("m"))
    into = sites.join(own["call_arg"].withColumnRenamed("var", "src"), "b").join(own["formal"].withColumnRenamed("var", "dst"), ["m", "pos"])
    back = sites.join(own["call_result"].withColumnRenamed("var", "dst"), "b").join(own["return_var"].withColumnRenamed("var", "src"), "m")
    return into.select(F.col("dst").alias("a"), F.col("src").alias("b")).unionByName(back.select(F.col("dst").alias("a"), F.col("src").alias("b"))).distinct()


@remembered
def whole_bits(spark, sf: str) -> int:
    """Bits of the largest id in either relation."""
    largest = whole_relation(spark, sf, "x").unionByName(whole_relation(spark, sf, "y")).agg(F.max(F.greatest("a", "b"))).first()[0]
    return max(1, int(largest or 0).bit_length())


@remembered
def whole_diagram(spark, sf: str, name: str) -> table.Diagram:
    bits = whole_bits(spark, sf)
    return table.build(whole_relation(spark, sf, name), {"a": bits, "b": bits}, ORDER)


_ALL = """x AS MATERIALIZED (SELECT DISTINCT CAST(dst AS BIGINT) AS a, CAST(src AS BIGINT) AS b FROM copy_edge
), y AS MATERIALIZED (SELECT DISTINCT CAST(dst AS BIGINT) AS a, CAST(src AS BIGINT) AS b FROM param_copy)"""
_add("dd_roundtrip", lambda s, sf: table.decode(whole_diagram(s, sf, "x")), rec("SELECT a, b FROM x", _ALL))
for _op, _sql in {"and": "INTERSECT", "or": "UNION", "diff": "EXCEPT"}.items():
    _add(f"dd_{_op}", lambda s, sf, o=_op: table.decode(table.combine(o, whole_diagram(s, sf, "x"), whole_diagram(s, sf, "y"))), rec(f"SELECT a, b FROM x {_sql} SELECT a, b FROM y", _ALL))
_add("dd_exist", lambda s, sf: table.decode(table.exist(whole_diagram(s, sf, "x"), {"b"})), rec("SELECT DISTINCT a FROM x", _ALL))
_add("dd_reordered", lambda s, sf: table.decode(table.reordered(whole_diagram(s, sf, "x"), (("b", "a"),))).select("a", "b"), rec("SELECT a, b FROM x", _ALL))
#: Tuples that the diagrams of one task hold, about.
TASK_TUPLES = 10_000


def local_operations_whole(spark, sf):
    """replace, relprod and restrict on whole relations: y moved to (b, c), joined with x on b, and x at its least a.

    Tasks share out the values of b; each builds diagrams of its tuples. Products meet again as rows, each once."""
    n = whole_bits(spark, sf)
    x, y = whole_relation(spark, sf, "x"), whole_relation(spark, sf, "y")
    both = Written(x.select(F.lit("x").alias("of"), "a", "b", F.col("b").alias("k")).unionByName(y.select(F.lit("y").alias("of"), "a", "b", F.col("a").alias("k"))), "pairs")
    least = both.df.filter("of = 'x'").agg(F.min("a")).first()[0]

    def run(batches):
        import pyarrow as pa

        from ..dd.local import Manager

        pairs = {"x": [], "y": []}
        for batch in batches:
            for of, i, j in zip(*[batch.column(c).to_pylist() for c in ("of", "a", "b")], strict=True):
                pairs[of].append((i << n) | j)
        m = Manager(3 * n)
        a, b, c = (list(range(k * n, (k + 1) * n)) for k in range(3))
        xs, ys = (m.build(pairs[of], 2 * n) for of in "xy")
        moved = m.replace(ys, {k: k + n for k in range(2 * n)})
        low = (1 << n) - 1
        found = [("relprod", v >> n, v & low) for v in m.vectors(m.relprod(xs, moved, frozenset(b)), [*a, *c])]
        if least is not None:
            found += [("restrict", least, v) for v in m.vectors(m.restrict(xs, {k: least >> (n - 1 - k) & 1 for k in a}), b)]
        found += [("replace", v >> n, v & low) for v in m.vectors(moved, [*b, *c])]
        for at in range(0, len(found), 100_000):
            op, i, j = zip(*found[at : at + 100_000], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(op, pa.string()), pa.array(i, pa.int64()), pa.array(j, pa.int64())], ["op", "a", "b"])

    return both.df.repartition(max(1, -(-both.rows // TASK_TUPLES)), "k").mapInArrow(run, "op string, a long, b long").distinct()


_add(
    "dd_local_operations",
    local_operations_whole,
    rec("SELECT DISTINCT 'relprod' AS op, x.a, y.b FROM x JOIN y ON x.b = y.a UNION ALL SELECT 'restrict', a, b FROM x WHERE a = (SELECT min(a) FROM x) UNION ALL SELECT 'replace', a, b FROM y", _ALL),
)


def relprod_whole(spark, sf):
    """x(a, b) and y(b, c) without b, on node tables."""
    x, y = whole_diagram(spark, sf, "x"), table.renamed(whole_diagram(spark, sf, "y"), {"a": "b", "b": "c"})
    return table.decode(table.relprod(x, y, {"b"}, (("a",), ("b",), ("c",)))).select("a", "c")


def restrict_whole(spark, sf):
    """x at its least a, on node tables."""
    least = whole_relation(spark, sf, "x").agg(F.min("a")).first()[0] or 0
    return table.decode(table.restrict(whole_diagram(spark, sf, "x"), {"a": least}))


_add("dd_relprod", relprod_whole, rec("SELECT DISTINCT x.a, y.b AS c FROM x JOIN y ON x.b = y.a", _ALL))
_add("dd_restrict", restrict_whole, rec("SELECT b FROM x WHERE a = (SELECT min(a) FROM x)", _ALL))
_add("dd_replace", lambda s, sf: table.decode(table.renamed(whole_diagram(s, sf, "y"), {"a": "b", "b": "c"})), rec("SELECT a AS b, b AS c FROM y", _ALL))
_add(
    "dd_nodes_relation",
    lambda s, sf: whole_diagram(s, sf, "x").nodes.agg(F.count(F.lit(1)).alias("nodes")),
    rec(
        "SELECT count(*) AS nodes FROM (SELECT DISTINCT l, lo, hi FROM g WHERE lo IS DISTINCT FROM hi)",
        _ALL,
        """w AS (SELECT CAST(length(bin(max(greatest(a, b)))) AS BIGINT) AS n FROM (SELECT * FROM x UNION ALL SELECT * FROM y)
), v AS (SELECT (a << CAST(n AS INTEGER)) + b AS v, n FROM x, w), lv AS (SELECT unnest(range(2 * n)) AS l FROM w), s AS (
  SELECT l, v, CAST(2 * n - 1 - l AS INTEGER) AS k FROM v, lv), g AS (
  SELECT l, v >> (k + 1) AS p, list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 0)) AS lo,
    list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 1)) AS hi FROM s GROUP BY 1, 2)""",
    ),
)
def weak_orders(spark, sf):
    """Orders of as many attributes as a part's key says, for the keys 1 to 9; counted in tasks."""
    keys = spark.read.parquet(f"{sf}/part.parquet").select(F.col("p_partkey").cast("long").alias("n")).filter("n BETWEEN 1 AND 9")

    def counted(frames):
        for pdf in frames:
            yield pdf.assign(orders=[orders.count(int(n)) for n in pdf["n"]]).astype({"orders": "int64"})

    return keys.mapInPandas(counted, "n long, orders long")


_add(
    "orders_count",
    weak_orders,
    "SELECT CAST(n AS BIGINT) AS n, CAST(orders AS BIGINT) AS orders FROM part JOIN (VALUES (1, 1), (2, 3), (3, 13), (4, 75), (5, 541), (6, 4683), (7, 47293), (8, 545835), (9, 7087261)) t(n, orders) ON n = p_partkey",
)


#: Rows up to which nodes are counted in one process; larger relations are built as node tables.
COUNT_ROWS = 200_000


def load_relation(spark, sf: str):
    """(rel, sizes): the whole load relation with four attributes, and the bits of their largest values."""
    load = program_facts(spark, sf).stmt.filter("rf = 'R' AND ls = 'O'")
    rel = load.select("m", F.col("ln").cast("long").alias("ln"), (F.col("q") % 8).cast("long").alias("lo"), F.floor(F.col("q") / 8).cast("long").alias("hi")).distinct()
    largest = rel.agg(*[F.max(c).alias(c) for c in rel.columns]).first()
    return rel, {c: max(1, int(largest[c] or 0).bit_length()) for c in rel.columns}


def order_cost(rel, sizes: dict[str, int]) -> orders.Cost:
    """Nodes under an order at any number of rows; each order is counted once."""
    rel = Written(rel, "order-rel").df
    count = orders.node_cost(rel, sizes, COUNT_ROWS) if rel.count() <= COUNT_ROWS else lambda o: float(table.build(rel, sizes, o).size())
    known: dict[table.Order, float] = {}

    def cost(order: table.Order) -> float:
        if order not in known:
            known[order] = count(order)
        return known[order]

    return cost


@remembered
def order_costs(spark, sf: str):
    """Diagram nodes of a four-attribute relation under orders chosen exhaustively, actively, at random and by hand."""
    rel, sizes = load_relation(spark, sf)
    cost = order_cost(rel, sizes)
    names = tuple(sizes)
    return {
        "exhaustive": orders.exhaustive(names, cost),
        "learned": orders.learn(names, cost, budget=24),
        "random": orders.random_search(names, cost, budget=24),
        "fixed": orders.fixed((("m",), ("ln",), ("lo",), ("hi",)), cost),
    }


def order_report(spark, sf):
    found = order_costs(spark, sf)
    rows = [(k, len(v.tried), int(v.cost), " < ".join("=".join(b) for b in v.best)) for k, v in found.items()]
    return spark.createDataFrame(rows, "search string, tried long, nodes long, best string")


_add("orders_learned", order_report)
_add("orders_best_exhaustive", lambda s, sf: order_report(s, sf).filter("search = 'exhaustive'"))


def renames(spark, sf):
    """Renames that variable assignment leaves, against none, and exchanges left by partitioning keys; relations weigh
    their facts, points_to a hundred times its seeds and heap_edge ten times the stores."""
    program = static_program()
    facts = program_facts(spark, sf)
    rows = {r.name: float(getattr(facts, "call_site" if r.name == "call_edge" else r.name).count()) for r in program.relations.values() if r.role == "input"}
    rows |= {"points_to": 100.0 * rows["alloc"], "heap_edge": 10.0 * rows["field_store"]}
    greedy, none = assign_variables(program, rows), assign_variables(program, rows, mode="none")
    keys, exchanges = assign_partitioning(program, rows)
    left = [("variables", "greedy", greedy.renames), ("variables", "none", none.renames), ("partitioning", ",".join(f"{r}:{a}" for r, a in sorted(keys.items())), exchanges)]
    return spark.createDataFrame(left, "what string, how string, left long")


_add("assign_renames", renames)
_add(
    "embedding_sign_nodes",
    lambda s, sf: table.build(s.read.parquet(f"{sf}/embeddings.parquet").select(*[(F.col("embedding")[k] > 0).cast("long").alias(f"s{k}") for k in range(8)]), {f"s{k}": 1 for k in range(8)}, tuple((f"s{k}",) for k in range(8))).nodes.agg(F.count(F.lit(1)).alias("nodes")),
    f"""WITH v AS (SELECT DISTINCT CAST({" + ".join(f"(CASE WHEN embedding[{k + 1}] > 0 THEN {1 << (7 - k)} ELSE 0 END)" for k in range(8))} AS BIGINT) AS v FROM embeddings
), s AS (SELECT l, v, CAST(7 - l AS INTEGER) AS k FROM v, range(8) t(l)), g AS (
  SELECT l, v >> (k + 1) AS p, list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 0)) AS lo,
    list_sort(list(v % (CAST(1 AS BIGINT) << k)) FILTER ((v >> k) % 2 = 1)) AS hi FROM s GROUP BY 1, 2)
SELECT count(*) AS nodes FROM (SELECT DISTINCT l, lo, hi FROM g WHERE lo IS DISTINCT FROM hi)""",
)
