"""Facts, algebra operators and plain closures."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..analyses.points_to import DOMAINS, _call_inputs, _heap_inputs, points_to, static_program
from ..lang.parser import parse_program
from ..operators.engine import Options, ask, solve
from ..plans import algebra as ra
from ..sources.program import program_facts
from ..sources.scratch import Written, read_sized
from .sql import CI, rec

QUERIES, SQL = {}, {}


def _fact(name: str, relation: str, columns: str, cq: int = 10) -> None:
    QUERIES[name] = lambda spark, sf, r=relation, c=columns: getattr(program_facts(spark, sf, 5, cq), r).selectExpr(*c.split(", ")).distinct()
    SQL[name] = rec(f"SELECT DISTINCT {columns} FROM {relation}", cq=cq)


_fact("fact_alloc", "alloc", "var, obj")
_fact("fact_copy", "copy_edge", "dst, src")
_fact("fact_store", "field_store", "b, base, field, src")
_fact("fact_load", "field_load", "b, dst, field, base")
_fact("fact_calls", "call_site", "b, caller, callee")
_fact("fact_call_args", "call_arg", "b, pos, var")
_fact("fact_types", "obj_type", "obj, type")
QUERIES["fact_stmt"] = lambda spark, sf: program_facts(spark, sf).stmt.select("b", "o", "seq", "m", "supp", "ln", "q", "rf", "ls")
SQL["fact_stmt"] = rec("SELECT b, o, seq, m, supp, ln, q, rf, ls FROM stmt")
QUERIES["fact_param_copy"] = lambda spark, sf: points_to(spark, sf)["param_copy"]
SQL["fact_param_copy"] = rec("SELECT dst, src FROM param_copy")


def _dispatch(spark, sf):
    from ..analyses.points_to import DISPATCH

    return solve(spark, DISPATCH, program_facts(spark, sf).inputs("declares", "extends"))["dispatch"]


QUERIES["fact_dispatch"] = _dispatch
SQL["fact_dispatch"] = rec("SELECT type, name, m FROM dispatch")


# --- algebra: each operator lowered by itself


def _algebra(name: str, build, sql: str) -> None:
    def run(spark, sf):
        own = program_facts(spark, sf).inputs("alloc", "copy_edge", "field_load", "obj_type")
        own["field_load"] = own["field_load"].select("dst", "field", "base").distinct()
        scans = {n: ra.Scan(n, tuple(df.columns)) for n, df in own.items()}
        return ra.lower(build(scans), lambda s: own[s.relation]).distinct()

    QUERIES[name], SQL[name] = run, rec(sql)


_algebra("ra_join", lambda s: ra.Join(ra.Rename(s["copy_edge"], (("src", "var"),)), s["alloc"]), "SELECT DISTINCT dst, var, obj FROM copy_edge JOIN alloc ON src = var")
_algebra("ra_union", lambda s: ra.Union(ra.Rename(s["copy_edge"], (("dst", "a"), ("src", "b"))), ra.Rename(s["alloc"], (("var", "a"), ("obj", "b")))), "SELECT dst AS a, src AS b FROM copy_edge UNION SELECT var, obj FROM alloc")
_algebra("ra_project", lambda s: ra.Drop(s["field_load"], ("dst", "base")), "SELECT DISTINCT field FROM field_load")
_algebra("ra_rename", lambda s: ra.Rename(s["copy_edge"], (("dst", "to"), ("src", "of"))), 'SELECT dst AS "to", src AS of FROM copy_edge')
_algebra("ra_difference", lambda s: ra.Diff(s["copy_edge"], ra.Rename(ra.Drop(s["alloc"], ("obj",)), (("var", "src"),))), "SELECT dst, src FROM copy_edge WHERE src NOT IN (SELECT var FROM alloc)")
_algebra("ra_select", lambda s: ra.Select(s["obj_type"], (("type", 7),)), "SELECT obj, type FROM obj_type WHERE type = 7")
_algebra("ra_join_project", lambda s: ra.JoinDrop(ra.Rename(s["copy_edge"], (("src", "var"),)), s["alloc"], ("var",)), "SELECT DISTINCT dst, obj FROM copy_edge JOIN alloc ON src = var")
_algebra("ra_select_project", lambda s: ra.SelectDrop(s["obj_type"], (("type", 7),), ("type",)), "SELECT DISTINCT obj FROM obj_type WHERE type = 7")

# --- closures and evaluation variants

CLOSURE = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation copy_edge(dst: Var, src: Var) input
relation known_var(var: Var) input
relation reaches(var: Var, obj: Obj) output
relation silent(var: Var) output
reaches(var=v, obj=o) <- alloc(var=v, obj=o)
reaches(var=d, obj=o) <- copy_edge(dst=d, src=s) & reaches(var=s, obj=o)
silent(var=v) <- known_var(var=v) & not reaches(var=v)
"""
)


def closure(spark, sf, options: Options | None = None):
    own = program_facts(spark, sf).inputs("alloc", "copy_edge")
    known = own["copy_edge"].select(F.col("dst").alias("var")).unionByName(own["copy_edge"].select(F.col("src").alias("var"))).distinct()
    return solve(spark, CLOSURE, own | {"known_var": known}, options)


_REACH = "cl AS (SELECT var, obj FROM alloc UNION SELECT c.dst, x.obj FROM cl x JOIN copy_edge c ON c.src = x.var)"
for _name, _options in {"closure_copy": {}, "closure_naive": {"mode": "naive"}, "closure_seminaive": {"mode": "seminaive"}, "rule_order_nested": {"loop": "nested"}, "rule_order_flat": {"loop": "flat"}, "passes_off": {"passes": frozenset()}}.items():
    QUERIES[_name] = lambda spark, sf, o=_options: closure(spark, sf, Options(**o))["reaches"]
    SQL[_name] = rec("SELECT var, obj FROM cl", _REACH)
QUERIES["strat_negation"] = lambda spark, sf: closure(spark, sf)["silent"]
SQL["strat_negation"] = rec("SELECT var FROM (SELECT dst AS var FROM copy_edge UNION SELECT src FROM copy_edge) WHERE var NOT IN (SELECT var FROM cl)", _REACH)


def rule_copy_once(spark, sf):
    """One application of the copy rule to the seeds, through text, algebra and lowering."""
    own = program_facts(spark, sf).inputs("alloc", "copy_edge")
    program = parse_program(CLOSURE)
    tree = ra.optimise(ra.to_ra(program, program.rules[1]), set(ra.PASSES))
    frames = {"copy_edge": own["copy_edge"], "reaches": own["alloc"]}
    return ra.lower(tree, lambda s: frames[s.relation]).select("var", "obj").distinct()


QUERIES["rule_copy_once"] = rule_copy_once
SQL["rule_copy_once"] = rec("SELECT DISTINCT dst AS var, obj FROM copy_edge JOIN alloc ON src = var")

POINT = "SELECT var, obj FROM cl WHERE var = (SELECT min(var) FROM cl)"


def _point(policy: str):
    def run(spark, sf):
        own = program_facts(spark, sf).inputs("alloc", "copy_edge")
        known = own["copy_edge"].select(F.col("dst").alias("var"))
        least = closure(spark, sf)["reaches"].agg(F.min("var")).first()[0]
        return ask(spark, CLOSURE, own | {"known_var": known}, f"reaches(var={least})", policy)

    return run


QUERIES["magic_point_query"], QUERIES["exhaustive_point_query"] = _point("all"), _point("off")
SQL["magic_point_query"] = SQL["exhaustive_point_query"] = rec(POINT, _REACH)

USES = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation copy_edge(dst: Var, src: Var) input
relation obj_type(obj: Obj, type: Type) input
relation direct(var: Var, obj: Obj)
relation typed(var: Var, type: Type) output
direct(var=d, obj=o) <- copy_edge(dst=d, src=s) & alloc(var=s, obj=o)
typed(var=v, type=t) <- direct(var=v, obj=o) & obj_type(obj=o, type=t)
"""
)
QUERIES["magic_nonrecursive"] = lambda spark, sf: ask(spark, USES, program_facts(spark, sf).inputs("alloc", "copy_edge", "obj_type"), "typed(type=7)").select("var", "type")
SQL["magic_nonrecursive"] = rec("SELECT DISTINCT dst AS var, type FROM copy_edge JOIN alloc ON src = var JOIN obj_type USING (obj) WHERE type = 7")


def demand_points_to(spark, sf):
    """What one variable, the least that points anywhere, may point to: magic sets over the whole points-to program."""
    facts = program_facts(spark, sf)
    edges = facts.inputs("call_site")["call_site"].select("b", F.col("callee").alias("m"))
    least = facts.inputs("alloc")["alloc"].agg(F.min("var")).first()[0]
    return ask(spark, static_program(), _heap_inputs(facts) | _call_inputs(facts) | {"call_edge": edges}, f"points_to(var={least})", "all").select("var", "obj")


QUERIES["demand_points_to"] = demand_points_to
SQL["demand_points_to"] = rec("SELECT var, obj FROM points_to WHERE var = (SELECT min(var) FROM alloc)", CI)


def numbered_types(spark, sf):
    """The domain of part types, numbered densely."""
    from ..sources.numbering import number_domain

    return number_domain(spark.read.parquet(f"{sf}/part.parquet"), "p_type")


QUERIES["domain_numbering"] = numbered_types
SQL["domain_numbering"] = "SELECT p_type AS label, row_number() OVER (ORDER BY p_type) - 1 AS id FROM (SELECT DISTINCT p_type FROM part)"

# --- small acyclic call graphs: orders call customers, customers nations, nations regions

REACH = """
domain Node long
relation edge(src: Node, dst: Node) input
relation reach(src: Node, dst: Node) output
reach(src=a, dst=b) <- edge(src=a, dst=b)
reach(src=a, dst=c) <- edge(src=a, dst=b) & reach(src=b, dst=c)
"""


def geo_edges(spark, sf):
    """(src, dst); a node is four times its key, plus 0 for regions, 1 for nations, 2 for customers, 3 for orders."""
    out = None
    for name, key, to, kind in (("nation", "n_nationkey", "n_regionkey", 1), ("customer", "c_custkey", "c_nationkey", 2), ("orders", "o_orderkey", "o_custkey", 3)):
        node = lambda c, k: (F.col(c).cast("long") * 4 + k)
        own = read_sized(spark, f"{sf}/{name}.parquet").select(node(key, kind).alias("src"), node(to, kind - 1).alias("dst"))
        out = own if out is None else out.unionByName(own)
    return out


_GEO = """WITH RECURSIVE edge AS (SELECT CAST(n_nationkey AS BIGINT) * 4 + 1 AS src, CAST(n_regionkey AS BIGINT) * 4 AS dst FROM nation
UNION ALL SELECT CAST(c_custkey AS BIGINT) * 4 + 2, CAST(c_nationkey AS BIGINT) * 4 + 1 FROM customer UNION ALL SELECT CAST(o_orderkey AS BIGINT) * 4 + 3, CAST(o_custkey AS BIGINT) * 4 + 2 FROM orders),
"""
QUERIES["geo_closure"] = lambda spark, sf: solve(spark, REACH, {"edge": geo_edges(spark, sf)})["reach"]
SQL["geo_closure"] = _GEO + "r AS (SELECT src, dst FROM edge UNION SELECT r.src, e.dst FROM r JOIN edge e ON e.src = r.dst) SELECT src, dst FROM r"


# --- every pass and option by itself on one program: the same rows each time

GRID = {f"without_{p}": {"passes": Options().passes - {p}} for p in sorted(Options().passes)}
GRID |= {"all": {}, "none": {"passes": frozenset()}, "naive": {"mode": "naive"}, "nested": {"loop": "nested"}, "rounds_as_jobs": {"local_rows": 0}}


def ablation(spark, sf):
    """Rows and a checksum of the closure of the small call graph under each option."""
    edges, rows = Written(geo_edges(spark, sf), "grid").df, []
    for name, options in sorted(GRID.items()):
        r = solve(spark, REACH, {"edge": edges}, Options(**options))["reach"].agg(F.count(F.lit(1)), F.sum("src"), F.sum("dst")).first()
        rows.append((name, *r))
    return spark.createDataFrame(rows, "option string, n long, srcs long, dsts long")


QUERIES["ablation_grid"] = ablation
SQL["ablation_grid"] = (
    _GEO
    + f"""r AS (SELECT src, dst FROM edge UNION SELECT r.src, e.dst FROM r JOIN edge e ON e.src = r.dst), t AS (SELECT count(*) AS n, CAST(sum(src) AS BIGINT) AS srcs, CAST(sum(dst) AS BIGINT) AS dsts FROM r)
SELECT option, n, srcs, dsts FROM t, (VALUES {", ".join(f"('{n}')" for n in sorted(GRID))}) g(option)"""
)


def geo_paths(spark, sf):
    """Contexts of each node: the paths that lead to it from nodes that nothing calls."""
    from ..operators.contexts import number_contexts

    calls = geo_edges(spark, sf).select(F.col("src").alias("b"), F.col("src").alias("caller"), F.col("dst").alias("callee"))
    return number_contexts(calls).methods.select(F.col("m").alias("node"), F.col("n").cast("long").alias("paths"))


QUERIES["geo_path_counts"] = geo_paths
SQL["geo_path_counts"] = (
    _GEO
    + """p AS (SELECT DISTINCT src AS node, 0 AS len, CAST(1 AS HUGEINT) AS n FROM edge WHERE src NOT IN (SELECT dst FROM edge)
UNION ALL SELECT e.dst, len + 1, CAST(sum(n) AS HUGEINT) FROM p JOIN edge e ON e.src = p.node GROUP BY e.dst, len + 1)
SELECT node, CAST(sum(n) AS BIGINT) AS paths FROM p GROUP BY node"""
)


def json_facts(spark, sf):
    """Facts out of JSON text: events by the number their properties hold."""
    from ..sources.io import json_field

    events = spark.read.parquet(f"{sf}/events.parquet")
    return events.select("event_type", json_field("props", "k", "long").alias("k")).groupBy("event_type", "k").agg(F.count(F.lit(1)).alias("n"))


QUERIES["json_facts"] = json_facts
SQL["json_facts"] = "SELECT event_type, CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL"
