"""Worked examples, baselines and measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import baselines
from ..analyses.points_to import CLONED, heap_program, points_to, points_to_cloned, static_program
from ..operators.engine import solve
from ..operators.intervals import points_to_intervals
from ..sources.program import ProgramFacts, program_facts
from ..sources.scratch import read_sized
from .sql import CI, CS, NUMBERS, rec

QUERIES, SQL = {}, {}
# The holder program, once for each supplier, whose key times 16 is added to all numbers: objects 1, 2 are holders a, b;
# 3, 4 the two strings; variables 0..6 are a, b, s1, s2, p, q and the getter's parameter 8 and result 10.
HOLDER = {
    "alloc": ("var obj", [(0, 1), (1, 2), (2, 3), (3, 4)]),
    "field_store": ("base src", [(0, 2), (1, 3)]),
    "field_load": ("dst base", [(10, 8)]),
}


def _each(spark, sf, columns: str, rows: list[tuple], fixed: tuple[str, ...] = ()):
    """Rows of small numbers for each supplier; columns in fixed stay as they are, the others are shifted."""
    names = columns.split()
    at = F.col("s_suppkey").cast("long") * 16
    own = F.array(*[F.struct(*[(F.lit(x).cast("long") if c in fixed else at + x).alias(c) for c, x in zip(names, row, strict=True)]) for row in rows])
    return read_sized(spark, f"{sf}/supplier.parquet").select(F.explode(own).alias("e")).select("e.*")


def _holder(spark, sf):
    own = {n: _each(spark, sf, *v) for n, v in HOLDER.items()}
    return own | {n: own[n].withColumn("field", F.lit("f")) for n in ("field_store", "field_load")}


def holder_ci(spark, sf):
    calls = _each(spark, sf, "dst src", [(8, 0), (8, 1), (4, 10), (5, 10)])
    return solve(spark, heap_program(), _holder(spark, sf) | {"copy_edge": calls})["points_to"].filter("var % 16 IN (4, 5)")


def holder_cs(spark, sf):
    ctx = ("dst_ctx", "src_ctx", "ctx")
    calls = _each(spark, sf, "dst_ctx dst src_ctx src", [(0, 8, 0, 0), (1, 8, 0, 1), (0, 4, 0, 10), (0, 5, 1, 10)], ctx)
    own = _each(spark, sf, "var ctx", [(v, 0) for v in range(6)] + [(8, 0), (8, 1), (10, 0), (10, 1)], ctx)
    return solve(spark, CLONED, _holder(spark, sf) | {"ctx_copy": calls, "var_ctx": own})["ctx_points_to"].filter("var % 16 IN (4, 5)").select("var", "obj")


_rows = lambda *r: "SELECT CAST(s_suppkey * 16 + v AS BIGINT) AS var, CAST(s_suppkey * 16 + o AS BIGINT) AS obj FROM supplier, (VALUES " + ", ".join(map(str, r)) + ") t(v, o)"
QUERIES["toy_holder_ci"], SQL["toy_holder_ci"] = holder_ci, _rows((4, 3), (4, 4), (5, 3), (5, 4))
QUERIES["toy_holder_cs"], SQL["toy_holder_cs"] = holder_cs, _rows((4, 3), (5, 4))

WEB = ("sql_injection", "response_split", "cross_site", "path_traversal")


def web_results(spark, sf):
    """Errors of nine programs by class, false warnings, and the totals as program 0. Warnings are error events, users
    modulo 9 programs, the numbers in their properties modulo 4 classes; a warning is false where its user bought
    nothing that day."""
    from ..sources.io import json_field

    day = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000)
    events = read_sized(spark, f"{sf}/events.parquet").select("user_id", day.alias("day"), "event_type", (json_field("props", "k", "long") % 4).alias("class"))
    bought = events.filter("event_type = 'purchase'").select("user_id", "day").distinct().withColumn("true", F.lit(1))
    warned = events.filter("event_type = 'error'").join(bought, ["user_id", "day"], "left").withColumn("program", F.col("user_id") % 9 + 1)
    counts = [F.count(F.when(F.col("true").isNotNull() & (F.col("class") == k), 1)).alias(c) for k, c in enumerate(WEB)]
    counts += [F.count("true").alias("errors"), F.count(F.when(F.col("true").isNull(), 1)).alias("false_warnings")]
    return warned.rollup("program").agg(*counts).select(F.coalesce("program", F.lit(0)).cast("long").alias("program"), *WEB, "errors", "false_warnings")


QUERIES["web_results"] = web_results
SQL["web_results"] = f"""WITH e AS (SELECT user_id, epoch_us(ts) // 86400000000 AS day, event_type, CAST(json_extract(props, '$.k') AS BIGINT) % 4 AS class FROM events),
w AS (SELECT user_id % 9 + 1 AS p, class, (user_id, day) IN (SELECT (user_id, day) FROM e WHERE event_type = 'purchase') AS t FROM e WHERE event_type = 'error')
SELECT CAST(coalesce(p, 0) AS BIGINT) AS program, {", ".join(f"count(*) FILTER (t AND class = {k}) AS {c}" for k, c in enumerate(WEB))},
count(*) FILTER (t) AS errors, count(*) FILTER (NOT t) AS false_warnings FROM w GROUP BY ROLLUP (p)"""

_NO_HEAP = "nh AS (SELECT var, obj FROM alloc UNION SELECT c.dst, nh.obj FROM nh JOIN copies c ON c.src = nh.var)"
QUERIES["baseline_direct"], SQL["baseline_direct"] = baselines.points_to_direct, rec("SELECT var, obj FROM points_to", CI)
QUERIES["baseline_tuple_engine"] = baselines.tuple_points_to
SQL["baseline_tuple_engine"] = rec("SELECT var, obj FROM points_to", CI)
QUERIES["baseline_recursive_sql"] = baselines.recursive_sql
SQL["baseline_recursive_sql"] = rec("SELECT m FROM re", "re AS (SELECT m FROM thread_root UNION SELECT callee FROM re JOIN call_site ON caller = m)")
QUERIES["baseline_unify"] = baselines.unify_points_to
SQL["baseline_unify"] = rec(
    "SELECT DISTINCT cl.var, a.obj FROM cl JOIN cl k ON k.l = cl.l JOIN alloc a ON a.var = k.var",
    """sym AS (SELECT dst AS x, src AS y FROM copies UNION SELECT src, dst FROM copies
), lab(var, l) USING KEY (var) AS (
  SELECT var, var FROM (SELECT dst AS var FROM copies UNION SELECT src FROM copies UNION SELECT var FROM alloc)
  UNION
  SELECT s.x, min(r.l) FROM recurring.lab r JOIN sym s ON s.y = r.var JOIN recurring.lab o ON o.var = s.x WHERE r.l < o.l GROUP BY s.x
), cl AS MATERIALIZED (SELECT var, l FROM lab)""",
)
QUERIES["baseline_inclusion_no_heap"], SQL["baseline_inclusion_no_heap"] = baselines.inclusion_without_heap, rec("SELECT var, obj FROM nh", _NO_HEAP)
_CNH = "cn AS (SELECT unnest(range(n)) AS ctx, var, obj FROM alloc JOIN method_ctx ON m = var // 8 UNION SELECT c.tc, c.dst, cn.obj FROM cn JOIN ctx_copy c ON c.sc = cn.ctx AND c.src = cn.var)"
QUERIES["summary_copy_alloc"] = lambda s, sf: baselines.summary_points_to(s, sf)["ctx_points_to"].select("ctx", "var", "obj")
QUERIES["cloned_copy_alloc"] = lambda s, sf: baselines.cloned_without_heap(s, sf).select("ctx", "var", "obj")
SQL["summary_copy_alloc"] = SQL["cloned_copy_alloc"] = rec("SELECT ctx, var, obj FROM cn", NUMBERS, _CNH)
QUERIES["baseline_call_strings"] = baselines.points_to_call_strings
SQL["baseline_call_strings"] = rec(
    "SELECT DISTINCT var, obj FROM ctx_points_to",
    """k_ctx AS MATERIALIZED (SELECT DISTINCT callee AS m, b AS ctx FROM call_site UNION ALL SELECT p_partkey, 0 FROM part WHERE p_partkey NOT IN (SELECT callee FROM call_site)
), c_alloc AS MATERIALIZED (SELECT var * 4096 + ctx AS var, obj FROM alloc JOIN k_ctx ON m = var // 8
), c_copies AS MATERIALIZED (
  SELECT dst * 4096 + ctx AS dst, src * 4096 + ctx AS src FROM copy_edge JOIN k_ctx ON m = dst // 8
  UNION SELECT f.var * 4096 + c.b, a.var * 4096 + x.ctx FROM call_site c JOIN k_ctx x ON x.m = c.caller JOIN call_arg a ON a.b = c.b JOIN formal f ON f.m = c.callee AND f.pos = a.pos
  UNION SELECT r.var * 4096 + x.ctx, v.var * 4096 + c.b FROM call_site c JOIN k_ctx x ON x.m = c.caller JOIN call_result r ON r.b = c.b JOIN return_var v ON v.m = c.callee
), c_store AS MATERIALIZED (SELECT base * 4096 + ctx AS base, field, src * 4096 + ctx AS src FROM field_store JOIN k_ctx ON m = base // 8
), c_load AS MATERIALIZED (SELECT dst * 4096 + ctx AS dst, field, base * 4096 + ctx AS base FROM field_load JOIN k_ctx ON m = base // 8
), """.replace("4096", "4294967296")
    + CS[CS.index("pc(kind") :].replace("4096", "4294967296"),
)
QUERIES["baseline_type_filter"] = baselines.typed_points_to
SQL["baseline_type_filter"] = rec(
    "SELECT p.var, p.obj FROM points_to p JOIN obj_type o ON o.obj = p.obj JOIN extends e ON e.type = o.type LEFT JOIN fixed f ON f.var = p.var WHERE f.super IS NULL OR f.super = e.super",
    CI,
    "fixed AS (SELECT var, min(super) AS super FROM alloc JOIN obj_type USING (obj) JOIN extends USING (type) GROUP BY var HAVING min(super) = max(super))",
)
QUERIES["baseline_dd_direct"] = baselines.diagram_points_to
SQL["baseline_dd_direct"] = rec("SELECT var, obj FROM points_to", CI)


def sizes(spark, sf):
    """Rows of each representation, rounds, and what coalescing intervals saves."""
    ci, cs, iv = points_to(spark, sf), points_to_cloned(spark, sf), points_to_intervals(spark, sf)
    intervals = iv.ctx_points_to.count()
    rows = [("points_to", ci.stats.rows["points_to"]), ("heap_edge", ci.stats.rows["heap_edge"]), ("ctx_points_to", cs.stats.rows["ctx_points_to"]), ("interval_rows", intervals)]
    return spark.createDataFrame(rows, "relation string, n long")


QUERIES["measure_sizes"] = sizes


#: Facts of the tables that inputs of other names are.
_NAMED = {"call_edge": "call_site", "addr_of": "alloc"}


def program_sizes(spark, sf):
    """Rules, relations and lines of the programs, and how many facts of the tables they read."""
    from ..analyses import clients, points_to as p
    from ..lang.parser import parse_program

    named = {"points_to": static_program(), "on_the_fly": p.on_the_fly_program(), "reflective": p.reflective_program(), "cloned": parse_program(CLONED), "escape": parse_program(clients.ESCAPE), "c_pointers": parse_program(clients.C_POINTERS), "taint": parse_program(clients.TAINT)}
    facts = program_facts(spark, sf)
    reads = {n: [f for r in q.relations.values() if r.role == "input" and hasattr(ProgramFacts, f := _NAMED.get(r.name, r.name))] for n, q in named.items()}
    rows = {f: getattr(facts, f).count() for f in sorted({f for fs in reads.values() for f in fs})}
    return spark.createDataFrame([(n, *q.size().values(), sum(rows[f] for f in reads[n])) for n, q in named.items()], "analysis string, rules long, relations long, lines long, facts long")


QUERIES["measure_programs"] = program_sizes


def run_costs(spark, sf):
    """Rounds, rule applications and seconds of the analyses run so far, and the operations of their algebra."""
    rows = []
    for name, result in (("points_to", points_to(spark, sf)), ("points_to_cloned", points_to_cloned(spark, sf))):
        s = result.stats
        rows.append((name, s.rounds, s.applications, s.operations["joindrop"] + s.operations["join"], s.operations["rename"], s.hoisted, s.shared))
    return spark.createDataFrame(rows, "analysis string, rounds long, applications long, joins long, renames long, hoisted long, shared long")


QUERIES["measure_runs"] = run_costs
