"""Points-to, call graphs and contexts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..analyses import clients
from ..analyses.points_to import points_to, points_to_cloned, points_to_on_the_fly
from ..operators import intervals
from ..operators.contexts import call_pairs, method_contexts, number_contexts, numbered_calls
from ..sources.program import program_facts
from .sql import CI, CS, NUMBERS, OTF, rec

QUERIES, SQL = {}, {}


def _add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


_add("points_to_ci", lambda s, sf: points_to(s, sf)["points_to"], rec("SELECT var, obj FROM points_to", CI))
_add("heap_ci", lambda s, sf: points_to(s, sf)["heap_edge"], rec("SELECT obj, field, target FROM heap_edge", CI))
_add("points_to_naive", lambda s, sf: points_to(s, sf, 5, 10, (("mode", "naive"),))["points_to"], rec("SELECT var, obj FROM points_to", CI))
_add("points_to_onthefly", lambda s, sf: points_to_on_the_fly(s, sf)["points_to"], rec("SELECT var, obj FROM points_to", OTF, cq=6))
_add("callgraph_onthefly", lambda s, sf: points_to_on_the_fly(s, sf)["call_edge"], rec("SELECT b, m FROM call_edge", OTF, cq=6))
_add("callgraph_cha", clients.cha_call_graph, rec("SELECT b, m FROM static_site UNION SELECT b, m FROM virtual_site JOIN (SELECT DISTINCT name, m FROM dispatch) USING (name)", cq=6))
_add(
    "reachable_methods",
    lambda s, sf: clients.reachable(s, program_facts(s, sf).inputs("call_site")["call_site"], program_facts(s, sf).inputs("thread_root")["thread_root"].select("m")),
    rec("SELECT m FROM re", "re AS (SELECT m FROM thread_root UNION SELECT callee FROM re JOIN call_site ON caller = m)"),
)

_text = lambda c: F.col(c).cast("string").alias(c)
_add(
    "ctx_counts_sparse",
    lambda s, sf: method_contexts(program_facts(s, sf), numbered_calls(s, sf)),
    rec("SELECT m, n FROM method_ctx", NUMBERS),
)
_DENSE = """
dense AS MATERIALIZED (SELECT b, m AS caller, m2 AS callee FROM stmt WHERE rf <> 'N' AND m <> m2 AND size < size2), dp AS (
  SELECT DISTINCT caller AS m, 0 AS len, CAST(1 AS HUGEINT) AS n FROM dense WHERE caller NOT IN (SELECT callee FROM dense)
  UNION ALL SELECT callee, len + 1, CAST(sum(n) AS HUGEINT) FROM dp JOIN dense ON caller = m GROUP BY callee, len + 1)"""
_add(
    "ctx_counts_dense",
    lambda s, sf: numbered_calls(s, sf, 5, 10, "call_site_dense").methods.select("m", _text("n")),
    rec("SELECT m, CAST(CAST(sum(n) AS HUGEINT) AS VARCHAR) AS n FROM dp GROUP BY m", _DENSE),
)
_add(
    "ctx_offsets",
    lambda s, sf: numbered_calls(s, sf).sites.select("b", "caller", "callee", F.col("offset").cast("long").alias("off"), F.col("n").cast("long").alias("n")),
    rec("SELECT b, caller, callee, off, n FROM site_ctx", NUMBERS),
)


def ladder(spark, sf):
    """Two sites from each method to the next: 2^k contexts of method k, beyond 10^14 from k = 47 on."""
    part = spark.read.parquet(f"{sf}/part.parquet").filter("p_partkey < 64").select(F.col("p_partkey").alias("k")).orderBy("k")
    calls = part.filter("k < 63").select(F.explode(F.array(F.col("k") * 2, F.col("k") * 2 + 1)).alias("b"), F.col("k").alias("caller"), (F.col("k") + 1).alias("callee"))
    return number_contexts(calls).methods.select("m", _text("n"))


_add("ctx_counts_ladder", ladder, "SELECT p_partkey AS m, CAST(CAST(1 AS HUGEINT) << CAST(p_partkey AS INTEGER) AS VARCHAR) AS n FROM part WHERE p_partkey < 64")
_add("ctx_counts_recursive", lambda s, sf: numbered_calls(s, sf, 5, 10, "call_site_rec").methods.groupBy("comp").agg(F.max("n").cast("string").alias("n"), F.count(F.lit(1)).alias("methods")))


def capped(spark, sf):
    """Contexts beyond the third share its number."""
    facts = program_facts(spark, sf)
    return number_contexts(facts.inputs("call_site")["call_site"], cap=3).methods.select("m", F.col("n").cast("long").alias("n"))


_add(
    "ctx_cap",
    capped,
    rec(
        "SELECT m, least(3, CAST(sum(n) AS BIGINT)) AS n FROM paths GROUP BY m",
        NUMBERS,
    ),
)
_add("ctx_calls_explicit", lambda s, sf: call_pairs(numbered_calls(s, sf)), rec("SELECT b, caller_ctx, callee_ctx, callee FROM ctx_call", NUMBERS))
_ROWS = rec("SELECT ctx, var, obj FROM ctx_points_to", NUMBERS, CS)
_add("points_to_cs_rows", lambda s, sf: points_to_cloned(s, sf)["ctx_points_to"].select("ctx", "var", "obj"), _ROWS)
_add("points_to_cs_interval_expanded", lambda s, sf: intervals.expanded(intervals.points_to_intervals(s, sf)), _ROWS)
_add("heap_cs", lambda s, sf: intervals.points_to_intervals(s, sf).heap_edge, rec("SELECT obj, field, target FROM ctx_heap", NUMBERS, CS))
_add("points_to_cs_projected", lambda s, sf: intervals.projected(intervals.points_to_intervals(s, sf)), rec("SELECT DISTINCT var, obj FROM ctx_points_to", NUMBERS, CS))
_add(
    "contexts_of_fact",
    lambda s, sf: intervals.points_to_intervals(s, sf).ctx_points_to.groupBy("var", "obj").agg(F.sum(F.col("hi") - F.col("lo") + 1).alias("contexts")),
    rec("SELECT var, obj, count(*) AS contexts FROM ctx_points_to GROUP BY ALL", NUMBERS, CS),
)


def _without(spark, sf):
    sizes = method_contexts(program_facts(spark, sf), numbered_calls(spark, sf))
    gaps = intervals.contexts_without(intervals.points_to_intervals(spark, sf), sizes)
    return gaps.select("var", "obj", F.explode(F.sequence("lo", "hi")).alias("ctx"))


_add(
    "contexts_without_fact",
    _without,
    rec(
        """SELECT f.var, f.obj, c.ctx FROM (SELECT DISTINCT var, obj FROM ctx_points_to) f
JOIN (SELECT m, unnest(range(n)) AS ctx FROM method_ctx) c ON c.m = f.var // 8
WHERE NOT EXISTS (SELECT 1 FROM ctx_points_to p WHERE p.var = f.var AND p.obj = f.obj AND p.ctx = c.ctx)""",
        NUMBERS,
        CS,
    ),
)


def _in_context(spark, sf):
    return intervals.points_to_intervals(spark, sf).ctx_points_to.filter("lo <= 1 AND hi >= 1").select("var", "obj")


_add("points_to_in_context", _in_context, rec("SELECT var, obj FROM ctx_points_to WHERE ctx = 1", NUMBERS, CS))


def precision_gain(spark, sf):
    """Measure: pairs of variable and object without contexts, with contexts projected, interval rows, and the share lost."""
    ci = points_to(spark, sf)["points_to"].agg(F.count(F.lit(1)).alias("ci_pairs"))
    result = intervals.points_to_intervals(spark, sf)
    cs = intervals.projected(result).agg(F.count(F.lit(1)).alias("cs_pairs"))
    return ci.join(cs).withColumn("gain", F.round(100.0 - 100.0 * F.col("cs_pairs") / F.col("ci_pairs"), 6))


_add(
    "cs_vs_ci_gain",
    precision_gain,
    rec(
        """SELECT (SELECT count(*) FROM points_to) AS ci_pairs, (SELECT count(*) FROM (SELECT DISTINCT var, obj FROM ctx_points_to)) AS cs_pairs,
round(100.0::DOUBLE - 100.0::DOUBLE * (SELECT count(*) FROM (SELECT DISTINCT var, obj FROM ctx_points_to)) / (SELECT count(*) FROM points_to), 6) AS gain""",
        CI,
        NUMBERS,
        CS,
    ),
)
