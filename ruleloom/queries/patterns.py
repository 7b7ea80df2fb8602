"""Pattern queries, static and on traces."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..analyses.clients import SPECS, _site_objects
from ..pattern.language import match_static, match_trace, trace_of
from ..sources.program import program_facts
from .clients import _taint_sql

QUERIES, SQL = {}, {}
SPEC = SPECS[0]
SIMPLE = f"""
pattern Simple() gives bad
  steps bad = _.{SPEC.sources[0]}() ; _.{SPEC.sinks[0]}(bad)
"""
DERIVED = f"""
pattern Derived(x) gives y
  steps y := x | {{ t = _.{SPEC.derivers[0]}(x) ; y := Derived(t) }}
pattern Injection() gives source, bad
  steps source = _.{SPEC.sources[0]}() ; bad := Derived(source) ; _.{SPEC.sinks[0]}(bad)
"""


def inputs(spark, sf, base: str = "ci"):
    results, arguments = _site_objects(spark, sf, base)
    names = program_facts(spark, sf).inputs("method_name")["method_name"]
    words = names.select("m", F.explode(F.array("adj", "noun")).alias("name"))
    sites = results.select("b", "ctx", "m").unionByName(arguments.select("b", "ctx", "m")).distinct()
    return {
        "named_call": sites.join(words, "m").select("b", "ctx", "name").distinct(),
        "result_obj": results.select("b", "ctx", "obj").distinct(),
        "arg_obj": arguments.select("b", "ctx", F.lit(1).cast("long").alias("pos"), "obj").distinct(),
    }


QUERIES["pattern_static_simple"] = lambda s, sf: match_static(s, SIMPLE, inputs(s, sf), {"Simple"})["Simple"]
SQL["pattern_static_simple"] = _taint_sql("ci", "SELECT DISTINCT src.obj AS bad FROM src JOIN snk USING (class, obj) WHERE class = 'sql_injection'")
QUERIES["pattern_static_recursive"] = lambda s, sf: match_static(s, DERIVED, inputs(s, sf), {"Injection"})["Injection"]
SQL["pattern_static_recursive"] = _taint_sql(
    "ci",
    "SELECT DISTINCT d.s AS source, d.t AS bad FROM dv d JOIN snk k ON k.class = 'sql_injection' AND k.obj = d.t",
).replace("report AS MATERIALIZED", "dv AS (SELECT obj AS s, obj AS t FROM src WHERE class = 'sql_injection' UNION SELECT dv.s, p.dst FROM dv JOIN step p ON p.class = 'sql_injection' AND p.src = dv.t), report AS MATERIALIZED")

TRACE = """
pattern Late() gives e
  steps _.signup() ; _.error() ; _.purchase()
"""


def _events(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet")


def trace(spark, sf, steps):
    return match_trace(_events(spark, sf), "user_id", ["ts", "event_id"], "event_type", steps).select("user_id", "event_id")


_FAST = """WITH n AS (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i FROM events),
f AS (SELECT user_id, min(i) AS a FROM n WHERE event_type IN ({a}) GROUP BY 1),
g AS (SELECT n.user_id, min(i) AS b FROM n JOIN f USING (user_id) WHERE event_type IN ({b}) AND i > a GROUP BY 1)
SELECT n.user_id, n.event_id FROM n JOIN g USING (user_id) WHERE event_type IN ({c}) AND i > b"""
QUERIES["trace_sequence"] = lambda s, sf: trace(s, sf, trace_of(TRACE, "Late"))
SQL["trace_sequence"] = _FAST.format(a="'signup'", b="'error'", c="'purchase'")
QUERIES["trace_alternation"] = lambda s, sf: trace(s, sf, [{"signup", "view"}, {"error"}, {"purchase", "click"}])
SQL["trace_alternation"] = _FAST.format(a="'signup', 'view'", b="'error'", c="'purchase', 'click'")


def trace_sessions(spark, sf):
    """Sessions of a user, an hour without events ending one, and their events."""
    rows = _events(spark, sf).groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return rows.groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))


QUERIES["trace_session"] = trace_sessions
SQL["trace_session"] = """WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 1 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g),
c AS (SELECT user_id, k, count(*) AS n FROM s GROUP BY ALL) SELECT n, count(*) AS sessions FROM c GROUP BY n"""


def static_covers(spark, sf):
    """Soundness check: true injections by the context-sensitive base that the context-insensitive pattern misses."""
    cs = match_static(spark, DERIVED, inputs(spark, sf, "cs"), {"Injection"})["Injection"]
    ci = match_static(spark, DERIVED, inputs(spark, sf, "ci"), {"Injection"})["Injection"]
    return cs.join(ci, ["source", "bad"], "left_anti").agg(F.count(F.lit(1)).alias("missed"))


QUERIES["pattern_soundness"] = static_covers
SQL["pattern_soundness"] = "SELECT CAST(0 AS BIGINT) AS missed"

RELEASED = """
pattern Released() gives x
  steps x = _.signup() ; _.error(x) ; _.purchase(x)
"""


def static_against_trace(spark, sf):
    """Soundness and warnings against a truth of its own: what a user does in a day is one object. The ordered trace
    matches are the truth; static matches know no order. missed: trace matches without a static one; false_warnings:
    static matches without a trace one."""
    day = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 86400)
    events = _events(spark, sf).withColumn("obj", (F.col("user_id") * 100_000 + day).cast("long"))
    steps = [{"signup"}, {"error"}, {"purchase"}]
    truth = match_trace(events, "obj", ["ts", "event_id"], "event_type", steps).select("obj").distinct()
    site = events.select(F.col("event_id").alias("b"), F.lit(0).cast("long").alias("ctx"), "obj", F.col("event_type").alias("name"))
    facts = {
        "named_call": site.select("b", "ctx", "name"),
        "result_obj": site.filter("name = 'signup'").select("b", "ctx", "obj"),
        "arg_obj": site.filter("name <> 'signup'").select("b", "ctx", F.lit(1).cast("long").alias("pos"), "obj"),
    }
    static = match_static(spark, RELEASED, facts, {"Released"})["Released"].select(F.col("x").alias("obj")).distinct()
    both = truth.withColumn("t", F.lit(1)).join(static.withColumn("s", F.lit(1)), "obj", "full")
    n = lambda c: F.count(F.when(F.expr(c), 1))
    return both.agg(n("t = 1").alias("trace_matches"), n("s = 1").alias("static_matches"), n("s IS NULL").alias("missed"), n("t IS NULL").alias("false_warnings"))


QUERIES["pattern_static_covers_trace"] = static_against_trace
SQL["pattern_static_covers_trace"] = """WITH e AS (SELECT *, user_id * 100000 + epoch_us(ts) // 86400000000 AS obj FROM events),
n AS (SELECT *, row_number() OVER (PARTITION BY obj ORDER BY ts, event_id) AS i FROM e),
f AS (SELECT obj, min(i) AS a FROM n WHERE event_type = 'signup' GROUP BY 1),
g AS (SELECT obj, min(i) AS b FROM n JOIN f USING (obj) WHERE event_type = 'error' AND i > a GROUP BY 1),
t AS (SELECT DISTINCT obj FROM n JOIN g USING (obj) WHERE event_type = 'purchase' AND i > b),
s AS (SELECT obj FROM e WHERE event_type IN ('signup', 'error', 'purchase') GROUP BY obj HAVING count(DISTINCT event_type) = 3)
SELECT (SELECT count(*) FROM t) AS trace_matches, (SELECT count(*) FROM s) AS static_matches,
(SELECT count(*) FROM t WHERE obj NOT IN (SELECT obj FROM s)) AS missed, (SELECT count(*) FROM s WHERE obj NOT IN (SELECT obj FROM t)) AS false_warnings"""


def trace_by_function(spark, sf):
    """The trace matcher as a table function over partitions of a user's events in order; its state is one number."""
    from ..functions.sequences import sequence_matches

    rows = _events(spark, sf).select("user_id", "ts", "event_id", "event_type")
    return sequence_matches(rows.asTable().partitionBy("user_id").orderBy("ts", "event_id"), F.lit("signup;error;purchase"))


QUERIES["trace_table_function"], SQL["trace_table_function"] = trace_by_function, SQL["trace_sequence"]
