"""Context-sensitive C, contexts as diagrams, joins around the analyses, reports over the workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..analyses import clients, contextual
from ..functions.joins import asof_join, range_join, salted_join
from ..sources.program import program_facts
from .clients import _ARGS as ARGS
from .clients import _C as C
from .clients import LO
from .sql import CI, CS, NUMBERS, rec

QUERIES, SQL = {}, {}
_CX = """
c_copy AS MATERIALIZED (SELECT DISTINCT m * 8 + ln AS dst, m * 8 + q % 8 AS src FROM stmt WHERE rf = 'A' AND ls = 'F' AND ln <> q % 8
), ptr_add AS MATERIALIZED (SELECT DISTINCT m * 8 + ln AS dst, m * 8 + q % 8 AS src, (q // 8) % 4 AS off FROM stmt WHERE rf = 'A' AND ls = 'O' AND ln <> q % 8
), every_m AS MATERIALIZED (SELECT m, unnest(range(n)) AS ctx FROM method_ctx
), x_add AS MATERIALIZED (
  SELECT dst * 4096 + ctx AS dst, src * 4096 + ctx AS src, off FROM (SELECT dst, src, 0 AS off FROM c_copy UNION SELECT dst, src, off FROM ptr_add) JOIN every_m ON m = src // 8
  UNION SELECT dst * 4096 + tc, src * 4096 + sc, 0 FROM ctx_copy WHERE tc <> sc OR dst // 8 <> src // 8
), x_store AS MATERIALIZED (SELECT base * 4096 + ctx AS base, src * 4096 + ctx AS src FROM field_store JOIN every_m ON m = base // 8
), x_load AS MATERIALIZED (SELECT dst * 4096 + ctx AS dst, base * 4096 + ctx AS base FROM field_load JOIN every_m ON m = base // 8
), cx(kind, a, x, b, y) USING KEY (kind, a, x, b, y) AS (
  SELECT 'v', var * 4096 + ctx, CAST(0 AS BIGINT), obj, CAST(0 AS BIGINT) FROM alloc JOIN every_m ON m = var // 8
  UNION
  (SELECT 'v', c.dst, CAST(0 AS BIGINT), p.b, least(7, p.y + c.off) FROM recurring.cx p JOIN x_add c ON p.kind = 'v' AND c.src = p.a
  UNION SELECT 'm', p.b, p.y, t.b, t.y FROM recurring.cx p JOIN x_store s ON p.kind = 'v' AND s.base = p.a JOIN recurring.cx t ON t.kind = 'v' AND t.a = s.src
  UNION SELECT 'v', l.dst, 0, m.b, m.y FROM recurring.cx p JOIN x_load l ON p.kind = 'v' AND l.base = p.a JOIN recurring.cx m ON m.kind = 'm' AND m.a = p.b AND (m.x = p.y OR m.x = 7 OR p.y = 7)
  EXCEPT SELECT kind, a, x, b, y FROM recurring.cx))"""
QUERIES["c_points_to_ctx"] = lambda s, sf: contextual.c_points_to_ctx(s, sf)["pts"].select("ctx", "var", "obj", "off")
SQL["c_points_to_ctx"] = rec("SELECT a % 4096 AS ctx, a // 4096 AS var, b AS obj, y AS off FROM cx WHERE kind = 'v'", NUMBERS, _CX)


def c_contexts_inside(spark, sf):
    """Soundness: facts with contexts, projected, that the analysis without contexts misses."""
    inside = contextual.c_points_to_ctx(spark, sf)["pts"].select("var", "obj", "off").distinct()
    return inside.join(clients.c_points_to(spark, sf)["pts"], ["var", "obj", "off"], "left_anti").agg(F.count(F.lit(1)).alias("missed"))


QUERIES["c_soundness"] = c_contexts_inside
_CX_OWN = _CX.replace("c_copy AS MATERIALIZED", "own_copy AS MATERIALIZED", 1).replace("FROM c_copy UNION", "FROM own_copy UNION").split("ptr_add AS MATERIALIZED", 1)
SQL["c_soundness"] = rec(
    "SELECT count(*) AS missed FROM (SELECT DISTINCT a // 4096 AS var, b AS obj, y AS off FROM cx WHERE kind = 'v' EXCEPT SELECT var, obj, off FROM pts)",
    NUMBERS,
    C,
    _CX_OWN[0] + _CX_OWN[1].split("), ", 1)[1],
)
SQL["c_library_models"] = rec(
    "SELECT count(*) AS memory_facts FROM cp WHERE kind = 'm'",
    "lib AS MATERIALIZED (SELECT DISTINCT f.m * 8 + f.ln AS dst, s.m * 8 + s.ln AS src FROM stmt f JOIN stmt s ON s.m = f.m WHERE f.rf = 'N' AND f.q = 40 AND s.rf = 'N' AND s.q > 40)",
    C.replace(
        "  EXCEPT SELECT kind, a, x, b, y FROM recurring.cp",
        "  UNION SELECT 'm', d.b, m.x, m.b, m.y FROM recurring.cp d JOIN lib ON d.kind = 'v' AND d.a = lib.dst JOIN recurring.cp s ON s.kind = 'v' AND s.a = lib.src JOIN recurring.cp m ON m.kind = 'm' AND m.a = s.b\n  EXCEPT SELECT kind, a, x, b, y FROM recurring.cp",
    ),
)
QUERIES["c_library_models"] = lambda s, sf: contextual.c_points_to_modelled(s, sf)["mem"].agg(F.count(F.lit(1)).alias("memory_facts"))
QUERIES["ctx_diagrams"] = lambda s, sf: contextual.contexts_as_diagrams(s, sf).select("var", "obj", "contexts")
SQL["ctx_diagrams"] = rec("SELECT var, obj, count(*) AS contexts FROM ctx_points_to GROUP BY ALL", NUMBERS, CS)


def compression(spark, sf):
    """Measure: context facts, interval rows and diagram nodes."""
    d = contextual.contexts_as_diagrams(spark, sf)
    return d.agg(F.sum("contexts").alias("facts"), F.count(F.lit(1)).alias("pairs"), F.sum("nodes").alias("nodes"))


QUERIES["measure_compression"] = compression


def suite(spark, sf):
    """The C suite: format-string reports of twelve programs (method number modulo 12), sound and local."""
    of = lambda local: clients.format_string_bugs(spark, sf, local).join(arg, "b").groupBy((F.floor(F.col("var") / 8) % 12).alias("program")).agg(F.countDistinct("b", "obj").alias("n"))
    arg = program_facts(spark, sf).inputs("format_arg")["format_arg"]
    every = spark.range(12).withColumnRenamed("id", "program")
    return every.join(of(False).withColumnRenamed("n", "sound"), "program", "left").join(of(True).withColumnRenamed("n", "local_only"), "program", "left").na.fill(0)


QUERIES["format_string_suite"] = suite
SQL["format_string_suite"] = rec(
    """SELECT p.program, (SELECT count(DISTINCT (b, obj)) FROM fmt JOIN pts USING (var) WHERE obj IN (SELECT obj FROM buf) AND var // 8 % 12 = p.program) AS sound,
(SELECT count(DISTINCT (b, obj)) FROM fmt JOIN lo USING (var) WHERE obj IN (SELECT obj FROM buf) AND var // 8 % 12 = p.program) AS local_only FROM range(12) p(program)""",
    C,
    ARGS,
    LO,
)


def last_error(spark, sf):
    """Purchases with the latest error of their user before them."""
    events = spark.read.parquet(f"{sf}/events.parquet").select("user_id", "ts", "event_id", "event_type")
    right = events.filter("event_type = 'error'").groupBy("user_id", "ts").agg(F.max("event_id").alias("error_id"))
    return asof_join(events.filter("event_type = 'purchase'").select("user_id", "ts", "event_id"), right, "user_id", "ts", ["error_id"]).select("event_id", "error_id")


QUERIES["join_asof"] = last_error
SQL["join_asof"] = """WITH e AS (SELECT user_id, ts, max(event_id) AS error_id FROM events WHERE event_type = 'error' GROUP BY ALL)
SELECT p.event_id, e.error_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN e ON p.user_id = e.user_id AND p.ts >= e.ts"""


def salted(spark, sf):
    own = program_facts(spark, sf).inputs("alloc", "obj_type")
    return salted_join(own["alloc"], own["obj_type"], ["obj"]).groupBy("type").agg(F.count(F.lit(1)).alias("n"))


QUERIES["join_salted"], SQL["join_salted"] = salted, rec("SELECT type, count(*) AS n FROM alloc JOIN obj_type USING (obj) GROUP BY type")


def ranges(spark, sf):
    """Parts by size band."""
    part = spark.read.parquet(f"{sf}/part.parquet").select(F.col("p_partkey").alias("m"), F.col("p_size").cast("long").alias("size"))
    bands = spark.range(17).select(F.col("id").alias("band"), (F.col("id") * 3 + 1).alias("lo"), (F.col("id") * 3 + 3).alias("hi"))
    return range_join(part, bands, "size", "lo", "hi", 8).select("m", "band")


QUERIES["join_range"], SQL["join_range"] = ranges, "SELECT p_partkey AS m, CAST((p_size - 1) // 3 AS BIGINT) AS band FROM part"


def most_pointed(spark, sf):
    """The ten objects that most variables may point to."""
    from ..analyses.points_to import points_to

    return points_to(spark, sf)["points_to"].groupBy("obj").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "obj").limit(10)


QUERIES["report_most_pointed"] = most_pointed
SQL["report_most_pointed"] = rec("SELECT obj, count(*) AS n FROM points_to GROUP BY obj ORDER BY n DESC, obj LIMIT 10", CI)
