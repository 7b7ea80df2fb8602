"""Types, escape, reflection, the C-like language, taint."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..analyses import clients
from .sql import CI, CS, NUMBERS, OTF, rec

QUERIES, SQL = {}, {}


def _add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def _types(rows: str, by: str, *parts: str) -> str:
    return rec(
        f"""SELECT count(*) AS vars, CAST(sum(CASE WHEN n > 1 THEN 1 ELSE 0 END) AS BIGINT) AS multi,
round(100.0::DOUBLE * sum(CASE WHEN n > 1 THEN 1 ELSE 0 END) / greatest(count(*), 1), 6) AS percent
FROM (SELECT {by}, count(DISTINCT type) AS n FROM {rows} JOIN obj_type USING (obj) GROUP BY {by})""",
        *parts,
    )


_add("types_multi_ci", partial(clients.types_report, base="ci"), _types("points_to", "var", CI))
_add("types_multi_cs", partial(clients.types_report, base="cs"), _types("ctx_points_to", "ctx, var", NUMBERS, CS))
_add("types_multi_projected", partial(clients.types_report, base="projected"), _types("(SELECT DISTINCT var, obj FROM ctx_points_to)", "var", NUMBERS, CS))
_add("single_target_sites", clients.single_target_sites, rec("SELECT b, min(m) AS m FROM call_edge WHERE b IN (SELECT b FROM virtual_site) GROUP BY b HAVING count(*) = 1", OTF, cq=6))
_add("safe_casts", clients.safe_casts, rec("SELECT var, min(type) AS type FROM points_to JOIN obj_type USING (obj) GROUP BY var HAVING min(type) = max(type)", CI))

_ESCAPE = """
runs AS (SELECT t, m FROM thread_root UNION SELECT r.t, c.callee FROM runs r JOIN call_site c ON c.caller = r.m
), created AS (SELECT DISTINCT t, obj FROM runs JOIN alloc ON var // 8 = m
), touches AS (SELECT DISTINCT t, obj FROM runs JOIN points_to ON var // 8 = m
), escaped AS (SELECT DISTINCT c.t, c.obj FROM created c JOIN touches u ON u.obj = c.obj AND u.t <> c.t)"""
_add("escape_objects", lambda s, sf: clients.escape(s, sf)["escaped"], rec("SELECT t, obj FROM escaped", CI, _ESCAPE))
_add("thread_local_objects", lambda s, sf: clients.escape(s, sf)["thread_local"], rec("SELECT t, obj FROM created EXCEPT SELECT t, obj FROM escaped", CI, _ESCAPE))
_add(
    "unneeded_sync",
    clients.unneeded_sync,
    rec(
        """SELECT DISTINCT b FROM sync JOIN points_to USING (var)
EXCEPT SELECT b FROM sync JOIN points_to USING (var) WHERE obj IN (SELECT obj FROM escaped)""",
        CI,
        _ESCAPE,
        "sync AS (SELECT b, m * 8 + 3 + ln % 5 AS var FROM stmt WHERE rf = 'N' AND q > 45)",
    ),
)
_add(
    "measure_escape",
    clients.escape_report,
    rec(
        """SELECT *, round(100.0::DOUBLE * thread_local / greatest(created, 1), 6) AS local_percent, round(100.0::DOUBLE * removable / greatest(syncs, 1), 6) AS removable_percent FROM (SELECT
(SELECT count(*) FROM created) AS created, (SELECT count(*) FROM (SELECT t, obj FROM created EXCEPT SELECT t, obj FROM escaped)) AS thread_local, (SELECT count(DISTINCT b) FROM sync) AS syncs,
(SELECT count(*) FROM (SELECT b FROM sync JOIN points_to USING (var) EXCEPT SELECT b FROM sync JOIN points_to USING (var) WHERE obj IN (SELECT obj FROM escaped))) AS removable)""",
        CI,
        _ESCAPE,
        "sync AS (SELECT b, m * 8 + 3 + ln % 5 AS var FROM stmt WHERE rf = 'N' AND q > 45)",
    ),
)
_add("reflection_gain", clients.reflection_gain)

_C = """
c_copy AS MATERIALIZED (SELECT m * 8 + ln AS dst, m * 8 + q % 8 AS src FROM stmt WHERE rf = 'A' AND ls = 'F' AND ln <> q % 8 UNION SELECT dst, src FROM param_copy
), ptr_add AS MATERIALIZED (SELECT DISTINCT m * 8 + ln AS dst, m * 8 + q % 8 AS src, (q // 8) % 4 AS off FROM stmt WHERE rf = 'A' AND ls = 'O' AND ln <> q % 8
), cp(kind, a, x, b, y) USING KEY (kind, a, x, b, y) AS (
  SELECT 'v', var, CAST(0 AS BIGINT), obj, CAST(0 AS BIGINT) FROM alloc
  UNION
  (SELECT 'v', c.dst, CAST(0 AS BIGINT), p.b, p.y FROM recurring.cp p JOIN c_copy c ON p.kind = 'v' AND c.src = p.a
  UNION SELECT 'v', c.dst, 0, p.b, least(7, p.y + c.off) FROM recurring.cp p JOIN ptr_add c ON p.kind = 'v' AND c.src = p.a
  UNION SELECT 'm', p.b, p.y, t.b, t.y FROM recurring.cp p JOIN field_store s ON p.kind = 'v' AND s.base = p.a JOIN recurring.cp t ON t.kind = 'v' AND t.a = s.src
  UNION SELECT 'v', l.dst, 0, m.b, m.y FROM recurring.cp p JOIN field_load l ON p.kind = 'v' AND l.base = p.a JOIN recurring.cp m ON m.kind = 'm' AND m.a = p.b AND (m.x = p.y OR m.x = 7 OR p.y = 7)
  EXCEPT SELECT kind, a, x, b, y FROM recurring.cp)
), pts AS MATERIALIZED (SELECT a AS var, b AS obj, y AS off FROM cp WHERE kind = 'v')"""
_add("c_points_to", lambda s, sf: clients.c_points_to(s, sf)["pts"], rec("SELECT var, obj, off FROM pts", _C))
_add("c_memory", lambda s, sf: clients.c_points_to(s, sf)["mem"], rec('SELECT a AS obj, x AS off, b AS target, y AS toff FROM cp WHERE kind = \'m\'', _C))
_STRINGS = "strs AS (SELECT DISTINCT obj FROM pts WHERE var IN (SELECT m * 8 + ln FROM stmt WHERE rf = 'N' AND q > 40))"
_add(
    "c_skippable",
    clients.bounds_report,
    rec(
        """SELECT (SELECT count(DISTINCT obj) FROM alloc) AS objects, (SELECT count(*) FROM strs) AS strings,
(SELECT count(DISTINCT obj) FROM alloc) - (SELECT count(*) FROM strs) AS skippable,
round(100.0::DOUBLE * ((SELECT count(DISTINCT obj) FROM alloc) - (SELECT count(*) FROM strs)) / (SELECT count(DISTINCT obj) FROM alloc), 6) AS percent""",
        _C,
        _STRINGS,
    ),
)
_ARGS = "fmt AS (SELECT b, m * 8 + ln AS var FROM stmt WHERE rf = 'N' AND q = 40), buf AS (SELECT b AS obj FROM stmt WHERE rf = 'N' AND q = 1)"
_add("format_string_sound", clients.format_string_bugs, rec("SELECT DISTINCT b, obj FROM fmt JOIN pts USING (var) WHERE obj IN (SELECT obj FROM buf)", _C, _ARGS))
LO = "lo AS (SELECT var, obj FROM alloc UNION SELECT c.dst, lo.obj FROM lo JOIN c_copy c ON c.src = lo.var AND c.dst // 8 = c.src // 8)"
_add(
    "format_string_local",
    partial(clients.format_string_bugs, local=True),
    rec(
        "SELECT DISTINCT b, obj FROM fmt JOIN lo USING (var) WHERE obj IN (SELECT obj FROM buf)",
        _C,
        _ARGS,
        LO,
    ),
)


def _taint_sql(base: str, select: str, derived: bool = True) -> str:
    if base == "ci":
        sites = "sites AS MATERIALIZED (SELECT b, callee AS m, 0 AS ctx FROM call_site), held AS (SELECT 0 AS ctx, var, obj FROM points_to)"
        parts = [CI]
    else:
        sites = "sites AS MATERIALIZED (SELECT b, callee AS m, caller_ctx AS ctx FROM ctx_call), held AS (SELECT ctx, var, obj FROM ctx_points_to)"
        parts = [NUMBERS, CS]
    spec = ", ".join(f"('{s.name}', '{s.sources[0]}', '{s.derivers[0]}', '{s.sinks[0]}')" for s in clients.SPECS)
    rules = f"""
spec(class, so, de, si) AS (VALUES {spec}
), res AS MATERIALIZED (SELECT DISTINCT s.b, s.m, s.ctx, obj FROM sites s JOIN call_result r ON r.b = s.b JOIN held h ON h.var = r.var AND h.ctx = s.ctx
), arg AS MATERIALIZED (SELECT DISTINCT s.b, s.m, s.ctx, obj FROM sites s JOIN call_arg r ON r.b = s.b AND r.pos = 1 JOIN held h ON h.var = r.var AND h.ctx = s.ctx
), src AS (SELECT DISTINCT class, obj FROM res JOIN method_name n ON n.m = res.m JOIN spec ON n.adj = so
), snk AS (SELECT DISTINCT class, arg.b, obj FROM arg JOIN method_name n ON n.m = arg.m JOIN spec ON n.noun = si
), step AS (SELECT DISTINCT class, a.obj AS src, r.obj AS dst FROM arg a JOIN res r ON r.b = a.b AND r.m = a.m AND r.ctx = a.ctx JOIN method_name n ON n.m = a.m JOIN spec ON n.adj = de {'' if derived else 'WHERE false'}
), tainted AS (SELECT class, obj FROM src UNION SELECT t.class, s.dst FROM tainted t JOIN step s ON s.class = t.class AND s.src = t.obj
), report AS MATERIALIZED (SELECT DISTINCT t.class, k.b, t.obj FROM tainted t JOIN snk k ON k.class = t.class AND k.obj = t.obj)"""
    return rec(select, *parts, sites, rules)


_REPORT = "SELECT class, b, obj FROM report"
_add("taint_direct", lambda s, sf: clients.taint(s, sf, "cs", clients.SPECS, False)["report"], _taint_sql("cs", _REPORT, False))
_add("taint_derived", lambda s, sf: clients.taint(s, sf, "cs")["report"], _taint_sql("cs", _REPORT))
_add("taint_ci_baseline", lambda s, sf: clients.taint(s, sf, "ci")["report"], _taint_sql("ci", _REPORT))
_add(
    "taint_four_classes",
    clients.taint_summary,
    _taint_sql(
        "cs",
        """SELECT coalesce(r.class, 'all') AS class, coalesce(c.caller % 9, -1) AS program, count(*) AS reports
FROM report r JOIN call_site c ON c.b = r.b GROUP BY ROLLUP (r.class, c.caller % 9)""",
    ),
)
for _spec in clients.SPECS:
    _add(f"taint_{_spec.name}", lambda s, sf, n=_spec.name: clients.taint(s, sf, "cs")["report"].filter(F.col("class") == n).select("b", "obj"), _taint_sql("cs", f"SELECT b, obj FROM report WHERE class = '{_spec.name}'"))
_add(
    "warnings_by_class",
    clients.warnings,
    f"""SELECT k.class, coalesce(e.n, 0) AS errors, coalesce(f.n, 0) AS false_warnings FROM (VALUES {", ".join(f"('{s.name}')" for s in clients.SPECS)}) k(class)
LEFT JOIN (SELECT class, count(*) AS n FROM ({_taint_sql("cs", _REPORT)}) GROUP BY class) e ON e.class = k.class
LEFT JOIN (SELECT class, count(*) AS n FROM ((SELECT * FROM ({_taint_sql("ci", _REPORT)})) EXCEPT (SELECT * FROM ({_taint_sql("cs", _REPORT)}))) GROUP BY class) f ON f.class = k.class""",
)
_add(
    "taint_pages",
    clients.taint_pages,
    """WITH RECURSIVE link AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="/([^"]*)"', 1)) AS slug FROM pages),
t AS (SELECT page_id FROM pages WHERE contains(url, 'page=2') UNION SELECT b.page_id FROM t JOIN link a ON a.page_id = t.page_id JOIN link b ON b.slug = a.slug)
SELECT page_id FROM t""",
)
_add(
    "taint_conversations",
    clients.taint_conversations,
    """WITH RECURSIVE t AS (SELECT DISTINCT conv_id, CAST(turn AS BIGINT) AS turn FROM conversations WHERE role = 'user'
UNION SELECT c.conv_id, CAST(c.turn AS BIGINT) FROM t JOIN conversations c ON c.conv_id = t.conv_id AND c.turn = t.turn + 1)
SELECT conv_id, turn FROM t""",
)
_add(
    "taint_documents",
    clients.taint_documents,
    """SELECT doc_id FROM labels WHERE toxic = 1 UNION
SELECT d.doc_id FROM documents d WHERE md5(d.text) IN (SELECT md5(text) FROM documents JOIN labels USING (doc_id) WHERE toxic = 1)""",
)
_add(
    "unpaired_resource",
    clients.unpaired,
    """SELECT DISTINCT user_id, CAST(ts AS DATE) AS day FROM events WHERE event_type = 'signup'
EXCEPT SELECT user_id, CAST(ts AS DATE) FROM events WHERE event_type = 'purchase'""",
)
