"""DuckDB common table expressions for the facts and the recursive analyses; `rec(...)` puts a query behind them."""

from __future__ import annotations

AQ = 5


def facts(cq: int = 10) -> str:
    return f"""
stmt0 AS (
  SELECT l_orderkey AS o, row_number() OVER w AS seq, l_partkey AS m, l_suppkey AS supp, l_linenumber AS ln,
    CAST(l_quantity AS INTEGER) AS q, l_returnflag AS rf, l_linestatus AS ls, lead(l_partkey) OVER w AS m2
  FROM lineitem
  WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate)
), stmt AS MATERIALIZED (
  SELECT o * 64 + seq AS b, s.*, p.p_size AS size, p.p_type AS ptype, n.p_size AS size2, n.p_brand AS brand2
  FROM stmt0 s JOIN part p ON p.p_partkey = s.m LEFT JOIN part n ON n.p_partkey = s.m2
), alloc AS MATERIALIZED (SELECT m * 8 + 3 + ln % 5 AS var, b AS obj FROM stmt WHERE rf = 'N' AND q <= {AQ}
), copy_edge AS MATERIALIZED (SELECT DISTINCT m * 8 + ln AS dst, m * 8 + q % 8 AS src FROM stmt WHERE rf = 'A' AND ln <> q % 8
), field_store AS MATERIALIZED (SELECT b, m * 8 + ln AS base, ptype AS field, m * 8 + (q // 8) % 8 AS src FROM stmt WHERE rf = 'R' AND ls = 'O' AND q % 2 = 0
), field_load AS MATERIALIZED (SELECT b, m * 8 + ln AS dst, ptype AS field, m * 8 + (q // 8) % 8 AS base FROM stmt WHERE rf = 'R' AND ls = 'O' AND q % 2 = 1
), calls AS MATERIALIZED (SELECT * FROM stmt WHERE rf = 'R' AND ls = 'F' AND q <= {cq} AND m <> m2 AND size < size2
), call_site AS MATERIALIZED (SELECT b, m AS caller, m2 AS callee FROM calls
), call_arg AS MATERIALIZED (SELECT b, CAST(0 AS BIGINT) AS pos, m * 8 + 3 + ln % 5 AS var FROM calls UNION ALL SELECT b, 1, m * 8 + 3 + q % 5 FROM calls
), call_result AS MATERIALIZED (SELECT b, m * 8 + 3 + (q + ln) % 5 AS var FROM calls
), formal AS MATERIALIZED (SELECT p_partkey AS m, pos, p_partkey * 8 + pos AS var FROM part, (SELECT unnest([0, 1]) AS pos)
), return_var AS MATERIALIZED (SELECT p_partkey AS m, p_partkey * 8 + 2 AS var FROM part
), obj_type AS MATERIALIZED (SELECT b AS obj, CAST(s_nationkey AS BIGINT) AS type FROM stmt JOIN supplier ON s_suppkey = supp WHERE rf = 'N' AND q <= {AQ}
), extends AS (SELECT CAST(n_nationkey AS BIGINT) AS type, CAST(25 + n_regionkey AS BIGINT) AS super FROM nation UNION ALL SELECT 25 + r_regionkey, 30 FROM region
), declares AS (SELECT 25 + p_partkey % 5 AS class, p_brand AS name, min(p_partkey) AS m FROM part GROUP BY ALL
), dispatch AS MATERIALIZED (SELECT class AS type, name, m FROM declares UNION SELECT e.type, d.name, d.m FROM extends e JOIN declares d ON d.class = e.super
), virtual_site AS (SELECT b, brand2 AS name FROM calls WHERE q % 5 = 0
), static_site AS (SELECT b, m2 AS m FROM calls WHERE q % 5 <> 0
), method_name AS (SELECT p_partkey AS m, split_part(p_name, ' ', 1) AS adj, split_part(p_name, ' ', 2) AS noun FROM part
), thread_root AS (SELECT DISTINCT caller AS m, caller AS t FROM call_site WHERE caller % 3 = 0 AND caller NOT IN (SELECT callee FROM call_site)
), param_copy AS MATERIALIZED (
  SELECT f.var AS dst, a.var AS src FROM call_site c JOIN call_arg a ON a.b = c.b JOIN formal f ON f.m = c.callee AND f.pos = a.pos
  UNION SELECT r.var, v.var FROM call_site c JOIN call_result r ON r.b = c.b JOIN return_var v ON v.m = c.callee
), copies AS MATERIALIZED (SELECT dst, src FROM copy_edge UNION SELECT dst, src FROM param_copy)"""


#: points_to rows have kind 'v' (a: variable, b: object), heap edges 'h' (a: object, f: field, b: target).
CI = """
pt(kind, a, f, b) USING KEY (kind, a, f, b) AS (
  SELECT 'v', var, '', obj FROM alloc
  UNION
  (SELECT 'v', c.dst, '', p.b FROM recurring.pt p JOIN copies c ON p.kind = 'v' AND c.src = p.a
  UNION
  SELECT 'h', x.b, s.field, y.b FROM recurring.pt x JOIN field_store s ON x.kind = 'v' AND s.base = x.a JOIN recurring.pt y ON y.kind = 'v' AND y.a = s.src
  UNION
  SELECT 'v', l.dst, '', h.b FROM recurring.pt x JOIN field_load l ON x.kind = 'v' AND l.base = x.a JOIN recurring.pt h ON h.kind = 'h' AND h.a = x.b AND h.f = l.field
  EXCEPT SELECT kind, a, f, b FROM recurring.pt)
), points_to AS MATERIALIZED (SELECT a AS var, b AS obj FROM pt WHERE kind = 'v'
), heap_edge AS MATERIALIZED (SELECT a AS obj, f AS field, b AS target FROM pt WHERE kind = 'h')"""

#: The same with call edges, kind 'c' (a: site, b: method), found on the way.
OTF = """
pt(kind, a, f, b) USING KEY (kind, a, f, b) AS (
  (SELECT 'v', var, '', obj FROM alloc UNION SELECT 'c', b, '', m FROM static_site)
  UNION
  (SELECT 'v', c.dst, '', p.b FROM recurring.pt p JOIN copy_edge c ON p.kind = 'v' AND c.src = p.a
  UNION
  SELECT 'v', fo.var, '', p.b FROM recurring.pt e JOIN call_arg ar ON e.kind = 'c' AND ar.b = e.a JOIN formal fo ON fo.m = e.b AND fo.pos = ar.pos JOIN recurring.pt p ON p.kind = 'v' AND p.a = ar.var
  UNION
  SELECT 'v', r.var, '', p.b FROM recurring.pt e JOIN call_result r ON e.kind = 'c' AND r.b = e.a JOIN return_var v ON v.m = e.b JOIN recurring.pt p ON p.kind = 'v' AND p.a = v.var
  UNION
  SELECT 'c', vs.b, '', d.m FROM virtual_site vs JOIN call_arg ar ON ar.b = vs.b AND ar.pos = 0 JOIN recurring.pt p ON p.kind = 'v' AND p.a = ar.var JOIN obj_type t ON t.obj = p.b JOIN dispatch d ON d.type = t.type AND d.name = vs.name
  UNION
  SELECT 'h', x.b, s.field, y.b FROM recurring.pt x JOIN field_store s ON x.kind = 'v' AND s.base = x.a JOIN recurring.pt y ON y.kind = 'v' AND y.a = s.src
  UNION
  SELECT 'v', l.dst, '', h.b FROM recurring.pt x JOIN field_load l ON x.kind = 'v' AND l.base = x.a JOIN recurring.pt h ON h.kind = 'h' AND h.a = x.b AND h.f = l.field
  EXCEPT SELECT kind, a, f, b FROM recurring.pt)
), points_to AS MATERIALIZED (SELECT a AS var, b AS obj FROM pt WHERE kind = 'v'
), call_edge AS MATERIALIZED (SELECT a AS b, b AS m FROM pt WHERE kind = 'c')"""

#: Context numbers of the acyclic call graph: paths by length, offsets by site.
NUMBERS = """
paths AS (
  SELECT DISTINCT caller AS m, 0 AS len, CAST(1 AS HUGEINT) AS n FROM call_site WHERE caller NOT IN (SELECT callee FROM call_site)
  UNION ALL
  SELECT c.callee, len + 1, CAST(sum(n) AS HUGEINT) FROM paths p JOIN call_site c ON c.caller = p.m GROUP BY c.callee, len + 1
), numbered AS MATERIALIZED (SELECT m, CAST(sum(n) AS BIGINT) AS n FROM paths GROUP BY m
), method_ctx AS MATERIALIZED (SELECT p_partkey AS m, coalesce(n, 1) AS n FROM part LEFT JOIN numbered ON m = p_partkey
), site_ctx AS MATERIALIZED (
  SELECT c.b, caller, callee, CAST(coalesce(sum(n.n) OVER (PARTITION BY callee ORDER BY c.b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off, n.n
  FROM call_site c JOIN numbered n ON n.m = c.caller
), ctx_call AS MATERIALIZED (SELECT b, c AS caller_ctx, c + off AS callee_ctx, callee FROM (SELECT *, unnest(range(n)) AS c FROM site_ctx)
), ctx_copy AS MATERIALIZED (
  SELECT ctx AS tc, dst, ctx AS sc, src FROM copy_edge JOIN (SELECT m, unnest(range(n)) AS ctx FROM method_ctx) x ON x.m = dst // 8
  UNION SELECT callee_ctx, f.var, caller_ctx, a.var FROM ctx_call k JOIN call_arg a ON a.b = k.b JOIN formal f ON f.m = callee AND f.pos = a.pos
  UNION SELECT caller_ctx, r.var, callee_ctx, v.var FROM ctx_call k JOIN call_result r ON r.b = k.b JOIN return_var v ON v.m = callee
)"""

#: On the cloned program the rules are the same; a variable in a context is one number, variable * 4096 + context.
CS = """
c_alloc AS MATERIALIZED (SELECT var * 4096 + unnest(range(n)) AS var, obj FROM alloc JOIN method_ctx ON m = var // 8
), c_copies AS MATERIALIZED (SELECT dst * 4096 + tc AS dst, src * 4096 + sc AS src FROM ctx_copy
), every_ctx AS MATERIALIZED (SELECT m, unnest(range(n)) AS ctx FROM method_ctx
), c_store AS MATERIALIZED (SELECT base * 4096 + ctx AS base, field, src * 4096 + ctx AS src FROM field_store JOIN every_ctx ON m = base // 8
), c_load AS MATERIALIZED (SELECT dst * 4096 + ctx AS dst, field, base * 4096 + ctx AS base FROM field_load JOIN every_ctx ON m = base // 8
), pc(kind, a, f, b) USING KEY (kind, a, f, b) AS (
  SELECT 'v', var, '', obj FROM c_alloc
  UNION
  (SELECT 'v', c.dst, '', p.b FROM recurring.pc p JOIN c_copies c ON p.kind = 'v' AND c.src = p.a
  UNION
  SELECT 'h', x.b, s.field, y.b FROM recurring.pc x JOIN c_store s ON x.kind = 'v' AND s.base = x.a JOIN recurring.pc y ON y.kind = 'v' AND y.a = s.src
  UNION
  SELECT 'v', l.dst, '', h.b FROM recurring.pc x JOIN c_load l ON x.kind = 'v' AND l.base = x.a JOIN recurring.pc h ON h.kind = 'h' AND h.a = x.b AND h.f = l.field
  EXCEPT SELECT kind, a, f, b FROM recurring.pc)
), ctx_points_to AS MATERIALIZED (SELECT a % 4096 AS ctx, a // 4096 AS var, b AS obj FROM pc WHERE kind = 'v'
), ctx_heap AS MATERIALIZED (SELECT a AS obj, f AS field, b AS target FROM pc WHERE kind = 'h')"""


def rec(select: str, *parts: str, cq: int = 10) -> str:
    return "WITH RECURSIVE " + ", ".join([facts(cq).strip(), *[p.strip() for p in parts]]) + "\n" + select.strip()
