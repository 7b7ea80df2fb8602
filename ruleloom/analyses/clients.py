"""Analyses on top of points-to: types, thread escape, reflection, a C-like language with its checks, and taint."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.parser import parse_program
from ..operators.contexts import call_pairs, numbered_calls
from ..operators.engine import Result, solve
from ..operators.intervals import points_to_intervals, projected
from ..sources.program import program_facts, remembered
from .points_to import DISPATCH, DOMAINS, parameter_copies, points_to, points_to_cloned, points_to_on_the_fly, points_to_reflective

# --- types


def var_types(pointers: DataFrame, obj_type: DataFrame, by: tuple[str, ...] = ("var",)) -> DataFrame:
    """Possible types of each variable, or each variable in context."""
    return pointers.join(obj_type, "obj").groupBy(*by).agg(F.countDistinct("type").alias("n_types"))


def multi_typed(pointers: DataFrame, obj_type: DataFrame, by: tuple[str, ...] = ("var",)) -> DataFrame:
    """Measure: variables that point to something, those of several types, and their share in percent."""
    types = var_types(pointers, obj_type, by)
    return types.agg(F.count(F.lit(1)).alias("vars"), F.coalesce(F.sum((F.col("n_types") > 1).cast("long")), F.lit(0)).alias("multi")).withColumn(
        "percent", F.round(100.0 * F.col("multi") / F.greatest(F.col("vars"), F.lit(1)), 6)
    )


def types_report(spark: SparkSession, sf_dir: str, base: str = "ci") -> DataFrame:
    """base: ci, cs (by variable and context) or projected (contexts dropped)."""
    facts = program_facts(spark, sf_dir)
    types = facts.inputs("obj_type")["obj_type"]
    if base == "ci":
        return multi_typed(points_to(spark, sf_dir)["points_to"], types)
    if base == "cs":
        return multi_typed(points_to_cloned(spark, sf_dir)["ctx_points_to"], types, ("ctx", "var"))
    return multi_typed(projected(points_to_intervals(spark, sf_dir)), types)


def single_target_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Virtual sites with one possible target: candidates for direct calls and inlining."""
    facts = program_facts(spark, sf_dir, 5, 6)
    edges = points_to_on_the_fly(spark, sf_dir)["call_edge"].join(facts.inputs("virtual_site")["virtual_site"].select("b"), "b", "left_semi")
    return edges.groupBy("b").agg(F.count(F.lit(1)).alias("n"), F.min("m").alias("m")).filter("n = 1").select("b", "m")


def safe_casts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Variables all of whose objects have one type: a cast to it can't fail."""
    facts = program_facts(spark, sf_dir)
    types = points_to(spark, sf_dir)["points_to"].join(facts.inputs("obj_type")["obj_type"], "obj")
    return types.groupBy("var").agg(F.min("type").alias("type"), F.max("type").alias("other")).filter("type = other").select("var", "type")


def cha_call_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contrast: targets by the class hierarchy alone, any class that declares or inherits the name."""
    facts = program_facts(spark, sf_dir, 5, 6)
    own = facts.inputs("static_site", "virtual_site")
    targets = solve(spark, DISPATCH, facts.inputs("declares", "extends"))["dispatch"].select("name", "m").distinct()
    return own["static_site"].select("b", "m").unionByName(own["virtual_site"].join(targets, "name").select("b", "m")).distinct()


REACHABLE = (
    DOMAINS
    + """
relation edge(caller: Method, callee: Method) input
relation root(m: Method) input
relation reached(m: Method) output
reached(m=m) <- root(m=m)
reached(m=c) <- reached(m=m) & edge(caller=m, callee=c)
"""
)


def reachable(spark: SparkSession, edges: DataFrame, roots: DataFrame) -> DataFrame:
    return solve(spark, REACHABLE, {"edge": edges, "root": roots})["reached"]


# --- thread escape

ESCAPE = (
    DOMAINS
    + """
domain Thread long
relation thread_root(m: Method, t: Thread) input
relation edge(caller: Method, callee: Method) input
relation alloc_in(m: Method, obj: Obj) input
relation holds(m: Method, obj: Obj) input
relation runs(t: Thread, m: Method)
relation created(t: Thread, obj: Obj) output
relation touches(t: Thread, obj: Obj)
relation escaped(t: Thread, obj: Obj) output
relation thread_local(t: Thread, obj: Obj) output
runs(t=t, m=m) <- thread_root(m=m, t=t)
runs(t=t, m=c) <- runs(t=t, m=m) & edge(caller=m, callee=c)
created(t=t, obj=o) <- runs(t=t, m=m) & alloc_in(m=m, obj=o)
touches(t=t, obj=o) <- runs(t=t, m=m) & holds(m=m, obj=o)
escaped(t=t, obj=o) <- created(t=t, obj=o) & touches(t=u, obj=o) & t != u
thread_local(t=t, obj=o) <- created(t=t, obj=o) & not escaped(t=t, obj=o)
"""
)


@remembered
def escape(spark: SparkSession, sf_dir: str) -> Result:
    """created, escaped and thread_local (t, obj), on the static call graph."""
    facts = program_facts(spark, sf_dir)
    own = facts.inputs("alloc", "thread_root", "call_site")
    pointers = points_to(spark, sf_dir)["points_to"]
    of = F.floor(F.col("var") / 8).alias("m")
    return solve(spark, ESCAPE, {"thread_root": own["thread_root"], "edge": own["call_site"], "alloc_in": own["alloc"].select(of, "obj"), "holds": pointers.select(of, "obj").distinct()})


def unneeded_sync(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Synchronizations on variables that point to something and to no object that escapes its thread."""
    sync = program_facts(spark, sf_dir).inputs("sync_on")["sync_on"]
    met = sync.join(points_to(spark, sf_dir)["points_to"], "var").select("b", "obj").distinct()
    shared = escape(spark, sf_dir)["escaped"].select("obj").distinct()
    return met.select("b").distinct().join(met.join(shared, "obj").select("b").distinct(), "b", "left_anti")


def escape_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measure: objects that threads make and those that stay with their thread, synchronizations and those not needed,
    with shares in percent."""
    result, n = escape(spark, sf_dir), F.count(F.lit(1))
    sync = program_facts(spark, sf_dir).inputs("sync_on")["sync_on"]
    out = result["created"].agg(n.alias("created")).join(result["thread_local"].agg(n.alias("thread_local")))
    out = out.join(sync.agg(F.countDistinct("b").alias("syncs"))).join(unneeded_sync(spark, sf_dir).agg(n.alias("removable")))
    share = lambda part, whole: F.round(100.0 * F.col(part) / F.greatest(F.col(whole), F.lit(1)), 6)
    return out.withColumn("local_percent", share("thread_local", "created")).withColumn("removable_percent", share("removable", "syncs"))


# --- reflection


def reflection_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measure: methods reached from the thread roots without and with resolved reflection, and the gain in percent."""
    facts = program_facts(spark, sf_dir, 5, 6)
    own = facts.inputs("site_caller", "thread_root")
    roots = own["thread_root"].select("m")
    counts = []
    for resolve in (False, True):
        edges = points_to_reflective(spark, sf_dir, 5, 6, resolve)["call_edge"].join(own["site_caller"], "b").select("caller", F.col("m").alias("callee")).distinct()
        counts.append(reachable(spark, edges, roots).agg(F.count(F.lit(1)).alias("n")))
    both = counts[0].withColumnRenamed("n", "without_reflection").join(counts[1].withColumnRenamed("n", "with_reflection"))
    return both.withColumn("percent", F.round(100.0 * F.col("with_reflection") / F.greatest(F.col("without_reflection"), F.lit(1)) - 100.0, 6))


# --- a C-like language: locations are (object, offset); offset 7 stands for any

C_POINTERS = (
    DOMAINS
    + """
domain Off long
relation addr_of(ptr: Var, obj: Obj) input
relation c_copy(dst: Var, src: Var) input
relation ptr_add(dst: Var, src: Var, off: Off) input
relation add(a: Off, b: Off, sum: Off) input
relation meets(a: Off, b: Off) input
relation deref_load(dst: Var, ptr: Var) input
relation deref_store(ptr: Var, src: Var) input
relation pts(var: Var, obj: Obj, off: Off) output
relation mem(obj: Obj, off: Off, target: Obj, toff: Off) output
pts(var=p, obj=o, off=0) <- addr_of(ptr=p, obj=o)
pts(var=d, obj=o, off=x) <- c_copy(dst=d, src=s) & pts(var=s, obj=o, off=x)
pts(var=d, obj=o, off=z) <- ptr_add(dst=d, src=s, off=y) & pts(var=s, obj=o, off=x) & add(a=x, b=y, sum=z)
mem(obj=o, off=x, target=t, toff=y) <- deref_store(ptr=p, src=s) & pts(var=p, obj=o, off=x) & pts(var=s, obj=t, off=y)
pts(var=d, obj=t, off=y) <- deref_load(dst=d, ptr=p) & pts(var=p, obj=o, off=x) & mem(obj=o, off=w, target=t, toff=y) & meets(a=x, b=w)
"""
)
ANY_OFFSET = 7


def c_inputs(spark: SparkSession, sf_dir: str, any_matches: bool = True, calls: bool = True) -> dict[str, DataFrame]:
    """Facts of the C-like reading. With any_matches an unknown offset meets all offsets of its object; with calls,
    arguments and results of calls are copies, too."""
    own = program_facts(spark, sf_dir).inputs("alloc", "c_copy", "ptr_add", "deref_load", "deref_store")
    own["addr_of"] = own.pop("alloc").withColumnRenamed("var", "ptr")
    offsets = range(ANY_OFFSET + 1)
    own["add"] = spark.createDataFrame([(a, b, min(a + b, ANY_OFFSET)) for a in offsets for b in offsets], "a long, b long, sum long")
    own["meets"] = spark.createDataFrame([(a, b) for a in offsets for b in offsets if a == b or any_matches and ANY_OFFSET in (a, b)], "a long, b long")
    if calls:
        own["c_copy"] = own["c_copy"].unionByName(parameter_copies(spark, sf_dir)).distinct()
    return own


@remembered
def c_points_to(spark: SparkSession, sf_dir: str, any_matches: bool = True) -> Result:
    """pts and mem, sound: calls copy arguments and results, an unknown offset meets all of its object. any_matches=False
    takes an unknown offset for one of its own, which misses what is stored there; for contrast only."""
    return solve(spark, C_POINTERS, c_inputs(spark, sf_dir, any_matches))


def string_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects that a string argument may point to; the others need no entry in a bounds checker's table."""
    strings = program_facts(spark, sf_dir).inputs("string_arg")["string_arg"]
    return c_points_to(spark, sf_dir)["pts"].join(strings, "var").select("obj").distinct()


def bounds_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measure: all objects (the baseline checks each), those used as strings, those skipped, and their share."""
    every = program_facts(spark, sf_dir).inputs("alloc")["alloc"].select("obj").distinct().agg(F.count(F.lit(1)).alias("objects"))
    used = string_objects(spark, sf_dir).agg(F.count(F.lit(1)).alias("strings"))
    out = every.join(used).withColumn("skippable", F.col("objects") - F.col("strings"))
    return out.withColumn("percent", F.round(100.0 * F.col("skippable") / F.greatest(F.col("objects"), F.lit(1)), 6))


def format_string_bugs(spark: SparkSession, sf_dir: str, local: bool = False) -> DataFrame:
    """Format arguments that may point to a user's buffer. local: the unsound contrast, copies of one method only."""
    own = program_facts(spark, sf_dir).inputs("format_arg", "user_buffer", "alloc", "c_copy")
    if not local:
        pointers = c_points_to(spark, sf_dir)["pts"].select("var", "obj").distinct()
    else:
        inside = own["c_copy"].filter(F.floor(F.col("dst") / 8) == F.floor(F.col("src") / 8))
        pointers = solve(spark, LOCAL, {"alloc": own["alloc"], "copy_edge": inside})["points_to"]
    return own["format_arg"].join(pointers, "var").join(own["user_buffer"], "obj").select("b", "obj").distinct()


LOCAL = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation copy_edge(dst: Var, src: Var) input
relation points_to(var: Var, obj: Obj) output
points_to(var=v, obj=o) <- alloc(var=v, obj=o)
points_to(var=d, obj=o) <- copy_edge(dst=d, src=s) & points_to(var=s, obj=o)
"""
)

# --- taint


@dataclass(frozen=True)
class TaintSpec:
    """Methods by the two words of their names: sources and derivers by the first, sinks by the second."""

    name: str
    sources: tuple[str, ...]
    derivers: tuple[str, ...]
    sinks: tuple[str, ...]


SPECS = (
    TaintSpec("sql_injection", ("blue",), ("new",), ("anvil",)),
    TaintSpec("cross_site", ("cold",), ("old",), ("bolt",)),
    TaintSpec("response_split", ("hot",), ("red",), ("gear",)),
    TaintSpec("path_traversal", ("large",), ("small",), ("gizmo",)),
)
TAINT = (
    DOMAINS
    + """
domain Class string
relation source(class: Class, obj: Obj) input
relation step(class: Class, src: Obj, dst: Obj) input
relation sink(class: Class, b: Site, obj: Obj) input
relation tainted(class: Class, obj: Obj) output
relation report(class: Class, b: Site, obj: Obj) output
tainted(class=k, obj=o) <- source(class=k, obj=o)
tainted(class=k, obj=d) <- tainted(class=k, obj=s) & step(class=k, src=s, dst=d)
report(class=k, b=b, obj=o) <- tainted(class=k, obj=o) & sink(class=k, b=b, obj=o)
"""
)


def _site_objects(spark: SparkSession, sf_dir: str, base: str) -> tuple[DataFrame, DataFrame]:
    """(b, m, ctx, obj) of results and of first arguments of calls; ctx is constant without contexts."""
    facts = program_facts(spark, sf_dir)
    own = facts.inputs("call_site", "call_arg", "call_result")
    first = own["call_arg"].filter("pos = 1").select("b", "var")
    if base == "ci":
        sites = own["call_site"].select("b", F.col("callee").alias("m"), F.lit(0).cast("long").alias("ctx"))
        held = points_to(spark, sf_dir)["points_to"].withColumn("ctx", F.lit(0).cast("long"))
    else:
        sites = call_pairs(numbered_calls(spark, sf_dir)).select("b", F.col("callee").alias("m"), F.col("caller_ctx").alias("ctx"))
        held = points_to_cloned(spark, sf_dir)["ctx_points_to"]
    return tuple(sites.join(v, "b").join(held, ["ctx", "var"]).select("b", "m", "ctx", "obj") for v in (own["call_result"], first))


@remembered
def taint(spark: SparkSession, sf_dir: str, base: str = "cs", specs: tuple[TaintSpec, ...] = SPECS, derived: bool = True) -> Result:
    """tainted (class, obj) and report (class, b, obj). The class's words select call sites; derivers hand taint from
    their argument to their result in the same context. derived=False: sources must reach sinks themselves."""
    names = program_facts(spark, sf_dir).inputs("method_name")["method_name"]
    results, arguments = _site_objects(spark, sf_dir, base)
    words = spark.createDataFrame([(s.name, role, w) for s in specs for role, ws in (("source", s.sources), ("deriver", s.derivers), ("sink", s.sinks)) for w in ws], "class string, role string, word string")

    def of(role: str, word: str) -> DataFrame:
        return names.join(F.broadcast(words.filter(F.col("role") == role)), names[word] == words["word"]).select("class", "m")

    source = results.join(of("source", "adj"), "m").select("class", "obj").distinct()
    sink = arguments.join(of("sink", "noun"), "m").select("class", "b", "obj").distinct()
    derivers = of("deriver", "adj")
    step = arguments.withColumnRenamed("obj", "src").join(results.withColumnRenamed("obj", "dst"), ["b", "m", "ctx"]).join(derivers, "m").select("class", "src", "dst").distinct()
    if not derived:
        step = step.limit(0)
    return solve(spark, TAINT, {"source": source, "sink": sink, "step": step})


def taint_summary(spark: SparkSession, sf_dir: str, base: str = "cs") -> DataFrame:
    """Reports by web program (method number modulo 9) and class, with totals of both."""
    sites = program_facts(spark, sf_dir).inputs("call_site")["call_site"]
    rows = taint(spark, sf_dir, base)["report"].join(sites, "b").select((F.col("caller") % 9).alias("program"), "class")
    return rows.rollup("class", "program").agg(F.count(F.lit(1)).alias("reports")).select(F.coalesce("class", F.lit("all")).alias("class"), F.coalesce("program", F.lit(-1)).alias("program"), "reports")


def warnings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measure: by class, what both bases report, and what the context-insensitive base reports alone: false warnings
    by the yardstick of the context-sensitive analysis."""
    cs, ci = (taint(spark, sf_dir, base)["report"] for base in ("cs", "ci"))
    true = cs.groupBy("class").agg(F.count(F.lit(1)).alias("errors"))
    false = ci.join(cs, ["class", "b", "obj"], "left_anti").groupBy("class").agg(F.count(F.lit(1)).alias("false_warnings"))
    classes = spark.createDataFrame([(s.name,) for s in SPECS], "class string")
    return classes.join(true, "class", "left").join(false, "class", "left").na.fill(0)


def unpaired(spark: SparkSession, sf_dir: str, opens: str = "signup", closes: str = "purchase") -> DataFrame:
    """Users and days with an opening event and no closing one: resources that are not released."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("day", F.col("ts").cast("date"))
    of = lambda kind: events.filter(F.col("event_type") == kind).select("user_id", "day").distinct()
    return of(opens).join(of(closes), ["user_id", "day"], "left_anti")


# --- taint on the other tables

FLOW = """
domain Node string
relation seed(node: Node) input
relation edge(src: Node, dst: Node) input
relation tainted(node: Node) output
tainted(node=n) <- seed(node=n)
tainted(node=d) <- tainted(node=s) & edge(src=s, dst=d)
"""


def flow(spark: SparkSession, seeds: DataFrame, edges: DataFrame) -> DataFrame:
    return solve(spark, parse_program(FLOW), {"seed": seeds, "edge": edges})["tainted"]


def taint_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages that share links with pages whose address carries a query of a second page."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'))).alias("slug")).distinct()
    page, slug = F.concat(F.lit("p"), "page_id").alias("src"), F.concat(F.lit("s"), "slug").alias("dst")
    edges = links.select(page, slug)
    seeds = pages.filter(F.col("url").contains("page=2")).select(F.concat(F.lit("p"), "page_id").alias("node"))
    reached = flow(spark, seeds, edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    return reached.filter("node LIKE 'p%'").select(F.expr("cast(substring(node, 2) as long)").alias("page_id"))


def taint_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns that a user's turn comes before, in the same conversation."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", F.col("turn").cast("long").alias("turn"), "role")
    name = lambda c: F.concat_ws(":", F.col("conv_id").cast("string"), F.col(c).cast("string"))
    nxt = turns.select("conv_id", F.col("turn").alias("after"))
    edges = turns.join(nxt, "conv_id").filter("after = turn + 1").select(name("turn").alias("src"), name("after").alias("dst"))
    reached = flow(spark, turns.filter("role = 'user'").select(name("turn").alias("node")).distinct(), edges.distinct())
    parts = F.split("node", ":")
    return reached.select(parts[0].cast("long").alias("conv_id"), parts[1].cast("long").alias("turn"))


def taint_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that are toxic or copy a toxic document's text."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", F.md5("text").alias("h"))
    seeds = spark.read.parquet(f"{sf_dir}/labels.parquet").filter("toxic = 1").select(F.concat(F.lit("d"), "doc_id").alias("node"))
    edge = docs.select(F.concat(F.lit("d"), "doc_id").alias("src"), F.concat(F.lit("h"), "h").alias("dst"))
    reached = flow(spark, seeds, edge.unionByName(edge.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    return reached.filter("node LIKE 'd%'").select(F.expr("cast(substring(node, 2) as long)").alias("doc_id"))
