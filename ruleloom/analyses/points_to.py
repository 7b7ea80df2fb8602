"""Inclusion-based points-to analysis: without contexts, with call targets found on the way, with reflection, and on
the cloned program."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.ast import Program
from ..lang.parser import parse_program
from ..operators.engine import Options, Result, solve
from ..sources.program import ProgramFacts, program_facts, remembered

DOMAINS = """
domain Var long; domain Obj long; domain Field string; domain Site long; domain Pos long; domain Method long
domain Type long; domain Name string; domain Ctx long
"""
HEAP = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation copy_edge(dst: Var, src: Var) input
relation field_store(base: Var, field: Field, src: Var) input
relation field_load(dst: Var, field: Field, base: Var) input
relation points_to(var: Var, obj: Obj) output
relation heap_edge(obj: Obj, field: Field, target: Obj) output
points_to(var=v, obj=o) <- alloc(var=v, obj=o)
points_to(var=to, obj=o) <- copy_edge(dst=to, src=v) & points_to(var=v, obj=o)
heap_edge(obj=holder, field=f, target=o) <- field_store(base=b, field=f, src=v) & points_to(var=b, obj=holder) & points_to(var=v, obj=o)
points_to(var=to, obj=o) <- field_load(dst=to, field=f, base=b) & points_to(var=b, obj=holder) & heap_edge(obj=holder, field=f, target=o)
"""
)
CALLS = (
    DOMAINS
    + """
relation call_edge(b: Site, m: Method) input
relation call_arg(b: Site, pos: Pos, var: Var) input
relation call_result(b: Site, var: Var) input
relation formal(m: Method, pos: Pos, var: Var) input
relation return_var(m: Method, var: Var) input
relation points_to(var: Var, obj: Obj) output
relation param_copy(dst: Var, src: Var) output
param_copy(dst=f, src=a) <- call_edge(b=s, m=m) & call_arg(b=s, pos=p, var=a) & formal(m=m, pos=p, var=f)
param_copy(dst=r, src=v) <- call_edge(b=s, m=m) & call_result(b=s, var=r) & return_var(m=m, var=v)
points_to(var=to, obj=o) <- param_copy(dst=to, src=v) & points_to(var=v, obj=o)
"""
)
DISPATCH = (
    DOMAINS
    + """
relation declares(class: Type, name: Name, m: Method) input
relation extends(type: Type, super: Type) input
relation dispatch(type: Type, name: Name, m: Method) output
dispatch(type=t, name=n, m=m) <- declares(class=t, name=n, m=m)
dispatch(type=t, name=n, m=m) <- extends(type=t, super=s) & dispatch(type=s, name=n, m=m)
"""
)
ON_THE_FLY = (
    DOMAINS
    + """
relation static_site(b: Site, m: Method) input
relation virtual_site(b: Site, name: Name) input
relation obj_type(obj: Obj, type: Type) input
relation call_arg(b: Site, pos: Pos, var: Var) input
relation dispatch(type: Type, name: Name, m: Method) output
relation points_to(var: Var, obj: Obj) output
relation call_edge(b: Site, m: Method) output
call_edge(b=s, m=m) <- static_site(b=s, m=m)
call_edge(b=s, m=m) <- virtual_site(b=s, name=n) & call_arg(b=s, pos=0, var=v) & points_to(var=v, obj=o) & obj_type(obj=o, type=t) & dispatch(type=t, name=n, m=m)
"""
)
#: Strings that reach a lookup name classes: creation sites make objects of them, call sites dispatch on them.
REFLECTION = (
    DOMAINS
    + """
relation string_value(obj: Obj, s: Name) input
relation class_name(type: Type, s: Name) input
relation reflect_new(b: Site, dst: Var, strvar: Var) input
relation reflect_call(b: Site, strvar: Var, name: Name) input
relation made_obj(b: Site, type: Type, obj: Obj) input
relation alloc_type(obj: Obj, type: Type) input
relation dispatch(type: Type, name: Name, m: Method) output
relation points_to(var: Var, obj: Obj) output
relation call_edge(b: Site, m: Method) output
relation obj_type(obj: Obj, type: Type) output
obj_type(obj=o, type=t) <- alloc_type(obj=o, type=t)
obj_type(obj=o, type=t) <- made_obj(obj=o, type=t)
points_to(var=to, obj=made) <- reflect_new(b=s, dst=to, strvar=v) & points_to(var=v, obj=o) & string_value(obj=o, s=n) & class_name(type=t, s=n) & made_obj(b=s, type=t, obj=made)
call_edge(b=s, m=m) <- reflect_call(b=s, strvar=v, name=name) & points_to(var=v, obj=o) & string_value(obj=o, s=n) & class_name(type=t, s=n) & dispatch(type=t, name=name, m=m)
"""
)
#: The same four rules on the cloned program; a variable counts once for each context of its method.
CLONED = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation var_ctx(var: Var, ctx: Ctx) input
relation ctx_copy(dst_ctx: Ctx, dst: Var, src_ctx: Ctx, src: Var) input
relation field_store(base: Var, field: Field, src: Var) input
relation field_load(dst: Var, field: Field, base: Var) input
relation ctx_points_to(ctx: Ctx, var: Var, obj: Obj) output
relation heap_edge(obj: Obj, field: Field, target: Obj) output
ctx_points_to(ctx=c, var=v, obj=o) <- alloc(var=v, obj=o) & var_ctx(var=v, ctx=c)
ctx_points_to(ctx=tc, var=to, obj=o) <- ctx_copy(dst_ctx=tc, dst=to, src_ctx=c, src=v) & ctx_points_to(ctx=c, var=v, obj=o)
heap_edge(obj=holder, field=f, target=o) <- field_store(base=b, field=f, src=v) & ctx_points_to(ctx=c, var=b, obj=holder) & ctx_points_to(ctx=c, var=v, obj=o)
ctx_points_to(ctx=c, var=to, obj=o) <- field_load(dst=to, field=f, base=b) & ctx_points_to(ctx=c, var=b, obj=holder) & heap_edge(obj=holder, field=f, target=o)
"""
)


def heap_program() -> Program:
    return parse_program(HEAP)


def static_program() -> Program:
    """Points-to with a given call graph: calls are copies of arguments and results."""
    return parse_program(HEAP) + parse_program(CALLS)


def on_the_fly_program() -> Program:
    return static_program() + parse_program(DISPATCH) + parse_program(ON_THE_FLY)


def reflective_program() -> Program:
    return on_the_fly_program() + parse_program(REFLECTION)


def _heap_inputs(facts: ProgramFacts) -> dict[str, DataFrame]:
    return facts.inputs("alloc", "copy_edge", "field_store", "field_load")


def _call_inputs(facts: ProgramFacts) -> dict[str, DataFrame]:
    return facts.inputs("call_arg", "call_result", "formal", "return_var")


@remembered
def points_to(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10, options: tuple = ()) -> Result:
    """points_to and heap_edge with the static call graph; options: keyword pairs of Options."""
    facts = program_facts(spark, sf_dir, aq, cq)
    edges = facts.inputs("call_site")["call_site"].select("b", F.col("callee").alias("m"))
    return solve(spark, static_program(), _heap_inputs(facts) | _call_inputs(facts) | {"call_edge": edges}, Options(**dict(options)))


@remembered
def parameter_copies(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10) -> DataFrame:
    """(dst, src): copies of arguments and results by the static call graph; the rules for them alone are solved."""
    facts = program_facts(spark, sf_dir, aq, cq)
    edges = facts.inputs("call_site")["call_site"].select("b", F.col("callee").alias("m"))
    program = parse_program(CALLS)
    relations = {n: r for n, r in program.relations.items() if n != "points_to"}
    own = Program(program.domains, relations, [r for r in program.rules if r.head.relation == "param_copy"])
    return solve(spark, own, _call_inputs(facts) | {"call_edge": edges})["param_copy"]


def dispatch_inputs(facts: ProgramFacts) -> dict[str, DataFrame]:
    return facts.inputs("declares", "extends", "static_site", "virtual_site", "obj_type")


@remembered
def points_to_on_the_fly(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 6) -> Result:
    facts = program_facts(spark, sf_dir, aq, cq)
    return solve(spark, on_the_fly_program(), _heap_inputs(facts) | _call_inputs(facts) | dispatch_inputs(facts))


@remembered
def points_to_reflective(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 6, resolve: bool = True) -> Result:
    """With resolve, strings are followed into class lookups; without, reflective sites are ignored (unsound)."""
    facts = program_facts(spark, sf_dir, aq, cq)
    inputs = _heap_inputs(facts) | _call_inputs(facts) | dispatch_inputs(facts) | facts.inputs("string_value", "class_name", "reflect_new", "reflect_call")
    direct = inputs["static_site"].join(inputs["reflect_call"].select("b"), "b", "left_anti")
    virtual = inputs["virtual_site"].join(inputs["reflect_call"].select("b"), "b", "left_anti")
    inputs |= {"static_site": direct, "virtual_site": virtual}
    if not resolve:
        return solve(spark, on_the_fly_program(), inputs)
    types = inputs["class_name"].select("type").distinct()
    made = inputs["reflect_new"].select("b").join(F.broadcast(types)).select("b", "type", (-(F.col("b") * 32 + F.col("type"))).alias("obj"))
    inputs |= {"made_obj": made, "alloc_type": inputs["obj_type"]}
    return solve(spark, reflective_program(), inputs)


@remembered
def points_to_cloned(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10) -> Result:
    """Context-sensitive points-to with one row for each context: contexts are numbered and methods cloned first."""
    from ..operators.contexts import cloned_copies, numbered_calls, variable_contexts

    facts = program_facts(spark, sf_dir, aq, cq)
    numbers = numbered_calls(spark, sf_dir, aq, cq)
    inputs = _heap_inputs(facts) | {"ctx_copy": cloned_copies(facts, numbers), "var_ctx": variable_contexts(facts, numbers)}
    return solve(spark, CLONED, inputs)
