"""Context-sensitive versions of programs by adding a context attribute, and contexts as decision diagrams."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..dd.local import Manager
from ..lang.ast import Atom, Program, Relation, Rule, Var
from ..lang.parser import parse_program
from ..operators.contexts import cloned_copies, numbered_calls, variable_contexts
from ..operators.engine import Result, solve
from ..operators.intervals import points_to_intervals
from ..sources.program import program_facts, remembered
from .clients import C_POINTERS, c_inputs


def add_context(program: Program, relations: set[str], variable: str) -> Program:
    """Each relation named gets an attribute ctx. All of a rule's occurrences share one context; a rule that reads none
    holds in every context of its `variable` attribute's owner, by the relation var_ctx."""
    out = Program(dict(program.domains) | {"Ctx": "long"}, dict(program.relations), [])
    var_domain = None
    for name in relations:
        r = out.relations[name]
        var_domain = dict(r.attributes)[variable]
        out.relations[name] = Relation(name, (("ctx", "Ctx"), *r.attributes), r.role)
    out.relations["var_ctx"] = Relation("var_ctx", (("var", var_domain), ("ctx", "Ctx")), "input")
    ctx = ("ctx", Var("ctx"))

    def extended(atom: Atom) -> Atom:
        return Atom(atom.relation, (ctx, *atom.args), atom.negated) if atom.relation in relations else atom

    for rule in program.rules:
        body = tuple(extended(g) if isinstance(g, Atom) else g for g in rule.body)
        if rule.head.relation in relations and not any(a.relation in relations for a in rule.atoms):
            body = (*body, Atom("var_ctx", (("var", dict(rule.head.args)[variable]), ctx)))
        out.rules.append(Rule(extended(rule.head), body, rule.naive, rule.magic))
    return out


CALL_COPIES = """
domain Var long; domain Obj long; domain Off long; domain Ctx long
relation ctx_copy(dst_ctx: Ctx, dst: Var, src_ctx: Ctx, src: Var) input
relation pts(ctx: Ctx, var: Var, obj: Obj, off: Off) output
pts(ctx=tc, var=d, obj=o, off=x) <- ctx_copy(dst_ctx=tc, dst=d, src_ctx=c, src=s) & pts(ctx=c, var=s, obj=o, off=x)
"""
#: A model of library functions that copy memory: what one pointer's target holds, the other's may hold. Offsets of the
#: pointers do not matter and are dropped before the joins: with them, each fact would be derived up to 64 times as often.
#: Loads meet their cells by object and offset, once for each cell that a pointer may read.
MEMORY_MODELS = """
domain Var long; domain Obj long; domain Off long
relation lib_copy(dst: Var, src: Var) input
relation deref_load(dst: Var, ptr: Var) input
relation meets(a: Off, b: Off) input
relation pts(var: Var, obj: Obj, off: Off) output
relation mem(obj: Obj, off: Off, target: Obj, toff: Off) output
relation reads(dst: Var, obj: Obj, off: Off)
relation targets(var: Var, obj: Obj)
relation filled(obj: Obj, from: Obj)
reads(dst=d, obj=o, off=w) <- deref_load(dst=d, ptr=p) & pts(var=p, obj=o, off=x) & meets(a=x, b=w)
pts(var=d, obj=t, off=y) <- reads(dst=d, obj=o, off=w) & mem(obj=o, off=w, target=t, toff=y)
targets(var=v, obj=o) <- pts(var=v, obj=o)
filled(obj=o, from=p) <- lib_copy(dst=d, src=s) & targets(var=d, obj=o) & targets(var=s, obj=p)
mem(obj=o, off=x, target=t, toff=y) <- filled(obj=o, from=p) & mem(obj=p, off=x, target=t, toff=y)
"""


def modelled_program() -> Program:
    """The C rules with the models; its own rules for loads take the place of the one that joins four relations."""
    own = parse_program(C_POINTERS)
    return own.with_rules([r for r in own.rules if all(a.relation != "deref_load" for a in r.atoms)]) + parse_program(MEMORY_MODELS)


@remembered
def c_points_to_ctx(spark: SparkSession, sf_dir: str) -> Result:
    """The C-like analysis with contexts: the same rules, rewritten, and calls as copies between contexts."""
    facts, numbers = program_facts(spark, sf_dir), numbered_calls(spark, sf_dir)
    calls = cloned_copies(facts, numbers).filter((F.col("dst_ctx") != F.col("src_ctx")) | (F.floor(F.col("dst") / 8) != F.floor(F.col("src") / 8)))
    program = add_context(parse_program(C_POINTERS), {"pts"}, "var") + parse_program(CALL_COPIES)
    return solve(spark, program, c_inputs(spark, sf_dir, calls=False) | {"ctx_copy": calls, "var_ctx": variable_contexts(facts, numbers)})


@remembered
def c_points_to_modelled(spark: SparkSession, sf_dir: str) -> Result:
    """With copying library functions: format arguments and string arguments of one method stand for their operands."""
    own = program_facts(spark, sf_dir).inputs("format_arg", "string_arg")
    at = lambda c: F.floor(F.col(c) / 8)
    pairs = own["format_arg"].select(F.col("var").alias("dst")).join(own["string_arg"].select(F.col("var").alias("src")), at("dst") == at("src")).distinct()
    return solve(spark, modelled_program(), c_inputs(spark, sf_dir) | {"lib_copy": pairs})


#: Nodes of the diagrams that a task builds in one manager before it takes a new one.
TASK_NODES = 200_000


def contexts_as_diagrams(spark: SparkSession, sf_dir: str, bits: int = 16) -> DataFrame:
    """(var, obj, nodes, contexts): the contexts of each fact as a diagram over the bits of their numbers, `bits` or as
    many as the largest number has; nodes follow the number of runs, not of contexts."""
    return interval_diagrams(points_to_intervals(spark, sf_dir).ctx_points_to, bits)


def interval_diagrams(intervals: DataFrame, bits: int = 16) -> DataFrame:
    """(var, obj, nodes, contexts) of intervals (var, obj, lo, hi). The diagrams of a task share one manager: equal nodes,
    and what was worked out of them, are there once."""
    bits = max(bits, (intervals.agg(F.max("hi")).first()[0] or 0).bit_length())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, sizes = Manager(bits), {}

        def measured(runs: tuple[tuple[int, int], ...]) -> tuple[int, int]:
            nonlocal m, sizes
            if len(m.nodes) > TASK_NODES or len(m.memo) > 4 * TASK_NODES:
                m, sizes = Manager(bits), {}
            root = 0
            for lo, hi in runs:
                root = m.apply("or", root, m.apply("diff", _up_to(m, hi, bits), _up_to(m, lo - 1, bits)))
            if root not in sizes:
                sizes[root] = m.size(root), m.count(root)
            return sizes[root]

        known: dict[tuple[tuple[int, int], ...], tuple[int, int]] = {}
        facts: list[list[int]] = [[], [], [], []]

        def done(fact: tuple[int, int], found: list[tuple[int, int]]) -> None:
            runs = tuple(found)
            got = known.get(runs)
            if got is None:
                got = measured(runs)
                if len(runs) <= 16:
                    if len(known) > TASK_NODES:
                        known.clear()
                    known[runs] = got
            for column, x in zip(facts, (*fact, *got), strict=True):
                column.append(x)

        def taken() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in facts], ["var", "obj", "nodes", "contexts"])
            for x in facts:
                x.clear()
            return out

        fact, runs = None, []
        for batch in batches:
            for var, obj, lo, hi in zip(*[batch.column(c).to_pylist() for c in ("var", "obj", "lo", "hi")], strict=True):
                if fact == (var, obj):
                    runs.append((lo, hi))
                    continue
                if fact is not None:
                    done(fact, runs)
                fact, runs = (var, obj), [(lo, hi)]
            yield taken()
        if fact is not None:
            done(fact, runs)
            yield taken()

    dealt = intervals.select("var", "obj", "lo", "hi").repartition("var", "obj").sortWithinPartitions("var", "obj", "lo")
    return dealt.mapInArrow(run, "var long, obj long, nodes long, contexts long")


def _up_to(m: Manager, top: int, bits: int) -> int:
    """The function of the numbers 0 to top, one node for each bit at most."""
    if top < 0:
        return 0
    node = 1
    for level in range(bits - 1, -1, -1):
        node = m.node(level, 1, node) if top >> (bits - 1 - level) & 1 else m.node(level, node, 0)
    return node
