"""The ways of doing it that the engine is compared with."""

from __future__ import annotations

import sys
from collections.abc import Callable, Iterable, Iterator
from itertools import islice

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .analyses.points_to import CLONED, DOMAINS, heap_program, static_program
from .dd.local import Manager
from .operators import parts
from .operators.contexts import call_pairs, numbered_calls
from .operators.engine import solve
from .operators.local_rounds import tagged
from .sources.program import program_facts, remembered
from .sources.scratch import Written


def _facts(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    own = program_facts(spark, sf_dir).inputs("alloc", "copy_edge", "field_store", "field_load", "call_site", "call_arg", "call_result", "formal", "return_var")
    calls = own["call_site"].select("b", F.col("callee").alias("m"))
    args = calls.join(own["call_arg"].withColumnRenamed("var", "src"), "b").join(own["formal"].withColumnRenamed("var", "dst"), ["m", "pos"]).select("dst", "src")
    back = calls.join(own["call_result"].withColumnRenamed("var", "dst"), "b").join(own["return_var"].withColumnRenamed("var", "src"), "m").select("dst", "src")
    own["copies"] = own["copy_edge"].unionByName(args).unionByName(back).distinct()
    own["stores"], own["loads"] = own["field_store"].select("base", "field", "src").distinct(), own["field_load"].select("dst", "field", "base").distinct()
    return own


@remembered
def points_to_direct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hand-written loop over frames: whole relations are joined in every round, no rule layer, no deltas. Tasks loop over
    whole independent parts of the facts; where one is too large for a task, rounds are jobs."""
    return _in_parts(spark, sf_dir, _direct, DIRECT_ROWS) or direct_by_jobs(spark, sf_dir)


def direct_by_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = _facts(spark, sf_dir)
    pt, heap = Written(own["alloc"].distinct(), "direct"), None
    size = -1
    while size != (pt.rows, heap.rows if heap else 0):
        size = (pt.rows, heap.rows if heap else 0)
        a, b = pt.df.select(F.col("var").alias("base"), "obj"), pt.df.select(F.col("var").alias("src"), F.col("obj").alias("target"))
        heap = Written(own["stores"].join(a, "base").join(b, "src").select("obj", "field", "target").distinct(), "direct")
        moved = own["copies"].join(b, "src").select(F.col("dst").alias("var"), F.col("target").alias("obj"))
        read = own["loads"].join(a, "base").join(heap.df, ["obj", "field"]).select(F.col("dst").alias("var"), F.col("target").alias("obj"))
        pt = Written(pt.df.unionByName(moved).unionByName(read).distinct(), "direct")
    return pt.df


#: Facts of a part up to which the direct loop runs inside one task.
DIRECT_ROWS = 1_000_000


def _direct(alloc: list[tuple], copy: list[tuple], load: list[tuple], store: list[tuple]) -> Iterator[tuple]:
    """The same loop on frames in memory."""
    frame = lambda rows, *columns: pd.DataFrame(rows, columns=list(columns)).drop_duplicates()
    if not alloc:
        return
    pt, copies = frame(alloc, "var", "obj"), frame(copy, "dst", "src")
    loads, stores = frame(load, "dst", "field", "base"), frame(store, "base", "field", "src")
    fields = {f: i for i, f in enumerate(dict.fromkeys([*loads["field"], *stores["field"]]))}
    for rows in (loads, stores):
        rows["field"] = rows["field"].map(fields).astype("int64")
    size, heap = None, ()
    while size != (len(pt), len(heap)):
        size = (len(pt), len(heap))
        a, b = pt.set_axis(["base", "obj"], axis=1), pt.set_axis(["src", "target"], axis=1)
        heap = stores.merge(a, on="base").merge(b, on="src")[["obj", "field", "target"]].drop_duplicates()
        moved = copies.merge(b, on="src")[["dst", "target"]].set_axis(["var", "obj"], axis=1)
        read = loads.merge(a, on="base").merge(heap, on=["obj", "field"])[["dst", "target"]].set_axis(["var", "obj"], axis=1)
        pt = pd.concat([pt, moved, read]).astype("int64").drop_duplicates()
    yield from zip(pt["var"].tolist(), pt["obj"].tolist(), strict=True)


def _work_list(alloc: list[tuple], copy: list[tuple], load: list[tuple], store: list[tuple]) -> tuple[set, set]:
    """points_to and heap_edge, tuple by tuple; rows of (var, obj), (dst, src), (dst, field, base) and (base, field, src)."""
    copies: dict = {}
    for dst, src in copy:
        copies.setdefault(src, []).append(dst)
    by_base: dict = {}
    by_src: dict = {}
    for base, field, src in store:
        by_base.setdefault(base, []).append((field, src))
        by_src.setdefault(src, []).append((field, base))
    loads: dict = {}
    for dst, field, base in load:
        loads.setdefault(base, []).append((field, dst))
    points: dict = {}
    heap: dict = {}
    readers: dict = {}
    work = [("v", v, None, o) for v, o in alloc]
    while work:
        kind, a, f, o = work.pop()
        if kind == "v":
            if o in points.setdefault(a, set()):
                continue
            points[a].add(o)
            work += [("v", d, None, o) for d in copies.get(a, ())]
            work += [("h", o, field, t) for field, src in by_base.get(a, ()) for t in points.get(src, ())]
            work += [("h", holder, field, o) for field, base in by_src.get(a, ()) for holder in points.get(base, ())]
            for field, dst in loads.get(a, ()):
                readers.setdefault((o, field), set()).add(dst)
                work += [("v", dst, None, t) for t in heap.get((o, field), ())]
        elif o not in heap.setdefault((a, f), set()):
            heap[a, f].add(o)
            work += [("v", d, None, o) for d in readers.get((a, f), ())]
    return {(v, o) for v, os in points.items() for o in os}, {(a, f, t) for (a, f), ts in heap.items() for t in ts}


def tuple_engine(spark: SparkSession, sf_dir: str, max_rows: int = 200_000) -> tuple[set, set]:
    """Tuple-at-a-time evaluation with a work list in one process, for facts whose number is checked first."""
    own = _facts(spark, sf_dir)

    def rows(df: DataFrame) -> list[tuple]:
        got = df.limit(max_rows + 1).collect()
        if len(got) > max_rows:
            raise ValueError(f"more than {max_rows} rows: the tuple engine is for small programs")
        return [tuple(r) for r in got]

    return _work_list(rows(own["alloc"].select("var", "obj")), rows(own["copies"].select("dst", "src")), rows(own["loads"].select("dst", "field", "base")), rows(own["stores"].select("base", "field", "src")))


def _in_parts(spark: SparkSession, sf_dir: str, solved: Callable[..., Iterable[tuple]], most: int = sys.maxsize) -> DataFrame | None:
    """(var, obj) that a function of the facts, as lists like those of _work_list, finds in each task; tasks have whole
    independent parts of the facts. None if a part has more rows than most."""
    own = _facts(spark, sf_dir)
    frames = {"alloc": own["alloc"], "copy_edge": own["copies"], "field_load": own["loads"], "field_store": own["stores"]}
    rows = Written(tagged(heap_program(), frames, {"Var", "Obj"}), "facts")
    links = rows.df.select(F.col("p").alias("a"), F.explode("q").alias("b")).filter("a <> b")
    dealt = parts.dealt(rows.df.drop("q"), links, rows.rows, most)
    if dealt is None:
        return None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        facts: list[list[tuple]] = [[], [], [], []]
        for batch in batches:
            for r, x, y, field, z in zip(*[batch.column(c).to_pylist() for c in ("r", "l0", "l1", "s1", "l2")], strict=True):
                facts[r].append((x, y) if r < 2 else (x, field, z))
        found = iter(solved(*facts))
        while got := list(islice(found, 100_000)):
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in got], pa.int64()) for k in (0, 1)], ["var", "obj"])

    return dealt.mapInArrow(run, "var long, obj long")


def tuple_points_to(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuple-at-a-time evaluation of all facts, one work list for each task's parts."""
    return _in_parts(spark, sf_dir, lambda *facts: _work_list(*facts)[0])


def recursive_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Methods that thread roots reach, by Spark's recursive SQL: linear recursion, paths and not pairs, at most 100
    levels; a rule that names its own relation twice can't be written this way."""
    own = program_facts(spark, sf_dir).inputs("call_site", "thread_root")
    own["call_site"].select("caller", "callee").distinct().createOrReplaceTempView("rl_calls")
    own["thread_root"].select("m").createOrReplaceTempView("rl_roots")
    return spark.sql("WITH RECURSIVE r(m) AS (SELECT m FROM rl_roots UNION ALL SELECT callee FROM r JOIN rl_calls ON caller = m) SELECT DISTINCT m FROM r")


@remembered
def unify_points_to(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unification: both sides of a copy share one set of objects. Copies and allocations only."""
    own = _facts(spark, sf_dir)
    copies = Written(own["copies"].select("dst", "src"), "copies").df
    label = parts.components(copies.select(F.col("dst").alias("a"), F.col("src").alias("b"))).withColumnRenamed("v", "var")
    single = own["alloc"].select("var").distinct().join(label, "var", "left_anti").withColumn("label", F.col("var"))
    label = Written(label.unionByName(single), "unify").df
    held = Written(own["alloc"].join(label, "var").select("label", "obj").distinct(), "held").df
    return label.join(held, "label").select("var", "obj")


def inclusion_without_heap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What unification and summaries are held against: points-to without stores and loads."""
    own = _facts(spark, sf_dir)
    none = {"field_store": own["field_store"].limit(0), "field_load": own["field_load"].limit(0), "call_edge": own["call_site"].select("b", F.col("callee").alias("m"))}
    return solve(spark, static_program(), own | none)["points_to"]


@remembered
def points_to_call_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k-limited call strings with k = 1: a context is the site of the last call; 0 for methods that nobody calls."""
    own = _facts(spark, sf_dir)
    ctx = own["call_site"].select(F.col("callee").alias("m"), F.col("b").alias("ctx"))
    methods = program_facts(spark, sf_dir)._methods()
    ctx = ctx.unionByName(methods.join(ctx, "m", "left_anti").select("m", F.lit(0).cast("long").alias("ctx")))
    ctx = Written(ctx.distinct(), "call-strings").df
    var_ctx = ctx.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(7)), lambda s: F.col("m") * 8 + s)).alias("var"), "ctx")
    inside = own["copy_edge"].join(ctx, F.floor(F.col("dst") / 8) == F.col("m")).select(F.col("ctx").alias("dst_ctx"), "dst", F.col("ctx").alias("src_ctx"), "src")
    calls = own["call_site"].join(ctx, F.col("caller") == F.col("m")).select("b", "callee", "ctx")
    args = calls.join(own["call_arg"].withColumnRenamed("var", "src"), "b").join(own["formal"].select(F.col("m").alias("callee"), "pos", F.col("var").alias("dst")), ["callee", "pos"])
    back = calls.join(own["call_result"].withColumnRenamed("var", "dst"), "b").join(own["return_var"].select(F.col("m").alias("callee"), F.col("var").alias("src")), "callee")
    copies = inside.unionByName(args.select(F.col("b").alias("dst_ctx"), "dst", F.col("ctx").alias("src_ctx"), "src")).unionByName(back.select(F.col("ctx").alias("dst_ctx"), "dst", F.col("b").alias("src_ctx"), "src"))
    result = solve(spark, CLONED, own | {"ctx_copy": copies.distinct(), "var_ctx": var_ctx})
    return result["ctx_points_to"].select("var", "obj").distinct()


SUMMARY = (
    DOMAINS
    + """
relation alloc(var: Var, obj: Obj) input
relation copy_edge(dst: Var, src: Var) input
relation call_edge(b: Site, m: Method) input
relation call_arg(b: Site, pos: Pos, var: Var) input
relation call_result(b: Site, var: Var) input
relation formal(m: Method, pos: Pos, var: Var) input
relation return_var(m: Method, var: Var) input
relation var_ctx(var: Var, ctx: Ctx) input
relation ctx_call(b: Site, caller_ctx: Ctx, callee_ctx: Ctx, m: Method) input
relation handed(dst: Var, src: Var)
relation back(b: Site, src: Var, dst: Var)
relation flow(src: Var, dst: Var) output
relation own(var: Var, obj: Obj) output
relation pushed(ctx: Ctx, var: Var, obj: Obj)
relation ctx_points_to(ctx: Ctx, var: Var, obj: Obj) output
handed(dst=f, src=a) <- call_edge(b=s, m=m) & call_arg(b=s, pos=p, var=a) & formal(m=m, pos=p, var=f)
back(b=s, src=v, dst=r) <- call_edge(b=s, m=m) & return_var(m=m, var=v) & call_result(b=s, var=r)
flow(src=f, dst=d) <- formal(var=f) & copy_edge(dst=d, src=f)
flow(src=f, dst=d) <- flow(src=f, dst=s) & copy_edge(dst=d, src=s)
flow(src=f, dst=r) <- flow(src=f, dst=a) & call_arg(b=s, pos=p, var=a) & call_edge(b=s, m=m) & formal(m=m, pos=p, var=g) & flow(src=g, dst=v) & back(b=s, src=v, dst=r)
flow(src=f, dst=r) <- formal(var=f) & call_arg(b=s, pos=p, var=f) & call_edge(b=s, m=m) & formal(m=m, pos=p, var=g) & flow(src=g, dst=v) & back(b=s, src=v, dst=r)
own(var=v, obj=o) <- alloc(var=v, obj=o)
own(var=d, obj=o) <- own(var=s, obj=o) & copy_edge(dst=d, src=s)
own(var=r, obj=o) <- own(var=v, obj=o) & back(src=v, dst=r)
own(var=r, obj=o) <- own(var=a, obj=o) & call_arg(b=s, pos=p, var=a) & call_edge(b=s, m=m) & formal(m=m, pos=p, var=g) & flow(src=g, dst=v) & back(b=s, src=v, dst=r)
ctx_points_to(ctx=c, var=v, obj=o) <- own(var=v, obj=o) & var_ctx(var=v, ctx=c)
pushed(ctx=d, var=f, obj=o) <- ctx_points_to(ctx=c, var=a, obj=o) & call_arg(b=s, pos=p, var=a) & ctx_call(b=s, caller_ctx=c, callee_ctx=d, m=m) & formal(m=m, pos=p, var=f)
ctx_points_to(ctx=c, var=f, obj=o) <- pushed(ctx=c, var=f, obj=o)
ctx_points_to(ctx=c, var=v, obj=o) <- pushed(ctx=c, var=f, obj=o) & flow(src=f, dst=v)
"""
)


@remembered
def summary_points_to(spark: SparkSession, sf_dir: str):
    """Summaries: what formals and own objects reach in each method, callees' summaries applied at sites; for an answer
    in a context, objects are pushed down the calls. Copies and allocations only."""
    from .operators.contexts import variable_contexts

    facts, numbers = program_facts(spark, sf_dir), numbered_calls(spark, sf_dir)
    own = _facts(spark, sf_dir)
    calls = call_pairs(numbers).withColumnRenamed("callee", "m")
    return solve(spark, SUMMARY, own | {"call_edge": own["call_site"].select("b", F.col("callee").alias("m")), "ctx_call": calls, "var_ctx": variable_contexts(facts, numbers)})


def cloned_without_heap(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .operators.contexts import cloned_copies, variable_contexts

    facts, numbers = program_facts(spark, sf_dir), numbered_calls(spark, sf_dir)
    own = _facts(spark, sf_dir)
    none = {"field_store": own["field_store"].limit(0), "field_load": own["field_load"].limit(0)}
    return solve(spark, CLONED, own | none | {"ctx_copy": cloned_copies(facts, numbers), "var_ctx": variable_contexts(facts, numbers)})["ctx_points_to"]


def typed_points_to(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contrast: a variable keeps objects of the class that its own allocations fix, if they fix one."""
    from .analyses.points_to import points_to

    own = program_facts(spark, sf_dir).inputs("alloc", "obj_type", "extends")
    types = own["alloc"].join(own["obj_type"], "obj").join(own["extends"], "type").groupBy("var").agg(F.min("super").alias("super"), F.max("super").alias("other")).filter("super = other")
    held = points_to(spark, sf_dir)["points_to"].join(own["obj_type"], "obj").join(own["extends"], "type").withColumnRenamed("super", "has")
    return held.join(types.select("var", "super"), "var", "left").filter("super IS NULL OR super = has").select("var", "obj")


def dd_direct_closure(spark: SparkSession, sf_dir: str, bits: int = 6) -> set[tuple[int, int]]:
    """The copy closure by diagram operations written out by hand, on variables folded to `bits` bits."""
    size = 1 << bits
    edges = {(r.d, r.s) for r in program_facts(spark, sf_dir).inputs("copy_edge")["copy_edge"].select((F.col("dst") % size).alias("d"), (F.col("src") % size).alias("s")).distinct().limit(size * size).collect()}
    m = Manager(3 * bits)
    a, b, c = (range(k * bits, (k + 1) * bits) for k in range(3))
    pack = lambda x, y, z: (x << 2 * bits) | (y << bits) | z
    step = m.build([pack(x, y, z) for x, y in edges for z in range(size)])
    turn = dict(zip(a, b, strict=True)) | dict(zip(b, c, strict=True)) | dict(zip(c, a, strict=True))
    total = step
    while True:
        # step(a, b) and total(b, c), without b, back on (a, b)
        two = m.relprod(step, m.replace(total, turn), frozenset(b))
        new = m.apply("or", total, m.replace(two, dict(zip(c, b, strict=True))))
        if new == total:
            break
        total = new
    return {(v >> bits, v & (size - 1)) for v in m.vectors(m.exist(total, frozenset(c)), [*a, *b])}


def dd_direct_points_to(spark: SparkSession, sf_dir: str) -> set[tuple[int, int]]:
    """Points-to by hand-written diagram operations as pairs, for small programs."""
    return {(r["var"], r["obj"]) for r in diagram_points_to(spark, sf_dir).collect()}


def diagram_points_to(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same for all facts, diagrams of its own for each independent part; tasks have whole ones."""
    return _in_parts(spark, sf_dir, _parts_by_diagrams)


def _parts_by_diagrams(alloc: list[tuple], copy: list[tuple], load: list[tuple], store: list[tuple]) -> Iterator[tuple[int, int]]:
    for part in _independent(alloc, copy, load, store):
        yield from _by_diagrams(*part)


def _independent(alloc: list[tuple], copy: list[tuple], load: list[tuple], store: list[tuple]) -> Iterable[tuple[list[tuple], ...]]:
    """The facts of each independent part by themselves, of those that allocate: a part's numbers have few bits."""
    names: dict[tuple[str, int], int] = {}
    number = lambda kind, x: names.setdefault((kind, x), len(names))
    pairs = [(number("var", v), number("obj", o)) for v, o in alloc]
    pairs += [(number("var", x), number("var", y)) for x, y in [*copy, *[(r[0], r[2]) for r in load + store]]]
    if not pairs:
        return ()
    label = parts.linked(*np.array(pairs).T)[1].tolist()  # every number is in a pair, so labels come by number
    found: dict[int, tuple[list[tuple], ...]] = {}
    for k, rows in enumerate((alloc, copy, load, store)):
        for row in rows:
            found.setdefault(label[names["var", row[0]]], ([], [], [], []))[k].append(row)
    return [part for part in found.values() if part[0]]


def _by_diagrams(alloc: list[tuple], copy: list[tuple], load: list[tuple], store: list[tuple]) -> Iterator[tuple[int, int]]:
    """Points-to with heap by diagram operations written out by hand: no rules, no planner, one process.

    Variables, objects and fields are numbered densely first. Two blocks of variable bits interleave, then the field,
    then two interleaved blocks of object bits. Each round joins what the round before found with all there is.
    """
    if not alloc:
        return
    load = [(b, f, d) for d, f, b in load]
    variables = sorted({v for v, _ in alloc} | {v for e in copy for v in e} | {v for r in store + load for v in (r[0], r[2])})
    objects, fields = sorted({o for _, o in alloc}), sorted({r[1] for r in store + load})
    number = [{x: i for i, x in enumerate(domain)} for domain in (variables, objects, fields)]
    nv, no, nf = (max(1, (len(domain) - 1).bit_length()) for domain in (variables, objects, fields))
    v1, v2 = ([2 * k + side for k in range(nv)] for side in (0, 1))
    fs = list(range(2 * nv, 2 * nv + nf))
    h1, h2 = ([2 * nv + nf + 2 * k + side for k in range(no)] for side in (0, 1))
    m = Manager(2 * nv + nf + 2 * no)

    def relation(rows: list[tuple], *blocks: tuple[int, list[int]]) -> int:
        """Rows of values over blocks (index of a numbering, levels); levels that no block holds do not matter."""
        used = sorted(x for _, levels in blocks for x in levels)
        bit = {x: len(used) - 1 - i for i, x in enumerate(used)}
        vectors = set()
        for row in rows:
            v = 0
            for value, (which, levels) in zip(row, blocks, strict=True):
                n = number[which][value]
                for i, x in enumerate(levels):
                    v |= (n >> (len(levels) - 1 - i) & 1) << bit[x]
            vectors.add(v)
        narrow = Manager(len(used))
        root, to = narrow.build(vectors), {0: 0, 1: 1}
        for i in range(2, len(narrow.nodes)):  # children come before their parents
            level, low, high = narrow.nodes[i]
            to[i] = m.node(used[level], to[low], to[high])
        return to[root]

    pair = lambda xs, ys: dict(zip(xs, ys, strict=True))
    to_first, to_second = pair(v2, v1), pair(v1, v2) | pair(h1, h2)
    seed = relation(alloc, (0, v1), (1, h1))
    moves = relation([(s, d) for d, s in copy], (0, v1), (0, v2))
    stores, loads = relation(store, (0, v1), (2, fs), (0, v2)), relation(load, (0, v1), (2, fs), (0, v2))
    gone_v1, gone_v2, gone_hf = frozenset(v1), frozenset(v2), frozenset([*h1, *fs])
    back = pair(h2, h1) | to_first
    total = heap = held = bases = 0
    delta = seed
    while delta:
        total = m.apply("or", total, delta)
        second = m.replace(delta, to_second)
        found = m.replace(m.relprod(moves, delta, gone_v1), to_first)
        # stores: new holders with all sources, known holders with new sources
        held_new = m.relprod(stores, delta, gone_v1)
        all_second = m.replace(total, to_second)
        cells = m.apply("or", m.relprod(held_new, all_second, gone_v2), m.relprod(held, second, gone_v2))
        held = m.apply("or", held, held_new)
        cells = m.apply("diff", cells, heap)
        heap = m.apply("or", heap, cells)
        # loads: new bases with all cells, known bases with new cells
        bases_new = m.relprod(loads, delta, gone_v1)
        read_back = m.apply("or", m.relprod(bases_new, heap, gone_hf), m.relprod(bases, cells, gone_hf))
        bases = m.apply("or", bases, bases_new)
        found = m.apply("or", found, m.replace(read_back, back))
        delta = m.apply("diff", found, total)
        m.memo.clear()
    mask = (1 << no) - 1
    for v in m.vectors(total, [*v1, *h1]):
        yield variables[v >> no], objects[v & mask]
