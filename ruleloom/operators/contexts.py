"""Call graph components and context numbers: in tasks that have whole weakly connected parts of the graph, or by joins
and aggregates alone where a part is too large for one.

Contexts of a method are the acyclic call paths to it, numbered from 0; calls inside a cycle keep the caller's context.
For each call from outside, the callee's context is the caller's plus one constant, the site's offset.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from decimal import Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.program import ProgramFacts, program_facts, remembered
from ..sources.scratch import Written
from . import parts

COUNT = "decimal(38,0)"
#: Calls of a weakly connected part up to which one task numbers it; beyond, rounds are jobs.
PART_CALLS = 4_000_000


def _hung(edges: DataFrame, back: bool, labels: DataFrame) -> DataFrame:
    """Labels that move one step along the edges (caller, callee), backwards with back."""
    near, far = ("callee", "caller") if back else ("caller", "callee")
    return edges.join(labels.select(F.col("m").alias(near), "label"), near).select(F.col(far).alias("m"), "label")


def components(edges: DataFrame) -> DataFrame:
    """(m, comp) for the methods of (caller, callee); comp is one method of the strongly connected component.

    Methods without callers or callees are components of their own and are trimmed in rounds; the rest is coloured by
    the largest method that reaches it, and what reaches back inside its colour is one component.
    """
    left = Written(edges.select("caller", "callee").filter("caller <> callee").distinct(), "scc")
    methods = Written(edges.select(F.col("caller").alias("m")).union(edges.select(F.col("callee").alias("m"))).distinct(), "methods").df
    found: DataFrame | None = None
    while left.rows:
        both = left.df.select(F.col("caller").alias("m")).intersect(left.df.select(F.col("callee").alias("m")))
        kept = left.df.join(both.withColumnRenamed("m", "caller"), "caller", "left_semi").join(both.withColumnRenamed("m", "callee"), "callee", "left_semi")
        nxt = Written(kept, "scc")
        if nxt.rows < left.rows:
            left = nxt
            continue
        # every method has callers and callees here: colour by the largest method that reaches
        nodes = left.df.select(F.col("caller").alias("m")).distinct()
        color = Written(nodes.withColumn("label", F.col("m")), "colour")
        while True:
            moved = color.df.unionByName(_hung(left.df, False, color.df)).groupBy("m").agg(F.max("label").alias("label"))
            new = Written(moved, "colour")
            changed = new.df.join(color.df, ["m", "label"], "left_anti").limit(1).count()
            color = new
            if not changed:
                break
        inside = left.df.join(color.df.select(F.col("m").alias("caller"), F.col("label").alias("a")), "caller").join(color.df.select(F.col("m").alias("callee"), F.col("label").alias("b")), "callee").filter("a = b").select("caller", "callee")
        inside = Written(inside, "inside").df
        reach = Written(color.df.filter("m = label"), "reach")
        while True:
            more = _hung(inside, True, reach.df).join(color.df, ["m", "label"], "left_semi").distinct().join(reach.df, ["m", "label"], "left_anti")
            grown = Written(reach.df.unionByName(more), "reach")
            if grown.rows == reach.rows:
                break
            reach = grown
        group = reach.df.select("m", F.col("label").alias("comp"))
        found = group if found is None else found.unionByName(group)
        gone = reach.df.select("m")
        rest = left.df.join(gone.withColumnRenamed("m", "caller"), "caller", "left_anti").join(gone.withColumnRenamed("m", "callee"), "callee", "left_anti")
        left = Written(rest, "scc")
    if found is None:
        return methods.withColumn("comp", F.col("m"))
    return methods.join(found, "m", "left").withColumn("comp", F.coalesce("comp", "m"))


@dataclass
class Numbers:
    """methods: (m, comp, n contexts); sites: (b, caller, callee, offset, n, inside), n the caller's contexts."""

    methods: DataFrame
    sites: DataFrame
    rounds: int


def number_contexts(calls: DataFrame, cap: int | None = None, roots: DataFrame | None = None) -> Numbers:
    """Numbers the contexts of calls (b, caller, callee), component by component as their callers are done.

    Roots (m) have a context of their own, number 0; by default those are the methods without callers outside their
    component. With cap, contexts beyond it share the last number: sound, less precise. Counts are exact decimals.
    """
    calls = Written(calls.select(*[F.col(c).cast("long").alias(c) for c in ("b", "caller", "callee")]).distinct(), "calls")
    return _in_tasks(calls, cap, roots) or _by_rounds(calls.df, cap, roots)


def _strong(caller: np.ndarray, callee: np.ndarray, size: int) -> np.ndarray:
    """The largest member of each of the nodes' strongly connected components; nodes are 0 to size - 1."""
    comp = np.arange(size)
    pairs = np.unique(caller[caller != callee] * size + callee[caller != callee])
    while len(pairs):  # what has no callers or no callees is alone; few of these left: the search below takes them
        a, b = pairs // size, pairs % size
        called, calls = np.zeros(size, dtype=bool), np.zeros(size, dtype=bool)
        called[b], calls[a] = True, True
        kept = pairs[called[a] & calls[b]]
        few = len(kept) > 0.9 * len(pairs)
        pairs = kept
        if few:
            break
    if not len(pairs):
        return comp
    nodes, at = np.unique(np.concatenate([pairs // size, pairs % size]), return_inverse=True)
    a, to = at[: len(pairs)], at[len(pairs) :].tolist()  # pairs are sorted by caller
    first = np.searchsorted(a, np.arange(len(nodes) + 1)).tolist()
    order, low, nxt, open_ = [0] * len(nodes), [0] * len(nodes), first[:-1], [False] * len(nodes)
    path: list[int] = []
    count = 0
    for root in range(len(nodes)):
        if order[root]:
            continue
        stack = [root]
        while stack:
            v = stack[-1]
            if not order[v]:
                count += 1
                order[v] = low[v] = count
                path.append(v)
                open_[v] = True
            if nxt[v] < first[v + 1]:
                w = to[nxt[v]]
                nxt[v] += 1
                if not order[w]:
                    stack.append(w)
                elif open_[w]:
                    low[v] = min(low[v], order[w])
                continue
            stack.pop()
            if stack:
                low[stack[-1]] = min(low[stack[-1]], low[v])
            if low[v] == order[v]:
                at = len(path) - 1
                while path[at] != v:
                    at -= 1
                group = path[at:]
                del path[at:]
                for w in group:
                    open_[w] = False
                comp[nodes[group]] = nodes[max(group)]
    return comp


def _whole(values: np.ndarray) -> pa.Array:
    """Exact numbers of any size as decimals."""
    kind = pa.decimal128(38, 0)
    return pa.array([Decimal(int(x)) for x in values], kind) if values.dtype == object else pa.array(values).cast(kind)


def _number(b: np.ndarray, caller: np.ndarray, callee: np.ndarray, roots: np.ndarray | None, cap: int | None) -> tuple:
    """(methods, comp, n), (offset, n, inside) of each call, and rounds, for whole parts of a call graph."""
    methods, at = np.unique(np.concatenate([caller, callee]), return_inverse=True)
    x, y = at[: len(caller)], at[len(caller) :]
    size = len(methods)
    comp = _strong(x, y, size)
    start, end = comp[x], comp[y]
    inside = start == end
    out = np.flatnonzero(~inside)
    out = out[np.argsort(start[out], kind="stable")]
    source, target = start[out], end[out]
    waits = np.bincount(target, minlength=size)
    own = np.unique(comp)
    first = own[waits[own] == 0]
    root = np.zeros(size, dtype=np.int64)
    if roots is None:
        root[first] = 1
    else:
        named = np.minimum(np.searchsorted(methods, roots), size - 1)
        root[comp[named[methods[named] == roots]]] = 1
    bound = (lambda v: np.minimum(v, cap)) if cap is not None else (lambda v: v)
    n, total, about = np.zeros(size, dtype=np.int64), root.copy(), root.astype(float)
    n[first] = bound(np.maximum(root[first], 1))
    fresh, rounds = first, 0
    lo, hi = np.searchsorted(source, np.arange(size), "left"), np.searchsorted(source, np.arange(size), "right")
    while len(fresh):
        rounds += 1
        times = hi[fresh] - lo[fresh]
        edges = np.repeat(lo[fresh] - (np.cumsum(times) - times), times) + np.arange(int(times.sum()))
        met = target[edges]
        np.add.at(about, met, n[source[edges]].astype(float))
        if n.dtype != object and len(met) and about[met].max() > 2.0**60:
            n, total = n.astype(object), total.astype(object)
        np.add.at(total, met, n[source[edges]])
        np.subtract.at(waits, met, 1)
        met = np.unique(met)
        fresh = met[waits[met] == 0]
        n[fresh] = bound(total[fresh])
    counts = n[comp]
    order = out[np.lexsort((callee[out], caller[out], b[out], end[out]))]
    each = n[start[order]]
    if each.dtype != object and len(each) and float(each.astype(float).sum()) > 2.0**60:
        each = each.astype(object)
    before = np.cumsum(each) - each if len(each) else each
    group = end[order]
    opens = np.flatnonzero(np.r_[True, group[1:] != group[:-1]]) if len(group) else np.zeros(0, dtype=np.int64)
    before = before - np.repeat(before[opens], np.diff(np.r_[opens, len(group)]))
    offset = np.zeros(len(b), dtype=each.dtype)
    offset[order] = before + root[group]
    if cap is not None:
        offset[order] = np.minimum(offset[order], cap - 1)
    return (methods, methods[comp], counts), (offset, n[start], inside), rounds


def _in_tasks(calls: Written, cap: int | None, roots: DataFrame | None) -> Numbers | None:
    """Numbers by tasks that have whole weakly connected parts; None if there is a part too large for one."""
    link = F.col("caller")
    rows = calls.df.select("b", "caller", "callee", link.alias("p"))
    if roots is not None:
        own = roots.select(F.col("m").cast("long").alias("caller")).distinct()
        rows = rows.unionByName(own.select(F.lit(None).cast("long").alias("b"), "caller", F.lit(None).cast("long").alias("callee"), link.alias("p")))
    links = calls.df.select(link.alias("a"), F.col("callee").alias("b")).filter("a <> b")
    dealt = parts.dealt(rows, links, calls.rows, PART_CALLS)
    if dealt is None:
        return None
    given = roots is not None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(batches), schema=pa.schema([(c, pa.int64()) for c in ("b", "caller", "callee")]))
        is_call = held.column("callee").is_valid()
        own = held.filter(is_call)
        if not own.num_rows:
            return
        b, caller, callee = (own.column(c).to_numpy() for c in ("b", "caller", "callee"))
        some = held.filter(pa.compute.invert(is_call)).column("caller").to_numpy() if given else None
        (m, comp, count), (offset, n, inside), rounds = _number(b, caller, callee, some, cap)
        names = ["kind", "b", "caller", "callee", "offset", "n", "inside"]
        for lo in range(0, len(m), 200_000):
            k = slice(lo, lo + 200_000)
            size = len(m[k])
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(size), pa.int32()), pa.array(m[k]), pa.array(comp[k]), pa.nulls(size, pa.int64()), pa.nulls(size, pa.decimal128(38, 0)), _whole(count[k]), pa.nulls(size, pa.bool_())], names)
        for lo in range(0, len(b), 200_000):
            k = slice(lo, lo + 200_000)
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(b[k])), pa.int32()), pa.array(b[k]), pa.array(caller[k]), pa.array(callee[k]), _whole(offset[k]), _whole(n[k]), pa.array(inside[k])], names)
        yield pa.RecordBatch.from_arrays([pa.array([2], pa.int32()), pa.array([rounds], pa.int64()), *[pa.nulls(1, pa.int64())] * 2, *[pa.nulls(1, pa.decimal128(38, 0))] * 2, pa.nulls(1, pa.bool_())], names)

    made = Written(dealt.mapInArrow(run, f"kind int, b long, caller long, callee long, offset {COUNT}, n {COUNT}, inside boolean"), "numbers").df
    rounds = made.filter("kind = 2").agg(F.max("b")).first()[0] or 0
    return Numbers(made.filter("kind = 0").select(F.col("b").alias("m"), F.col("caller").alias("comp"), "n"), made.filter("kind = 1").select("b", "caller", "callee", "offset", "n", "inside"), rounds)


def _by_rounds(calls: DataFrame, cap: int | None, roots: DataFrame | None) -> Numbers:
    """The same by jobs, component by component as their callers are done."""
    comp = Written(components(calls), "comp").df
    site = (
        calls.join(comp.select(F.col("m").alias("caller"), F.col("comp").alias("from")), "caller")
        .join(comp.select(F.col("m").alias("callee"), F.col("comp").alias("to")), "callee")
        .withColumn("inside", F.col("from") == F.col("to"))
    )
    site = Written(site, "sites").df
    outer = site.filter(~F.col("inside"))
    waits = outer.groupBy("to").agg(F.count(F.lit(1)).alias("waits"))
    own = comp.select(F.col("comp").alias("to")).distinct()
    if roots is None:
        start = own.join(waits, "to", "left_anti").withColumn("root", F.lit(1))
    else:
        start = roots.join(comp, "m").select(F.col("comp").alias("to")).distinct().withColumn("root", F.lit(1))
    state = own.join(waits, "to", "left").join(start, "to", "left").select("to", F.coalesce("waits", F.lit(0)).alias("waits"), F.coalesce("root", F.lit(0)).cast(COUNT).alias("root"))
    state = Written(state, "waits").df
    bound = (lambda c: F.least(c, F.lit(cap))) if cap is not None else (lambda c: c)
    done = Written(state.filter("waits = 0").select("to", bound(F.greatest(F.col("root"), F.lit(1))).cast(COUNT).alias("n")), "done")
    parts, fresh, rounds = [done.df], done, 0
    # contributions so far, kept by component as one count and one sum
    held = Written(state.select("to", F.lit(0).cast("long").alias("got"), F.col("root").alias("sum")), "held")
    while fresh.rows:
        rounds += 1
        add = outer.join(fresh.df.withColumnRenamed("to", "from"), "from").groupBy("to").agg(F.count(F.lit(1)).alias("c"), F.sum("n").cast(COUNT).alias("s"))
        nxt = held.df.join(add, "to", "left").select("to", (F.col("got") + F.coalesce("c", F.lit(0))).alias("got"), (F.col("sum") + F.coalesce("s", F.lit(0).cast(COUNT))).cast(COUNT).alias("sum"), (F.coalesce("c", F.lit(0)) > 0).alias("hit"))
        before, held = held, Written(nxt, "held")
        before.drop()
        ready = held.df.filter("hit").join(state.select("to", "waits"), "to").filter("got = waits").select("to", bound(F.col("sum")).cast(COUNT).alias("n"))
        fresh = Written(ready, "done")
        parts.append(fresh.df)
    counts = parts[0]
    for df in parts[1:]:
        counts = counts.unionByName(df)
    counts = Written(counts, "counts").df
    earlier = Window.partitionBy("to").orderBy("b", "caller", "callee").rowsBetween(Window.unboundedPreceding, -1)
    numbered = (
        outer.join(counts.withColumnRenamed("to", "from"), "from")
        .join(state.select("to", "root"), "to")
        .withColumn("offset", (F.col("root") + F.coalesce(F.sum("n").over(earlier), F.lit(0))).cast(COUNT))
        .select("b", "caller", "callee", "offset", "n", F.lit(False).alias("inside"))
    )
    if cap is not None:
        numbered = numbered.withColumn("offset", F.least("offset", F.lit(cap - 1)).cast(COUNT))
    stay = site.filter("inside").join(counts.withColumnRenamed("to", "from"), "from").select("b", "caller", "callee", F.lit(0).cast(COUNT).alias("offset"), "n", F.lit(True).alias("inside"))
    methods = Written(comp.join(counts.withColumnRenamed("to", "comp"), "comp").select("m", "comp", "n"), "contexts").df
    return Numbers(methods, Written(numbered.unionByName(stay), "site-contexts").df, rounds)


@remembered
def numbered_calls(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10, graph: str = "call_site") -> Numbers:
    facts = program_facts(spark, sf_dir, aq, cq)
    return number_contexts(facts.inputs(graph)[graph])


def method_contexts(facts: ProgramFacts, numbers: Numbers) -> DataFrame:
    """(m, n) for all methods; those without calls have one context."""
    return facts._methods().join(numbers.methods.select("m", "n"), "m", "left").select("m", F.coalesce("n", F.lit(1)).cast("long").alias("n"))


def variable_contexts(facts: ProgramFacts, numbers: Numbers) -> DataFrame:
    """(var, ctx): each variable in each context of its method; a row for each, for explicit cloning."""
    slots = method_contexts(facts, numbers).select("n", F.explode(F.transform(F.sequence(F.lit(0), F.lit(7)), lambda s: F.col("m") * 8 + s)).alias("var"))
    return slots.select("var", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("ctx"))


def call_pairs(numbers: Numbers) -> DataFrame:
    """(b, caller_ctx, callee_ctx, callee): one row for each context that a site calls from."""
    at = F.explode(F.sequence(F.lit(0).cast("long"), F.col("n").cast("long") - 1))
    return numbers.sites.select("b", "callee", "offset", at.alias("caller_ctx")).select("b", "caller_ctx", (F.col("caller_ctx") + F.col("offset").cast("long")).alias("callee_ctx"), "callee")


def cloned_copies(facts: ProgramFacts, numbers: Numbers) -> DataFrame:
    """(dst_ctx, dst, src_ctx, src): copies inside methods in each context, and arguments and results of cloned calls."""
    own = facts.inputs("copy_edge", "call_arg", "call_result", "formal", "return_var")
    ctx = method_contexts(facts, numbers).select("m", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("ctx"))
    inside = own["copy_edge"].join(ctx, F.floor(F.col("dst") / 8) == F.col("m")).select(F.col("ctx").alias("dst_ctx"), "dst", F.col("ctx").alias("src_ctx"), "src")
    calls = call_pairs(numbers)
    formal = own["formal"].select(F.col("m").alias("callee"), "pos", F.col("var").alias("dst"))
    args = calls.join(own["call_arg"].withColumnRenamed("var", "src"), "b").join(formal, ["callee", "pos"]).select(F.col("callee_ctx").alias("dst_ctx"), "dst", F.col("caller_ctx").alias("src_ctx"), "src")
    back = own["return_var"].select(F.col("m").alias("callee"), F.col("var").alias("src"))
    results = calls.join(own["call_result"].withColumnRenamed("var", "dst"), "b").join(back, "callee").select(F.col("caller_ctx").alias("dst_ctx"), "dst", F.col("callee_ctx").alias("src_ctx"), "src")
    return inside.unionByName(args).unionByName(results).distinct()
