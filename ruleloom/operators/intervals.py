"""Sets of context numbers as intervals: algebra by windows, and context-sensitive points-to on them.

A row (..., lo, hi) stands for the contexts lo to hi. A call shifts an interval by its site's offset and a return shifts
it back, so contexts are never enumerated: their number may pass what a table can hold.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import defaultdict
from collections.abc import Iterator
from itertools import chain, islice

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.program import program_facts, remembered
from ..sources.scratch import Written
from . import parts
from .contexts import Numbers, method_contexts, numbered_calls


def normalise(df: DataFrame, keys: list[str]) -> DataFrame:
    """Disjoint intervals that don't touch, by key."""
    by = Window.partitionBy(*keys).orderBy("lo", "hi")
    far = F.max("hi").over(by.rowsBetween(Window.unboundedPreceding, -1))
    runs = df.withColumn("_new", F.when(far.isNull() | (F.col("lo") > far + 1), 1).otherwise(0)).withColumn("_run", F.sum("_new").over(by))
    return runs.groupBy(*keys, "_run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).drop("_run")


def difference(new: DataFrame, known: DataFrame, keys: list[str]) -> DataFrame:
    """What new covers and known doesn't; one sweep over the ends of both, no pairs."""

    def ends(df: DataFrame, a: int, b: int) -> DataFrame:
        e = F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(a).alias("x"), F.lit(b).alias("y")), F.struct((F.col("hi") + 1).alias("at"), F.lit(-a).alias("x"), F.lit(-b).alias("y"))))
        return df.select(*keys, e.alias("e")).select(*keys, "e.*")

    near = known.join(new.select(*keys).distinct(), keys, "left_semi")
    marks = ends(new, 1, 0).unionByName(ends(near, 0, 1)).groupBy(*keys, "at").agg(F.sum("x").alias("x"), F.sum("y").alias("y"))
    by = Window.partitionBy(*keys).orderBy("at")
    pieces = marks.select(*keys, F.col("at").alias("lo"), F.sum("x").over(by).alias("x"), F.sum("y").over(by).alias("y"), (F.lead("at").over(by) - 1).alias("hi"))
    return normalise(pieces.filter("x > 0 AND y = 0 AND hi >= lo").select(*keys, "lo", "hi"), keys)


def complement(df: DataFrame, keys: list[str], size: str) -> DataFrame:
    """The numbers 0 to size - 1 that the intervals of a key leave out; a key without intervals does not occur."""
    by = Window.partitionBy(*keys).orderBy("lo")
    runs = normalise(df, [*keys, size])
    gaps = runs.select(*keys, (F.coalesce(F.lag("hi").over(by), F.lit(-1)) + 1).alias("lo"), (F.col("lo") - 1).alias("hi"))
    tail = runs.groupBy(*keys, size).agg(F.max("hi").alias("m")).select(*keys, (F.col("m") + 1).alias("lo"), (F.col(size) - 1).alias("hi"))
    return gaps.unionByName(tail).filter("lo <= hi")


def overlap_join(left: DataFrame, right: DataFrame, on: list[str], width: int | None = None) -> DataFrame:
    """Rows of equal keys whose intervals overlap, with the common part as lo, hi. With width, keys with very many
    intervals are met by buckets of that many numbers, each pair in one bucket only."""
    a = left.withColumnsRenamed({"lo": "lo1", "hi": "hi1"})
    b = right.withColumnsRenamed({"lo": "lo2", "hi": "hi2"})
    meets = (F.col("lo1") <= F.col("hi2")) & (F.col("lo2") <= F.col("hi1"))
    low = F.greatest("lo1", "lo2")
    if width is None:
        met = a.join(b, on).filter(meets)
    else:
        spread = lambda df, x, y: df.withColumn("_at", F.explode(F.sequence(F.floor(F.col(x) / width), F.floor(F.col(y) / width))))
        met = spread(a, "lo1", "hi1").join(spread(b, "lo2", "hi2"), [*on, "_at"]).filter(meets & (F.floor(low / width) == F.col("_at"))).drop("_at")
    return met.withColumn("lo", low).withColumn("hi", F.least("hi1", "hi2")).drop("lo1", "hi1", "lo2", "hi2")


class IntervalResult:
    def __init__(self, ctx_points_to: DataFrame, heap_edge: DataFrame, rounds: int):
        self.ctx_points_to, self.heap_edge, self.rounds = ctx_points_to, heap_edge, rounds


@remembered
def points_to_intervals(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10) -> IntervalResult:
    facts = program_facts(spark, sf_dir, aq, cq)
    own = facts.inputs("alloc", "copy_edge", "field_store", "field_load", "call_arg", "call_result", "formal", "return_var")
    return solve_intervals(own, numbered_calls(spark, sf_dir, aq, cq), method_contexts(facts, numbered_calls(spark, sf_dir, aq, cq)))


#: Rows of a part up to which one task solves it, and how many intervals it may find there; beyond, rounds are jobs.
PART_ROWS, PART_INTERVALS = 1_000_000, 2_000_000


def _add(held: list[list[int]], lo: int, hi: int) -> list[tuple[int, int]]:
    """Puts lo to hi into disjoint sorted intervals that don't touch; the pieces that were not there."""
    first = bisect_left(held, lo, key=lambda x: x[1] + 1)
    last, pieces, at = first, [], lo
    while last < len(held) and held[last][0] <= hi + 1:
        a, b = held[last]
        if at < a:
            pieces.append((at, min(hi, a - 1)))
        at = max(at, b + 1)
        last += 1
    if at <= hi:
        pieces.append((at, hi))
    pieces = [x for x in pieces if x[0] <= x[1]]
    if pieces:
        held[first:last] = [[min(lo, held[first][0]), max(hi, held[last - 1][1])] if last > first else [lo, hi]]
    return pieces


def _work_list(start: list[tuple], copies: list[tuple], stores: list[tuple], loads: list[tuple], most: int) -> tuple[dict, dict] | None:
    """{(var, obj): intervals} and {(obj, field): targets}, interval by interval; None beyond `most` intervals."""
    moves, by_base, by_src, read = (defaultdict(list) for _ in range(4))
    for dst, src, shift, c0, c1 in copies:
        moves[src].append((dst, shift, c0, c1))
    for base, field, src in stores:
        by_base[base].append((field, src))
        by_src[src].append((field, base))
    for dst, field, base in loads:
        read[base].append((field, dst))
    points: dict[int, dict[int, list]] = defaultdict(dict)
    heap, readers = defaultdict(set), defaultdict(list)
    work, found = list(start), 0
    meet = lambda xs, lo, hi: (i := bisect_left(xs, lo, key=lambda x: x[1])) < len(xs) and xs[i][0] <= hi
    while work:
        var, obj, lo, hi = work.pop()
        for a, b in _add(points[var].setdefault(obj, []), lo, hi):
            found += 1
            if found > most:
                return None
            work += [(dst, obj, max(a, c0) + shift, min(b, c1) + shift) for dst, shift, c0, c1 in moves.get(var, ()) if max(a, c0) <= min(b, c1)]
            edges = [(obj, f, t) for f, src in by_base.get(var, ()) for t, xs in points.get(src, {}).items() if meet(xs, a, b)]
            edges += [(holder, f, obj) for f, base in by_src.get(var, ()) for holder, xs in points.get(base, {}).items() if meet(xs, a, b)]
            for f, dst in read.get(var, ()):
                readers[obj, f].append((dst, a, b))
                work += [(dst, t, a, b) for t in heap.get((obj, f), ())]
            for holder, f, t in edges:
                if t not in heap[holder, f]:
                    heap[holder, f].add(t)
                    work += [(dst, t, x, y) for dst, x, y in readers.get((holder, f), ())]
    return {(v, o): xs for v, held in points.items() for o, xs in held.items()}, heap


def _in_parts(start: DataFrame, copies: DataFrame, stores: DataFrame, loads: DataFrame) -> IntervalResult | None:
    """The analysis by work lists in tasks that have whole independent parts; None if a part is too large for one."""
    none = F.lit(None)

    def row(r: int, df: DataFrame, numbers: tuple, text=none, ends: tuple = ()) -> DataFrame:
        cells = [F.lit(r).alias("r"), *[(numbers[k] if k < len(numbers) else none).cast("long").alias(f"l{k}") for k in range(5)], text.cast("string").alias("s")]
        hashed = [F.xxhash64(F.lit(d), F.col(c)) for d, c in ends]
        return df.select(*cells, hashed[0].alias("p"), hashed[1].alias("q"))

    c = F.col
    rows = row(0, start, (c("var"), c("obj"), c("lo"), c("hi")), ends=(("Var", "var"), ("Obj", "obj")))
    rows = rows.unionByName(row(1, copies, (c("dst"), c("src"), c("shift"), c("c0"), c("c1")), ends=(("Var", "dst"), ("Var", "src"))))
    rows = rows.unionByName(row(2, stores, (c("base"), c("src")), c("field"), (("Var", "base"), ("Var", "src"))))
    rows = Written(rows.unionByName(row(3, loads, (c("dst"), c("base")), c("field"), (("Var", "dst"), ("Var", "base")))), "facts")
    most = PART_INTERVALS
    dealt = parts.dealt(rows.df.drop("q"), rows.df.select(c("p").alias("a"), c("q").alias("b")).filter("a <> b"), rows.rows, PART_ROWS)
    if dealt is None:
        return None
    names = ["r", "a", "field", "b", "lo", "hi"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        facts: list[list[tuple]] = [[], [], [], []]
        for batch in batches:
            for r, *x, s in zip(*[batch.column(n).to_pylist() for n in ("r", "l0", "l1", "l2", "l3", "l4", "s")], strict=True):
                facts[r].append(tuple(x[:4]) if r == 0 else tuple(x) if r == 1 else (x[0], s, x[1]))
        got = _work_list(*facts, most)
        if got is None:
            out = iter([(-1, None, None, None, None, None)])
        else:
            out = chain(((0, v, None, o, lo, hi) for (v, o), xs in got[0].items() for lo, hi in xs), ((1, o, f, t, None, None) for (o, f), ts in got[1].items() for t in ts))
        while some := list(islice(out, 100_000)):
            kinds = (pa.int32(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in some], kind) for k, kind in enumerate(kinds)], names)

    made = Written(dealt.mapInArrow(run, "r int, a long, field string, b long, lo long, hi long"), "intervals")
    if not made.df.filter("r < 0").isEmpty():
        return None
    points = made.df.filter("r = 0").select(c("a").alias("var"), c("b").alias("obj"), "lo", "hi")
    return IntervalResult(points, made.df.filter("r = 1").select(c("a").alias("obj"), "field", c("b").alias("target")), 1)


def solve_intervals(own: dict[str, DataFrame], numbers: Numbers, sizes: DataFrame) -> IntervalResult:
    """ctx_points_to (var, obj, lo, hi), coalesced, and heap_edge (obj, field, target); semi-naive."""
    sites = numbers.sites.select("b", F.col("callee").alias("m"), F.col("offset").cast("long").alias("off"), F.col("n").cast("long").alias("n"))
    args = sites.join(own["call_arg"].withColumnRenamed("var", "src"), "b").join(own["formal"].withColumnRenamed("var", "dst"), ["m", "pos"])
    back = sites.join(own["call_result"].withColumnRenamed("var", "dst"), "b").join(own["return_var"].withColumnRenamed("var", "src"), "m")
    # one table of copies: shift, and the range of the source's contexts that takes part
    any_ctx = F.lit(2**62)
    copies = (
        own["copy_edge"].select("dst", "src", F.lit(0).cast("long").alias("shift"), F.lit(0).cast("long").alias("c0"), any_ctx.alias("c1"))
        .unionByName(args.select("dst", "src", F.col("off").alias("shift"), F.lit(0).cast("long").alias("c0"), (F.col("n") - 1).alias("c1")))
        .unionByName(back.select("dst", "src", (-F.col("off")).alias("shift"), F.col("off").alias("c0"), (F.col("off") + F.col("n") - 1).alias("c1")))
    )
    copies = Written(copies.distinct(), "copies").df
    stores, loads = own["field_store"].select("base", "field", "src").distinct(), own["field_load"].select("dst", "field", "base").distinct()
    start = own["alloc"].join(sizes, F.floor(F.col("var") / 8) == F.col("m")).select("var", "obj", F.lit(0).cast("long").alias("lo"), (F.col("n") - 1).alias("hi"))
    inside = _in_parts(start, copies, stores, loads)
    if inside is not None:
        return inside
    delta = Written(normalise(start, ["var", "obj"]), "ctx")
    spark = delta.spark
    empty = spark.createDataFrame([], "obj long, field string, target long")
    fresh = Written(empty, "heap")
    parts, heaps, rounds = [delta], [fresh], 0
    keys = ["var", "obj"]

    def total(tables: list[Written]) -> DataFrame:
        return spark.read.schema(tables[0].df.schema).parquet(*[t.path for t in tables])

    while delta.rows or fresh.rows:
        rounds += 1
        all_vp, d = total(parts), delta.df
        by = lambda df, name, obj: df.select(F.col("var").alias(name), F.col("obj").alias(obj), "lo", "hi")
        edges = []
        for x, y in ((d, all_vp), (all_vp, d)):
            met = overlap_join(stores.join(by(x, "base", "obj"), "base"), by(y, "src", "target"), ["src"])
            edges.append(met.select("obj", "field", "target"))
        new_heap = edges[0].unionByName(edges[1]).distinct().join(total(heaps), ["obj", "field", "target"], "left_anti")
        new_heap = Written(new_heap, "heap")
        heaps.append(new_heap)
        moved = d.join(copies, d["var"] == copies["src"]).select(
            F.col("dst").alias("var"), "obj", (F.greatest("lo", "c0") + F.col("shift")).alias("lo"), (F.least("hi", "c1") + F.col("shift")).alias("hi")
        ).filter("lo <= hi")
        hp = total(heaps)
        held = lambda vp: loads.join(by(vp, "base", "obj"), "base")
        read = held(d).join(hp, ["obj", "field"]).unionByName(held(all_vp).join(new_heap.df, ["obj", "field"]))
        found = moved.unionByName(read.select(F.col("dst").alias("var"), F.col("target").alias("obj"), "lo", "hi"))
        delta = Written(difference(normalise(found, keys), all_vp, keys), "ctx")
        fresh = new_heap
        parts.append(delta)
        if len(parts) > 12:
            parts = [Written(normalise(total(parts[:-1]), keys), "ctx"), delta]
            heaps = [Written(total(heaps), "heap"), Written(empty, "heap")]
    return IntervalResult(Written(normalise(total(parts), keys), "ctx").df, Written(total(heaps).distinct(), "heap").df, rounds)


def contexts_of(result: IntervalResult, var: int, obj: int) -> DataFrame:
    """The contexts in which var may point to obj, as intervals."""
    return result.ctx_points_to.filter((F.col("var") == var) & (F.col("obj") == obj)).select("lo", "hi")


def contexts_without(result: IntervalResult, sizes: DataFrame) -> DataFrame:
    """(var, obj, lo, hi): contexts of the variable's method in which it can't point to the object it points to elsewhere."""
    sized = result.ctx_points_to.join(sizes, F.floor(F.col("var") / 8) == F.col("m")).select("var", "obj", "lo", "hi", "n")
    return complement(sized, ["var", "obj"], "n")


def points_to_in(result: IntervalResult, method: int, ctx: int) -> DataFrame:
    """What the variables of a method point to in one context."""
    return result.ctx_points_to.filter((F.floor(F.col("var") / 8) == method) & (F.col("lo") <= ctx) & (F.col("hi") >= ctx)).select("var", "obj")


def expanded(result: IntervalResult) -> DataFrame:
    return result.ctx_points_to.select(F.explode(F.sequence("lo", "hi")).alias("ctx"), "var", "obj")


def projected(result: IntervalResult) -> DataFrame:
    """(var, obj) without contexts."""
    return result.ctx_points_to.select("var", "obj").distinct()
