"""Relations as boolean functions, and decision diagrams as node tables, built and combined level by level.

Node ids are hashes of (level, low, high), 0 and 1 are the terminals; so equal functions under one order have equal
roots on any cluster, and nothing but one root id reaches the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.scratch import Written

#: An order: blocks of attributes from first to last; attributes of a block interleave their bits.
Order = tuple[tuple[str, ...], ...]


def bit_order(sizes: dict[str, int], order: Order) -> list[tuple[str, int]]:
    """(attribute, bit) of each level, highest bits first; sizes are bits of attributes."""
    out = []
    for block in order:
        for depth in range(max(sizes[a] for a in block)):
            out += [(a, sizes[a] - 1 - depth) for a in block if depth < sizes[a]]
    return out


def encoded(rel: DataFrame, sizes: dict[str, int], order: Order) -> DataFrame:
    """(v): each tuple as one number of at most 62 bits, first level highest."""
    bits = bit_order(sizes, order)
    if len(bits) > 62:
        raise ValueError("more than 62 bits: split the relation by its first attribute")
    value: Column = F.lit(0).cast("long")
    for a, k in bits:
        value = F.shiftleft(value, 1).bitwiseOR(F.shiftright(F.col(a).cast("long"), k).bitwiseAND(F.lit(1).cast("long")))
    return rel.select(value.alias("v")).distinct()


def truth_table(rel: DataFrame, sizes: dict[str, int], order: Order) -> DataFrame:
    """(v, f) for all bit vectors; for small relations."""
    bits = sum(sizes.values())
    every = rel.sparkSession.range(1 << bits).select(F.col("id").alias("v"))
    return every.join(encoded(rel, sizes, order).withColumn("f", F.lit(1)), "v", "left").select("v", F.coalesce("f", F.lit(0)).alias("f"))


@dataclass
class Diagram:
    nodes: DataFrame  # level, id, lo, hi
    root: int
    sizes: dict[str, int]
    order: Order

    @property
    def levels(self) -> int:
        return sum(self.sizes.values())

    def size(self) -> int:
        return self.nodes.count()


def _id(level: Column | int) -> Column:
    level = F.lit(level) if isinstance(level, int) else level
    fresh = F.xxhash64(level.cast("int"), "lo", "hi")
    return F.when(F.col("lo") == F.col("hi"), F.col("lo")).when(fresh.isin(0, 1), fresh + 2).otherwise(fresh)


def build(rel: DataFrame, sizes: dict[str, int], order: Order) -> Diagram:
    """Pairs prefixes that differ in the last bit, level by level from the last; work falls with the prefixes left."""
    level = sum(sizes.values())
    now = Written(encoded(rel, sizes, order).withColumn("id", F.lit(1).cast("long")), "dd")
    parts = []
    while level:
        level -= 1
        bit = F.col("v").bitwiseAND(F.lit(1).cast("long"))
        child = lambda b: F.coalesce(F.max(F.when(bit == b, F.col("id"))), F.lit(0).cast("long"))  # noqa: E731, B023
        paired = now.df.groupBy(F.shiftright("v", 1).alias("v")).agg(child(0).alias("lo"), child(1).alias("hi")).withColumn("id", _id(level)).withColumn("level", F.lit(level))
        now = Written(paired, "dd")
        parts.append(now.df.filter("lo <> hi").select("level", "id", "lo", "hi"))
    top = now.df.select("id").first()
    nodes = parts[0]
    for p in parts[1:]:
        nodes = nodes.unionByName(p)
    return Diagram(Written(nodes.distinct(), "dd-nodes").df, top.id if top else 0, sizes, order)


def decode(d: Diagram) -> DataFrame:
    """The tuples of the relation, by following all paths to 1, level by level."""
    spark = d.nodes.sparkSession
    at = spark.createDataFrame([(d.root, 0)] if d.root else [], "id long, v long")
    for level in range(d.levels):
        here = d.nodes.filter(F.col("level") == level).select("id", "lo", "hi")
        step = at.join(here, "id", "left").select("v", F.coalesce("lo", "id").alias("lo"), F.coalesce("hi", "id").alias("hi"))
        both = F.explode(F.array(F.struct(F.shiftleft("v", 1).alias("v"), F.col("lo").alias("id")), F.struct((F.shiftleft("v", 1) + 1).alias("v"), F.col("hi").alias("id"))))
        at = Written(step.select(both.alias("x")).select("x.*").filter("id <> 0"), "dd-paths").df
    columns = {a: F.lit(0).cast("long") for a in d.sizes}
    for i, (a, k) in enumerate(bit_order(d.sizes, d.order)):
        columns[a] = columns[a] + F.shiftleft(F.shiftright("v", d.levels - 1 - i).bitwiseAND(F.lit(1).cast("long")), k)
    return at.select(*[c.alias(a) for a, c in columns.items()])


def combine(op: str, x: Diagram, y: Diagram) -> Diagram:
    """and, or, diff of two diagrams of one order: distinct node pairs go down the levels, results come up reduced."""
    if (x.sizes, x.order) != (y.sizes, y.order):
        raise ValueError("diagrams of different orders; replace the order of one first")
    spark = x.nodes.sparkSession
    pairs = spark.createDataFrame([(x.root, y.root)], "a long, b long")
    downs = []
    for level in range(x.levels):
        xs = x.nodes.filter(F.col("level") == level).select(F.col("id").alias("a"), F.col("lo").alias("al"), F.col("hi").alias("ah"))
        ys = y.nodes.filter(F.col("level") == level).select(F.col("id").alias("b"), F.col("lo").alias("bl"), F.col("hi").alias("bh"))
        step = pairs.join(xs, "a", "left").join(ys, "b", "left").select("a", "b", *[F.coalesce(c, n).alias(c) for c, n in (("al", "a"), ("ah", "a"), ("bl", "b"), ("bh", "b"))])
        step = Written(step, "dd-pairs").df
        downs.append(step)
        pairs = step.select(F.col("al").alias("a"), F.col("bl").alias("b")).unionByName(step.select(F.col("ah").alias("a"), F.col("bh").alias("b"))).distinct()
    value = {"and": F.col("a") * F.col("b"), "or": F.greatest("a", "b"), "diff": F.col("a") * (1 - F.col("b"))}[op]
    result = pairs.select("a", "b", value.alias("r"))
    parts = []
    for level in range(x.levels - 1, -1, -1):
        low = result.select(F.col("a").alias("al"), F.col("b").alias("bl"), F.col("r").alias("lo"))
        high = result.select(F.col("a").alias("ah"), F.col("b").alias("bh"), F.col("r").alias("hi"))
        up = Written(downs[level].join(low, ["al", "bl"]).join(high, ["ah", "bh"]).select("a", "b", "lo", "hi").withColumn("r", _id(level)), "dd-up").df
        parts.append(up.filter("lo <> hi").select(F.lit(level).alias("level"), F.col("r").alias("id"), "lo", "hi"))
        result = up.select("a", "b", "r")
    nodes = parts[0]
    for p in parts[1:]:
        nodes = nodes.unionByName(p)
    return Diagram(Written(nodes.distinct(), "dd-nodes").df, result.first().r, x.sizes, x.order)


def renamed(d: Diagram, names: dict[str, str]) -> Diagram:
    """Attributes moved to others without changing the order: the same nodes."""
    order = tuple(tuple(names.get(a, a) for a in block) for block in d.order)
    return Diagram(d.nodes, d.root, {names.get(a, a): n for a, n in d.sizes.items()}, order)


def _placed(d: Diagram, bits: list[tuple[str, int]]) -> dict[int, int]:
    """Levels of d by their place among the bits of a larger order."""
    own = bit_order(d.sizes, d.order)
    at = [bits.index(b) for b in own]
    if at != sorted(at):
        raise ValueError("the order of a diagram differs from the common one; reorder it first")
    return {place: level for level, place in enumerate(at)}


def relprod(x: Diagram, y: Diagram | None, gone: set[str], order: Order | None = None) -> Diagram:
    """x and y, without the attributes `gone`, in one descent; y None: x alone.

    A state is a set of node pairs, any of which may hold. States go down the levels of the common order as rows
    (state, a, b): a kept level splits a state in two, a lost level merges both sides into one. States are named by 128
    bits over their pairs, so that equal ones are one; neither a state nor a tuple is ever collected. Results come up
    reduced. Where only lost levels are left, a pair with a terminal holds.
    """
    spark = x.nodes.sparkSession
    order = order or x.order
    sizes = dict(x.sizes) | (y.sizes if y else {})
    bits = bit_order(sizes, order)
    places = [_placed(x, bits), _placed(y, bits) if y else {}]
    kept_sizes = {a: n for a, n in sizes.items() if a not in gone}
    kept_order = tuple(b for b in (tuple(a for a in block if a not in gone) for block in order) if b)
    fresh = {b: i for i, b in enumerate(bit_order(kept_sizes, kept_order))}
    last_kept = max((i for i, b in enumerate(bits) if b in fresh), default=-1)
    # past the last kept level, a side without further levels is the terminal 1: what is left of the other one holds
    stop = max(last_kept, min(max(p, default=-1) for p in places))
    key = ["k1", "k2"]
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    roots = (x.root, y.root if y else 1)
    states = spark.createDataFrame([(2, 2, *roots)] if all(roots) else [], "k1 long, k2 long, a long, b long")
    downs = []
    for place, bit in enumerate(bits[: stop + 1]):
        step = states
        for d, side, levels in ((x, "a", places[0]), (y, "b", places[1])):
            lo, hi = f"{side}l", f"{side}h"
            if place in levels:
                here = d.nodes.filter(F.col("level") == levels[place]).select(F.col("id").alias(side), F.col("lo").alias(lo), F.col("hi").alias(hi))
                step = step.join(here, side, "left").withColumn(lo, F.coalesce(lo, side)).withColumn(hi, F.coalesce(hi, side))
            else:
                step = step.withColumn(lo, F.col(side)).withColumn(hi, F.col(side))
        other = F.lit(1 if bit in fresh else 0)
        sides = F.array(F.struct(F.lit(0).alias("side"), F.col("al").alias("a"), F.col("bl").alias("b")), F.struct(other.alias("side"), F.col("ah").alias("a"), F.col("bh").alias("b")))
        pairs = step.select(*key, F.explode(sides).alias("s")).select(*key, "s.*").filter("a <> 0 AND b <> 0").distinct()
        pairs = Written(pairs, "dd-states").df
        holds = (F.col("a") == 1) | (F.col("b") == 1) if place >= last_kept else (F.col("a") == 1) & (F.col("b") == 1)
        named = pairs.groupBy(*key, "side").agg(F.max(F.lit(True) if place == stop else holds).alias("holds"), F.expr("bit_xor(xxhash64(a, b))").alias("c1"), F.expr("bit_xor(xxhash64(a, b, 7))").alias("c2"))
        named = named.select(*key, "side", "holds", *[F.when(F.col("holds"), one).otherwise(F.col(c)).alias(c) for c in ("c1", "c2")])
        downs.append(named)
        met = pairs.join(named, [*key, "side"])
        states = met.select(F.col("c1").alias("k1"), F.col("c2").alias("k2"), *[F.when(F.col("holds"), one).otherwise(F.col(c)).alias(c) for c in ("a", "b")]).distinct()
    result = spark.createDataFrame([(1, 1, 1)], "c1 long, c2 long, r long")
    parts = []
    for place in range(stop, -1, -1):
        child = lambda side: F.coalesce(F.max(F.when(F.col("side") == side, F.col("r"))), none)
        up = downs[place].join(result, ["c1", "c2"]).groupBy(*key).agg(child(0).alias("lo"), child(1).alias("hi"))
        if bits[place] in fresh:
            level = fresh[bits[place]]
            up = Written(up.withColumn("r", _id(level)), "dd-up").df
            parts.append(up.filter("lo <> hi").select(F.lit(level).alias("level"), F.col("r").alias("id"), "lo", "hi"))
        else:
            up = Written(up.withColumn("r", F.col("lo")), "dd-up").df
        result = up.select(F.col("k1").alias("c1"), F.col("k2").alias("c2"), "r")
    top = result.filter("c1 = 2 AND c2 = 2").first()
    nodes = parts[0] if parts else x.nodes.limit(0)
    for p in parts[1:]:
        nodes = nodes.unionByName(p)
    return Diagram(Written(nodes.distinct(), "dd-nodes").df, top.r if top else 0, kept_sizes, kept_order)


def exist(d: Diagram, gone: set[str]) -> Diagram:
    """Attributes projected away, without decoding a tuple."""
    return relprod(d, None, gone)


def restrict(d: Diagram, values: dict[str, int]) -> Diagram:
    """Attributes fixed to values and projected away: a product with one path."""
    sizes = {a: d.sizes[a] for a in values}
    order = tuple(b for b in (tuple(a for a in block if a in values) for block in d.order) if b)
    path = d.nodes.sparkSession.createDataFrame([tuple(values[a] for a in sizes)], ", ".join(f"{a} long" for a in sizes))
    return relprod(d, build(path, sizes, order), set(values))


def reordered(d: Diagram, order: Order) -> Diagram:
    """Under another order of attributes: decoded and built anew."""
    return build(decode(d), d.sizes, order)
