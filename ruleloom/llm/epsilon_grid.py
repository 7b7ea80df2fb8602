"""Near-duplicate vectors by an epsilon grid order join.

Cosine c is distance sqrt(2 - 2c) between unit vectors. Vectors are projected on leading principal axes (distances only
shrink), put into grid cells as wide as that distance and sorted by cell, axis after axis. The sequence is cut into
intervals, and intervals into leaves, each with the box that holds it; boxes of FAN neighbours make up larger ones, up to
one for the whole sequence. The join goes down this tree: pairs of boxes farther apart than the distance are skipped, the
others are split into the pairs of their children. Only leaves that are left in a pair of intervals travel to its task,
where intervals are joined by halves in the same way and what remains is multiplied as matrices in double precision.

Equal vectors are one weighted vector first, and a task hands on a count for each vector and a spanning tree of what it
linked, so no step holds all pairs of a group. How much is skipped depends on the vectors: clustered ones leave few pairs
of intervals, isotropic ones of many dimensions lie within the distance of each other on any few axes and leave all.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Table, ranked
from .components import components

#: Leading principal axes, vectors of an interval that one task meets with another, and of a matrix product.
AXES, INTERVAL, LEAF = 8, 4096, 256
#: Boxes that make up one of the next level; an interval is one of FAN leaves.
FAN = 16
#: Slack for rounding in the bounds that skip pairs; pairs themselves are judged on the cosine alone.
SLACK = 1e-9


def _usable(raw: Column) -> Column:
    sound = F.forall(raw, lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) != float("inf")), F.lit(False)))
    return F.coalesce(raw.isNotNull() & (F.size(raw) > 0) & sound & F.exists(raw, lambda x: x != 0), F.lit(False))


def unit_rows(rows: np.ndarray) -> np.ndarray:
    """Rows in double precision, scaled to length 1; scaling by the largest part first keeps squares in range."""
    rows = rows.astype(np.float64)
    rows /= np.abs(rows).max(axis=1, keepdims=True)
    return rows / np.sqrt((rows * rows).sum(axis=1, keepdims=True))


def _matrix(column: pa.Array | pd.Series, dim: int) -> np.ndarray:
    if isinstance(column, pd.Series):
        return np.stack(column.to_list()).astype(np.float64) if len(column) else np.zeros((0, dim))
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)


def principal_axes(vectors: DataFrame, dim: int, axes: int) -> tuple[np.ndarray, np.ndarray]:
    """Mean and leading axes of all unit vectors; tasks add up moments, at most dim * dim numbers reach the driver."""

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, first, second = 0, np.zeros(dim), np.zeros((dim, dim))
        for batch in batches:
            if batch.num_rows:
                u = unit_rows(_matrix(batch.column("raw"), dim))
                n, first, second = n + len(u), first + u.sum(axis=0), second + u.T @ u
        i, j = np.triu_indices(dim)
        at = np.concatenate([i, np.arange(dim), [-1]])
        to = np.concatenate([j, np.full(dim, -1), [-1]])
        yield pa.RecordBatch.from_pydict({"i": pa.array(at, pa.int32()), "j": pa.array(to, pa.int32()), "s": pa.array(np.concatenate([second[i, j], first, [float(n)]]))})

    sums = vectors.select("raw").mapInArrow(moments, "i int, j int, s double").groupBy("i", "j").agg(F.sum("s").alias("s")).collect()
    got = {(r.i, r.j): r.s for r in sums}
    n = max(got[-1, -1], 1.0)
    mean = np.array([got[i, -1] for i in range(dim)]) / n
    cov = np.zeros((dim, dim))
    for i in range(dim):
        for j in range(i, dim):
            cov[i, j] = cov[j, i] = got[i, j] / n - mean[i] * mean[j]
    _, vec = np.linalg.eigh(cov)
    return mean, vec[:, ::-1][:, :axes]


def grid_sequence(vectors: DataFrame, dim: int, radius: float) -> DataFrame:
    """Adds x0.. (projections) and leaf, the FANth part of an interval of the grid order that a vector falls in."""
    axes = min(AXES, dim)
    mean, basis = principal_axes(vectors, dim, axes)
    columns = [f"x{k}" for k in range(axes)]

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                x = (unit_rows(_matrix(batch.column("raw"), dim)) - mean) @ basis
                cells = np.floor(x / radius).astype(np.int32)
                parts = [*batch.columns, *[pa.array(np.ascontiguousarray(x[:, k])) for k in range(axes)], *[pa.array(np.ascontiguousarray(cells[:, k])) for k in range(axes)]]
                yield pa.RecordBatch.from_arrays(parts, [*batch.schema.names, *columns, *[f"c{k}" for k in range(axes)]])

    flat = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in vectors.schema.fields)
    wide = vectors.mapInArrow(project, ", ".join([flat, *[f"{c} double" for c in columns], *[f"c{k} int" for k in range(axes)]]))
    wide = Table(wide, "projected").df
    count = max(1, wide.count())
    parts = max(1, math.ceil(count / INTERVAL))
    order = [*[f"c{k}" for k in range(axes)], "id"]
    leaf = max(1, INTERVAL // FAN)
    return ranked(wide, order, "step", parts).withColumn("leaf", F.floor(F.col("step") / leaf).cast("long"))


def near_boxes(boxes: DataFrame, levels: int, axes: int, radius: float, down_to: int = 0) -> DataFrame:
    """Pairs a <= b of boxes of level `down_to` that are within the radius, found from the root down. boxes: (id, lo0,
    hi0, ...) of level 0; a box of level k holds FAN ** k of them."""
    at = {0: boxes}
    for k in range(1, levels + 1):
        edges = [f(f"{n}{i}").alias(f"{n}{i}") for i in range(axes) for n, f in (("lo", F.min), ("hi", F.max))]
        at[k] = at[k - 1].withColumn("id", F.floor(F.col("id") / FAN).cast("long")).groupBy("id").agg(*edges)
    pairs = at[levels].select(F.col("id").alias("a"), F.col("id").alias("b"))
    for k in range(levels - 1, down_to - 1, -1):
        child = lambda c: F.explode(F.transform(F.sequence(F.lit(0), F.lit(FAN - 1)), lambda i: F.col(c) * FAN + i))
        split = pairs.withColumn("b", child("b")).withColumn("a", child("a")).filter("a <= b")
        left = at[k].select(F.col("id").alias("a"), *[F.col(f"{n}{i}").alias(f"a{n}{i}") for i in range(axes) for n in ("lo", "hi")])
        right = at[k].select(F.col("id").alias("b"), *[F.col(f"{n}{i}").alias(f"b{n}{i}") for i in range(axes) for n in ("lo", "hi")])
        gap = sum(F.pow(F.greatest(F.lit(0.0), F.col(f"alo{i}") - F.col(f"bhi{i}"), F.col(f"blo{i}") - F.col(f"ahi{i}")), F.lit(2.0)) for i in range(axes))
        pairs = split.join(left, "a").join(right, "b").filter(gap <= radius * radius + SLACK).select("a", "b")
    return pairs


def near_leaves(sequence: DataFrame, axes: int, radius: float) -> DataFrame:
    """(a, b, leaf): pairs a <= b of intervals, and the leaves of either that are within the radius of a leaf of the
    other."""
    edges = [f(f"x{i}").alias(f"{n}{i}") for i in range(axes) for n, f in (("lo", F.min), ("hi", F.max))]
    boxes = Table(sequence.groupBy(F.col("leaf").alias("id")).agg(*edges), "boxes").df
    last = boxes.agg(F.max("id")).first()[0] or 0
    levels = 1
    while FAN**levels <= last:
        levels += 1
    pairs = near_boxes(boxes, levels, axes, radius)
    both = pairs.select(F.floor(F.col("a") / FAN).cast("long").alias("a"), F.floor(F.col("b") / FAN).cast("long").alias("b"), F.explode(F.array("a", "b")).alias("leaf"))
    return both.distinct()


class _Meeting:
    """Joins two intervals of the sequence, or one with itself, by halves."""

    def __init__(self, u: np.ndarray, x: np.ndarray, weight: np.ndarray, least: float, radius: float):
        self.u, self.x, self.weight, self.least = u, x, weight, least
        self.limit = radius * radius + SLACK
        self.links = np.zeros(len(u), dtype=np.int64)
        self.label = np.arange(len(u))

    def far(self, a: slice, b: slice) -> bool:
        xa, xb = self.x[a], self.x[b]
        gap = np.maximum(0.0, np.maximum(xa.min(axis=0) - xb.max(axis=0), xb.min(axis=0) - xa.max(axis=0)))
        return float((gap * gap).sum()) > self.limit

    def join(self, a: slice, b: slice) -> None:
        na, nb = a.stop - a.start, b.stop - b.start
        if not na or not nb or (a != b and self.far(a, b)):
            return
        if na <= LEAF and nb <= LEAF:
            self.leaf(a, b)
        elif a == b:
            mid = (a.start + a.stop) // 2
            low, high = slice(a.start, mid), slice(mid, a.stop)
            self.join(low, low), self.join(low, high), self.join(high, high)
        elif na >= nb:
            mid = (a.start + a.stop) // 2
            self.join(slice(a.start, mid), b), self.join(slice(mid, a.stop), b)
        else:
            mid = (b.start + b.stop) // 2
            self.join(a, slice(b.start, mid)), self.join(a, slice(mid, b.stop))

    def leaf(self, a: slice, b: slice) -> None:
        hit = self.u[a] @ self.u[b].T >= self.least
        if a == b:
            np.fill_diagonal(hit, False)
        if not hit.any():
            return
        self.links[a] += hit @ self.weight[b]
        if a != b:
            self.links[b] += hit.T @ self.weight[a]
        while True:
            apart = hit & (self.label[a][:, None] != self.label[b][None, :])
            if not apart.any():
                return
            i, j = divmod(int(apart.argmax()), apart.shape[1])
            x, y = self.label[a.start + i], self.label[b.start + j]
            self.label[self.label == max(x, y)] = min(x, y)


def interval_links(sequence: DataFrame, pairs: DataFrame, dim: int, least: float, radius: float) -> DataFrame:
    """(id, links, root): for each meeting and vector, the weight it linked with and a tree edge of what hangs together."""
    axes = min(AXES, dim)
    columns = [f"x{k}" for k in range(axes)]
    own = sequence.select("leaf", *[f"c{k}" for k in range(axes)], "id", "weight", "raw", *columns)
    dealt = own.join(pairs, "leaf")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["leaf", *[f"c{k}" for k in range(axes)], "id"], ignore_index=True)
        ids = pdf["id"].to_numpy()
        work = _Meeting(unit_rows(_matrix(pdf["raw"], dim)), pdf[columns].to_numpy(), pdf["weight"].to_numpy(), least, radius)
        cut = int((pdf["leaf"] // FAN == pdf["a"]).sum())
        whole = slice(0, len(pdf))
        if pdf["a"].iloc[0] == pdf["b"].iloc[0]:
            work.join(whole, whole)
        else:
            work.join(slice(0, cut), slice(cut, len(pdf)))
        seen = np.flatnonzero(work.links)
        return pd.DataFrame({"id": ids[seen], "links": work.links[seen], "root": ids[work.label[seen]]})

    return dealt.groupBy("a", "b").applyInPandas(meet, "id long, links long, root long")


def near_vectors(rows: DataFrame, key: str = "vec_id", vector: str = "embedding", least: float = 0.9) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row of rows.

    Null, empty and zero vectors and those with null or non-finite parts link with nothing; vectors of different
    lengths never link. A repeated row counts as another vector of the same id. A row with a null id links with
    nothing, has no component and is kept. Other columns are not read; an empty table gives an empty result.
    """
    radius = math.sqrt(max(0.0, 2 - 2 * least))
    base = rows.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("raw"))
    marked = base.withColumn("ok", _usable(F.col("raw")) & F.col("id").isNotNull())
    digests = [F.when(F.col("ok"), F.xxhash64("raw")).alias("h1"), F.when(F.col("ok"), F.xxhash64(F.lit(7), "raw")).alias("h2")]
    members = marked.select("id", "ok", *digests, F.when(F.col("ok"), F.size("raw")).alias("dim"), "raw")
    classes = members.filter("ok").groupBy("dim", "h1", "h2").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("weight"), F.first("raw").alias("raw"))
    stored = Table(classes, "classes").df
    found = None
    for row in stored.select("dim").distinct().orderBy("dim").collect():
        part = stored.filter(F.col("dim") == row.dim).select("id", "weight", "raw")
        sequence = Table(grid_sequence(part, row.dim, radius), "grid").df
        pairs = near_leaves(sequence, min(AXES, row.dim), radius)
        links = interval_links(sequence, pairs, row.dim, least, radius)
        found = links if found is None else found.unionByName(links)
    if found is None:
        found = stored.select("id", F.col("weight").alias("links"), F.col("id").alias("root")).limit(0)
    found = Table(found, "vector-links").df
    roots = components(found.select(F.col("id").alias("a"), F.col("root").alias("b"))).withColumnRenamed("root", "component")
    linked = found.groupBy("id").agg(F.sum("links").alias("links"))
    by_class = (
        stored.select("dim", "h1", "h2", F.col("id").alias("rep"), "weight")
        .join(linked.withColumnRenamed("id", "rep"), "rep", "left")
        .join(roots.withColumnRenamed("id", "rep"), "rep", "left")
        .select("dim", "h1", "h2", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component"))
    )
    out = members.select("id", "h1", "h2", "dim").join(by_class, ["dim", "h1", "h2"], "left")
    component = F.coalesce("component", "id")
    return out.select(
        F.col("id").alias("vec_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"),
    )
