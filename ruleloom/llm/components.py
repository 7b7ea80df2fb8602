"""Connected components of an edge table by alternating star contractions; nothing but counters reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Table


def _large_stars(edges: DataFrame) -> DataFrame:
    """Hangs each node's larger neighbours on its smallest neighbour, itself included."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
    hung = both.filter("v > u").join(least, F.col("u") == F.col("w")).filter("v <> m")
    return hung.select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_stars(edges: DataFrame) -> DataFrame:
    """Hangs each node and its smaller neighbours on the smallest of them; edges have a > b."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    rest = edges.join(least.withColumnRenamed("a", "w"), F.col("a") == F.col("w")).filter("b <> m")
    return rest.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(id, root) for each node of edges (a, b), root the smallest node of its component.

    Loops and nulls are ignored. Each round halves the depth of the trees at least; hubs are met by aggregates and by
    joins whose large partitions Spark splits.
    """
    start = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    now = Table(start, "edges")
    print_of = lambda t: t.df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
    mark = print_of(now)
    while mark[0]:
        nxt = Table(_small_stars(_large_stars(now.df)), "edges")
        now.drop()
        now, before, mark = nxt, mark, print_of(nxt)
        if mark == before:
            break
    stars = now.df
    return stars.select(F.col("a").alias("id"), F.col("b").alias("root")).unionByName(stars.select(F.col("b").alias("id"), F.col("b").alias("root")).distinct())
