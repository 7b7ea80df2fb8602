"""Joins that Spark lacks: as-of, salted and range joins, as compositions of DataFrame operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """Each left row with `values` of the latest right row of its key at or before it, null if there is none.

    One shuffle and sort of both sides together and a running window; ties on `at` see the right row.
    """
    a = left.select("*", F.lit(1).alias("_side"), *[F.lit(None).cast(right.schema[v].dataType).alias(f"_{v}") for v in values], F.lit(None).cast("boolean").alias("_hit"))
    b = right.select(F.col(key), F.col(at), F.lit(0).alias("_side"), *[F.col(v).alias(f"_{v}") for v in values], F.lit(True).alias("_hit"))
    by = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    packed = F.when(F.col("_hit"), F.struct(*[F.col(f"_{v}").alias(v) for v in values]))
    both = a.unionByName(b, allowMissingColumns=True).withColumn("_last", F.last(packed, ignorenulls=True).over(by))
    return both.filter("_side = 1").select(*left.columns, *[F.col(f"_last.{v}").alias(f"{v}_asof" if v in left.columns else v) for v in values])


def salted_join(left: DataFrame, right: DataFrame, on: list[str], salts: int = 16, how: str = "inner") -> DataFrame:
    """An equi-join whose left side has hot keys: its rows are spread over salts, the right side is copied to each."""
    if how not in ("inner", "left", "left_semi", "left_anti"):
        raise ValueError("the copied side can't be kept whole")
    a = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    # the planner takes the copies for one: it would broadcast them all
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).hint("merge")
    return a.join(b, [*on, "_salt"], how).drop("_salt")


def range_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """Points with the ranges [lo, hi] they fall in, by buckets of `width`; a range is copied to each bucket it meets."""
    a = points.withColumn("_b", F.floor(F.col(at) / width))
    b = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return a.join(b, "_b").filter((F.col(at) >= F.col(lo)) & (F.col(at) <= F.col(hi))).drop("_b")
