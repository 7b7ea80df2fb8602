"""Domains numbered densely from 0."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .scratch import Written


def number_domain(df: DataFrame, column: str) -> DataFrame:
    """(label, id): the distinct values of a column in order, numbered from 0; nulls have no number.

    Values are dealt to ranges once; each range is numbered by itself and moved by the sizes of those before it, of
    which there are as many as shuffle partitions. No window runs over all rows.
    """
    labels = df.select(F.col(column).alias("label")).filter("label IS NOT NULL").distinct()
    dealt = Written(labels.repartitionByRange("label").withColumn("part", F.spark_partition_id()), "domain").df
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    starts = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    place = F.row_number().over(Window.partitionBy("part").orderBy("label")) - 1
    return dealt.withColumn("place", place).join(starts, "part").select("label", (F.col("start") + F.col("place")).cast("long").alias("id"))
