"""Shared helpers of the corpus operators: scratch tables, safe column handling, exact numbering."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Sequences that split words: space and the ASCII controls from tab to carriage return.
SPACE_CLASS = r"[\x20\x09-\x0D]"


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors see: spark.checkpoint.dir of the session; where it is unset, one of our own on a local
    master, an error on any other."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        sc = spark.sparkContext
        folder = sc.getCheckpointDir()
        if not folder:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="ruleloom-"))
            folder = sc.getCheckpointDir()
    return folder.rstrip("/")


#: Rows of an Arrow batch where rows hold whole texts.
TEXT_ROWS = 1000
_made: list[tuple[SparkSession, str]] = []


def _clean() -> None:
    for spark, path in _made:
        try:
            drop_folder(spark, path)
        except Exception:  # noqa: BLE001  the JVM may be gone at exit
            return


atexit.register(_clean)


def scratch_path(spark: SparkSession, label: str) -> str:
    path = f"{shared_folder(spark)}/ruleloom/{label}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def drop_folder(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@contextmanager
def batches_of(spark: SparkSession, rows: int | None) -> Iterator[None]:
    """At most so many rows in an Arrow batch of what runs inside; the session's own setting comes back afterwards."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = int(spark.conf.get(name))
    if rows and not 0 < before <= rows:
        spark.conf.set(name, rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


class Table:
    """A written intermediate table: cuts lineage, survives lost executors, can be dropped early."""

    def __init__(self, df: DataFrame, label: str, batch: int | None = None):
        """batch: rows of an Arrow batch at most while the table is made; for rows that hold whole texts."""
        self.spark = df.sparkSession
        self.path = scratch_path(self.spark, label)
        with batches_of(self.spark, batch):
            df.write.option("compression", "zstd").parquet(self.path)
        self.df = self.spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        drop_folder(self.spark, self.path)


def written(df: DataFrame, label: str) -> DataFrame:
    """The same rows, read back from a Parquet table in the shared folder."""
    return Table(df, label).df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def utf8_bytes(text: Column) -> Column:
    return F.octet_length(text).cast("long")


def sha_hex(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256)


def numbered(df: DataFrame, group: list[str], block: Column, order: list[str], out: str, weight: str | None = None) -> DataFrame:
    """Gapless numbers from 0 within `group`, in the order (block, *order).

    Two levels: counts by (group, block) are added up over the blocks, of which there is a bounded number, and the
    small table of block offsets is broadcast; rows are only ranked inside their block. No task sees a whole group.
    With `weight`, a row takes that many numbers and `out` is its first.
    """
    amount = F.lit(1) if weight is None else F.col(weight)
    df = df.withColumn("_block", block)
    over = Window.partitionBy(*group).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = (
        df.groupBy(*group, "_block")
        .agg(F.sum(amount).alias("_n"))
        .withColumn("_before", F.coalesce(F.sum("_n").over(over), F.lit(0)))
        .drop("_n")
    )
    inside = Window.partitionBy(*group, "_block").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    own = F.coalesce(F.sum(amount).over(inside), F.lit(0))
    keys = [*group, "_block"]
    right = offsets.select(*[F.col(k).alias(f"_r{i}") for i, k in enumerate(keys)], "_before")
    on = [F.col(k).eqNullSafe(F.col(f"_r{i}")) for i, k in enumerate(keys)]
    return (
        df.withColumn("_own", own)
        .join(F.broadcast(right), on)
        .withColumn(out, (F.col("_own") + F.col("_before")).cast("long"))
        .drop("_own", "_before", "_block", *[f"_r{i}" for i in range(len(keys))])
    )


def ranked(df: DataFrame, order: list[str], out: str, parts: int | None = None) -> DataFrame:
    """Adds gapless numbers from 0 in the given order. Range partitions are sorted and written, then shifted by the
    rows of the partitions before them; only those counts meet in one place."""
    spark = df.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = df.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    step = F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)
    placed = Table(dealt.withColumn("_part", F.spark_partition_id()).withColumn("_step", step), "ranked").df
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    return placed.join(F.broadcast(offsets), "_part").withColumn(out, F.col("_before") + F.col("_step")).drop("_part", "_step", "_before")
