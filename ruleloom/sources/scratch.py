"""Written intermediate tables in the folder that all executors share; they cut lineage and outlive lost executors."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where it is unset, a folder of our own on a local master, else an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ruleloom-"))
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


def broadcast_limit(spark: SparkSession) -> int:
    """Bytes under which Spark broadcasts a join's side, whatever unit the setting is written in; below 0: never."""
    return spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold()


def plain_bytes(df: DataFrame, rows: int) -> int:
    """About the bytes of so many rows in memory; files of repeated values can be a hundred times smaller."""
    return rows * (8 + df._jdf.schema().defaultSize())


def with_size(spark: SparkSession, make: Callable, rows: int) -> DataFrame:
    """What `make` reads out of a session's JVM side, with so many rows. Where they are too large to broadcast but their
    compressed files are not, the planner gets their size in memory instead of that of the files."""
    jdf, own = make(spark._jsparkSession), spark._jsparkSession
    df, limit = DataFrame(jdf, spark), broadcast_limit(spark)
    plain = plain_bytes(df, rows)
    if limit < 0 or plain <= limit:
        return df
    files = int(str(jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if files >= plain:
        return df
    side = own.cloneSession()
    side.conf().set("spark.sql.sources.fileCompressionFactor", repr(plain / max(1, files)))
    plan = make(side).queryExecution().analyzed()
    return DataFrame(spark.sparkContext._jvm.org.apache.spark.sql.classic.Dataset.ofRows(own, plan), spark)


def read_sized(spark: SparkSession, path: str) -> DataFrame:
    """A Parquet table by its size in memory."""
    return with_size(spark, lambda session: session.read().parquet(path), spark.read.parquet(path).count())


_made: list[Written] = []


class Written:
    """A table on the shared folder with its number of rows, counted while it was written.

    With bucket_by the rows are dealt to spark.sql.shuffle.partitions buckets of that column, and the table is one of the
    session's catalog, so that joins on the column need no exchange of it. With distinct the write also estimates how
    many values each column has. `placed` says that df is dealt like that already. A table whose rows are too large to
    broadcast says so to the planner, which else goes by the size of its compressed files.
    """

    def __init__(self, df: DataFrame, label: str, bucket_by: str | None = None, distinct: bool = False, placed: bool = False):
        self.spark = df.sparkSession
        name = f"{label}-{uuid.uuid4().hex}"
        self.path = f"{shared_folder(self.spark)}/rules/{name}"
        self.name: str | None = None
        seen = Observation()
        counts = [F.approx_count_distinct(c).alias(f"d{i}") for i, c in enumerate(df.columns)] if distinct else []
        if bucket_by:
            buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
            self.name = "rl_" + name.replace("-", "_")
            dealt = df if placed else df.repartition(buckets, bucket_by)
            out = dealt.observe(seen, F.count(F.lit(1)).alias("n"), *counts)
            out.write.format("parquet").bucketBy(buckets, bucket_by).option("path", self.path).option("compression", "zstd").saveAsTable(self.name)
        else:
            df.observe(seen, F.count(F.lit(1)).alias("n"), *counts).write.option("compression", "zstd").parquet(self.path)
        self.rows = seen.get["n"]
        shape = df._jdf.schema()
        self.df = with_size(self.spark, lambda session: session.table(self.name) if bucket_by else session.read().schema(shape).parquet(self.path), self.rows)
        self.distinct = {c: seen.get[f"d{i}"] for i, c in enumerate(df.columns)} if distinct else {}
        _made.append(self)

    def drop(self) -> None:
        if self.name:
            self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
        target = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        target.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
        if self in _made:
            _made.remove(self)


def drop_all() -> None:
    """Drops every table that is left."""
    for table in list(_made):
        table.drop()


@atexit.register
def _clean() -> None:
    try:
        drop_all()
    except Exception:  # noqa: BLE001  the JVM may be gone at exit
        return
