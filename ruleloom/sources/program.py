"""A synthetic program read off the star-schema tables: one line item is one statement of method l_partkey."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .scratch import Written, drop_all, read_sized

_cache: dict[tuple, object] = {}


def _listing(spark: SparkSession, folder: str) -> tuple:
    """Names, lengths and times of the files and folders in a folder, by Spark's own file systems; () if there is none."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    system = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not system.exists(path):
        return ()
    return tuple(sorted((s.getPath().getName(), s.getLen(), s.getModificationTime()) for s in system.listStatus(path)))


def remembered(f: Callable) -> Callable:
    """One result for each session, arguments and state of the tables' folder, so that analyses share facts and each
    other's results. `forget` releases them."""

    @wraps(f)
    def run(spark: SparkSession, sf_dir: str, *args):
        key = (spark.sparkContext.applicationId, sf_dir, _listing(spark, sf_dir), f.__module__, f.__qualname__, args)
        if key not in _cache:
            _cache[key] = f(spark, sf_dir, *args)
        return _cache[key]

    return run


def forget(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Drops what is remembered of a folder of tables, or of all, and the tables written for it."""
    for key in [k for k in _cache if k[0] == spark.sparkContext.applicationId and sf_dir in (None, k[1])]:
        del _cache[key]
    if sf_dir is None:
        drop_all()


class ProgramFacts:
    """Fact relations by name; aq: largest quantity that allocates, cq: largest quantity that calls.

    Every fact comes from one written table of statements, partitioned by what the analyses join on only where they do.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10):
        self.spark, self.sf_dir, self.aq, self.cq = spark, sf_dir, aq, cq
        self._kept: dict[str, DataFrame] = {}

    def table(self, name: str) -> DataFrame:
        return read_sized(self.spark, f"{self.sf_dir}/{name}.parquet")

    def _keep(self, name: str, make: Callable[[], DataFrame]) -> DataFrame:
        if name not in self._kept:
            self._kept[name] = Written(make(), name).df
        return self._kept[name]

    @property
    def stmt(self) -> DataFrame:
        """Statements with the method and size of the statement after them in the same order."""

        def make() -> DataFrame:
            total = ["l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate"]
            by = Window.partitionBy("l_orderkey").orderBy(*total)
            size = self.table("part").select(F.col("p_partkey").alias("m"), F.col("p_size").alias("size"), F.col("p_type").alias("ptype"), F.col("p_brand").alias("brand"))
            lines = self.table("lineitem").select(
                F.col("l_orderkey").alias("o"),
                F.row_number().over(by).cast("long").alias("seq"),
                F.col("l_partkey").alias("m"),
                F.col("l_suppkey").alias("supp"),
                F.col("l_linenumber").cast("int").alias("ln"),
                F.col("l_quantity").cast("int").alias("q"),
                F.col("l_returnflag").alias("rf"),
                F.col("l_linestatus").alias("ls"),
                F.lead("l_partkey").over(by).alias("m2"),
            )
            after = size.select(F.col("m").alias("m2"), F.col("size").alias("size2"), F.col("brand").alias("brand2"))
            return lines.join(size, "m").join(after, "m2", "left").withColumn("b", F.col("o") * 64 + F.col("seq"))

        return self._keep("stmt", make)

    @staticmethod
    def slot(slot: Column | int) -> Column:
        return (F.col("m") * 8 + slot).cast("long")

    @property
    def alloc(self) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") <= self.aq)).select(self.slot(3 + F.col("ln") % 5).alias("var"), F.col("b").alias("obj"))

    @property
    def copy_edge(self) -> DataFrame:
        own = self.stmt.filter((F.col("rf") == "A") & (F.col("ln") != F.col("q") % 8))
        return own.select(self.slot(F.col("ln")).alias("dst"), self.slot(F.col("q") % 8).alias("src")).distinct()

    def _heap(self, even: bool) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "R") & (F.col("ls") == "O") & (F.col("q") % 2 == (0 if even else 1)))

    @property
    def field_store(self) -> DataFrame:
        return self._heap(True).select("b", self.slot(F.col("ln")).alias("base"), F.col("ptype").alias("field"), self.slot(F.floor(F.col("q") / 8) % 8).alias("src"))

    @property
    def field_load(self) -> DataFrame:
        return self._heap(False).select("b", self.slot(F.col("ln")).alias("dst"), F.col("ptype").alias("field"), self.slot(F.floor(F.col("q") / 8) % 8).alias("base"))

    def _calls(self) -> DataFrame:
        some = (F.col("rf") == "R") & (F.col("ls") == "F") & (F.col("q") <= self.cq)
        return self.stmt.filter(some & (F.col("m") != F.col("m2")) & (F.col("size") < F.col("size2")))

    @property
    def call_site(self) -> DataFrame:
        return self._calls().select("b", F.col("m").alias("caller"), F.col("m2").alias("callee"))

    @property
    def call_site_rec(self) -> DataFrame:
        """A call graph with recursion, for numbering."""
        band = lambda c: F.floor((F.col(c) - 1) / 3)
        up = (band("size") < band("size2")) & (F.col("ls") == "F") & (F.col("q") <= 10)
        own = self.stmt.filter((F.col("rf") != "N") & (F.col("m") != F.col("m2")) & ((band("size") == band("size2")) | up))
        return own.select("b", F.col("m").alias("caller"), F.col("m2").alias("callee"))

    @property
    def call_site_dense(self) -> DataFrame:
        own = self.stmt.filter((F.col("rf") != "N") & (F.col("m") != F.col("m2")) & (F.col("size") < F.col("size2")))
        return own.select("b", F.col("m").alias("caller"), F.col("m2").alias("callee"))

    @property
    def call_arg(self) -> DataFrame:
        calls = self._calls()
        args = F.array(F.struct(F.lit(0).cast("long").alias("pos"), self.slot(3 + F.col("ln") % 5).alias("var")), F.struct(F.lit(1).cast("long").alias("pos"), self.slot(3 + F.col("q") % 5).alias("var")))
        return calls.select("b", F.explode(args).alias("a")).select("b", "a.pos", "a.var")

    @property
    def call_result(self) -> DataFrame:
        return self._calls().select("b", self.slot(3 + (F.col("q") + F.col("ln")) % 5).alias("var"))

    def _methods(self) -> DataFrame:
        return self.table("part").select(F.col("p_partkey").alias("m"))

    @property
    def formal(self) -> DataFrame:
        return self._methods().select("m", F.explode(F.array(F.lit(0).cast("long"), F.lit(1).cast("long"))).alias("pos")).select("m", "pos", (F.col("m") * 8 + F.col("pos")).alias("var"))

    @property
    def return_var(self) -> DataFrame:
        return self._methods().select("m", (F.col("m") * 8 + 2).alias("var"))

    @property
    def obj_type(self) -> DataFrame:
        nation = self.table("supplier").select(F.col("s_suppkey").alias("supp"), F.col("s_nationkey").cast("long").alias("type"))
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") <= self.aq)).join(nation, "supp").select(F.col("b").alias("obj"), "type")

    @property
    def extends(self) -> DataFrame:
        nation = self.table("nation").select(F.col("n_nationkey").cast("long").alias("type"), (F.col("n_regionkey") + 25).cast("long").alias("super"))
        return nation.unionByName(self.table("region").select((F.col("r_regionkey") + 25).cast("long").alias("type"), F.lit(30).cast("long").alias("super")))

    @property
    def declares(self) -> DataFrame:
        part = self.table("part").select((25 + F.col("p_partkey") % 5).alias("class"), F.col("p_brand").alias("name"), F.col("p_partkey").alias("m"))
        return part.groupBy("class", "name").agg(F.min("m").alias("m"))

    @property
    def virtual_site(self) -> DataFrame:
        return self._calls().filter(F.col("q") % 5 == 0).select("b", F.col("brand2").alias("name"))

    @property
    def static_site(self) -> DataFrame:
        return self._calls().filter(F.col("q") % 5 != 0).select("b", F.col("m2").alias("m"))

    @property
    def site_caller(self) -> DataFrame:
        return self._calls().select("b", F.col("m").alias("caller"))

    @property
    def method_name(self) -> DataFrame:
        words = F.split("p_name", " ")
        return self.table("part").select(F.col("p_partkey").alias("m"), words[0].alias("adj"), words[1].alias("noun"))

    @property
    def string_value(self) -> DataFrame:
        nation = self.table("nation").select(F.col("n_nationkey").cast("long").alias("type"), F.col("n_name").alias("s"))
        return self.obj_type.join(nation, "type").select("obj", "s")

    @property
    def class_name(self) -> DataFrame:
        nation = self.table("nation").select(F.col("n_nationkey").cast("long").alias("type"), F.col("n_name").alias("s"))
        return nation.unionByName(self.table("region").select((F.col("r_regionkey") + 25).cast("long").alias("type"), F.col("r_name").alias("s")))

    @property
    def reflect_new(self) -> DataFrame:
        own = self.stmt.filter((F.col("rf") == "N") & (F.col("q") == 6))
        return own.select("b", self.slot(3 + F.col("q") % 5).alias("dst"), self.slot(3 + F.col("ln") % 5).alias("strvar"))

    @property
    def reflect_call(self) -> DataFrame:
        own = self._calls().filter(F.col("q") % 5 == 1)
        return own.select("b", self.slot(3 + F.col("ln") % 5).alias("strvar"), F.col("brand2").alias("name"))

    @property
    def thread_root(self) -> DataFrame:
        calls = self.call_site
        roots = calls.select(F.col("caller").alias("m")).distinct().join(calls.select(F.col("callee").alias("m")), "m", "left_anti")
        return roots.filter("m % 3 = 0").select("m", F.col("m").alias("t"))

    @property
    def sync_on(self) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") > 45)).select("b", self.slot(3 + F.col("ln") % 5).alias("var"))

    # --- facts of a C-like reading of the same statements

    @property
    def c_copy(self) -> DataFrame:
        own = self.stmt.filter((F.col("rf") == "A") & (F.col("ls") == "F") & (F.col("ln") != F.col("q") % 8))
        return own.select(self.slot(F.col("ln")).alias("dst"), self.slot(F.col("q") % 8).alias("src")).distinct()

    @property
    def ptr_add(self) -> DataFrame:
        own = self.stmt.filter((F.col("rf") == "A") & (F.col("ls") == "O") & (F.col("ln") != F.col("q") % 8))
        return own.select(self.slot(F.col("ln")).alias("dst"), self.slot(F.col("q") % 8).alias("src"), (F.floor(F.col("q") / 8) % 4).cast("long").alias("off")).distinct()

    @property
    def deref_load(self) -> DataFrame:
        return self.field_load.select("dst", F.col("base").alias("ptr")).distinct()

    @property
    def deref_store(self) -> DataFrame:
        return self.field_store.select(F.col("base").alias("ptr"), "src").distinct()

    @property
    def string_arg(self) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") > 40)).select(self.slot(F.col("ln")).alias("var")).distinct()

    @property
    def user_buffer(self) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") == 1)).select(F.col("b").alias("obj"))

    @property
    def format_arg(self) -> DataFrame:
        return self.stmt.filter((F.col("rf") == "N") & (F.col("q") == 40)).select("b", self.slot(F.col("ln")).alias("var"))

    def inputs(self, *names: str) -> dict[str, DataFrame]:
        return {n: self._keep(f"in_{n}", lambda n=n: getattr(self, n)) for n in names}


@remembered
def program_facts(spark: SparkSession, sf_dir: str, aq: int = 5, cq: int = 10) -> ProgramFacts:
    return ProgramFacts(spark, sf_dir, aq, cq)
