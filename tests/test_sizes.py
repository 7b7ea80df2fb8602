from pyspark.sql import functions as F

from ruleloom.functions.joins import salted_join
from ruleloom.sources.scratch import Written, broadcast_limit, plain_bytes, read_sized


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_copies_of_a_salted_side_are_not_broadcast(spark):
    """The planner takes the copied side for one copy: 16 times its limit would reach the driver."""
    left = spark.range(2000).selectExpr("id % 50 as k", "id as a")
    right = Written(spark.range(50).selectExpr("id as k", "id * 2 as b"), "right").df
    out = salted_join(left, right, ["k"])
    assert "BroadcastHashJoin" not in _plan(out)
    assert sorted((r.k, r.a, r.b) for r in out.collect()) == sorted((i % 50, i, i % 50 * 2) for i in range(2000))


def test_tables_of_constants_are_not_taken_for_small(spark, tmp_path):
    """A million rows of constants are a file of a few kB and 24 MB in a broadcast."""
    rows = spark.range(0, 1_000_000, 1, 2).select((F.col("id") % 1).alias("k"), F.lit(1).cast("long").alias("n"))
    rows.write.parquet(str(tmp_path / "t.parquet"))
    small = spark.range(10).withColumnRenamed("id", "k")
    for df in (Written(rows, "constants").df, Written(rows, "constants", bucket_by="k").df, read_sized(spark, str(tmp_path / "t.parquet"))):
        assert df.columns == ["k", "n"] and df.count() == 1_000_000
        size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        assert size > broadcast_limit(spark) and size <= 1.1 * plain_bytes(df, 1_000_000)
        assert "BroadcastHashJoin" not in _plan(df.join(df.withColumnRenamed("n", "m"), "k"))
        assert "BroadcastHashJoin" in _plan(df.join(small, "k"))


def test_limits_in_any_unit(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        for text, n in (("256k", 262144), ("10485760b", 10485760), ("-1", -1)):
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", text)
            assert broadcast_limit(spark) == n
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
