import datetime as dt
import uuid

from pyspark.sql import functions as F

from ruleloom import streaming
from ruleloom.functions.sequences import sequence_matches
from ruleloom.sources.io import json_field


def _events(spark, rows):
    return spark.createDataFrame([(i, dt.datetime(2024, 1, 1) + dt.timedelta(hours=h), u, k) for i, h, u, k in rows], "event_id long, ts timestamp, user_id long, event_type string")


def test_late_rows_are_counted(spark, tmp_path):
    folder = str(tmp_path / "events")
    for rows in ([(1, 0, 1, "a"), (2, 100, 1, "a")], [(3, 200, 1, "a")], [(4, 1, 1, "a"), (5, 201, 1, "a")]):
        _events(spark, rows).coalesce(1).write.mode("append").parquet(folder)
    stream = streaming.stream_table(spark, folder, _events(spark, [(1, 0, 1, "a")]).schema)
    out, late = streaming.run_counted(streaming.windowed_counts(stream), f"late_{uuid.uuid4().hex[:8]}", "append")
    assert late == 1 and sum(r.n for r in out.collect()) <= 4


def test_table_function_follows_order(spark):
    rows = [(1, 0, 1, "a"), (2, 1, 1, "b"), (3, 2, 1, "c"), (4, 3, 1, "c"), (5, 0, 2, "c"), (6, 1, 2, "a"), (7, 2, 2, "c"), (8, 0, 3, "b")]
    table = _events(spark, rows).asTable().partitionBy("user_id").orderBy("ts", "event_id")
    assert sorted(r.event_id for r in sequence_matches(table, F.lit("a;b;c")).collect()) == [3, 4]


def test_json_fields(spark):
    rows = spark.createDataFrame([('{"k": 3}',), ("{}",), ("no json",), (None,)], "props string")
    assert [r[0] for r in rows.select(json_field("props", "k", "long")).collect()] == [3, None, None, None]
