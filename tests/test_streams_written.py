import pytest

from tests.test_findings_r02 import _same


@pytest.mark.parametrize("name", ["stream_sessions", "stream_window_counts", "stream_sliding_counts", "stream_dedup"])
def test_streams_are_written_not_kept_in_the_driver(spark, sf, monkeypatch, name):
    from pyspark.sql.streaming import DataStreamWriter

    before = DataStreamWriter.format
    monkeypatch.setattr(DataStreamWriter, "format", lambda self, source: pytest.fail("collects in the driver") if source == "memory" else before(self, source))
    _same(spark, sf, name)
