import hashlib

from ruleloom.llm import warc_chunks
from ruleloom.llm.common import scratch_path
from ruleloom.llm.warc_chunks import archive_round_trip, read_archives, write_archives

BIG = "é<p>" * 5000
ROWS = [
    (5, "http://a", BIG), (3, "http://b\r\nX: y", BIG), (9, None, BIG), (1, "u", "short"), (2, "u", "short"), (4, "u", None), (6, "u", ""),
    (7, "u", "x" * 100), (8, "u", "x" * 100), (10, "u", "WARC/1.1\r\n\r\n" * 20), (7, "u", "x" * 100), (11, "u", "y" * 99), (12, "u", "y" * 99),
]


def test_round_trip(spark, monkeypatch):
    monkeypatch.setattr(warc_chunks, "SALTS", 3)
    df = spark.createDataFrame(ROWS, "page_id long, url string, html string").selectExpr("*", "1 as digest", "2 as chunk")
    out = archive_round_trip(spark, df).collect()
    assert len(out) == len(ROWS)
    first = {}
    for i, _, t in ROWS:
        if len((t or "").encode()) >= 100:
            first[t] = min(i, first.get(t, i))
    want = []
    for i, _, t in ROWS:
        data = (t or "").encode()
        to = first.get(t) if first.get(t) != i else None
        want.append((i, len(data), hashlib.sha256(data).hexdigest(), "revisit" if to is not None else "response", to))
    key = lambda r: (r[0], r[1])
    assert sorted(map(tuple, out), key=key) == sorted(want, key=key)


def test_chunks_carry_running_digests(spark):
    df = spark.createDataFrame(ROWS[:1], "page_id long, url string, html string")
    files = write_archives(df, scratch_path(spark, "test")).checkpoint()
    data, seen = ROWS[0][2].encode(), b""
    chunks = sorted(read_archives(files, size=7000).collect(), key=lambda r: r.chunk)
    assert len(chunks) == -(-len(data) // 7000) and chunks[-1].last
    for r in chunks:
        seen += bytes(r.bytes)
        assert r.digest == hashlib.sha256(seen).hexdigest() and r.seen_bytes == len(seen)
    assert seen == data


def test_empty(spark):
    assert archive_round_trip(spark, spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    one = archive_round_trip(spark, spark.createDataFrame([(None, None, "z" * 200)], "page_id long, url string, html string")).collect()
    assert [tuple(r)[:2] + tuple(r)[3:] for r in one] == [(None, 200, "response", None)]
