import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ruleloom.llm import suffix_dedup
from ruleloom.llm.suffix_dedup import blind_order, deep_shallow, repeat_rows


def shared(a, b):
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


@settings(max_examples=60, deadline=None)
@given(st.lists(st.binary(max_size=6) | st.text("ab", max_size=9).map(str.encode), min_size=1, max_size=30))
def test_blind_order(strings):
    order, pre = blind_order(strings)
    got = [strings[k] for k in order]
    assert got == sorted(strings) and sorted(order) == list(range(len(strings)))
    assert pre[1:] == [shared(a, b) for a, b in zip(got, got[1:])]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 3), st.text("ab\0", max_size=4).map(lambda t: (t * 30)[:70].encode())), min_size=1, max_size=25))
def test_deep_shallow(rows):
    rows.sort(key=lambda r: r[0])
    data = np.frombuffer(b"".join(s for _, s in rows) + b"-", dtype=np.uint8)
    lengths = np.array([len(s) for _, s in rows])
    starts = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    groups = np.array([g for g, _ in rows])
    order, pre = deep_shallow(data, starts, lengths, groups)
    got = [rows[k] for k in order]
    assert got == sorted(rows)
    for (g, a), (h, b), p in zip(got, got[1:], pre[1:]):
        assert p == (shared(a, b) if g == h else -1)


def brute(rows, window=100):
    seen = {}
    order = sorted({(i if i is not None else -1, t or "") for i, t in rows})
    out = {}
    for i, t in order:
        data = t.encode()
        hit = np.zeros(len(data), dtype=bool)
        for k in range(len(data) - window + 1):
            w = data[k : k + window]
            if w in seen:
                hit[k : k + window] = True
            else:
                seen[w] = (i, k)
        rest = bytes(b for b, h in zip(data, hit) if not h)
        spans = int(hit.sum() and (np.diff(np.concatenate([[0], hit.astype(int)])) == 1).sum())
        out[i] = (len(data), int(hit.sum()), spans, hashlib.sha256(rest).hexdigest())
    return out


def planted():
    rng = random.Random(11)
    word = lambda: "".join(rng.choices("abcdefgé", k=rng.randint(2, 8)))
    prose = lambda n: " ".join(word() for _ in range(n))
    passage, long_one = prose(30), prose(9000)
    rows = [(1, prose(80)), (2, prose(10)), (3, None), (4, ""), (5, "a" * 450), (6, "xy" * 300 + "a" * 120), (7, long_one)]
    rows += [(i, prose(rng.randint(0, 40)) + " " + passage + " " + prose(rng.randint(0, 40))) for i in range(20, 40)]
    near = rows[0][1]
    for i in range(50, 60):
        at = rng.randrange(len(near))
        rows.append((i, near[:at] + rng.choice(["Z", "", "QQ"]) + near[at + 1 :]))
    rows += [(70, rows[0][1]), (71, long_one[500:20_000] + "!" + long_one[100:30_000]), (72, "b" * 99), (73, "b" * 99), (74, "c" * 100), (75, "c" * 100)]
    return rows


@pytest.mark.parametrize(("hot", "batch"), [(50_000, 10_000), (3, 10_000), (50_000, 7), (50_000, 1)])
def test_against_brute_force(spark, monkeypatch, hot, batch):
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    monkeypatch.setattr(suffix_dedup, "AT_ONCE", 20 if batch < 10 else 30_000)
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    monkeypatch.setattr(suffix_dedup, "CHUNK", 1 << 12)
    rows = planted()
    df = spark.createDataFrame(rows + rows[-4:-2], "doc_id long, text string").repartition(5).selectExpr("*", "1 as id", "2 as key")
    out = repeat_rows(df).collect()
    assert len(out) == len(rows) + 2
    spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in out} == brute(rows)


def test_null_ids_and_shared_ids(spark):
    t = "".join(random.Random(2).choices("abcdef", k=300))
    rows = [(None, t), (1, t), (2, "short"), (2, "other " + t[:150])]
    out = sorted((r.doc_id or -1, r.n_removed) for r in repeat_rows(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert out == [(-1, 0), (1, 300), (2, 0), (2, 150)]
    assert repeat_rows(spark.createDataFrame([], "doc_id long, text string")).count() == 0


@pytest.mark.parametrize(("hot", "batch"), [(50_000, 10_000), (50_000, 1), (3, 10_000)])
def test_repeated_rows_keep_their_own_text(spark, monkeypatch, hot, batch):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    rng = random.Random(4)
    prose = lambda n: "".join(rng.choices("abcdefgh ", k=n))
    passage = prose(160)
    rows = [(i, prose(300) + passage + prose(300)) for i in range(1, 7)]
    rows += [rows[0]] + [rows[2]] * 3
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    try:
        out = repeat_rows(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = brute(rows)
    assert len(out) == len(rows)
    assert all((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == want[r.doc_id] for r in out)
