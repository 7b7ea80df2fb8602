import zlib

import numpy as np
import pytest

from ruleloom.llm.shard_jump import jump_buckets, shard_documents
from ruleloom.llm.token_lookup import token_counts, tokenizer_path

TEXTS = [
    (1, "plain words, it's 42 of them"),
    (2, ""),
    (3, None),
    (4, "tabs\t\tand  spaces \n\n end "),
    (5, "a<|endoftext|>b <|endoftext|>"),
    (6, "naïve Straße 日本語 ՘ \U000107bb x"),
    (7, "word " * 5000 + "a" * 3000),
    (7, "word " * 5000 + "a" * 3000),
    (None, "no id"),
    (None, "no id"),
]


def slow_bucket(key: int, n: int) -> int:
    b, j = -1, 0
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def frame(spark, rows=TEXTS):
    return spark.createDataFrame(rows, "doc_id long, text string").withColumnsRenamed({}).selectExpr("*", "1 as shard", "'x' as _block")


def test_jump_matches_scalar():
    keys = np.array([0, 1, 2, 17, 2**40, 2**63, 2**64 - 1], dtype=np.uint64)
    for n in (1, 2, 16, 17, 1000):
        assert jump_buckets(keys, n).tolist() == [slow_bucket(int(k), n) for k in keys]


def test_growth_only_into_new_shard():
    keys = np.arange(20_000, dtype=np.uint64)
    a, b = jump_buckets(keys, 16), jump_buckets(keys, 17)
    moved = a != b
    assert set(b[moved]) == {16} and abs(moved.mean() - 1 / 17) < 0.01


def test_shard_documents(spark):
    out = shard_documents(frame(spark)).collect()
    assert len(out) == len(TEXTS)
    for shard in {r.shard for r in out}:
        assert sorted(r.slot for r in out if r.shard == shard) == list(range(sum(r.shard == shard for r in out)))
    want = sorted((i or 0, len((t or "").encode()) + 1, zlib.crc32((t or "").encode()), slow_bucket(i or 0, 16)) for i, t in TEXTS)
    assert sorted((r.doc_id or 0, r["size"], r.text_crc32, r.shard) for r in out) == want
    assert shard_documents(frame(spark, [])).count() == 0


def test_token_counts_equal_library(spark):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokenizer_path())
    out = token_counts(frame(spark)).collect()
    want = sorted((i or 0, len((t or "").encode()), len(lib.encode(t or "", add_special_tokens=False).ids)) for i, t in TEXTS)
    assert sorted((r.doc_id or 0, r.n_bytes, r.n_tokens) for r in out) == want
    assert all(r.over_limit == (r.n_tokens > 1024) for r in out)
    assert token_counts(frame(spark, [])).count() == 0


@pytest.mark.parametrize("name", ["documents"])
def test_token_counts_on_table(spark, sf, name):
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf}/{name}.parquet")
    lib = Tokenizer.from_file(tokenizer_path())
    want = {r.doc_id: len(lib.encode(r.text or "", add_special_tokens=False).ids) for r in docs.select("doc_id", "text").collect()}
    assert {r.doc_id: r.n_tokens for r in token_counts(docs).collect()} == want
