"""The pipeline, stage by stage, against plain Python on the stage's own input."""

from collections import Counter

import corpus_pipeline
from ruleloom.llm.common import written
from tests.llm.test_near_duplicates import brute
from tests.llm.test_secrets import base


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        seen[name] = docs.collect()
        docs = written(stage(spark, docs, sf), f"test-{name}")
        if name != "packing":
            assert docs.columns == columns
    final = docs.collect()
    before, after = {r.doc_id: r for r in seen["quality"]}, {r.doc_id: r for r in seen["near_duplicates"]}
    assert 0 < len(after) < len(before)
    assert all(set(r.text.split("\n")) <= set(before[i].text.split("\n")) and r.n_chars == len(r.text) for i, r in after.items())
    want = {i for i, (_, c) in brute([(r.doc_id, r.text) for r in seen["near_duplicates"]], 5, 80).items() if i == c}
    assert {r.doc_id for r in seen["secrets"]} == want
    held = {r.doc_id: r.text for r in seen["secrets"]}
    for r in seen["mixing"]:
        assert ("[SECRET]" in r.text) >= bool(base(held[r.doc_id]))
        assert not [s for s in base(held[r.doc_id]) if held[r.doc_id][s[0] : s[2]] in r.text]
    assert set(held) == {r.doc_id for r in seen["mixing"]}
    turns = Counter(r.doc_id for r in seen["packing"])
    assert set(turns) <= set(held)
    words = Counter()
    for r in seen["packing"]:
        words[r.doc_id] += len(r.text.split())
    placed = Counter()
    for r in final:
        placed[r.doc_id] += r.n_tokens
    assert placed == words
    assert sorted({r.bin_id for r in final if r.bin_id is not None}) == list(range(len({r.bin_id for r in final if r.bin_id is not None})))
