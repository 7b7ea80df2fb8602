import random
import re

import pytest

from ruleloom.llm import minmax_hash
from ruleloom.llm.minmax_hash import drop_near_duplicates, near_duplicates


def brute(rows, words, percent):
    sets = {}
    for i, t in rows:
        ws = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        s = {tuple(ws[k : k + words]) for k in range(len(ws) - words + 1)} if len(ws) >= words else ({tuple(ws)} if ws else set())
        sets[i] = s
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def planted():
    rng = random.Random(3)
    vocab = ["Wort%d" % i for i in range(300)] + ["été", "ÀB", "x y"]
    rows = []
    for g in range(12):
        base = [rng.choice(vocab) for _ in range(rng.choice([3, 5, 9, 60, 400]))]
        for c in range(rng.choice([1, 2, 6, 25])):
            t = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 4, 9])):
                t[rng.randrange(len(t))] = rng.choice(vocab)
            rows.append((len(rows) * 7, " ".join(t)))
    rows += [(9001, None), (9002, ""), (9003, " \n"), (9004, "ONE two"), (9005, "one\tTWO"), (9006, "one two three")]
    return rows


@pytest.mark.parametrize(("words", "tile", "block"), [(4, 256, 2048), (5, 256, 2048), (4, 4, 4), (4, 4, 64), (4, 16, 8)])
def test_against_brute_force(spark, monkeypatch, words, tile, block):
    monkeypatch.setattr(minmax_hash, "TILE", tile)
    monkeypatch.setattr(minmax_hash, "BLOCK", block)
    monkeypatch.setattr(minmax_hash, "ONCE", 256 if block > 8 else 5)
    rows = planted()
    df = spark.createDataFrame(rows + rows[:3], "doc_id long, text string").selectExpr("*", "1 as id", "2 as n")
    out = near_duplicates(df, words=words).collect()
    assert len(out) == len(rows) + 3
    want = brute(rows, words, 80)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in out} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in out)


def test_drop_and_empty(spark):
    rows = planted()
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as root")
    want = {i for i, (_, c) in brute(rows, 5, 80).items() if i == c}
    kept = drop_near_duplicates(df)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == want
    assert near_duplicates(df.limit(0)).count() == 0


def test_signatures_refute_only_what_is_far(spark):
    """Estimates by a byte a value stay within MARGIN of the similarity."""
    import numpy as np

    rng = np.random.default_rng(5)
    minmax = minmax_hash.MinMax()
    with np.errstate(over="ignore"):
        for similarity in (0.2, 0.5, 0.8, 0.95):
            for _ in range(20):
                both = int(300 * similarity)
                pool = rng.integers(0, 2**63, 600 - both, dtype=np.uint64)
                a, b = np.sort(pool[:300]), np.sort(np.concatenate([pool[:both], pool[300 : 600 - both]]))
                exact = 100 * both / (600 - both)
                x, y = (np.frombuffer(minmax.keys(s)[1], dtype=np.uint8)[None] for s in (a, b))
                n = np.array([300])
                assert minmax_hash.alike(x, y, n, n, min(100, round(exact)))[0, 0]
                assert not minmax_hash.alike(x, y, n, n, round(exact) + 32)[0, 0]
