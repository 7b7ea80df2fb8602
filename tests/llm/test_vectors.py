import numpy as np

from ruleloom.llm import epsilon_grid
from ruleloom.llm.epsilon_grid import near_vectors


def brute(rows, least=0.9):
    good = [(i, np.array(v, dtype=float)) for i, v in rows if v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    n = {i: 0 for i, _ in rows}
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (a, u) in enumerate(good):
        for b, w in good[k + 1 :]:
            if len(u) == len(w) and u @ w / np.sqrt((u @ u) * (w @ w)) >= least:
                n[a] += 1
                n[b] += 1
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (n[i], find(i)) for i in n}


def planted():
    rng = np.random.default_rng(9)
    rows = []
    for g in range(40):
        base = rng.normal(size=12)
        for _ in range(int(rng.integers(1, 9))):
            rows.append((len(rows) * 3, (base + rng.normal(size=12) * rng.choice([0, 0.1, 0.3])).astype("float32").tolist()))
    rows += [(5001, None), (5002, []), (5003, [0.0] * 12), (5004, [float("nan")] + [1.0] * 11), (5005, [None] + [1.0] * 11), (5006, [float("inf")] + [1.0] * 11)]
    rows += [(5010, [1.0, 2.0]), (5011, [2.0, 4.0]), (5012, [1.0, 2.0])]
    return rows


def test_against_brute_force(spark, monkeypatch):
    monkeypatch.setattr(epsilon_grid, "INTERVAL", 32)
    monkeypatch.setattr(epsilon_grid, "LEAF", 8)
    rows = planted()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").selectExpr("*", "1 as id", "2 as dim")
    out = near_vectors(df).collect()
    assert len(out) == len(rows)
    assert {r.vec_id: (r.n_links, r.component_id) for r in out} == brute(rows)
    assert all(r.kept == (r.vec_id == r.component_id) for r in out)


def test_table_and_edges(spark, sf):
    df = spark.read.parquet(f"{sf}/embeddings.parquet")
    rows = [(r.vec_id, r.embedding) for r in df.select("vec_id", "embedding").collect()]
    assert {r.vec_id: (r.n_links, r.component_id) for r in near_vectors(df).collect()} == brute(rows)
    assert near_vectors(df.limit(0)).count() == 0
    twice = spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (None, [1.0, 0.0])], "vec_id long, embedding array<double>")
    assert sorted((r.vec_id or 0, r.n_links) for r in near_vectors(twice).collect()) == [(0, 0), (1, 1), (1, 1)]


def test_distant_boxes_are_skipped(spark, monkeypatch):
    """On clustered vectors most pairs of intervals are never met, and no link is lost."""
    monkeypatch.setattr(epsilon_grid, "INTERVAL", 32)
    monkeypatch.setattr(epsilon_grid, "LEAF", 8)
    monkeypatch.setattr(epsilon_grid, "FAN", 4)
    rng = np.random.default_rng(2)
    rows = []
    for _ in range(48):
        base = rng.normal(size=5)
        rows += [(len(rows) + k, (base + rng.normal(size=5) * 0.03).tolist()) for k in range(32)]
    radius = np.sqrt(2 - 2 * 0.9)
    met = {}
    real = epsilon_grid.near_leaves

    def watched(sequence, axes, radius):
        out = real(sequence, axes, radius).cache()
        met["pairs"], met["leaves"] = out.select("a", "b").distinct().count(), out.count()
        return out

    monkeypatch.setattr(epsilon_grid, "near_leaves", watched)
    out = near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    n = -(-len(rows) // 32)
    assert met["pairs"] < 0.2 * n * (n + 1) / 2 and radius < 1
    assert {r.vec_id: (r.n_links, r.component_id) for r in out} == brute(rows)


def test_pairs_at_the_limit_and_a_dense_cell(spark):
    """Cosines of exactly 0.9 link, those just below don't; a cell full of different vectors is joined whole."""
    low = float(np.sqrt(1 - 0.9**2))
    rows = [(1, [1.0, 0.0]), (2, [0.9, low]), (3, [0.8999999, float(np.sqrt(1 - 0.8999999**2))]), (4, [-3.0, 0.0])]
    out = {r.vec_id: r.n_links for r in near_vectors(spark.createDataFrame([r for r in rows if r[0] in (1, 3, 4)], "vec_id long, embedding array<double>")).collect()}
    assert out == {1: 0, 3: 0, 4: 0}
    exact = near_vectors(spark.createDataFrame([(1, [4.0, 3.0]), (2, [3.0, 4.0]), (3, [1.0, 0.0])], "vec_id long, embedding array<double>"), least=0.8).collect()
    assert {r.vec_id: r.n_links for r in exact} == {1: 2, 2: 1, 3: 1}
    rng = np.random.default_rng(4)
    dense = [(k, (np.ones(5) + rng.normal(size=5) * 0.01).tolist()) for k in range(700)]
    got = near_vectors(spark.createDataFrame(dense, "vec_id long, embedding array<double>")).collect()
    assert all(r.n_links == 699 and r.component_id == 0 for r in got)
