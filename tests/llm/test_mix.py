import math
import warnings
from collections import Counter

import numpy as np
import pytest

from ruleloom.llm.soft_mix import CLOSE, DOMAINS, MOST, PUSH, TARGETS, fit_classifier, fit_rates, mix_documents, mix_rows, temperature, with_posteriors


def nearest(p, t, targets, most=MOST, limit=PUSH, rounds=100_000):
    """The rates nearest to 1 that meet the targets, by small plain steps to the end; and the gaps that are left."""
    size = t @ p
    goal = np.array([targets[d] for d in DOMAINS]) / sum(targets.values()) * size.sum()
    push = np.zeros(len(DOMAINS))
    for _ in range(rounds):
        r = np.clip(1 - p @ push, 0, most)
        gap = (t * r) @ p - goal
        free = ~(((push >= limit) & (gap > 0)) | ((push <= -limit) & (gap < 0)) | (size <= 0))
        if np.abs(np.where(free, gap, 0)).max() <= 1e-9 * size.sum():
            break
        push = np.clip(push + gap / np.where(size > 0, size, 1), -limit, limit)
    return r, gap, push


def test_rates_meet_targets(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    out = mix_rows(docs, labels).orderBy("doc_id").collect()
    assert len(out) == docs.count()
    p = np.array([[r[f"p_{d}"] for d in DOMAINS] for r in out])
    t = np.array([r.n_tokens for r in out], dtype=float)
    rate = np.array([r.rate for r in out])
    assert np.allclose(p.sum(axis=1), 1)
    assert (rate >= 0).all() and (rate <= MOST).all()
    want, left, push = nearest(p, t, TARGETS)
    gap = (t * rate) @ p - (np.array([TARGETS[d] for d in DOMAINS]) * t.sum())
    assert np.abs(np.where(np.abs(push) < PUSH, gap, 0)).max() <= CLOSE * t.sum()
    assert np.abs(gap - left).max() <= 3 * CLOSE * t.sum() and np.average(np.abs(rate - want), weights=t) < 0.01
    assert all(r.n_copies in (math.floor(r.rate), math.floor(r.rate) + 1) for r in out)


def test_classifier_on_held_out(spark):
    rows, labels = [], []
    for i in range(300):
        kind = i % 3
        body = f"word{i} common text and " + ("nasty insult " * 3 if kind == 2 else "neat tidy prose " * 3 if kind == 0 else "### junk @@@ " * 3)
        rows.append((i, body))
        if i < 200:
            labels.append((i, int(kind == 0), int(kind == 2)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame(labels + [(1, None, None), (None, 1, 0), (9999, 1, 1)], "doc_id long, quality int, toxic int")
    out = {r.doc_id: r for r in mix_rows(docs, labels).collect()}
    right = sum(max(DOMAINS, key=lambda d: out[i][f"p_{d}"]) == ("good", "plain", "toxic")[i % 3] for i in range(200, 300))
    assert right >= 97
    assert with_posteriors(docs, fit_classifier(docs, labels, rows=30)).count() == 300


def test_documents_follow_rates(spark):
    rows = [(i, "nasty insult words" if i % 4 == 0 else "neat prose words", i) for i in range(200)] + [(900, None, 0), (901, "", 0), (1, "neat prose words", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, mix int")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), int(i % 4 == 0)) for i in range(200)], "doc_id long, quality int, toxic int")
    docs = docs.selectExpr("*", "doc_id * 2 as _in0", "'k' as row", "3 as _id")
    out = mix_documents(docs, labels, {"good": 0.7, "plain": 0.3, "toxic": 0.0})
    assert out.columns == docs.columns
    kept = out.collect()
    got = Counter(r.doc_id for r in kept)
    assert sum(got[i] for i in range(0, 200, 4)) <= 5
    assert all((r.mix, r._in0, r.row, r._id) == ((r.doc_id if r.doc_id < 200 else 0) if (r.doc_id, r.mix) != (1, 1) else 1, 2 * r.doc_id, "k", 3) for r in kept)
    assert mix_rows(docs.limit(0), labels).count() == 0 and mix_rows(docs, labels.limit(0)).count() == len(rows)
    blank = spark.createDataFrame([(None, None), (1, None), (1, "")], "doc_id long, text string")
    assert [r.n_tokens for r in mix_rows(blank, labels.limit(0)).collect()] == [0, 0, 0]
    assert sorted((r.doc_id is None) for r in mix_rows(blank, labels).collect()) == [False, False, True]


def test_rates_settle(spark):
    columns = ["n_tokens", *[f"p_{d}" for d in DOMAINS]]
    # soft posteriors, on which a plain gradient needs far more than sixty steps
    soft = [(100 + k, 0.3 + 0.04 * k, 0.7 - 0.04 * k, 0.0) for k in range(10)]
    with warnings.catch_warnings():
        warnings.simplefilter("error", UserWarning)
        assert fit_rates(spark.createDataFrame(soft, columns), {"good": 0.6, "plain": 0.4, "toxic": 0.0}, limit=50.0).gap <= CLOSE
        assert fit_rates(spark.createDataFrame([(70, 1.0, 0.0, 0.0), (30, 0.0, 1.0, 0.0)], columns), {"good": 0.6, "plain": 0.4, "toxic": 0.0}).gap <= CLOSE
    # out of reach: every row has some toxic membership, and no row may come more often than 1.5 times
    rng = np.random.default_rng(3)
    p = rng.dirichlet([1, 2, 0.5], 60)
    t = rng.integers(1, 500, 60).astype(float)
    frame = spark.createDataFrame([(int(n), *map(float, q)) for n, q in zip(t, p)], columns)
    with pytest.warns(UserWarning, match="out of reach"):
        fit = fit_rates(frame, TARGETS, most=1.5)
    rows = fit.members.collect()
    got = np.array([[r[c] for c in columns[1:]] for r in rows]), np.array([float(r.n_tokens) for r in rows])
    rate = np.array([r.rate for r in rows])
    want, left, _ = nearest(*got, TARGETS, 1.5)
    assert rate.max() <= 1.5 and np.allclose(rate, want, atol=0.02)
    assert fit.gap > CLOSE and abs(fit.gap - np.abs(left).max() / got[1].sum()) < 3 * CLOSE


def test_temperature_is_calibrated():
    """Scores ten times too sure are tempered by about ten; sure ones that are right stay sure."""
    rng = np.random.default_rng(1)
    priors = [math.log(1 / 3)] * 3
    held = []
    for _ in range(3000):
        z = rng.normal(0, 1.5, 3)
        q = np.exp(z) / np.exp(z).sum()
        held.append((DOMAINS[rng.choice(3, p=q)], int(rng.integers(5, 300)), (np.array(priors) + 10 * z).tolist()))
    scale, power = temperature(held, priors)
    assert power == 0.0 and 8 < scale < 12.5
    assert temperature(held[:1], priors) == (1.0, 0.0)
