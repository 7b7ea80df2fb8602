import random
from collections import Counter, defaultdict

from hypothesis import given, settings
from hypothesis import strategies as st

from ruleloom.llm.bestfit_pack import SIZES, best_plan, pack_documents, sequence_cost


def plain_best_fit(lengths, size):
    """Textbook best-fit decreasing into bins of one size."""
    rooms = []
    for n in sorted(lengths, reverse=True):
        fit = [r for r in rooms if r >= n]
        if fit:
            rooms.remove(min(fit))
            rooms.append(min(fit) - n)
        else:
            rooms.append(size - n)
    return len(rooms)


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(1, 40), min_size=1, max_size=80))
def test_histogram_plan_equals_item_by_item(lengths):
    plan = best_plan(dict(Counter(lengths)), (40,), lambda s: s)
    assert sum(count for _, count, _, _ in plan.bins) == plain_best_fit(lengths, 40)


def check(out, want):
    bins = defaultdict(list)
    for r in out:
        if r.n_tokens:
            bins[r.bin_id].append((r.bin_offset, r.n_tokens, r.bin_size, r.bin_used))
        else:
            assert r.bin_id is None
    assert sorted(bins) == list(range(len(bins)))
    for rows in bins.values():
        at = 0
        for offset, n, size, used in sorted(rows):
            assert offset == at
            at += n
        assert at == used <= size and size == min(s for s in SIZES if s >= used)
    got = defaultdict(int)
    for r in out:
        got[r.doc_id] += r.n_tokens
    assert got == want
    return sum(sequence_cost(rows[0][2]) for rows in bins.values())


def test_pack(spark):
    rng = random.Random(4)
    rows = [(i, "w " * rng.choice([1, 7, 100, 511, 513, 3000, 4096, 9000])) for i in range(150)] + [(500, None), (501, ""), (502, " "), (3, "x y"), (None, "a b c")]
    rows += [(600, "same text here")] * 40
    want = Counter()
    for i, t in rows:
        want[i] += len((t or "").split())
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as n", "2 as piece")
    out = pack_documents(df).collect()
    cost = check(out, want)
    tokens = sum(want.values())
    assert cost <= 1.2 * sum(sequence_cost(512) * n / 512 for n in [tokens])
    assert pack_documents(df.limit(0)).count() == 0


def test_pack_table(spark, sf):
    df = spark.read.parquet(f"{sf}/documents.parquet")
    want = Counter({r.doc_id: len([w for w in r.text.replace("\x0b", " ").split() if w]) for r in df.select("doc_id", "text").collect()})
    out = pack_documents(df).collect()
    check(out, want)
