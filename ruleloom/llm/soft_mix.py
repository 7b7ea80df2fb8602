"""Mixing by soft membership, in DataFrame functions only.

A classifier trained on labelled documents gives each document a posterior over domains, tempered on held-out labels so
that its certainty is what it is right about. Distributed least squares then finds the rates nearest to 1, between 0 and
a largest one, whose expected tokens of each domain meet their targets. Such rates are 1 less posterior times push, one
push for each domain, cut at the bounds; projected gradient steps, scaled by the damped curvature, find the pushes. A step needs
the domain totals and their curvature alone: one aggregate over (tokens, posterior), whose few numbers enter every
document's rate as literals. Pushes are bounded too, so targets out of reach don't drive all rates to their bounds.
"""

from __future__ import annotations

import math
import warnings

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bestfit_pack import word_count
from .common import Table, text_or_empty
from .line_rules import bound, words_of

#: Labelled rows that the classifier is fitted on at most, those with the smallest hashes; one in HELD_OUT of them only
#: tempers it; and its feature buckets.
TRAINING_ROWS, HELD_OUT = 20_000, 5
BUCKETS = 1 << 15
#: Standard errors between a word's share of a domain's documents and of the others, from which it is a feature.
SIGNIFICANT = 4.0
DOMAINS = ("good", "plain", "toxic")
TARGETS = {"good": 0.85, "plain": 0.10, "toxic": 0.05}
#: Largest rate: no document comes more often; and the largest push.
MOST, PUSH = 4.0, 4.0
#: The largest gap left as a share of all tokens, and steps after which an error is raised.
CLOSE, ROUNDS = 1e-4, 200


def domain_of(quality: Column, toxic: Column) -> Column:
    """Domain of a label; null where a label is missing."""
    return F.when(toxic == 1, "toxic").when((toxic == 0) & (quality == 1), "good").when((toxic == 0) & (quality == 0), "plain")


def _bucket(word: Column) -> Column:
    return F.pmod(F.xxhash64(word), F.lit(BUCKETS)).cast("int")


class Classifier:
    """Naive Bayes over the hashed words that a text has: a one-row table of log likelihood ratios against all documents,
    flattened by bucket and domain and 0 where they are not significant, log priors, and the temperature
    `scale * words ** power` that scores are divided by."""

    def __init__(self, weights: DataFrame, priors: list[float], scale: float = 1.0, power: float = 0.0):
        self.weights, self.priors, self.scale, self.power = weights, priors, scale, power


def fit_classifier(docs: DataFrame, labels: DataFrame, rows: int = TRAINING_ROWS) -> Classifier:
    """At most `rows` labelled documents are used; their ids are broadcast. Without labels all domains are alike, and
    without held-out ones the temperature is 1."""
    named = labels.select(F.col("doc_id").alias("_id"), domain_of(F.col("quality"), F.col("toxic")).alias("domain")).filter("domain IS NOT NULL AND _id IS NOT NULL")
    turn = F.pmod(F.xxhash64(F.lit(3), "_id"), F.lit(HELD_OUT)) == 0
    chosen = Table(named.orderBy(F.xxhash64("_id"), "_id", "domain").limit(rows).withColumn("held", turn), "labelled").df
    seen = {r.domain: r.n for r in chosen.filter("NOT held").groupBy("domain").agg(F.count(F.lit(1)).alias("n")).collect()}
    total = sum(seen.values())
    priors = [math.log((seen.get(d, 0) + 1) / (total + len(DOMAINS))) for d in DOMAINS]
    met = Table(docs.select(F.col("doc_id").alias("_d"), text_or_empty().alias("_t")).join(F.broadcast(chosen), F.col("_d") == F.col("_id")), "labelled-texts").df
    each = met.filter("NOT held").select("domain", F.explode(F.array_distinct(F.transform(words_of(F.col("_t")), _bucket))).alias("bucket"))
    counts = each.groupBy("domain", "bucket").agg(F.count(F.lit(1)).alias("n"))
    sums = met.filter("NOT held").groupBy("domain").agg(F.count(F.lit(1)).alias("docs"))
    grid = docs.sparkSession.range(BUCKETS).select(F.col("id").cast("int").alias("bucket"), F.explode(F.array(*map(F.lit, DOMAINS))).alias("domain"))
    joint = grid.join(F.broadcast(counts), ["bucket", "domain"], "left").join(F.broadcast(sums), "domain", "left").select("bucket", "domain", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("docs", F.lit(0)).alias("docs"))
    pooled = joint.groupBy("bucket").agg(F.sum("n").alias("all_n"), F.sum("docs").alias("all_docs"))
    full = joint.join(pooled, "bucket")
    odds = lambda n, m: F.log((n + 0.5) / (m + 1.0))
    rest, others = F.col("all_n") - F.col("n"), F.col("all_docs") - F.col("docs")
    share = F.col("all_n") / F.greatest(F.col("all_docs"), F.lit(1))
    apart = F.abs(F.col("n") / F.greatest(F.col("docs"), F.lit(1)) - rest / F.greatest(others, F.lit(1))) / F.sqrt(
        F.greatest(share * (1 - share), F.lit(1e-9)) * (1 / F.greatest(F.col("docs"), F.lit(1)) + 1 / F.greatest(others, F.lit(1)))
    )
    value = F.when(apart >= SIGNIFICANT, odds(F.col("n"), F.col("docs")) - odds(F.col("all_n"), F.col("all_docs"))).otherwise(0.0)
    place = F.col("bucket") * len(DOMAINS) + F.array_position(F.array(*map(F.lit, DOMAINS)), F.col("domain")).cast("int") - 1
    cells = full.select(F.struct(place.alias("i"), value.alias("v")).alias("c"))
    model = cells.agg(F.transform(F.array_sort(F.collect_list("c")), lambda c: c["v"]).alias("weights"))
    raw = Classifier(Table(model, "model").df, priors)
    held = with_scores(met.filter("held").select("domain", "_t"), raw, F.col("_t")).select("domain", "_score").collect()
    return Classifier(raw.weights, priors, *temperature([(r.domain, r._score.n, list(r._score.s)) for r in held], priors))


def temperature(held: list[tuple[str, int, list[float]]], priors: list[float]) -> tuple[float, float]:
    """(scale, power) under which held-out labels, with their words and scores, are most likely; a bounded number of
    rows. Scores of naive Bayes grow with the words, its certainty should not."""
    held = [h for h in held if h[1] > 0]
    if len({d for d, _, _ in held}) < 2:
        return 1.0, 0.0
    own = np.array([DOMAINS.index(d) for d, _, _ in held])
    n = np.array([w for _, w, _ in held], dtype=float)
    prior = np.array(priors)
    evidence = np.array([s for _, _, s in held]) - prior

    def loss(scale: float, power: float) -> float:
        z = prior + evidence / (scale * n**power)[:, None]
        z -= z.max(axis=1, keepdims=True)
        return float((np.log(np.exp(z).sum(axis=1)) - z[np.arange(len(own)), own]).mean())

    tries = [(loss(scale, power), scale, power) for power in (0.0, 0.25, 0.5, 0.75, 1.0) for scale in np.exp(np.linspace(-3, 5, 65)).tolist()]
    return min(tries)[1:]


def with_scores(docs: DataFrame, model: Classifier, text: Column) -> DataFrame:
    """Adds `_score`: number n of different words, by their buckets, and the score s of each domain."""
    k = len(DOMAINS)

    def score(v: Column) -> Column:
        start = F.struct(*[F.lit(p).alias(f"s{i}") for i, p in enumerate(model.priors)])
        added = F.aggregate(
            v["b"],
            start,
            lambda a, b: F.struct(*[(a[f"s{i}"] + F.get(v["w"], b * k + i)).alias(f"s{i}") for i in range(k)]),
        )
        return bound(added, lambda s: F.struct(F.size(v["b"]).alias("n"), F.array(*[s[f"s{i}"] for i in range(k)]).alias("s")))

    buckets = F.array_distinct(F.transform(words_of(text), _bucket))
    return docs.withColumn("_w", model.weights.select("weights").scalar()).withColumn("_score", bound(F.struct(buckets.alias("b"), F.col("_w").alias("w")), score)).drop("_w")


def with_posteriors(docs: DataFrame, model: Classifier, text: Column | None = None) -> DataFrame:
    """Adds `_post`, the posterior of each domain; a text without words has the priors."""
    k = len(DOMAINS)

    def soft(s: Column) -> Column:
        heat = F.lit(model.scale) * F.pow(F.greatest(s["n"], F.lit(1)).cast("double"), F.lit(model.power))
        tempered = F.array(*[F.lit(p) + (s["s"][i] - F.lit(p)) / heat for i, p in enumerate(model.priors)])
        return bound(tempered, lambda z: bound(F.array_max(z), lambda top: even(z, top)))

    def even(z: Column, top: Column) -> Column:
        return bound(F.transform(z, lambda x: F.exp(x - top)), lambda e: F.transform(e, lambda x: x / sum(e[i] for i in range(k))))

    return with_scores(docs, model, text_or_empty() if text is None else text).withColumn("_post", bound(F.col("_score"), soft)).drop("_score")


class Fit:
    """members with rates; gap: what is left between domain totals and targets at most, as a share of all tokens."""

    def __init__(self, members: DataFrame, gap: float, steps: int, push: list[float]):
        self.members, self.gap, self.steps, self.push = members, gap, steps, push


def fit_rates(members: DataFrame, targets: dict[str, float], most: float = MOST, limit: float = PUSH) -> Fit:
    """members (n_tokens, p_<domain>, ...) with the column rate.

    Least squares: of all rates between 0 and `most` that meet the targets, those nearest to 1, each document weighed by
    its tokens. They are 1 - posterior . push, cut at the bounds, where the gaps between totals and targets are the
    gradient by the pushes. Projected gradient steps, scaled by the curvature and damped where that fails to gain, go on
    until the gaps of all domains are CLOSE, but those of domains whose push is at `limit`: their targets are out of
    reach (no document of the domain, some membership in nearly all, too small a largest rate), and a warning tells what
    is left. Other ends there are none: an error is raised after ROUNDS steps.
    """
    tokens = F.col("n_tokens").cast("double")
    own = [F.col(f"p_{d}") for d in DOMAINS]
    k = len(DOMAINS)

    def rates(push: np.ndarray) -> Column:
        return F.least(F.lit(float(most)), F.greatest(F.lit(0.0), F.lit(1.0) - sum(p * F.lit(float(x)) for p, x in zip(own, push, strict=True))))

    def measure(push: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        """Sum of squared moves and of pushes times totals, totals by domain, and their curvature."""
        rate = rates(push)
        inside = F.when((rate > 0) & (rate < most), tokens).otherwise(0.0)
        zero = lambda c: F.coalesce(F.sum(c), F.lit(0.0))
        row = list(members.agg(zero(tokens * (rate - 1) * (rate - 1) / 2), *[zero(tokens * rate * p) for p in own], *[zero(inside * own[i] * own[j]) for i in range(k) for j in range(i, k)]).first())
        curve = np.zeros((k, k))
        curve[np.triu_indices(k)] = row[k + 1 :]
        return row[0], np.array(row[1 : k + 1]), curve + np.triu(curve, 1).T

    push = np.zeros(k)
    moves, now, curve = measure(push)
    size, total = now, now.sum()
    goal = np.array([targets[d] for d in DOMAINS]) / sum(targets.values()) * total
    value = lambda push, moves, now: moves + float(push @ (now - goal))  # noqa: E731  to be made as large as it gets

    def stuck(gap: np.ndarray) -> np.ndarray:
        return ((push >= limit) & (gap > 0)) | ((push <= -limit) & (gap < 0)) | (size <= 0)

    # damping: 1 and more is a plain gradient step, which always gains; less trusts the curvature more
    steps, damping = 0, 1e-3
    while total > 0:
        gap = now - goal
        at = np.flatnonzero(~stuck(gap))
        if not len(at) or np.abs(gap[at]).max() <= CLOSE * total:
            break
        steps += 1
        if steps > ROUNDS:
            raise RuntimeError(f"rates have not settled after {ROUNDS} steps: {np.abs(gap).max() / total:.4%} of all tokens are off target")
        move = np.zeros(k)
        move[at] = np.linalg.solve(curve[np.ix_(at, at)] + np.diag(damping * size[at]), gap[at])
        there = np.clip(push + move, -limit, limit)
        found = measure(there)
        if value(there, found[0], found[1]) >= value(push, moves, now) + 1e-4 * float((there - push) @ gap) - 1e-12 * total:
            push, (moves, now, curve), damping = there, found, max(damping / 8, 1e-6)
        else:
            damping *= 8
    left = float(np.abs(now - goal).max() / total) if total else 0.0
    if left > CLOSE:
        warnings.warn(f"targets are out of reach: {left:.4%} of all tokens are off target with pushes of at most {limit}", stacklevel=2)
    return Fit(members.withColumn("rate", rates(push)), left, steps, push.tolist())


def copies(rate: Column, key: Column) -> Column:
    """Whole copies with the rate as expectation: the fraction is decided by a hash of the key."""
    return F.floor(rate + (F.pmod(F.xxhash64(F.lit(9), key), F.lit(1 << 20)) + 0.5) / float(1 << 20)).cast("long")


def mixed(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, training_rows: int = TRAINING_ROWS, keep: list[str] | None = None, most: float = MOST) -> DataFrame:
    """Two struct columns: `row`, the columns `keep` of docs, by default all, and `mix`: n_tokens, p_<domain>, rate and
    n_copies. Whatever columns of docs are named, they don't clash.

    Tokens are words. Null and empty texts have none, and the priors as posterior; they get a rate like any other.
    Repeated rows are weighed each. A null doc_id matches no label. Labels of unknown documents are ignored, and without
    labels all rates stay 1 unless targets differ. An empty table gives an empty result. Only the classifier is fitted on
    a bounded sample; totals and rates cover all rows.
    """
    model = fit_classifier(docs.select("doc_id", "text"), labels.select("doc_id", "quality", "toxic"), training_rows)
    own = docs.select(F.struct(*[docs[c] for c in keep or docs.columns]).alias("row"), docs["doc_id"].alias("_id"), docs["text"].alias("_t"))
    text = text_or_empty("_t")
    scored = with_posteriors(own, model, text).select("row", "_id", word_count(text).alias("n_tokens"), *[F.get("_post", F.lit(i)).alias(f"p_{d}") for i, d in enumerate(DOMAINS)])
    members = Table(scored, "members").df
    rated = fit_rates(members, targets or TARGETS, most).members
    return rated.select("row", F.struct("n_tokens", *[f"p_{d}" for d in DOMAINS], "rate", copies(F.col("rate"), F.col("_id")).alias("n_copies")).alias("mix"))


def mix_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, tokens, posteriors, rate and copies of each row of docs."""
    return mixed(docs.select("doc_id", "text"), labels, keep=["doc_id"]).select("row.doc_id", "mix.*")


def mix_documents(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, most: float = MOST) -> DataFrame:
    """docs with each row as often as its rate says, in the columns of docs, whatever their names; see `mixed` for nulls,
    empty and repeated rows."""
    out = mixed(docs, labels, targets, most=most).filter("mix.n_copies > 0")
    return out.withColumn("_turn", F.explode(F.sequence(F.lit(1).cast("long"), F.col("mix.n_copies")))).select("row.*")
