"""The risk against plain sums and numeric slopes, the prior, scores against brute force, odd tables, held-out figures."""

from __future__ import annotations

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pagestream.llm import pu_learning, quality_classifier, toxicity
from pagestream.llm.common import table


def plain_risk(gp, gu, prior):
    loss = lambda z: math.log1p(math.exp(-z)) if z > -30 else -z
    return prior * sum(loss(g) for g in gp) / len(gp), sum(loss(-g) for g in gu) / len(gu) - prior * sum(loss(-g) for g in gp) / len(gp)


def test_risk_and_slopes_against_plain_sums():
    rng = np.random.default_rng(3)
    signs = set()
    for _ in range(40):
        gp, gu, prior = rng.normal(1, 2, 7), rng.normal(rng.choice([-6, 0]), 1, 9), rng.uniform(0.05, 0.9)
        first, second = pu_learning.risk(gp, gu, prior)
        assert (first, second) == pytest.approx(plain_risk(gp, gu, prior))
        signs.add(second >= 0)

        def aim(p, u, held=second < 0, prior=prior):
            a, b = plain_risk(p, u, prior)
            return -b if held else a + b

        dp, du = pu_learning.slopes(gp, gu, prior)
        for k in range(len(gp)):
            step = np.eye(len(gp))[k] * 1e-5
            assert dp[k] == pytest.approx((aim(gp + step, gu) - aim(gp - step, gu)) / 2e-5, abs=1e-6)
        for k in range(len(gu)):
            step = np.eye(len(gu))[k] * 1e-5
            assert du[k] == pytest.approx((aim(gp, gu + step) - aim(gp, gu - step)) / 2e-5, abs=1e-6)
    assert signs == {True, False}


def planted(rng, n, share):
    """Feature rows of which a share is positive, and which of them."""
    is_p = rng.random(n) < share
    return [np.unique(np.concatenate([rng.integers(0, 200, 12), rng.integers(300, 306, 2) if p else rng.integers(400, 440, 2)])).astype(np.int32) for p in is_p], is_p


@pytest.mark.parametrize("share", [0.08, 0.3, 0.85])
def test_prior_is_found_without_negatives(share):
    rng = np.random.default_rng(5)
    u, _ = planted(rng, 6000, share)
    rows, is_p = planted(rng, 9000, share)
    p = [r for r, y in zip(rows, is_p, strict=True) if y][:1500]
    assert pu_learning.estimated_prior(p, u) == pytest.approx(share, abs=0.04)
    assert pu_learning.estimated_prior(p[:20], u) is None and pu_learning.estimated_prior(p, []) is None


def test_training_lowers_the_risk_and_separates():
    rng = np.random.default_rng(6)
    u, is_p = planted(rng, 3000, 0.25)
    rows, flags = planted(rng, 4000, 0.25)
    p = [r for r, y in zip(rows, flags, strict=True) if y]
    model = pu_learning.train(p, u, 0.25)
    weights = model.table()
    gp, gu = (np.array([model.bias + weights[r].sum() for r in x]) for x in (p, u))
    held = lambda a, b: a + max(0.0, b)
    assert held(*pu_learning.risk(gp, gu, 0.25)) < 0.5 * held(*pu_learning.risk(np.zeros(len(gp)), np.zeros(len(gu)), 0.25))
    assert ((gu > 0) == is_p).mean() > 0.97


def made(rng, toxic, n):
    """Words with stems; toxic texts have words of one stem with any ending."""
    return " ".join(f"grobian{rng.choice('abcdefgh')}{rng.randrange(9)}" if toxic and k % 20 == 3 else f"w{rng.randrange(80)}" for k in range(n))


@pytest.fixture(scope="module")
def stems(spark):
    rng = random.Random(4)
    data = [(i, made(rng, i % 6 == 0, 60 + rng.randrange(60)), int(i % 6 == 0)) for i in range(2400)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in data], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1 - y, y) for i, _, y in data if rng.random() < 0.6], "doc_id long, quality int, toxic int")
    return data, docs, labels


def test_stems_are_learnt_from_positives_and_unlabelled_rows(stems):
    data, docs, labels = stems
    for marked in (labels, labels.where("toxic = 1")):  # rows labelled 0 make no difference
        out = toxicity.score_toxicity(docs, marked).collect()
        held = [r for r in out if r.held_out]
        assert sum(r.predicted == data[r.doc_id][2] for r in held) >= 0.97 * len(held)


def test_scores_equal_a_plain_sum_over_features(stems):
    data, docs, labels = stems
    model = toxicity.fit(docs, labels)
    weights = dict(zip(model.kept.tolist(), model.weights.tolist(), strict=True))
    z = {i: model.bias + sum(weights.get(f, 0.0) for f in pu_learning.Features().ids(t.encode()).tolist()) for i, t, _ in data}
    summed = pu_learning.linear_sums(docs, model)
    assert {r.doc_id: r.z for r in summed.collect()} == pytest.approx(z)
    shift = pu_learning.placed(summed, model, 0.5)
    for r in toxicity.score_toxicity(docs, labels).collect():
        assert r.score == pytest.approx(1 / (1 + math.exp(-(z[r.doc_id] + shift)))) and r.predicted == (r.score >= 0.5)


def test_repeated_rows_odd_columns_and_long_texts(spark, stems):
    data, docs, labels = stems
    odd = docs.select("*", *(F.lit(1).alias(c) for c in ("z", "part", "ids", "score", "bin", "n", "held_out", "predicted", "toxic", "quality", "labels")))
    more = odd.unionByName(odd.where("doc_id < 5")).unionByName(odd.limit(1).withColumn("doc_id", F.lit(90_000).cast("long")).withColumn("text", F.lit("w1 grobiana1 " * 300_000)))
    out = toxicity.score_toxicity(more, labels).collect()
    assert len(out) == len(data) + 6 and {r.doc_id: r.predicted for r in out}[90_000] == 1
    first = {r.score for r in out if r.doc_id == 0}
    assert len(first) == 1 and sum(r.doc_id == 0 for r in out) == 2
    kept = quality_classifier.accepted(more, labels)
    assert kept.columns == more.columns and kept.where("doc_id = 6").count() == 0 and kept.where("doc_id = 1").count() == 2
    # a text that is null, empty or blank is scored and goes one way
    few = spark.createDataFrame([(1, None), (2, ""), (None, " \n"), (2, "")], "doc_id long, text string")
    assert len({r.score for r in toxicity.score_toxicity(few, labels).collect()}) == 1


def test_held_out_figures(spark):
    folder = "/root/testdata/sf0.1"
    docs, labels = table(spark, folder, "documents"), table(spark, folder, "labels")
    least = {"toxic": (0.95, 0.88, 0.02), "quality": (0.99, 0.97, 0.25)}
    for target, fn in (("toxic", toxicity.score_toxicity), ("quality", quality_classifier.score_quality)):
        rows = [(r.score, r.predicted, r[target]) for r in fn(docs, labels).where("held_out").join(labels, "doc_id").collect()]
        good, bad = sorted(s for s, _, y in rows if y), [s for s, _, y in rows if not y]
        auc = np.mean([(np.searchsorted(good, s, "left") + np.searchsorted(good, s, "right")) / 2 for s in bad])
        area, recall, wrong = least[target]
        assert 1 - auc / len(good) >= area
        assert np.mean([p for _, p, y in rows if y]) >= recall and np.mean([p for _, p, y in rows if not y]) <= wrong
