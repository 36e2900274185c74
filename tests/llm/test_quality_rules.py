"""The log ratio against plain counts, odd tables, and held-out shares."""

from __future__ import annotations

import collections
import math
import random
import zlib

import pytest
from pyspark.sql import functions as F

from pagestream.llm import quality_rules as Q
from pagestream.llm.common import table

WORDS = [f"w{k}" for k in range(40)]


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choice(WORDS[:30] if i % 3 else WORDS[10:]) for _ in range(rng.randrange(3, 90)))) for i in range(300)]
    return [*rows, (300, None), (301, ""), (302, " \n\t"), (303, "one"), (5, rows[5][1]), (None, "a b c")]


def grams(spark, words):
    """Buckets of words and word pairs, hashed one by one."""
    hashed = {}
    flat = [(w,) for w in set(words)]
    for r in spark.createDataFrame(flat, "w string").select("w", F.xxhash64("w").alias("h")).collect() if flat else ():
        hashed[r.w] = r.h
    pairs = [(hashed[a], hashed[b]) for a, b in zip(words, words[1:])]
    two = {(r.a, r.b): r.h % Q.BUCKETS for r in spark.createDataFrame(set(pairs), "a long, b long").select("a", "b", F.xxhash64("a", "b").alias("h")).collect()} if pairs else {}
    return [hashed[w] % Q.BUCKETS for w in words] + [two[p] for p in pairs]


def test_score_and_verdict_equal_plain_counts(spark, texts):
    docs = spark.createDataFrame(texts, "doc_id long, text string").select("*", *(F.lit(7).alias(c) for c in ("words", "buckets", "times", "bucket", "quality", "score", "n_words", "raw")))
    labels = spark.createDataFrame([(i, int(i % 3 == 1), 0) for i, _ in texts[:200]] + [(4, 1, 0), (None, 1, 0), (7, None, None)], "doc_id long, quality int, toxic int")
    trains = lambda i: zlib.crc32(str(i).encode()) % 5 != 0
    times = collections.Counter(i for i, _ in texts[:200] if i % 3 == 1 and trains(i)) + collections.Counter([4] if trains(4) else [])
    found = [grams(spark, (t or "").split()) for _, t in texts]
    raw, target = collections.Counter(), collections.Counter()
    for (i, _), g in zip(texts, found, strict=True):
        raw.update(g)
        for b in g:
            target[b] += times[i] if i is not None else 0
    n, m = sum(raw.values()), sum(target.values())
    ratio = {b: math.log((target[b] * n / raw[b] + Q.PULL) / (m + Q.PULL)) for b in raw}
    want = collections.defaultdict(list)
    for (i, _), g in zip(texts, found, strict=True):
        want[i].append(sum(ratio[b] for b in g) / (len(g) + Q.EVEN))
    out = Q.rate_documents(docs, labels).collect()
    assert len(out) == len(texts)
    for r in out:
        assert r.score == pytest.approx(want[r.doc_id][0], abs=2e-6)
        assert r.kept == (not r.base_failed and r.score >= Q.THRESHOLD)
    plain = Q.rate_documents(docs, labels.where("false")).collect()
    assert {r.score for r in plain} == {0.0} and all(r.kept != r.base_failed for r in plain)


def test_a_text_of_many_words(spark):
    docs = spark.createDataFrame([(1, "alpha beta gamma delta " * 200_000), (2, "x" * 4_000_000), (3, "\n" * 1_000_000)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    out = {r.doc_id: r for r in Q.rate_documents(docs, labels).collect()}
    assert (out[1].n_words, out[1].n_repeat_words, out[1].kept) == (800_000, 800_000, False)
    assert (out[2].word_chars, out[3].n_words, out[3].n_dup_lines) == (4_000_000, 0, 0)


@pytest.mark.parametrize(("folder", "good", "bad"), [("sf0.01", 0.95, 0.5), ("sf0.1", 0.98, 0.15)])
def test_held_out_shares(spark, folder, good, bad):
    """Fold 0 takes no part in the target; its good documents are kept and its bad ones mostly not."""
    base = f"/root/testdata/{folder}"
    labels = table(spark, base, "labels")
    rows = Q.rate_documents(table(spark, base, "documents"), labels).join(labels, "doc_id").where("not base_failed and crc32(cast(cast(doc_id as string) as binary)) % 5 = 0")
    share = {r.quality: r.k for r in rows.groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("k")).collect()}
    assert share[1] >= good and share[0] <= bad
