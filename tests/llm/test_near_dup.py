"""Whole tables against brute force, large buckets and hubs, repeated ids, odd columns, very long texts."""

from __future__ import annotations

import collections
import random
import re

import pytest
from pyspark.sql import functions as F

from pagestream import storage
from pagestream.llm import near_dup
from pagestream.llm.common import table

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def plain_set(text, width=4):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))
    return {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()


def components(texts, percent=80):
    """Sets and components by an inverted index; rows of one doc_id are one node."""
    sets = [plain_set(t) for _, t in texts]
    root = {i: i for i, _ in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    def join(a, b):
        a, b = find(a), find(b)
        if a is not None and b is not None:
            root[max(a, b)] = min(a, b)

    holders = collections.defaultdict(list)
    for k, s in enumerate(sets):
        common = collections.Counter(j for x in s for j in holders[x])
        for j, n in common.items():
            if 100 * n >= percent * (len(s) + len(sets[j]) - n):
                join(texts[k][0], texts[j][0])
        for x in s:
            holders[x].append(k)
    return sorted((i, len(s), find(i) if s else i) for (i, _), s in zip(texts, sets, strict=True))


def found(docs):
    return sorted((r.doc_id, r.n_shingles, r.component_id) for r in near_dup.near_duplicates(docs).collect())


def test_whole_table_equals_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    texts = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    want = components(texts)
    assert found(docs) == want and sum(i != c for i, _, c in want) > 50


@pytest.fixture
def many_blocks(spark, monkeypatch):
    monkeypatch.setattr(near_dup, "CHUNK", 5)
    monkeypatch.setattr(near_dup, "BLOCK", 6)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "9")
    yield spark
    spark.conf.set("spark.sql.shuffle.partitions", before)


def test_large_buckets_over_many_ranges_and_blocks(many_blocks):
    """A group in which about half of the pairs are links, one of pairs just below the similarity, and exact copies."""
    rng = random.Random(6)
    base = [f"t{rng.randrange(10**6)}" for _ in range(150)]
    edited = lambda share: " ".join(f"e{rng.randrange(10**6)}" if rng.random() < share else w for w in base)
    texts = [(k, edited(0.013)) for k in range(90)]
    other = [f"v{k}" for k in range(120)]
    texts += [(200 + k, " ".join(other[:106] + [f"x{k}y{j}" for j in range(14)])) for k in range(40)]
    texts += [(400 + k, "the same text of a third of all rows with some words") for k in range(80)]
    texts += [(600 + k, " ".join(f"u{rng.randrange(10**6)}" for _ in range(60))) for k in range(30)]
    rng.shuffle(texts)
    want = components(texts)
    sizes = collections.Counter(c for _, _, c in want)
    assert sizes[400] == 80 and any(2 <= n < 90 for c, n in sizes.items() if c < 200)
    assert found(many_blocks.createDataFrame(texts, "doc_id long, text string").repartition(5)) == want


def test_every_mixed_bucket_is_compared(many_blocks):
    """Two groups that only one pair links, whatever the head of a bucket is."""
    words = [f"w{k}" for k in range(100)]
    ring = [(k, " ".join(words[: 100 - 4 * k] + [f"n{j}" for j in range(4 * k)])) for k in range(20)]
    assert found(many_blocks.createDataFrame(ring, "doc_id long, text string")) == components(ring)


def test_rows_of_the_exact_round_do_not_follow_the_pairs(spark):
    """1,500 members of one bucket, a third of them outside its largest component: each travels a few times only."""
    rows = spark.range(1500).select(F.lit(7).cast("long").alias("key"), F.col("id").alias("node"), F.when(F.col("id") < 1000, 0).otherwise(F.col("id")).alias("component"), F.lit(1500).cast("long").alias("held"), F.lit(500).cast("long").alias("u"), F.lit(0).cast("long").alias("top"))
    blocks = near_dup.blocks_of(rows).groupBy("xb", "yb").agg(F.count_if(F.col("streamed") == 0).alias("n_held"), F.collect_set(F.when(F.col("x") == 1, F.col("node"))).alias("xs"), F.collect_set(F.when(F.col("streamed") == 0, F.col("node"))).alias("ys")).collect()
    assert sum(len(b.ys) + len(b.xs) for b in blocks) <= 3_000
    assert len({(x, y) for b in blocks for x in b.xs for y in b.ys}) == 500 * 1500
    assert max(b.n_held for b in blocks) < 2 * near_dup.BLOCK


def test_rows_of_one_id_are_one_document(spark):
    a, b = " ".join(f"a{k}" for k in range(40)), " ".join(f"b{k}" for k in range(40))
    texts = [(1, a), (5, a), (5, b), (9, b), (9, b), (12, "alone here"), (12, ""), (14, None)]
    docs = spark.createDataFrame([*texts, (None, a)], "doc_id long, text string")
    out = near_dup.near_duplicates(docs).collect()
    assert sorted((r.doc_id, r.component_id, r.kept) for r in out if r.doc_id is not None) == [(1, 1, True), (5, 1, False), (5, 1, False), (9, 1, False), (9, 1, False), (12, 12, True), (12, 12, True), (14, 14, True)]
    assert [(r.component_id, r.kept) for r in out if r.doc_id is None] == [(None, True)]
    assert sorted(str(r.doc_id) for r in near_dup.without_near_duplicates(docs).collect()) == ["1", "12", "12", "14", "None"]


def test_columns_of_any_name_and_long_texts(spark):
    long = " ".join(f"q{k % 9973}z{k}" for k in range(400_000))
    rows = [(1, long), (2, long + " tail"), (3, "x" * 3_000_000), (4, "y " * 900_000)]
    names = ("_doc_id", "node", "key", "head", "text_hash", "component", "kept", "n", "a", "b")
    docs = spark.createDataFrame(rows, "doc_id long, text string").select("*", *(F.lit(k).alias(c) for k, c in enumerate(names)))
    kept = near_dup.without_near_duplicates(docs)
    assert kept.columns == docs.columns and sorted((r.doc_id, r["_doc_id"], r.b) for r in kept.drop("text").collect()) == [(1, 0, 9), (3, 0, 9), (4, 0, 9)]


def test_sketches_let_similar_sets_pass(spark):
    import numpy as np

    rng = np.random.default_rng(1)
    passed = {}
    for percent in (80, 60, 40):
        n = 0
        for _ in range(300):
            common, one, two = (rng.integers(0, 2**64, k, dtype=np.uint64) for k in (percent * 4, (100 - percent) * 2, (100 - percent) * 2))
            s, t = (near_dup.sketch(np.unique(np.concatenate([common, x]))) for x in (one, two))
            n += bool(near_dup.alike(s[None], t[None], 80)[0])
        passed[percent] = n
    assert passed[80] == 300 and passed[40] < 5


def test_only_the_result_stays_in_the_shared_folder(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(storage, "checkpoint_dir", lambda spark: str(tmp_path))
    out = near_dup.near_duplicates(table(spark, "/root/testdata/sf0.001", "documents"))
    assert out.count() == 200 and len([p for p in tmp_path.iterdir() if p.name.startswith(storage.PREFIX)]) == 1
