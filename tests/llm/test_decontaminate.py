"""The index of whole shards, blocks of the benchmark, odd columns, repeated and very long rows; SQL of the subpackage."""

from __future__ import annotations

import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from pagestream.llm import decontaminate, registry
from pagestream.llm.fm_index import Bits, WaveletMatrix, suffix_array
from pagestream.sources.tables import SCHEMAS
from test_operators import brute_hits, collected


def test_suffix_array_and_ranks_against_sorting():
    rng = np.random.default_rng(9)
    for _ in range(200):
        s = rng.integers(0, rng.integers(1, 6), rng.integers(1, 150))
        assert suffix_array(s).tolist() == sorted(range(len(s)), key=lambda i: s[i:].tolist())
        ends = rng.integers(0, len(s) + 1, 20)
        assert Bits(s % 2 == 1).ones(ends).tolist() == [int((s[:e] % 2).sum()) for e in ends]
        values = rng.integers(0, 6, 20)
        assert WaveletMatrix(s, 6).rank(values, ends).tolist() == [int((s[:e] == v).sum()) for v, e in zip(values, ends, strict=True)]
    assert suffix_array(np.zeros(3000, dtype=np.int64)).tolist() == list(range(2999, -1, -1))


@pytest.mark.parametrize("prefilter", [False, True])
def test_shard_hits_equal_brute_force(prefilter):
    rng = random.Random(7)
    word = lambda: rng.choice("abcdefg") * rng.randrange(1, 3)
    items = [(k, " ".join(word() for _ in range(rng.randrange(0, 14)))) for k in range(12)]
    texts = [(k, " ".join(word() for _ in range(rng.randrange(0, 400)))) for k in range(30)] + [(40, items[3][1] + " x " + items[4][1])] * 3
    windows = decontaminate.Windows.of(items)
    got = [decontaminate._row(i, *h) for (i, _), h in zip(texts, decontaminate.shard_hits([t.encode() for _, t in texts], windows, prefilter), strict=True)]
    assert sorted(got, key=repr) == brute_hits(texts, items)


@pytest.mark.parametrize("chars", [decontaminate.BLOCK_CHARS, 40])
def test_odd_columns_and_long_texts(spark, chars):
    passage = "one two three four five six seven eight nine ten eleven"
    items = spark.createDataFrame([(1, passage), (1, passage), (2, "a b"), (3, "x y z")], "item_id long, text string")
    rows = [(1, ("filler words here " * 200_000) + passage), (2, passage), (2, passage), (2, "a one b"), (3, None), (4, "one " * 500_000)]
    names = ("row", "hit", "items", "count", "words", "item_id", "n_words", "_text")
    docs = spark.createDataFrame(rows, "doc_id long, text string").select("*", *(F.lit(k).alias(c) for k, c in enumerate(names)))
    out = collected(decontaminate.decontaminate(docs, items, block_chars=chars))
    assert [(r[0], r[1], r[2], r[3]) for r in out] == [(1, 600_011, 11, 1), (2, 11, 11, 1), (2, 11, 11, 1), (2, 3, 0, 0), (3, 0, 0, 0), (4, 500_000, 0, 0)]
    clean = decontaminate.clean_documents(docs, items, block_chars=chars)
    assert clean.columns == docs.columns
    texts = {(r.doc_id, len(r.text or "")): r["_text"] for r in clean.collect()}
    assert set(texts) == {(1, 3_600_001), (2, 1), (2, 7), (3, 0), (4, 2_000_000)} and set(texts.values()) == {7}


def test_a_cut_that_makes_a_window_of_another_block(spark):
    items = spark.createDataFrame([(k, t) for k, t in enumerate(["in between", "left right", "q r s t", "u v w"])], "item_id long, text string")
    docs = spark.createDataFrame([(1, "say left in between right now"), (2, "nothing")], "doc_id long, text string")
    for chars in (decontaminate.BLOCK_CHARS, 5):
        texts = {r.doc_id: (r.text or "").split() for r in decontaminate.clean_documents(docs, items, block_chars=chars).collect()}
        assert texts == {1: ["say", "now"], 2: ["nothing"]}


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_queries_equal_their_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in SCHEMAS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    cur = con.execute(registry.oracle_sql()[name])
    columns = sorted(c[0] for c in cur.description)
    order = [[c[0] for c in cur.description].index(c) for c in columns]
    want = sorted(repr([r[k] for k in order]) for r in cur.fetchall())
    df = registry.queries()[name](spark, sf_dir)
    assert columns == sorted(df.columns) and sorted(repr([r[c] for c in columns]) for r in df.collect()) == want
