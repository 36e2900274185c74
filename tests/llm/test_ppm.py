"""Whole tables against brute force, white space, odd columns, repeated and very long rows."""

from __future__ import annotations

import collections
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from pagestream.llm import ppm
from pagestream.llm.common import table
from test_operators import LOW, brute_ppm


def trains(i):
    return zlib.crc32(str(i).encode()) % 10 != 0


@pytest.mark.parametrize("head", [ppm.HEAD, 3000])
def test_whole_table_equals_brute_force(spark, head):
    docs = table(spark, "/root/testdata/sf0.001", "documents").where("n_chars < 3000")
    texts = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    train = [(t or "").encode() for i, t in texts if trains(i)]
    want = dict(zip([i for i, _ in texts], brute_ppm(train, [(t or "").encode() for _, t in texts]), strict=True))
    split = {i: re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(LOW)) for i, t in texts}
    tokens = collections.Counter(w for i, _ in texts if trains(i) for w in [*split[i], "\0"])
    n, v = sum(tokens.values()), len(tokens)
    for r in ppm.score_documents(docs, head).collect():
        words = [*split[r.doc_id], "\0"]
        assert r.score == pytest.approx(want[r.doc_id])
        assert r.base_score == pytest.approx(sum(math.log10((tokens[w] + 0.1) / (n + 0.1 * (v + 1))) for w in words))
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(words), sum(tokens[w] > 0 for w in words), n, not trains(r.doc_id))


def test_white_space_is_part_of_the_text(spark):
    rows = [(k, f"one two three\nfour {k % 7}") for k in range(60)] + [(100, "one two three\nfour 1"), (101, "one two three four 1"), (102, "one  two three\nfour 1")]
    out = {r.doc_id: r for r in ppm.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[100].score > out[101].score and out[100].score > out[102].score and out[100].base_score == pytest.approx(out[101].base_score)


@pytest.mark.parametrize("head", [ppm.HEAD, 5])
def test_repeated_rows_odd_columns_and_long_texts(spark, head):
    rows = [(1, "a b c"), (1, "a b c"), (1, "a b d"), (2, None), (None, "a b c"), (3, "ab" * 1_500_000), (4, "word and word " * 150_000)]
    names = ("row", "codes", "times", "code", "m", "n", "value", "s", "b", "k", "trains", "score")
    docs = spark.createDataFrame(rows, "doc_id long, text string").select("*", *(F.lit(k).alias(c) for k, c in enumerate(names))).repartition(3)
    out = ppm.score_documents(docs, head).collect()
    assert len(out) == 7 and len({r.score for r in out if r.doc_id == 1}) == 2 and {r.n_tokens for r in out if r.doc_id in (2, 3)} == {1, 2}
    assert next(r.n_tokens for r in out if r.doc_id == 4) == 450_001 and all(r.score <= 0 for r in out)
    same = [r.score for r in out if r.n_tokens == 4]
    assert len(same) == 4 and len(set(np.round(same, 9))) == 2


def test_the_floor_takes_no_more_than_asked(spark):
    counts = spark.createDataFrame([(k, 1, 1 + k % 200) for k in range(4000)] + [(-2 - k, 1, 5) for k in range(50)], "code long, n long, m long")
    for most in (0, 10, 500, 4000):
        symbol, word = ppm.floors(counts, most)
        assert counts.where(f"code >= 0 and m >= {symbol}").count() <= most and counts.where(f"code < 0 and m >= {word}").count() == (50 if most >= 50 else 0)
    assert counts.where(f"code >= 0 and m >= {ppm.floors(counts, 500)[0]}").count() > 300
