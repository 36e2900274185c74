"""Common lines over many ranges, odd columns, repeated and very long rows, against brute force."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from pagestream.llm import line_dedup
from pagestream.llm.common import table
from test_operators import LINE, brute_lines, collected


@pytest.mark.parametrize("partitions", [1, 4, 23])
@pytest.mark.parametrize("held", [1, 50_000])
def test_a_line_of_a_third_of_all_rows(spark, monkeypatch, partitions, held):
    monkeypatch.setattr(line_dedup, "HELD", held)
    rng = random.Random(partitions)
    shared = [f"shared line number {k} with enough characters to count" for k in range(12)]
    rows = []
    for i in range(700):
        lines = [f"own {i}", *(rng.choice(shared) for _ in range(rng.randrange(4)))]
        rows.append((i, "\n".join([LINE, *lines] if i % 3 == 0 else lines)))
    rows += [(3, rows[3][1])] * 40 + [(3, "another text\n" + LINE)] + [(None, LINE), (None, None)]
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(partitions))
    try:
        docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
        low = [(-(1 << 63) if i is None else i, t) for i, t in rows]
        want = sorted([(None if i == -(1 << 63) else i, *rest) for i, *rest in brute_lines(low)], key=repr)
        assert collected(line_dedup.dedup_lines(docs)) == want
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_columns_of_any_name_and_long_texts(spark):
    rows = [(i, f"{LINE}\n{i}") for i in range(8)] + [(100, (LINE + "\n") * 40_000)]
    names = ("_id", "_hash", "_bitmap", "_doc_id", "_text_hash", "_BITMAP_2", "high", "low", "at", "ids", "state", "last", "open", "n_lines", "text_hash")
    docs = spark.createDataFrame(rows, "doc_id long, text string").select("*", *(F.lit(k).alias(c) for k, c in enumerate(names)))
    out = line_dedup.deduped_documents(docs)
    assert out.columns == docs.columns
    got = {r.doc_id: r for r in out.collect()}
    # the largest document keeps all its lines
    assert got[100].text == rows[-1][1] and all(got[i].text == str(i) and got[i]["_id"] == 0 and got[i].text_hash == 14 for i in range(8))
    assert collected(line_dedup.dedup_lines(docs)) == brute_lines(rows)


def test_whole_table_equals_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    assert collected(line_dedup.dedup_lines(docs)) == brute_lines([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
