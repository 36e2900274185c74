"""The pipeline's rows against its stages one by one, and the registered queries."""

from __future__ import annotations

import gc
import hashlib

import corpus_pipeline
from pagestream import _tokenizer_assets
import pyarrow as pa
import tiktoken

from pagestream.llm import bpe, registry
from pagestream.llm.common import map_batches, table


def test_pipeline_rows_follow_from_plain_steps(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, sf_dir).collect()}
    kept = corpus_pipeline.quality_stage(spark, docs, sf_dir)
    kept = corpus_pipeline.line_stage(spark, kept, sf_dir)
    kept = corpus_pipeline.near_dup_stage(spark, kept, sf_dir)
    kept = corpus_pipeline.benchmark_stage(spark, kept, sf_dir)
    assert kept.columns == docs.columns
    texts = {r.doc_id: r.text for r in kept.collect()}
    assert set(out) == set(texts) and 0 < len(out) < docs.count()
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = bpe.ByteBPE(f.read(), _tokenizer_assets.PATTERN).ranks
    other = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for i, text in texts.items():
        assert list(out[i].ids) == other.encode_ordinary(text)
        assert out[i].decoded_sha256 == hashlib.sha256(text.encode()).hexdigest()


def test_registry_has_each_operator_once():
    names = [int(n[2:].split("_")[0]) for n in registry.queries()]
    assert sorted(names) == list(range(1, 11)) and set(registry.oracle_sql()) <= set(registry.queries())
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "line_dedup", "near_dup", "decontaminate", "byte_bpe"]


def test_workers_hold_nothing_of_earlier_stages(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").repartition(8)
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    assert bpe.encode_documents(docs, path, _tokenizer_assets.PATTERN).agg({"n_tokens": "sum"}).first()[0] > 0

    def batch(b):
        return {"codecs": [sum(type(o).__name__ == "ByteBPE" for o in gc.get_objects())] * b.num_rows}

    assert {r.codecs for r in map_batches(docs, batch, "codecs long", pa.schema([("codecs", pa.int64())])).collect()} == {0}
