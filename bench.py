"""Headline queries on $BENCH_SF_DIR with $BENCH_CPUS cores; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import functions as F

from pagestream.functions.lcs import lcs
from pagestream.operators import classify as C
from pagestream.operators import metrics, pagekeys, retention, trie
from pagestream.operators.baselines import shallow
from pagestream.operators.blocks import block_sets, hashed_blocks, to_blocks, tokenised_once
from pagestream.operators.features import block_features
from pagestream.plans import workloads
from pagestream.queries import SMALL_BOUNDS, timed, unique
from pagestream.session import local_session
from pagestream.sources import streams
from pagestream.sources.tables import load


#: Copies of the pages in the larger run, each with hosts and article texts of its own.
COPIES = 10


def copied(spark, sf_dir: str, copies: int = COPIES):
    """The pages several times over, as sites of their own that share their template blocks only."""
    pages = load(spark, sf_dir, "pages").withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    n, k = load(spark, sf_dir, "pages").count(), F.col("k").cast("string")
    url = F.regexp_replace("url", "(?i)\\.example\\.", F.concat(F.lit(".example"), F.translate(k, "0123456789", "abcdefghij"), F.lit(".")))
    html = F.regexp_replace("html", "<p>", F.concat(F.lit("<p>copy "), F.translate(k, "0123456789", "abcdefghij"), F.lit(" ")))
    out = pages.select((F.col("page_id") + F.col("k") * n).alias("page_id"), url.alias("url"), html.alias("html")).repartition(spark.sparkContext.defaultParallelism * 2)
    return pagekeys.unique_pages(out.withColumn("seq", F.col("page_id")))


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cores = int(os.environ.get("BENCH_CPUS", "8"))
    spark = local_session(cores, partitions=cores, memory=os.environ.get("BENCH_MEMORY", "12g"))
    n_pages = load(spark, sf_dir, "pages").count()

    def text_pairs():
        pages = unique(spark, sf_dir)
        return metrics.paired(C.extract_text(shallow.keep_all(block_features(pages))), streams.gold(spark, sf_dir)).select(lcs("gold_tokens", "out_tokens"))

    work = {
        "tokenise": lambda: to_blocks(load(spark, sf_dir, "pages")),
        "block_hashes": lambda: hashed_blocks(load(spark, sf_dir, "pages")),
        "page_keys": lambda: pagekeys.with_page_key(load(spark, sf_dir, "pages")).drop("html"),
        "dup_funnel": lambda: workloads.funnel(spark, sf_dir),
        "strict_replay": lambda: C.classify(unique(spark, sf_dir), plan="replay"),
        "strict_index": lambda: C.classify(unique(spark, sf_dir), plan="index"),
        "relaxed_domain_replay": lambda: C.classify(unique(spark, sf_dir), C.relaxed(500, "domain"), "replay"),
        "bounded": lambda: retention.classify_bounded(timed(spark, sf_dir), SMALL_BOUNDS),
        "trie_stats": lambda: trie.trie_stats(trie.branch(unique(spark, sf_dir)), block_sets(unique(spark, sf_dir))),
        "extract_text": lambda: C.extract_text(C.classify(unique(spark, sf_dir))),
        "shallow_tree": lambda: shallow.tree(block_features(load(spark, sf_dir, "pages"))),
        "lcs_pairs": text_pairs,
    }
    spark.range(1000).select(F.sum("id")).collect()
    seconds = {}
    for name, make in work.items():
        began = time.time()
        make().write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    began = time.time()
    larger = tokenised_once(copied(spark, sf_dir))
    larger_pages = larger.count()
    larger_read = round(time.time() - began, 3)
    began = time.time()
    C.classify(larger).write.format("noop").mode("overwrite").save()
    larger_index = round(time.time() - began, 3)
    size = load(spark, sf_dir, "pages").agg(F.sum(F.length("html"))).first()[0]
    blocks = to_blocks(load(spark, sf_dir, "pages")).count()
    out = {
        "metric": "headline queries, total wall time", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rpartition("sf")[2],
        "pages": n_pages, "pages_per_s": {k: round(n_pages / v) for k, v in seconds.items()}, "blocks_per_s": {k: round(blocks / seconds[k]) for k in ("tokenise", "strict_replay", "strict_index")}, "html_mb": round(size / 1e6, 1),
        "larger": {"pages": larger_pages, "tokenise_and_write_s": larger_read, "strict_index_s": larger_index, "pages_per_s": round(larger_pages / (larger_read + larger_index))},
    }
    print(json.dumps(out))


if __name__ == "__main__":
    main()
