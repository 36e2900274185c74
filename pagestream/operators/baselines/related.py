"""Earlier template detectors: wrappers, invariant tree nodes, term entropy, shared style."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagestream.functions import html as H


def wrapper_extract(pages: DataFrame, wrappers: dict[str, str]) -> DataFrame:
    """page_id, text between the marks of the first wrapper (host pattern -> regular expression) that fits the address."""
    found = F.lit(None).cast("string")
    for host, pattern in reversed(list(wrappers.items())):
        found = F.when(F.col("url").rlike(host), F.regexp_extract("html", pattern, 1)).otherwise(found)
    text = F.array_join(H.block_texts(F.coalesce(found, F.lit(""))), "\n")
    return pages.select("page_id", text.alias("text"))


def _shared(blocks: DataFrame, keys: list[str], tau: float) -> DataFrame:
    """Blocks whose keys occur on a part of their host's pages above `tau` (two pages at least) are template."""
    hosts = blocks.groupBy("host").agg(F.count_distinct("page_id").alias("n_pages"))
    seen = blocks.groupBy("host", *keys).agg(F.count_distinct("page_id").alias("n"))
    rows = blocks.join(seen, ["host", *keys]).join(hosts, "host")
    template = (F.col("n") >= 2) & (F.col("n") / F.col("n_pages") >= tau)
    return rows.select("page_id", "block_no", "text", (~template).alias("is_content"))


def dom_invariant(blocks: DataFrame, tau: float = 0.2) -> DataFrame:
    """Nodes that stay the same over a host's pages: equal tag path and equal text. `blocks` has host, tag_path, h."""
    return _shared(blocks, ["tag_path", "h"], tau)


def style_blocks(blocks: DataFrame, tau: float = 0.1) -> DataFrame:
    """Like texts in one layout: equal tag path and an equal normal form, of letters alone, of the whole block."""
    return _shared(blocks, ["tag_path", "h"], tau)


def block_entropy(blocks: DataFrame, theta: float = 0.8) -> DataFrame:
    """Mean entropy of a block's terms over its host's pages; terms spread evenly mark template. `blocks` has host."""
    terms = blocks.select("page_id", "block_no", "host", F.explode(F.array_distinct(H.words(F.lower("text")))).alias("term"))
    per_page = terms.groupBy("host", "term", "page_id").agg(F.count("*").alias("n"))
    share = per_page.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("host", "term")))
    hosts = blocks.groupBy("host").agg(F.count_distinct("page_id").alias("n_pages"))
    entropy = share.groupBy("host", "term").agg((-F.sum(F.col("p") * F.log("p"))).alias("e")).join(hosts, "host")
    scaled = entropy.select("host", "term", F.when(F.col("n_pages") > 1, F.col("e") / F.log("n_pages")).otherwise(0.0).alias("e"))
    means = terms.join(scaled, ["host", "term"]).groupBy("page_id", "block_no").agg(F.avg("e").alias("entropy"))
    out = blocks.join(means, ["page_id", "block_no"], "left")
    return out.select("page_id", "block_no", "text", "entropy", (F.coalesce("entropy", F.lit(1.0)) < theta).alias("is_content"))
