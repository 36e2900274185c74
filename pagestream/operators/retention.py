"""Bounds on the trie per domain: by number of pages and by age, with a floor of newest pages.

A page leaves at the insertion of a later page of its domain, so life is an interval of sequence numbers.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagestream.operators import trie
from pagestream.operators.blocks import block_sets, tokenised_once
from pagestream.operators.classify import STRICT, Rule, _decided, choose_node

DAY = 86_400_000_000


@dataclass(frozen=True)
class Bounds:
    """At most `cap` pages of a domain, none older than `age_days`, but the newest `floor` always stay."""

    cap: int = 10_000
    age_days: float = 14.0
    floor: int = 100


def _in_domain():
    return Window.partitionBy("domain").orderBy("seq")


def evict_count(pages: DataFrame, cap: int) -> DataFrame:
    """page_id, domain, seq_in, seq_out by the cap; null means never."""
    return pages.select("page_id", "domain", F.col("seq").alias("seq_in"), F.lead("seq", cap).over(_in_domain()).alias("seq_out"))


def _aged(pages: DataFrame, age_days: float, floor: int) -> DataFrame:
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = pages.select("page_id", "domain", "seq", us.alias("us"))
    # newest first, so that the frame only grows and each row is added to it once
    later = Window.partitionBy("domain").orderBy(-F.col("us")).rangeBetween(Window.unboundedPreceding, -(int(age_days * DAY) + 1))
    old = F.min("seq").over(later)
    spare = F.lead("seq", floor).over(_in_domain())
    return rows.withColumn("old_at", old).withColumn("spare_at", spare)


def evict_age(pages: DataFrame, age_days: float, floor: int) -> DataFrame:
    """page_id, domain, seq_in, seq_out by age: once too old and followed by `floor` newer pages."""
    rows = _aged(pages, age_days, floor)
    out = F.when(F.col("old_at").isNotNull() & F.col("spare_at").isNotNull(), F.greatest("old_at", "spare_at"))
    return rows.select("page_id", "domain", F.col("seq").alias("seq_in"), out.alias("seq_out"))


def life_intervals(pages: DataFrame, bounds: Bounds = Bounds()) -> DataFrame:
    """page_id, domain, seq_in, seq_out, reason: the earlier of both bounds."""
    rows = _aged(pages, bounds.age_days, bounds.floor).withColumn("full_at", F.lead("seq", bounds.cap).over(_in_domain()))
    aged = F.when(F.col("old_at").isNotNull() & F.col("spare_at").isNotNull(), F.greatest("old_at", "spare_at"))
    rows = rows.withColumn("aged_at", aged)
    reason = F.when(F.least("full_at", "aged_at").isNull(), "stays").when(F.col("aged_at").isNull() | (F.col("full_at") <= F.col("aged_at")), "count").otherwise("age")
    return rows.select("page_id", "domain", F.col("seq").alias("seq_in"), F.least("full_at", "aged_at").alias("seq_out"), reason.alias("reason"))


def _running(rows: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Arrivals with the number of live rows of their key: +1 at seq_in, -1 at seq_out, departures first.

    Deltas are summed in chunks of sequence numbers, so that the root, or a block that all pages have, is no
    single task; chunk sums are accumulated and added to windows within chunks.
    """
    arrive = rows.withColumn("at", F.col("seq_in")).withColumn("delta", F.lit(1))
    leave = rows.where("seq_out is not null").withColumn("at", F.col("seq_out")).withColumn("delta", F.lit(-1))
    moves = arrive.unionByName(leave).withColumn("_chunk", F.floor(F.col("at") / trie.CHUNK))
    inside = Window.partitionBy(*keys, "_chunk").orderBy("at").rangeBetween(Window.unboundedPreceding, 0)
    moves = trie.with_before(moves, keys, F.sum("delta")).withColumn(name, F.col("_before") + F.sum("delta").over(inside))
    return moves.where("delta = 1").drop("at", "delta", "seq_in", "seq_out", "_chunk", "_before")


def supports_under_bounds(branches: DataFrame, intervals: DataFrame) -> DataFrame:
    """Branches with `n_s` as of arrival, counting pages that are still held."""
    rows = branches.select("page_id", "level", "node").join(intervals.select("page_id", "seq_in", "seq_out"), "page_id")
    return _running(rows, ["node"], "n_s")


def counts_under_bounds(branches: DataFrame, sets: DataFrame, intervals: DataFrame) -> DataFrame:
    """page_id, level, node, h, c as of arrival, counting pages that are still held."""
    rows = branches.select("page_id", "level", "node").join(sets.select("page_id", F.explode("hashes").alias("h")), "page_id").join(intervals.select("page_id", "seq_in", "seq_out"), "page_id")
    return _running(rows, ["node", "h"], "c")


def classify_bounded(pages: DataFrame, bounds: Bounds, rule: Rule = STRICT) -> DataFrame:
    """Decisions of a trie held within bounds. Counts may fall, so there is no index plan for it."""
    pages = tokenised_once(pages)
    branches, sets, life = trie.branch(pages), block_sets(pages), life_intervals(pages, bounds)
    chosen = choose_node(supports_under_bounds(branches, life), rule)
    counts = counts_under_bounds(branches, sets, life).join(chosen.select("page_id", "node"), ["page_id", "node"]).select("page_id", "h", "c")
    return _decided(pages, counts, chosen)
