"""Feed items: the readers' cache and what it misses."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def item_fingerprint(items: DataFrame) -> DataFrame:
    """`items` with `fingerprint`, the hash of title, description and publication date."""
    day = F.date_format("published", "yyyy-MM-dd HH:mm:ss")
    parts = [F.coalesce(F.col(c), F.lit("")) for c in ("title", "description")]
    return items.withColumn("fingerprint", F.md5(F.concat(parts[0], F.lit("\x01"), parts[1], F.lit("\x01"), F.coalesce(day, F.lit("")))))


def reader_cache(items: DataFrame, scope: str = "reader") -> DataFrame:
    """The first item of each fingerprint within a reader (or a feed): what would be downloaded.

    The least sequence number per key is found by map-side aggregation; no item text is shuffled.
    """
    first = item_fingerprint(items).groupBy(scope, "fingerprint").agg(F.min_by(F.struct("item_id", "request_url"), "seq").alias("i"), F.min("seq").alias("seq"), F.count("*").alias("n_seen"))
    return first.select(scope, "fingerprint", F.col("i.item_id").alias("item_id"), F.col("i.request_url").alias("request_url"), "seq", "n_seen")


def cache_misses(items: DataFrame) -> DataFrame:
    """Links that the cache lets through more than once, as their metadata differ between items."""
    per_link = item_fingerprint(items).groupBy("request_url").agg(F.count_distinct("fingerprint").alias("n_fingerprints"), F.count("*").alias("n_items"))
    return per_link.where("n_fingerprints > 1")
