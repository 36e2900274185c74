"""Streams that stand in for a crawl, derived from the given tables: pages in order, feed items, redirects, gold texts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.sources.tables import load

#: Query rules for the given hosts: host only, host and file, host up to the end, optional middle part, overlap, never.
RULES = (
    U.Rule(1, "://blog\\.", ("page",)),
    U.Rule(2, "://m\\..*\\.html", ("ref",)),
    U.Rule(3, "://[a-z]+\\.example\\.[a-z]+/[a-z]+/[0-9]+(\\?.*)?$", (U.TITLE_PARAM,)),
    U.Rule(4, "://www\\..*/[0-9]+", (U.TITLE_PARAM,)),
    U.Rule(5, "://(www|blog)\\..*/", ("ref", "page")),
    U.Rule(6, "://never\\.invalid/", ("id",)),
)

#: Parts of the stream that have gold texts: beginning, middle, end.
GOLD_WINDOWS = ((0.0, 0.14), (0.30, 0.67), (0.82, 1.0))
#: Part of the stream that tunes parameters; the rest tests.
TUNING_SHARE = 0.12


def stride(spark: SparkSession, sf_dir: str, copies: int = 1) -> int:
    """Events per stream item; two counts of parquet footers."""
    return load(spark, sf_dir, "events").count() // max(1, copies * load(spark, sf_dir, "pages").count())


#: Narrow tables of up to this many rows are broadcast, so that the texts that they meet are not dealt anew.
HELD = 500_000


def small(rows: DataFrame, n: int) -> DataFrame:
    return F.broadcast(rows) if n <= HELD else rows


def page_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, seq, ts, url, html: pages in order, with the clock of the events."""
    step = stride(spark, sf_dir)
    clock = load(spark, sf_dir, "events").select((F.col("event_id") / F.lit(step)).cast("long").alias("page_id"), "event_id", "ts").where(F.col("event_id") % step == 0)
    pages = load(spark, sf_dir, "pages")
    return pages.join(small(clock, pages.count()), "page_id").select("page_id", F.col("page_id").alias("seq"), "ts", "url", "html")


def redirects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """request_url, response_url: one hop, two hops for every other such page, a loop and a cycle of two."""
    moved = load(spark, sf_dir, "pages").where("page_id % 4 = 0")
    at = F.concat(F.lit("http://go.example.org/r/"), F.col("page_id").cast("string"))
    on = F.concat(F.lit("http://go.example.org/r2/"), F.col("page_id").cast("string"))
    two = F.col("page_id") % 8 == 0
    first = moved.select(at.alias("request_url"), F.when(two, on).otherwise(F.col("url")).alias("response_url"))
    second = moved.where(two).select(on.alias("request_url"), F.col("url").alias("response_url"))
    odd = spark.createDataFrame([("http://loop.example.org/a", "http://loop.example.org/a"), ("http://loop.example.org/b", "http://loop.example.org/c"), ("http://loop.example.org/c", "http://loop.example.org/b")], "request_url string, response_url string")
    return first.unionByName(second).unionByName(odd)


def feed_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page twice, the second time by another address or with other metadata."""
    n = load(spark, sf_dir, "pages").count()
    step = stride(spark, sf_dir, 2)
    pages = load(spark, sf_dir, "pages").select("page_id", "url", H.title_of(F.col("html")).alias("title"), doc_id_of(F.col("url")).alias("doc_id"))
    texts = load(spark, sf_dir, "documents").select("doc_id", F.substring("text", 1, 200).alias("summary"))
    clock = load(spark, sf_dir, "events").where(F.col("event_id") % step == 0).select((F.col("event_id") / F.lit(step)).cast("long").alias("item_id"), "ts", "event_type")
    both = pages.join(texts, "doc_id", "left").withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    items = both.withColumn("item_id", F.col("page_id") + F.col("copy") * n).join(clock, "item_id")
    kind, second, url = F.col("page_id") % 4, F.col("copy") == 1, F.col("url")
    base, plain = U.base_of(url), U.without_fragment(url)
    tagged = F.concat(plain, F.when(F.instr(plain, "?") > 0, F.lit("&")).otherwise(F.lit("?")), F.lit("utm_source="), F.col("event_type"))
    request = (
        F.when(kind == 0, F.when(second, F.concat(F.lit("http://go.example.org/r/"), F.col("page_id").cast("string"))).otherwise(url))
        .when(kind == 1, F.when(second, tagged).otherwise(url))
        .when(kind == 2, F.concat(base, F.when(second, F.lit("?b=~z&a=1")).otherwise(F.lit("?a=1&b=%7Ez"))))
        .otherwise(url)
    )
    return items.select(
        "item_id", "page_id", U.host_of(url).alias("reader"), F.col("event_type").alias("feed"), "title",
        F.concat(F.coalesce("summary", F.lit("")), F.when(second, F.lit("[feed]")).otherwise(F.lit(""))).alias("description"),
        F.date_trunc("day", "ts").cast("timestamp_ntz").alias("published"), request.alias("request_url"), F.col("item_id").alias("seq"), "ts",
    )


def doc_id_of(url):
    """The number in a page's path, which names its gold text."""
    number = F.regexp_extract(url, "/(?:en|de|fr|es)/([0-9]+)", 1)
    return F.when(number != "", number.cast("long"))


def gold(spark: SparkSession, sf_dir: str, windows=GOLD_WINDOWS) -> DataFrame:
    """page_id, seq, doc_id, gold, lang, in_gold and whether the text is of one page only."""
    n = load(spark, sf_dir, "pages").count()
    pages = load(spark, sf_dir, "pages").select("page_id", doc_id_of(F.col("url")).alias("doc_id"))
    share = F.col("page_id") / F.lit(max(1, n - 1))
    inside = F.lit(False)
    for a, b in windows:
        inside = inside | share.between(a, b)
    single = pages.groupBy("doc_id").agg((F.count("*") == 1).alias("unique_gold"))
    texts = load(spark, sf_dir, "documents").select("doc_id", F.col("text").alias("gold"), "lang")
    return texts.join(small(pages.join(single, "doc_id"), n), "doc_id").select("page_id", F.col("page_id").alias("seq"), "doc_id", "gold", "lang", inside.alias("in_gold"), "unique_gold")
