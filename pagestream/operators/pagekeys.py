"""Page keys: redirects, normalisation, removal of duplicates within a domain, and how much each step finds."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.storage import released, saved

STAGES = ("raw", "step1", "step2", "step3")


def closed_redirects(redirects: DataFrame) -> DataFrame:
    """request_url, response_url with every chain followed to its end.

    A chain that returns to an address it has met stops at the last new one. Each round joins the paths
    found so far with themselves, which doubles them, and is written to the shared folder; the rounds end
    when no path has grown. Items are joined once, afterwards.
    """
    hop = redirects.groupBy("request_url").agg(F.min("response_url").alias("response_url"))
    out = saved(hop.select("request_url", F.array_distinct(F.array("request_url", "response_url")).alias("path")))
    length = lambda df: df.agg(F.sum(F.size("path"))).first()[0]
    before, now = None, length(out)
    while before != now:
        ahead = out.select(F.col("request_url").alias("_at"), F.slice("path", 2, F.greatest(F.size("path"), F.lit(1))).alias("_tail"))
        moved = out.withColumn("_end", F.element_at("path", -1)).join(ahead, F.col("_end") == F.col("_at"), "left")
        met = F.array_position(F.transform("_tail", lambda x: F.array_contains("path", x)), True)
        new = F.when(met == 0, F.col("_tail")).otherwise(F.slice("_tail", F.lit(1), met.cast("int") - 1))
        longer = saved(moved.select("request_url", F.coalesce(F.concat("path", new), "path").alias("path")))
        released(out)
        out, before, now = longer, now, length(longer)
    return out.select("request_url", F.element_at("path", -1).alias("response_url"), (F.size("path") - 1).alias("hops"))


def resolve_redirects(df: DataFrame, redirects: DataFrame, url: str = "request_url") -> DataFrame:
    """`df` with `response_url`; addresses without a redirect answer for themselves."""
    closed = closed_redirects(redirects).select(F.col("request_url").alias(url), F.col("response_url").alias("_response"))
    return df.join(closed, url, "left").withColumn("response_url", F.coalesce("_response", url)).drop("_response")


def with_domain(df: DataFrame, url: str = "url", labels: int = 2, suffixes: tuple[str, ...] = ()) -> DataFrame:
    """`df` with `host` and `domain`; both are null for addresses without a host."""
    return df.withColumn("host", U.host_of(F.col(url))).withColumn("domain", U.domain_of(F.col("host"), labels, suffixes))


def with_page_key(df: DataFrame, scheme: U.Scheme = U.Scheme(), url: str = "url", title: Column | None = None) -> DataFrame:
    """`df` with host, domain and page key; the title is given, or the feed's column, or the page header's."""
    if title is None:
        title = F.col("title") if scheme.title_source == "feed" else H.title_of(F.col("html"))
    return with_domain(df, url, scheme.domain_labels, scheme.suffixes).withColumn("page_key", U.page_key(F.col(url), title, scheme))


def dedup_first(df: DataFrame, keys: tuple[str, ...] = ("domain", "page_key"), order: str = "seq", row_id: str = "page_id") -> DataFrame:
    """First arrival per key. Keys and ids alone are shuffled; wide columns follow by a semi join on the id."""
    first = df.groupBy(*keys).agg(F.min(F.struct(order, row_id)).alias("f")).select(F.col(f"f.{row_id}").alias(row_id))
    return df.join(first, row_id, "left_semi")


def unique_pages(pages: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """The page stream with keys, without later copies within a domain."""
    return dedup_first(with_page_key(pages, scheme).where("domain is not null"))


def staged_keys(items: DataFrame, redirects: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """item_id, domain, ts and the key of every stage."""
    found = with_domain(resolve_redirects(items, redirects), "response_url", scheme.domain_labels, scheme.suffixes)
    response = F.col("response_url")
    return found.select("item_id", "reader", "domain", "ts", F.col("request_url").alias("raw"), response.alias("step1"), U.canonical(response, F.col("title")).alias("step2"), U.page_key(response, F.col("title"), scheme).alias("step3"))


def stacked_keys(items: DataFrame, redirects: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """One row per item and stage, from one pass over the items."""
    pairs = ", ".join(f"'{s}', {s}" for s in STAGES)
    return staged_keys(items, redirects, scheme).selectExpr("item_id", "reader", "domain", "ts", f"stack({len(STAGES)}, {pairs}) as (stage, key)")


def dup_funnel(items: DataFrame, redirects: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """Duplicates within domains that each stage finds, over all items."""
    docs, distinct = F.count("*"), F.count_distinct("domain", "key")
    stages = stacked_keys(items, redirects, scheme).groupBy("stage").agg(docs.alias("docs"), distinct.alias("distinct_keys"))
    duplicates = F.col("docs") - F.col("distinct_keys")
    return stages.select("*", duplicates.alias("duplicates"), F.round(duplicates / F.col("docs"), 6).alias("share"))


def dup_funnel_rollup(items: DataFrame, redirects: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """The same per domain and week, with totals."""
    rows = stacked_keys(items, redirects, scheme).withColumn("week", F.date_trunc("week", "ts").cast("timestamp_ntz"))
    docs, distinct = F.count("*"), F.count_distinct("domain", "key")
    out = rows.rollup("stage", "domain", "week").agg(docs.alias("docs"), distinct.alias("distinct_keys"))
    return out.where("stage is not null").select("stage", "domain", "week", "docs", "distinct_keys", (F.col("docs") - F.col("distinct_keys")).alias("duplicates"))


def suggest_rules(pages: DataFrame, least: int = 2) -> DataFrame:
    """Per host and parameter: how many values, titles and addresses it has, and whether it tells pages apart.

    A parameter is worth retaining if, on one base address, its values go with different titles.
    """
    rows = with_domain(pages, "url").select("host", U.base_of(F.col("url")).alias("base"), H.title_of(F.col("html")).alias("title"), F.explode(U.params_of(U.query_of(F.col("url")))).alias("p"))
    per_base = rows.groupBy("host", "base", F.col("p.k").alias("param")).agg(F.count("*").alias("n"), F.count_distinct("p.v").alias("n_values"), F.count_distinct("title").alias("n_titles"))
    out = per_base.groupBy("host", "param").agg(F.sum("n").alias("n_pages"), F.count("*").alias("n_bases"), F.max("n_values").alias("max_values"), F.max("n_titles").alias("max_titles"))
    return out.withColumn("keep", (F.col("max_values") >= least) & (F.col("max_titles") >= least))


def learned_rules(pages: DataFrame, least: int = 2, most: int = 500) -> tuple[U.Rule, ...]:
    """Rules from `suggest_rules`: one for each host with parameters worth retaining, which it retains.

    A rule list is a literal of the plan, so at most `most` hosts, those of most pages, get a rule of their own.
    """
    kept = suggest_rules(pages, least).where("keep").groupBy("host").agg(F.array_sort(F.collect_set("param")).alias("retain"), F.sum("n_pages").alias("n"))
    rows = kept.orderBy(F.desc("n"), "host").limit(most).collect()
    return tuple(U.Rule(k + 1, "://" + re.escape(r.host) + "([:/?#]|$)", tuple(r.retain)) for k, r in enumerate(rows))


def cross_reader(items: DataFrame, redirects: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """Page keys that several feeds deliver."""
    keys = staged_keys(items, redirects, scheme).select("item_id", F.col("step3").alias("page_key"))
    named = keys.join(items.select("item_id", "feed"), "item_id")
    out = named.groupBy("page_key").agg(F.count("*").alias("n_items"), F.count_distinct("feed").alias("n_feeds"), F.array_join(F.array_sort(F.collect_set("feed")), ",").alias("feeds"))
    return out.where("n_feeds > 1")


def rule_hits(pages: DataFrame, rules: tuple[U.Rule, ...], url: str = "url") -> DataFrame:
    """Pages per rule that applies to them, by a nested loop over the broadcast rule list."""
    spark: SparkSession = pages.sparkSession
    table = spark.createDataFrame([(r.rule_id, r.pattern, list(r.retain)) for r in rules], "rule_id int, pattern string, retain array<string>")
    hits = pages.select(U.without_fragment(F.col(url)).alias("u")).join(F.broadcast(table), F.expr("u rlike pattern"), "right")
    return hits.groupBy("rule_id").agg(F.count("u").alias("n_pages"))
