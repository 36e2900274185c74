"""Method queries by name, each with its DuckDB oracle where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestream import oracles as O
from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.operators import blocks as B
from pagestream.operators import classify as C
from pagestream.operators import feeds, metrics, pagekeys, retention, trie
from pagestream.session import prepare
from pagestream.sources import streams
from pagestream.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Supports at which the parametric rules are tried; the given hosts are small.
SMALL_SUPPORT, SMALL_RELAX = 20, 100
SMALL_BOUNDS = retention.Bounds(50, 3, 10)


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(fn: Query) -> Query:
        QUERIES[name] = fn
        if oracle:
            ORACLES[name] = oracle
        return fn

    return keep


def add(name: str, fn: Query, oracle: str | None = None) -> None:
    query(name, oracle)(fn)


def unique(spark: SparkSession, sf_dir: str, labels: int = 2) -> DataFrame:
    """Unique pages in stream order under the empty rule list."""
    pages = load(spark, sf_dir, "pages").withColumn("seq", F.col("page_id"))
    return pagekeys.unique_pages(pages, U.Scheme(domain_labels=labels))


DECISION_COLUMNS = ("page_id", "block_no", "h", "level", "node", "n_s", "c", "c_max", "is_content")


# ---- acquisition and page keys

add("q_reader_cache", lambda s, d: feeds.reader_cache(streams.feed_items(s, d)).drop("fingerprint"),
    f"""WITH {O.feed_items()}, fp AS (SELECT *, md5(title || chr(1) || description || chr(1) || strftime(published, '%Y-%m-%d %H:%M:%S')) AS f FROM items)
SELECT reader, arg_min(item_id, seq) AS item_id, arg_min(request_url, seq) AS request_url, min(seq) AS seq, count(*) AS n_seen FROM fp GROUP BY reader, f""")  # fmt: skip
add("q_cache_misses", lambda s, d: feeds.cache_misses(streams.feed_items(s, d)),
    f"""WITH {O.feed_items()}, fp AS (SELECT *, md5(title || chr(1) || description || chr(1) || strftime(published, '%Y-%m-%d %H:%M:%S')) AS f FROM items)
SELECT request_url, count(DISTINCT f) AS n_fingerprints, count(*) AS n_items FROM fp GROUP BY request_url HAVING count(DISTINCT f) > 1""")  # fmt: skip


def _domains(labels: int) -> tuple[Query, str]:
    return (
        lambda s, d: pagekeys.with_domain(load(s, d, "pages"), labels=labels).groupBy("domain").agg(F.count("*").alias("n_pages"), F.count_distinct("host").alias("n_hosts")),
        f"WITH pg AS (SELECT {O.host()} AS host FROM pages) SELECT {O.domain(labels=labels)} AS domain, count(*) AS n_pages, count(DISTINCT host) AS n_hosts FROM pg GROUP BY 1",
    )


add("q_domains2", *_domains(2))
add("q_domains3", *_domains(3))
add("q_redirects", lambda s, d: pagekeys.closed_redirects(streams.redirects(s, d)), f"WITH RECURSIVE {O.REDIRECTS} SELECT request_url, response_url, CAST(hops AS INTEGER) AS hops FROM closed")
add("q_canonical_query", lambda s, d: load(s, d, "pages").select("page_id", U.canonical(F.col("url"), H.title_of(F.col("html"))).alias("canonical")),
    f"""WITH pr AS (SELECT page_id, '_cid_' AS k, md5({O.title()}) AS v FROM pages UNION ALL {O.params('pages', 'page_id', 'url')}),
q AS (SELECT page_id, string_agg(k || '=' || v, '&' ORDER BY k, v) AS q FROM pr GROUP BY page_id) SELECT page_id, {O.base()} || '?' || q AS canonical FROM pages JOIN q USING (page_id)""")  # fmt: skip
add("q_titles", lambda s, d: load(s, d, "pages").select("page_id", H.title_of(F.col("html")).alias("title"), F.md5(H.title_of(F.col("html"))).alias("title_hash")),
    f"SELECT page_id, {O.title()} AS title, md5({O.title()}) AS title_hash FROM pages")
add("q_page_key", lambda s, d: pagekeys.with_page_key(load(s, d, "pages"), U.Scheme(rules=streams.RULES)).select("page_id", "host", "domain", "page_key"), O.page_key())
add("q_rule_hits", lambda s, d: pagekeys.rule_hits(load(s, d, "pages"), streams.RULES),
    "SELECT rule_id, count(p.u) AS n_pages FROM (VALUES " + ", ".join(f"({r.rule_id}, '{r.pattern}')" for r in streams.RULES) + f") v(rule_id, pattern) LEFT JOIN (SELECT {O.plain()} AS u FROM pages) p ON regexp_matches(p.u, v.pattern) GROUP BY rule_id")
add("q_unique_pages", lambda s, d: unique(s, d).select("page_id", "seq", "host", "domain", "page_key"), f"WITH {O.pages()} SELECT page_id, seq, host, domain, page_key FROM uq")
add("q_dup_funnel", lambda s, d: pagekeys.dup_funnel(streams.feed_items(s, d), streams.redirects(s, d)),
    f"{O.staged()} {O.FUNNEL}")
add("q_dup_funnel_rollup", lambda s, d: pagekeys.dup_funnel_rollup(streams.feed_items(s, d), streams.redirects(s, d)),
    f"{O.staged()}, w AS (SELECT *, CAST(date_trunc('week', ts) AS TIMESTAMP) AS week FROM keys) SELECT stage, domain, week, count(*) AS docs, count(DISTINCT w.domain || ' ' || key) AS distinct_keys, count(*) - count(DISTINCT w.domain || ' ' || key) AS duplicates FROM w GROUP BY ROLLUP (stage, domain, week) HAVING stage IS NOT NULL")
add("q_rule_mining", lambda s, d: pagekeys.suggest_rules(load(s, d, "pages")),
    f"""WITH pg AS (SELECT page_id, {O.host()} AS host, {O.base()} AS bs, {O.title()} AS title, url FROM pages), pr AS ({O.params('pages', 'page_id', 'url')}),
b AS (SELECT host, bs, k, count(*) AS n, count(DISTINCT v) AS nv, count(DISTINCT title) AS nt FROM pg JOIN pr USING (page_id) GROUP BY host, bs, k)
SELECT host, k AS param, CAST(sum(n) AS BIGINT) AS n_pages, count(*) AS n_bases, max(nv) AS max_values, max(nt) AS max_titles, max(nv) >= 2 AND max(nt) >= 2 AS keep FROM b GROUP BY host, k""")  # fmt: skip
add("q_cross_reader", lambda s, d: pagekeys.cross_reader(streams.feed_items(s, d), streams.redirects(s, d)),
    f"{O.staged()} SELECT step3 AS page_key, count(*) AS n_items, count(DISTINCT feed) AS n_feeds, string_agg(DISTINCT feed, ',' ORDER BY feed) AS feeds FROM sk GROUP BY step3 HAVING count(DISTINCT feed) > 1")

# ---- blocks

_ALL = f"WITH uq AS (SELECT page_id, html FROM pages), {O.BLOCKS}"
add("q_blocks", lambda s, d: B.to_blocks(load(s, d, "pages")), f"{_ALL} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text FROM blk")
add("q_block_arrays", lambda s, d: B.block_array(load(s, d, "pages")).select("page_id", F.array_join("blocks", "|").alias("blocks"), F.size("blocks").cast("long").alias("n_blocks")), f"{_ALL} SELECT page_id, array_to_string(texts, '|') AS blocks, len(texts) AS n_blocks FROM ba")
add("q_blocks_parsed", lambda s, d: B.parse_blocks(load(s, d, "pages")).select("page_id", "block_no", "text"), f"{_ALL} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text FROM blk")
add("q_block_hashes", lambda s, d: B.hashed_blocks(load(s, d, "pages")).select("page_id", "block_no", "h"), f"{_ALL} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, h FROM hb")
add("q_block_simhash", lambda s, d: B.block_simhash(load(s, d, "pages")))
add("q_block_sets", lambda s, d: B.block_sets(load(s, d, "pages")).select("page_id", F.array_join(F.array_sort("hashes"), ",").alias("hashes")), f"{_ALL} SELECT page_id, string_agg(h, ',' ORDER BY h) AS hashes FROM hs GROUP BY page_id")

# ---- address trie

_TRIE = f"WITH {O.pages()}, {O.BLOCKS}, {O.BRANCH}"
add("q_branch", lambda s, d: trie.branch(unique(s, d)), f"WITH {O.pages()}, {O.BRANCH} SELECT page_id, seq, domain, level, node FROM br")
add("q_node_support", lambda s, d: trie.node_support(trie.branch(unique(s, d))), f"WITH {O.pages()}, {O.BRANCH} SELECT node, level, count(*) AS n_s FROM br GROUP BY node, level")


def _with_sets(fn, labels: int = 2) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        pages = unique(s, d, labels)
        return fn(trie.branch(pages), B.block_sets(pages))

    return run


add("q_node_blocks", _with_sets(trie.node_blocks), f"{_TRIE}, {O.FINAL} SELECT node, level, h, c FROM fc")
add("q_support_at_arrival", lambda s, d: trie.support_at_arrival(trie.branch(unique(s, d))).select("page_id", "level", "node", "n_s"), f"WITH {O.pages()}, {O.BRANCH}, {O.SUPPORT} SELECT page_id, level, node, n_s FROM sup")
add("q_count_at_arrival", _with_sets(lambda b, t: trie.count_at_arrival(b, t).select("page_id", "level", "node", "h", "c")), f"{_TRIE}, {O.COUNTS} SELECT page_id, level, node, h, c FROM cnt")
add("q_kth_arrival", _with_sets(lambda b, t: trie.kth_arrival(trie.occurrences(b, t), ["node", "h"], 2).select("node", "h", "k", "seq_k")), f"{_TRIE}, {O.COUNTS} SELECT node, h, CAST(c AS INTEGER) AS k, seq AS seq_k FROM cnt WHERE c = 2")
add("q_trie_stats", _with_sets(trie.trie_stats),
    f"""{_TRIE}, {O.FINAL}, a AS (SELECT level, count(*) AS n_nodes, max(n_s) AS max_support FROM fs GROUP BY level), b AS (SELECT level, count(*) AS n_counters, CAST(sum(c) AS BIGINT) AS sum_counts FROM fc GROUP BY level)
SELECT level, n_nodes, max_support, n_counters, sum_counts, n_counters * {trie.COUNTER_BYTES} + n_nodes * {trie.NODE_BYTES} AS bytes, round((n_counters * {trie.COUNTER_BYTES} + n_nodes * {trie.NODE_BYTES}) * 1000 / (SELECT count(*) FROM uq), 3) AS bytes_per_1000_pages FROM a JOIN b USING (level)""")  # fmt: skip


def _merged(s: SparkSession, d: str) -> DataFrame:
    pages = unique(s, d)
    halves = [pages.where(f"page_id % 2 = {k}") for k in (0, 1)]
    return trie.merge_tries(*(trie.node_blocks(trie.branch(p), B.block_sets(p)) for p in halves))


add("q_trie_merge", _merged, f"{_TRIE}, {O.FINAL} SELECT node, level, h, c FROM fc")


def _frozen(s: SparkSession, d: str) -> DataFrame:
    """The first half of the stream as a fixed model for the second."""
    pages = unique(s, d)
    n = load(s, d, "pages").count()
    old, new = pages.where(F.col("seq") < n // 2), pages.where(F.col("seq") >= n // 2)
    model = (trie.node_support(trie.branch(old)), trie.node_blocks(trie.branch(old), B.block_sets(old)))
    return C.classify(new, plan="frozen", frozen=model).select(*DECISION_COLUMNS)


add("q_frozen_model", _frozen,
    f"""{_TRIE}, half AS (SELECT count(*) // 2 AS n FROM pages), fs AS (SELECT node, count(*) AS n_s FROM br, half WHERE seq < n GROUP BY node), fc AS (SELECT node, h, count(*) AS c FROM br JOIN hs USING (page_id), half WHERE seq < n GROUP BY node, h),
known AS (SELECT br.page_id, br.level, br.node, coalesce(fs.n_s, 0) AS n_s FROM br LEFT JOIN fs USING (node), half WHERE seq >= n), {O.pick(C.STRICT, 'known')},
dec AS (SELECT hb.page_id, hb.block_no, hb.h, p.level, p.node, p.n_s, coalesce(c.c, 0) AS c, p.c_max, coalesce(c.c, 0) <= p.c_max AS is_content FROM hb JOIN pick p USING (page_id) LEFT JOIN fc c ON c.h = hb.h AND c.node = p.node) {O.DECISION}""")  # fmt: skip

# ---- rules


def _rule(rule: C.Rule, plan: str = "replay", labels: int = 2) -> Query:
    return lambda s, d: C.classify(unique(s, d, labels), rule, plan).select(*DECISION_COLUMNS)


add("q_strict", _rule(C.STRICT), O.decision(C.STRICT))
add("q_strict_site", _rule(C.STRICT, labels=3), O.decision(C.STRICT, 3))
add("q_strict_support", _rule(C.strict_support(SMALL_SUPPORT)), O.decision(C.strict_support(SMALL_SUPPORT)))
add("q_strict_support_100", _rule(C.strict_support(100)), O.decision(C.strict_support(100)))
add("q_strict_domain", _rule(C.STRICT_DOMAIN), O.decision(C.STRICT_DOMAIN))
add("q_relaxed_climb", _rule(C.relaxed(SMALL_RELAX)), O.decision(C.relaxed(SMALL_RELAX)))
add("q_relaxed_domain", _rule(C.relaxed(SMALL_RELAX, "domain")), O.decision(C.relaxed(SMALL_RELAX, "domain")))
add("q_relaxed_500", _rule(C.relaxed(500)), O.decision(C.relaxed(500)))
add("q_root_only", _rule(C.ROOT_ONLY), O.decision(C.ROOT_ONLY))
add("q_strict_hindsight", _rule(C.STRICT, "final"), O.hindsight(C.STRICT))
_INDEX = ("page_id", "block_no", "h", "level", "node", "c_max", "is_content")


def _index(rule: C.Rule) -> tuple[Query, str]:
    return lambda s, d: C.classify(unique(s, d), rule, "index").select(*_INDEX), f"{O.decided(rule)} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, h, level, node, c_max, is_content FROM dec"


add("q_strict_index", *_index(C.STRICT))
add("q_strict_support_index", *_index(C.strict_support(SMALL_SUPPORT)))
add("q_relaxed_domain_index", *_index(C.relaxed(SMALL_RELAX, "domain")))
GRID = [C.Rule(f"strict_{n}_{c}", n_min=n, c_max=c) for n in (1, 2, 5, 10, 20) for c in (0, 1, 2, 5)]
add("q_strict_grid", lambda s, d: C.sweep(unique(s, d), GRID).groupBy("rule").agg(F.count("*").alias("n_blocks"), F.count_if("is_content").alias("n_content")),
    f"{_TRIE}, {O.SUPPORT}, {O.COUNTS}, " + ", ".join(O.pick(r, name=f"p_{r.name}") for r in GRID) + ", picks AS (" + " UNION ALL ".join(f"SELECT '{r.name}' AS rule, * FROM p_{r.name}" for r in GRID) + ") SELECT rule, count(*) AS n_blocks, CAST(count(*) FILTER (WHERE c <= c_max) AS BIGINT) AS n_content FROM hb JOIN picks p USING (page_id) JOIN cnt c ON c.page_id = hb.page_id AND c.h = hb.h AND c.node = p.node GROUP BY rule")
add("q_choice_trace", lambda s, d: C.choose_node(trie.support_at_arrival(trie.branch(unique(s, d)))), f"WITH {O.pages()}, {O.BRANCH}, {O.SUPPORT}, {O.pick(C.STRICT)} SELECT page_id, level, node, n_s, c_max FROM pick")
add("q_extract_text", lambda s, d: C.extract_text(C.classify(unique(s, d))), f"{O.decided(C.STRICT)} {O.TEXTS}")

# ---- retention

_LIFE = f"""{O.pages()}, st AS (SELECT (SELECT count(*) FROM events) // (SELECT count(*) FROM pages) AS step),
tp AS (SELECT uq.page_id, uq.domain, uq.seq, epoch_us(e.ts) AS us FROM uq JOIN st ON true JOIN events e ON e.event_id = uq.page_id * st.step)"""


def _life(b: retention.Bounds) -> str:
    return f"""{_LIFE}, ag AS (SELECT *, lead(seq, {b.cap}) OVER d AS full_at, lead(seq, {b.floor}) OVER d AS spare_at,
  min(seq) OVER (PARTITION BY domain ORDER BY us RANGE BETWEEN {int(b.age_days * retention.DAY) + 1} FOLLOWING AND UNBOUNDED FOLLOWING) AS old_at FROM tp WINDOW d AS (PARTITION BY domain ORDER BY seq)),
ae AS (SELECT *, CASE WHEN old_at IS NOT NULL AND spare_at IS NOT NULL THEN greatest(old_at, spare_at) END AS aged_at FROM ag),
life AS (SELECT page_id, domain, seq AS seq_in, least(full_at, aged_at) AS seq_out, CASE WHEN least(full_at, aged_at) IS NULL THEN 'stays' WHEN aged_at IS NULL OR full_at <= aged_at THEN 'count' ELSE 'age' END AS reason FROM ae)"""


def timed(s: SparkSession, d: str, labels: int = 2) -> DataFrame:
    """Unique pages with their time."""
    return pagekeys.unique_pages(streams.page_stream(s, d), U.Scheme(domain_labels=labels))


_B = SMALL_BOUNDS
add("q_evict_count", lambda s, d: retention.evict_count(timed(s, d), _B.cap), f"WITH {_life(_B)} SELECT page_id, domain, seq AS seq_in, full_at AS seq_out FROM ae")
add("q_evict_age", lambda s, d: retention.evict_age(timed(s, d), _B.age_days, _B.floor), f"WITH {_life(_B)} SELECT page_id, domain, seq AS seq_in, aged_at AS seq_out FROM ae")
add("q_life_interval", lambda s, d: retention.life_intervals(timed(s, d), _B), f"WITH {_life(_B)} SELECT * FROM life")
add("q_life_interval_default", lambda s, d: retention.life_intervals(timed(s, d)), f"WITH {_life(retention.Bounds())} SELECT * FROM life")


def _retained_counts(s: SparkSession, d: str) -> DataFrame:
    pages = timed(s, d)
    return retention.counts_under_bounds(trie.branch(pages), B.block_sets(pages), retention.life_intervals(pages, _B)).select("page_id", "level", "node", "h", "c")


add("q_counts_retained", _retained_counts,
    f"""WITH {_life(_B)}, {O.BLOCKS}, {O.BRANCH}, rw AS (SELECT br.page_id, br.level, br.node, hs.h, seq_in, seq_out FROM br JOIN hs USING (page_id) JOIN life USING (page_id)),
ev AS (SELECT *, seq_in AS pos, 1 AS delta FROM rw UNION ALL SELECT *, seq_out, -1 FROM rw WHERE seq_out IS NOT NULL),
ru AS (SELECT *, sum(delta) OVER (PARTITION BY node, h ORDER BY pos RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS c FROM ev) SELECT page_id, level, node, h, CAST(c AS BIGINT) AS c FROM ru WHERE delta = 1""")  # fmt: skip


def scored(output: DataFrame, s: SparkSession, d: str, pages: DataFrame, bags: bool = False) -> DataFrame:
    """Scores of the gold pages among `pages`."""
    gold = streams.gold(s, d).where("in_gold").join(pages.select("page_id", "domain"), "page_id")
    return metrics.score_bags(output, gold) if bags else metrics.score(output, gold)


@query("q_retention_effect")
def _retention_effect(s: SparkSession, d: str) -> DataFrame:
    pages = timed(s, d)
    outputs = {"unbounded": C.classify(pages), "bounded": retention.classify_bounded(pages, _B)}
    rows = [scored(C.extract_text(x), s, d, pages).agg(F.lit(k).alias("trie"), F.count("*").alias("n_gold"), F.avg("f1").alias("mean_f1")) for k, x in outputs.items()]
    return rows[0].unionByName(rows[1])


# ---- measures


def _strict_scores(bags: bool = False) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        pages = unique(s, d)
        return scored(C.extract_text(C.classify(pages)), s, d, pages, bags)

    return run


_EX = f"{O.decided(C.STRICT)}, ex AS ({O.TEXTS}), {O.bags()}"
_SCORE = ("page_id", "n_gold", "n_out", "common")
_R = ("recall", "precision", "f1")


def rounded(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in columns})


@query("q_token_counts", f"{_EX} SELECT page_id, n_gold, n_out FROM sc")
def _token_counts(s: SparkSession, d: str) -> DataFrame:
    pages = unique(s, d)
    gold = streams.gold(s, d).where("in_gold").join(pages.select("page_id"), "page_id")
    return metrics.token_counts(C.extract_text(C.classify(pages)), gold)


add("q_lcs", lambda s, d: _strict_scores()(s, d).select(*_SCORE))
add("q_prf", lambda s, d: rounded(_strict_scores()(s, d).select(*_SCORE, *_R), *_R))
add("q_bag_overlap", lambda s, d: _strict_scores(True)(s, d).select(*_SCORE), f"{_EX} SELECT page_id, n_gold, n_out, common FROM sc")
add("q_prf_bag", lambda s, d: rounded(_strict_scores(True)(s, d).select(*_SCORE, *_R), *_R), f"{_EX} SELECT page_id, n_gold, n_out, common, round(recall, 6) AS recall, round(precision, 6) AS precision, round(f1, 6) AS f1 FROM sc")


def _curve(bags: bool, by: tuple[str, ...] = ()) -> Query:
    return lambda s, d: rounded(metrics.running_mean(_strict_scores(bags)(s, d), by=by), "mean")


add("q_running_f1", _curve(False))
add("q_running_f1_domain", _curve(False, ("domain",)))
add("q_running_bag_f1", _curve(True), f"{_EX} SELECT seq, page_id, count(*) OVER w AS j, round(avg(f1) OVER w, 6) AS mean FROM sc WINDOW w AS (ORDER BY seq)")
add("q_running_bag_f1_domain", _curve(True, ("domain",)), f"{_EX} SELECT domain, sc.seq, page_id, count(*) OVER w AS j, round(avg(f1) OVER w, 6) AS mean FROM sc JOIN (SELECT page_id, domain FROM uq) USING (page_id) WINDOW w AS (PARTITION BY domain ORDER BY sc.seq)")
add("q_domain_thresholds", lambda s, d: metrics.domain_thresholds(metrics.running_mean(_strict_site_scores(s, d), by=("domain",))))
add("q_extreme_domains", lambda s, d: metrics.extreme_domains(metrics.running_mean(_strict_site_scores(s, d), by=("domain",))))


def _strict_site_scores(s: SparkSession, d: str, bags: bool = False) -> DataFrame:
    pages = unique(s, d, 3)
    return scored(C.extract_text(C.classify(pages)), s, d, pages, bags)


_SITES = f"{O.method_scores({'strict': O.blocks_of_rule(C.STRICT, 3)}, 3)}, {O.CURVE.format('domain')}, en AS (SELECT domain, max(j) AS n_gold_pages, arg_max(mean, j) AS mean FROM cu GROUP BY domain)"
add("q_domain_thresholds_bag", lambda s, d: metrics.domain_thresholds(metrics.running_mean(_strict_site_scores(s, d, True), by=("domain",))),
    f"{_SITES} SELECT CAST(cut AS DOUBLE) AS cut, count(*) AS n_domains, count(*) FILTER (WHERE mean > cut) AS n_above, round(count(*) FILTER (WHERE mean > cut) / count(*), 6) AS share FROM en, (VALUES (0.7::DOUBLE), (0.84::DOUBLE), (0.9::DOUBLE)) v(cut) GROUP BY cut")
add("q_extreme_domains_bag", lambda s, d: rounded(metrics.extreme_domains(metrics.running_mean(_strict_site_scores(s, d, True), by=("domain",))), "mean"),
    f"{_SITES} SELECT domain, n_gold_pages, round(mean, 6) AS mean, side FROM (SELECT *, 'best' AS side FROM (SELECT * FROM en ORDER BY mean DESC, domain LIMIT 3) UNION ALL SELECT *, 'worst' FROM (SELECT * FROM en ORDER BY mean, domain LIMIT 3))")


_BY_REGION = f"{O.decided(C.STRICT)}, {O.REGIONS}, rd AS (SELECT region, is_content FROM dec JOIN rg USING (page_id, block_no))"
add("q_region_removal", lambda s, d: _with_regions(s, d, metrics.region_removal),
    f"{_BY_REGION} SELECT region, count(*) AS n_blocks, count(*) FILTER (WHERE NOT is_content) AS n_removed, round(count(*) FILTER (WHERE NOT is_content) / count(*), 6) AS share FROM rd GROUP BY region")
add("q_block_confusion", lambda s, d: _with_regions(s, d, metrics.block_confusion),
    f"{_BY_REGION} SELECT count(*) FILTER (WHERE region = 'article' AND is_content) AS tp, count(*) FILTER (WHERE region <> 'article' AND is_content) AS fp, count(*) FILTER (WHERE region = 'article' AND NOT is_content) AS fn, count(*) FILTER (WHERE region <> 'article' AND NOT is_content) AS tn FROM rd")


def _with_regions(s: SparkSession, d: str, fn) -> DataFrame:
    prepare(s)
    pages = unique(s, d)
    return fn(C.classify(pages), B.regions(pages))
