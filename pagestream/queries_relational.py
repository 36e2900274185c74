"""Queries of the relational, window, set, scalar and nested operators that users of the methods need."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pagestream import oracles as O
from pagestream.functions import urls as U
from pagestream.operators import blocks as B
from pagestream.operators import relops, retention
from pagestream.operators.pagekeys import with_domain
from pagestream.queries import _LIFE, SMALL_BOUNDS, _life, add, timed, unique
from pagestream.session import prepare
from pagestream.sources import streams
from pagestream.sources.tables import load, register


def T(name: str):
    """A table of the session's folder, as a function of (spark, sf_dir)."""
    return lambda s, d: load(s, d, name)


pages, events, orders, lineitem, part, customer, nation, region = map(T, "pages events orders lineitem part customer nation region".split())


def sql(name: str, text: str) -> None:
    """One text for both engines, through the SQL surface."""

    def run(s: SparkSession, d: str) -> DataFrame:
        register(s, d)
        return s.sql(text)

    add(name, run, text)


_G = f"{O.gold()}"

# ---- scans, filters, joins

add("q_scan_pages", lambda s, d: pages(s, d).select("page_id", F.length("html").cast("long").alias("n_chars"), "url"), "SELECT page_id, length(html) AS n_chars, url FROM pages")
add("q_filter_lang", lambda s, d: pages(s, d).where(F.col("url").rlike("/(de|fr)/[0-9]+") & ~F.col("url").contains("#")).select("page_id", "url"),
    "SELECT page_id, url FROM pages WHERE regexp_matches(url, '/(de|fr)/[0-9]+') AND NOT contains(url, '#')")
add("q_null_safe", lambda s, d: load(s, d, "documents").select("doc_id").join(load(s, d, "labels"), "doc_id", "left").select("doc_id", F.col("toxic").eqNullSafe(None).alias("unlabelled"), F.coalesce("quality", F.lit(-1)).alias("quality")),
    "SELECT d.doc_id, l.toxic IS NOT DISTINCT FROM NULL AS unlabelled, coalesce(l.quality, -1) AS quality FROM documents d LEFT JOIN labels l USING (doc_id)")
add("q_join_gold", lambda s, d: streams.gold(s, d).select("page_id", "doc_id", "lang", "in_gold", "unique_gold"), f"WITH {_G} SELECT page_id, doc_id, lang, in_gold, unique_gold FROM gold")
add("q_join_orders", lambda s, d: lineitem(s, d).join(orders(s, d), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total")),
    "SELECT o_orderpriority, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
add("q_join_salted", lambda s, d: relops.salted_join(lineitem(s, d).select(F.col("l_orderkey").alias("k"), "l_linenumber"), orders(s, d).select(F.col("o_orderkey").alias("k"), "o_orderstatus"), "k"),
    "SELECT l_orderkey AS k, l_linenumber, o_orderstatus FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
for _name, _hint in (("merge", "merge"), ("hash", "shuffle_hash")):
    add(f"q_join_{_name}", lambda s, d, h=_hint: orders(s, d).hint(h).join(customer(s, d).hint(h), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment"),
        "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
_GOLDEN = lambda s, d: load(s, d, "labels").select("doc_id")
_DOC = "CAST(nullif(regexp_extract(url, '/(?:en|de|fr|es)/([0-9]+)', 1), '') AS BIGINT)"


def _numbered(s: SparkSession, d: str) -> DataFrame:
    return pages(s, d).select("page_id", streams.doc_id_of(F.col("url")).alias("doc_id"))


add("q_semi_gold", lambda s, d: _numbered(s, d).join(_GOLDEN(s, d), "doc_id", "left_semi").select("page_id", "doc_id"), f"SELECT page_id, {_DOC} AS doc_id FROM pages WHERE {_DOC} IN (SELECT doc_id FROM labels)")
add("q_anti_gold", lambda s, d: _numbered(s, d).join(_GOLDEN(s, d), "doc_id", "left_anti").select("page_id", "doc_id"), f"SELECT page_id, {_DOC} AS doc_id FROM pages WHERE {_DOC} NOT IN (SELECT doc_id FROM labels)")


def _full_modes(s: SparkSession, d: str) -> DataFrame:
    """Pages that only one of the two label modes keeps, whole."""
    a, b = (unique(s, d, n).select(F.col("page_id").alias(c), "page_key") for n, c in ((2, "a"), (3, "b")))
    return a.join(b, (F.col("a") == F.col("b")) & a.page_key.eqNullSafe(b.page_key), "full").where(F.col("a").isNull() | F.col("b").isNull()).select(F.coalesce(a.page_key, b.page_key).alias("page_key"), "a", "b")


add("q_full_diff", _full_modes, f"WITH x AS (WITH {O.pages()} SELECT page_id, page_key FROM uq), y AS (WITH {O.pages(3)} SELECT page_id, page_key FROM uq) SELECT coalesce(x.page_key, y.page_key) AS page_key, x.page_id AS a, y.page_id AS b FROM x FULL JOIN y ON x.page_id = y.page_id WHERE x.page_id IS NULL OR y.page_id IS NULL")
add("q_cross_grid", lambda s, d: unique(s, d).groupBy("domain").agg(F.count("*").alias("n")).crossJoin(F.broadcast(s.range(100, 1001, 100).toDF("limit_n"))).select("domain", "limit_n", (F.col("n") > F.col("limit_n")).alias("above")),
    f"WITH {O.pages()} SELECT domain, g AS limit_n, n > g AS above FROM (SELECT domain, count(*) AS n FROM uq GROUP BY domain), range(100, 1001, 100) t(g)")


def _bands(s: SparkSession, d: str) -> DataFrame:
    bands = s.createDataFrame([("low", 0.0, 1000.0), ("middle", 1000.0, 1500.0), ("high", 1500.0, 1e9)], "band string, a double, b double")
    return part(s, d).join(F.broadcast(bands), (F.col("p_retailprice") >= F.col("a")) & (F.col("p_retailprice") < F.col("b"))).groupBy("band").agg(F.count("*").alias("n"))


add("q_theta_price", _bands, "SELECT band, count(*) AS n FROM part JOIN (VALUES ('low', 0.0, 1000.0), ('middle', 1000.0, 1500.0), ('high', 1500.0, 1e9)) v(band, a, b) ON p_retailprice >= a AND p_retailprice < b GROUP BY band")


def _live(s: SparkSession, d: str) -> DataFrame:
    spans = retention.life_intervals(timed(s, d), SMALL_BOUNDS).select("domain", "seq_in", "seq_out")
    points = pages(s, d).select(F.col("page_id").alias("at"))
    return relops.interval_join(points, spans, "at", "seq_in", "seq_out", 64).groupBy("at", "domain").agg(F.count("*").alias("n_live"))


add("q_interval_join", _live, f"WITH {_life(SMALL_BOUNDS)} SELECT p.page_id AS \"at\", l.domain, count(*) AS n_live FROM pages p JOIN life l ON p.page_id >= seq_in AND (seq_out IS NULL OR p.page_id < seq_out) GROUP BY 1, 2")
add("q_asof", lambda s, d: relops.asof_join(timed(s, d).select("page_id", "ts"), events(s, d).where("event_type = 'purchase'").select("ts", "event_id"), "ts", "event_id").select("page_id", "event_id"),
    f"WITH {_LIFE}, ts AS (SELECT page_id, e.ts FROM tp JOIN st ON true JOIN events e ON e.event_id = tp.page_id * st.step) SELECT page_id, e.event_id FROM ts ASOF LEFT JOIN (SELECT ts, event_id FROM events WHERE event_type = 'purchase') e ON ts.ts >= e.ts")

# ---- aggregation

sql("q_agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_shipdate) AS first_ship, max(l_shipdate) AS last_ship FROM lineitem GROUP BY l_returnflag, l_linestatus")
sql("q_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS n_supp, count(DISTINCT l_partkey) AS n_part FROM lineitem GROUP BY l_returnflag")
sql("q_agg_filter", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 1000) AS n_big, round(sum(o_totalprice) FILTER (WHERE o_orderpriority = '1-URGENT'), 2) AS urgent FROM orders GROUP BY o_orderstatus")
add("q_quantiles", lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("p90")),
    "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS median, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY 1")
add("q_approx", lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.01).alias("n_part"), F.percentile_approx("l_quantity", 0.5, 10_000).alias("median")))
add("q_collect", lambda s, d: nation(s, d).groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names"), F.max_by("n_name", "n_nationkey").alias("last"), F.min_by("n_name", "n_nationkey").alias("first")),
    "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names, arg_max(n_name, n_nationkey) AS last, arg_min(n_name, n_nationkey) AS first FROM nation GROUP BY 1")
sql("q_rollup", "SELECT c_mktsegment, o_orderstatus, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ROLLUP (c_mktsegment, o_orderstatus)")
sql("q_cube", "SELECT c_mktsegment, o_orderpriority, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY CUBE (c_mktsegment, o_orderpriority)")
sql("q_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
add("q_pivot", lambda s, d: events(s, d).groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).count().select("user_id", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("click", "view", "purchase"))),
    "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY user_id")

# ---- windows, sort, limit, sets

sql("q_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
sql("q_win_frames", "SELECT event_id, lag(value) OVER w AS prev, lead(value) OVER w AS next, first_value(value) OVER w AS first_v, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
add("q_win_range", lambda s, d: events(s, d).select("event_id", F.count("*").over(Window.partitionBy("event_type").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("n_hour")),
    "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n_hour FROM events")
add("q_topk_blocks", lambda s, d: B.to_blocks(pages(s, d)).select("page_id", "block_no", F.length("text").alias("n")).orderBy(F.desc("n"), "page_id", "block_no").limit(20),
    f"WITH uq AS (SELECT page_id, html FROM pages), {O.BLOCKS} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, length(text) AS n FROM blk ORDER BY n DESC, page_id, block_no LIMIT 20")
add("q_topk_per_domain", lambda s, d: relops.top_k(unique(s, d).select("domain", "page_id", F.length("html").alias("n")), ["domain"], [F.desc("n"), "page_id"], 3),
    f"WITH {O.pages()} SELECT domain, page_id, length(html) AS n, row_number() OVER (PARTITION BY domain ORDER BY length(html) DESC, page_id) AS rank FROM uq QUALIFY rank <= 3")
sql("q_order_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
_KEYS = "SELECT DISTINCT o_custkey AS k FROM orders WHERE o_totalprice {} 150000"
sql("q_set_union", f"{_KEYS.format('>')} UNION {_KEYS.format('<=')}")
sql("q_set_union_all", "SELECT o_custkey AS k FROM orders UNION ALL SELECT c_custkey FROM customer")
sql("q_set_intersect", f"{_KEYS.format('>')} INTERSECT {_KEYS.format('<=')}")
sql("q_set_except", f"SELECT c_custkey AS k FROM customer EXCEPT {_KEYS.format('>')}")

# ---- scalar and nested functions

add("q_str_fn", lambda s, d: load(s, d, "documents").select("doc_id", F.upper("lang").alias("u"), F.md5("text").alias("m"), F.sha2("text", 256).alias("s"), F.regexp_count("text", F.lit("[.]")).cast("long").alias("dots"), F.levenshtein("source", F.lit("src10")).alias("lev"), F.translate("source", "src", "SRC").alias("tr"), F.substring_index("source", "c", -1).alias("tail")),
    "SELECT doc_id, upper(lang) AS u, md5(text) AS m, sha256(text) AS s, len(regexp_extract_all(text, '[.]')) AS dots, CAST(levenshtein(source, 'src10') AS INTEGER) AS lev, translate(source, 'src', 'SRC') AS tr, split_part(source, 'c', 2) AS tail FROM documents")
add("q_url_parts", lambda s, d: pages(s, d).select("page_id", U.host_of(F.col("url")).alias("host"), U.path_of(F.col("url")).alias("path"), U.query_of(F.col("url")).alias("query"), U.base_of(F.col("url")).alias("base")),
    f"SELECT page_id, {O.host()} AS host, {O.path('url')} AS path, {O.query()} AS query, {O.base()} AS base FROM pages")
add("q_date_fn", lambda s, d: orders(s, d).select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m"), F.year("o_orderdate").alias("y"), F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date")).alias("days")),
    "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01') AS INTEGER) AS days FROM orders")
sql("q_math_fn", "SELECT l_orderkey, l_linenumber, round(ln(l_quantity + 1), 6) AS l, round(exp(l_discount), 6) AS e, greatest(l_discount, l_tax) AS g, least(l_discount, l_tax) AS s, round(sqrt(l_extendedprice), 6) AS q FROM lineitem")
add("q_array_fn", lambda s, d: load(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x * x), 4).alias("norm2"), F.exists("embedding", lambda x: x > 0).alias("pos"), F.size(F.filter("embedding", lambda x: x < 0)).alias("neg")),
    "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, round(list_sum(list_transform(embedding, lambda x: CAST(x * x AS DOUBLE))), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0)) > 0 AS pos, CAST(len(list_filter(embedding, lambda x: x < 0)) AS INTEGER) AS neg FROM embeddings")
add("q_map_fn", lambda s, d: pages(s, d).select("page_id", F.str_to_map(U.query_of(F.col("url")), F.lit("&"), F.lit("=")).alias("m")).select("page_id", F.coalesce(F.try_element_at("m", F.lit("page")), F.lit("")).alias("page"), F.coalesce(F.try_element_at("m", F.lit("ref")), F.lit("")).alias("ref")),
    f"SELECT page_id, regexp_extract({O.query()}, '(?:^|&)page=([^&]*)', 1) AS page, regexp_extract({O.query()}, '(?:^|&)ref=([^&]*)', 1) AS ref FROM pages")
add("q_json_fn", lambda s, d: events(s, d).select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.get_json_object("props", "$.k").alias("t")), "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, json_extract_string(props, '$.k') AS t FROM events")
sql("q_subquery", "SELECT c_custkey, c_acctbal FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey < 3)")
#: A recursion whose steps follow the line numbers: products of them, and lines up to each.
sql("q_recursive", "WITH RECURSIVE l AS (SELECT CAST(l_linenumber AS INTEGER) AS n, count(*) AS c FROM lineitem GROUP BY l_linenumber), t(n, f, lines) AS (SELECT 1, CAST(1 AS BIGINT), c FROM l WHERE n = 1 UNION ALL SELECT t.n + 1, f * (t.n + 1), lines + c FROM t JOIN l ON l.n = t.n + 1) SELECT n, f, lines FROM t")
add("q_md5_sample", lambda s, d: relops.hash_sample(pages(s, d), "page_id", 0.25).select("page_id"), f"SELECT page_id FROM pages WHERE CAST('0x' || substr(md5(CAST(page_id AS VARCHAR)), 1, 6) AS BIGINT) < {int(0.25 * 16**6)}")
add("q_sample_by", lambda s, d: load(s, d, "documents").sampleBy("lang", {"en": 0.1, "de": 0.5}, 7).groupBy("lang").count())


#: Query vectors that are broadcast together.
ASKED = 4_096


def _cosine_every_20(s: SparkSession, d: str, block: int = ASKED) -> DataFrame:
    """For every vec_id divisible by 20, the three nearest of all vectors by the unrounded cosine.

    Query vectors are dealt into blocks of about `block` by a hash, so that no broadcast grows with the table.
    """
    wide = F.transform("embedding", lambda x: x.cast("double"))
    vectors = load(s, d, "embeddings").select("vec_id", wide.alias("v")).withColumn("norm", F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)))
    asked = vectors.where("vec_id % 20 = 0").select(F.col("vec_id").alias("q"), F.col("v").alias("e"), F.col("norm").alias("m"))
    n = max(1, -(-asked.count() // block))
    cosine = F.aggregate(F.zip_with("v", "e", lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x) / (F.col("norm") * F.col("m"))
    found = None
    for k in range(n):
        part_ = asked.where(F.pmod(F.xxhash64("q"), F.lit(n)) == k)
        pairs = vectors.join(F.broadcast(part_), F.col("vec_id") != F.col("q")).select("q", "vec_id", cosine.alias("cosine"))
        best = relops.top_k(pairs, ["q"], [F.desc("cosine"), "vec_id"], 3)
        found = best if found is None else found.unionByName(best)
    return found.select("q", "rank", "vec_id", F.round("cosine", 4).alias("cosine"))


add("q_cosine_topk", _cosine_every_20,
    "WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings), p AS (SELECT a.vec_id AS q, b.vec_id, list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))) AS cosine FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0) SELECT q, CAST(row_number() OVER (PARTITION BY q ORDER BY cosine DESC, vec_id) AS INTEGER) AS rank, vec_id, round(cosine, 4) AS cosine FROM p QUALIFY rank <= 3")


def _udtf(s: SparkSession, d: str) -> DataFrame:
    prepare(s)
    s.udtf.register("html_blocks", B.html_blocks)
    pages(s, d).createOrReplaceTempView("pages")
    return s.sql("SELECT page_id, b.block_no, b.text FROM pages, LATERAL html_blocks(html) b")


add("q_udtf_blocks", _udtf, f"WITH uq AS (SELECT page_id, html FROM pages), {O.BLOCKS} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text FROM blk")

# ---- time windows, in batch form

add("q_tumbling", lambda s, d: with_domain(streams.page_stream(s, d), "url").groupBy("domain", F.window("ts", "1 day")["start"].alias("day")).agg(F.count("*").alias("n")),
    f"WITH {_LIFE}, pt AS (SELECT p.page_id, {O.domain(O.host('p.url'))} AS domain, e.ts FROM pages p JOIN st ON true JOIN events e ON e.event_id = p.page_id * st.step) SELECT domain, CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, count(*) AS n FROM pt GROUP BY 1, 2")
add("q_sliding", lambda s, d: events(s, d).groupBy(F.window("ts", "7 days", "1 day")["start"].alias("start"), "event_type").agg(F.count("*").alias("n")),
    "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) - to_days(CAST(g AS INTEGER)) AS start, event_type, count(*) AS n FROM events, range(7) t(g) GROUP BY 1, 2")
add("q_session", lambda s, d: events(s, d).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n"),
    "WITH m AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM m) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, k")
