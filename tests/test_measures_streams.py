"""Measures, baselines, sources and the streaming extractor."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.functions.lcs import lcs_len, matching_len
from pagestream.operators import blocks as B
from pagestream.operators import classify as C
from pagestream.operators import metrics, pagekeys, relops, trie
from pagestream.operators.baselines import domscore, related, shallow
from pagestream.operators.blocks import dom_nodes
from pagestream.operators.features import block_features
from pagestream.operators.retention import Bounds, classify_bounded
from pagestream.plans import workloads
from pagestream.queries import unique
from pagestream.sources import streams, tables
from pagestream.streaming import extractor


def quadratic(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        before = 0
        for j, y in enumerate(b):
            before, row[j + 1] = row[j + 1], before + 1 if x == y else max(row[j], row[j + 1])
    return row[-1]


def test_lcs_against_dynamic_programming():
    rng = random.Random(1)
    for _ in range(400):
        k = rng.randrange(1, 6)
        a, b = ([str(rng.randrange(k)) for _ in range(rng.randrange(60))] for _ in range(2))
        n = lcs_len(a, b)
        assert n == quadratic(a, b) == lcs_len(b, a) and matching_len(a, b) <= n <= min(len(a), len(b)) and lcs_len(a, a) == len(a)
    assert lcs_len(None, ["a"]) == 0


def test_scores_and_running_means(spark):
    gold = spark.createDataFrame([(1, 1, "a b c d"), (2, 2, ""), (3, 3, "x"), (4, 4, "y z")], "page_id long, seq long, gold string")
    out = spark.createDataFrame([(1, "a c q"), (2, ""), (3, "")], "page_id long, text string")
    scores = metrics.score(out, gold)
    got = {r.page_id: (r.common, round(r.recall, 3), round(r.precision, 3), round(r.f1, 3)) for r in scores.collect()}
    assert got == {1: (2, 0.5, 0.667, 0.571), 2: (0, 1.0, 1.0, 1.0), 3: (0, 0.0, 0.0, 0.0), 4: (0, 0.0, 0.0, 0.0)}
    curve = {r.j: r.mean for r in metrics.running_mean(scores, chunk=2).collect()}
    values = [got[k][3] for k in (1, 2, 3, 4)]
    assert all(abs(curve[j] - sum(values[:j]) / j) < 1e-3 for j in range(1, 5))
    bags = metrics.score_bags(out, gold)
    assert {r.page_id: r.common for r in bags.collect()} == {1: 2, 2: 0, 3: 0, 4: 0}


def test_crossover(spark):
    ours = spark.createDataFrame([(k, k, v) for k, v in enumerate([0.1, 0.6, 0.4, 0.7, 0.8], 1)], "seq long, j long, mean double")
    base = spark.createDataFrame([(k, k, 0.5) for k in range(1, 6)], "seq long, j long, mean double")
    r = metrics.crossover(ours, base).first()
    assert (r.first_above, r.above_for_good) == (2, 4)


def test_funnel_counts(spark, sf_dir):
    got = {r.stage: r.distinct_keys for r in pagekeys.dup_funnel(streams.feed_items(spark, sf_dir), streams.redirects(spark, sf_dir)).collect()}
    assert (got["raw"], got["step1"], got["step2"], got["step3"]) == (88, 75, 63, 49)


def test_redirect_chains_of_any_length(spark):
    chain = [(f"u{k}", f"u{k + 1}") for k in range(21)]
    loop = [("x0", "x1"), ("x1", "x2"), ("x2", "x3"), ("x3", "x1"), ("s", "s")]
    out = {r.request_url: (r.response_url, r.hops) for r in pagekeys.closed_redirects(spark.createDataFrame(chain + loop, "request_url string, response_url string")).collect()}
    assert all(out[f"u{k}"] == ("u21", 21 - k) for k in range(21)) and len(out) == 26
    assert (out["x0"], out["x1"], out["x3"], out["s"]) == (("x3", 3), ("x3", 2), ("x2", 2), ("s", 0))


def test_baselines_on_a_plain_page(spark):
    prose = "This is a long sentence, with commas, and it goes on for quite a while so that it counts as prose. "
    html = f"<html><body><nav><ul><li><a href='x'>Home</a></li><li><a href='y'>News</a></li></ul></nav><h1>A title</h1><div class='content'><p>{prose * 2}</p><p>{prose}</p></div><div class='ad'><a href='z'>Buy now</a></div></body></html>"
    pages = spark.createDataFrame([(1, "http://a.org/1", html)], "page_id long, url string, html string")
    features = block_features(pages)
    assert [r.link_density for r in features.orderBy("block_no").collect()] == [1.0, 1.0, 0.0, 0.0, 0.0, 1.0]
    for fn in (shallow.tree, shallow.word_counts, shallow.largest):
        assert [r.is_content for r in fn(features).orderBy("block_no").collect()] == [False, False, True, True, True, False]
    for variant in (domscore.A, domscore.B):
        text = domscore.domscore(dom_nodes(pages), variant).first().text
        assert text.startswith("This is a long") and "Home" not in text and "Buy" not in text


def test_tree_scoring_keeps_text_at_any_depth(spark):
    prose = "This is a long sentence, with commas, and it goes on for quite a while so that it counts as prose. "
    deep = "<div><section><div><div><div><div><h3>Far below</h3></div></div></div></div></section></div>"
    menu = "<ul><li><div><div><div><div><h3>In a list</h3></div></div></div></div></li></ul>"
    html = f"<html><body><div class='content'><p>{prose * 2}</p>{deep}{menu}<p>{prose}</p></div></body></html>"
    nodes = dom_nodes(spark.createDataFrame([(1, html)], "page_id long, html string"))
    a, b = (domscore.domscore(nodes, v).first().text for v in (domscore.A, domscore.B))
    assert "Far below" in a and "In a list" in a and a.count(prose.strip()) == 3
    assert "Far below" in b and "In a list" not in b


def test_style_blocks_compares_whole_blocks(spark):
    opening = "By our own correspondent in the capital: "
    texts = [(k, 0, opening + word) for k, word in enumerate(["storms", "votes", "prices", "matches"])] + [(k, 1, f"All rights reserved, page {k}") for k in range(4)]
    blocks = spark.createDataFrame(texts, "page_id long, block_no int, text string").selectExpr("*", "'a.org' host", "'html/body/p' tag_path").withColumn("h", H.block_hash(F.col("text")))
    assert {(r.block_no, r.is_content) for r in related.style_blocks(blocks).collect()} == {(0, True), (1, False)}


def test_small_diverse_collections_gain_nothing(spark, sf_dir):
    pages = workloads.stream(spark, sf_dir)
    gold = workloads.gold_of(spark, sf_dir, pages)
    keep = C.extract_text(shallow.keep_all(block_features(pages)))
    means = [metrics.score(x, gold).agg(F.avg("f1")).first()[0] for x in (C.extract_text(C.classify(pages)), keep)]
    assert means[0] < means[1]


def test_rules_win_once_there_are_pages(spark):
    """On 2,500 pages without copied bodies every rule beats keeping all, and relaxed-at-domain is best."""
    big = "/root/testdata/sf0.1"
    pages = workloads.stream(spark, big)
    gold = workloads.gold_of(spark, big, pages, unique_only=True)
    texts = workloads.rule_texts(pages, (C.STRICT, C.strict_support(100), C.relaxed(100, "domain"))) | {"keep": C.extract_text(shallow.keep_all(block_features(pages))).select("page_id", "text")}
    f1 = {r.method: r.f1 for r in workloads.final_table(workloads.scored_methods(texts, gold)).collect()}
    assert f1["keep"] < f1["strict"] < f1["relaxed_domain_100"] and f1["keep"] < f1["strict_support_100"]


def test_sources_round_trip(spark, sf_dir, tmp_path):
    nations = tables.load(spark, sf_dir, "nation")
    for fmt in ("csv", "json", "orc", "parquet"):
        path = str(tmp_path / fmt)
        tables.write_table(nations, path, fmt)
        assert tables.read_table(spark, path, fmt, tables.SCHEMAS["nation"]).exceptAll(nations).count() == 0
    pages = unique(spark, sf_dir)
    tables.write_by_domain(pages.select("page_id", "domain"), str(tmp_path / "d"), 4)
    tables.write_plain_text(C.extract_text(C.classify(pages)), str(tmp_path / "t"))
    assert spark.read.parquet(str(tmp_path / "d")).count() == pages.count() == tables.read_lines(spark, str(tmp_path / "t")).count()


def test_relational_helpers(spark):
    a = spark.createDataFrame([(1, 10), (2, 20)], "id long, t long")
    b = spark.createDataFrame([(5, "x"), (10, "y"), (15, "z")], "t long, v string")
    assert {r.id: r.v for r in relops.asof_join(a, b, "t", "v").collect()} == {1: "y", 2: "z"}
    spans = spark.createDataFrame([(0, 11, "p"), (12, None, "q"), (10, 10, "none")], "s long, e long, n string")
    assert {(r.id, r.n) for r in relops.interval_join(a, spans, "t", "s", "e", 4).collect()} == {(1, "p"), (2, "q")}


@pytest.fixture(scope="module")
def rocks(spark):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    spark.conf.set("spark.sql.shuffle.partitions", "2")
    yield spark
    spark.conf.set("spark.sql.shuffle.partitions", "4")


@pytest.mark.parametrize("bounds", [None, Bounds(6, 5, 3)])
def test_streaming_equals_batch_after_restart(rocks, sf_dir, tmp_path, bounds):
    pages = streams.page_stream(rocks, sf_dir)
    feed, sink, check = (str(tmp_path / x) for x in ("feed", "sink", "check"))
    batch = pagekeys.unique_pages(pages)
    for low, high in ((0, 30), (30, 50)):
        pages.where(f"page_id >= {low} and page_id < {high}").select("page_id", "seq", "ts", "url", "html").repartition(1).write.mode("append").parquet(feed)
        # each round restarts from the checkpoint
        query = extractor.run_extractor(extractor.read_pages(rocks, feed, 1), sink, check, bounds=bounds)
        query.awaitTermination(240)
    figures = extractor.state_figures(query)
    assert {f["operator"] for f in figures} == {"dedupeWithinWatermark", "transformWithStateInPandasExec"} and all(f["rows"] >= 0 for f in figures)
    rows = rocks.read.parquet(sink).select("page_id", "block_no", "is_content")
    want = (C.classify(batch) if bounds is None else classify_bounded(batch, bounds)).select("page_id", "block_no", "is_content")
    # all levels, the root among them
    assert rows.exceptAll(want).count() == 0 and rows.count() == want.count() and rocks.read.parquet(sink).where("level = 0").count() > 0


def test_streaming_windows_and_joins(rocks, sf_dir, tmp_path):
    pages = streams.page_stream(rocks, sf_dir)
    pages.select("page_id", "seq", "ts", "url", "html").write.parquet(str(tmp_path / "p"))
    q = extractor.pages_per_domain(extractor.read_pages(rocks, str(tmp_path / "p"), 100)).writeStream.format("memory").queryName("per_day").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert rocks.table("per_day").agg(F.sum("count")).first()[0] == pages.count()


def test_late_pages_are_dropped_and_counted(rocks, tmp_path):
    """A page behind the watermark does not come through the duplicate filter; it is counted, and can be set aside."""
    day = lambda k, d, u: (k, k, f"2024-01-{d:02d} 00:00:00", u, f"<p>block {k}</p>")
    schema = "page_id long, seq long, t string, url string, html string"
    batches = [[day(1, 1, "http://a.org/1"), day(2, 20, "http://a.org/2")], [day(3, 21, "http://a.org/3")], [day(4, 2, "http://a.org/4"), day(5, 22, "http://a.org/2")]]
    feed = str(tmp_path / "feed")
    names = {}
    for k, rows in enumerate(batches):
        df = rocks.createDataFrame(rows, schema).selectExpr("page_id", "seq", "cast(t as timestamp_ntz) ts", "url", "html")
        df.coalesce(1).write.mode("append").parquet(feed)
        query = extractor.run_extractor(extractor.read_pages(rocks, feed, 1), str(tmp_path / "sink"), str(tmp_path / "check"), watermark="5 days")
        query.awaitTermination(240)
        names[k] = {f["operator"]: f["dropped_late"] for f in extractor.state_figures(query)}
    # page 4 is late, page 5 a copy of page 2
    assert {r.page_id for r in rocks.read.parquet(str(tmp_path / "sink")).collect()} == {1, 2, 3} and sum(n.get("dedupeWithinWatermark", 0) for n in names.values()) >= 1
    assert [r.page_id for r in extractor.late_pages(rocks.read.parquet(feed), "2024-01-15").orderBy("page_id").collect()] == [1, 4]


def test_streaming_joins(rocks, tmp_path):
    items = rocks.createDataFrame([(1, "u1", "2024-01-01 00:00:00"), (2, "u2", "2024-01-01 00:10:00"), (3, "u3", "2024-01-01 00:20:00")], "item_id long, request_url string, t string").selectExpr("item_id", "request_url", "cast(t as timestamp_ntz) ts")
    pages = rocks.createDataFrame([("u1", "2024-01-01 00:30:00", "x"), ("u2", "2024-01-01 02:00:00", "y"), ("u3", "2024-01-01 00:10:00", "z")], "request_url string, t string, html string").selectExpr("request_url", "cast(t as timestamp_ntz) fetched_at", "html")
    for name, df in (("items", items), ("pages", pages)):
        df.coalesce(1).write.parquet(str(tmp_path / name))
    stream_of = lambda name, df: rocks.readStream.schema(df.schema).parquet(str(tmp_path / name))
    joined = extractor.joined_feed(stream_of("items", items), stream_of("pages", pages))
    query = joined.select("item_id", "html").writeStream.format("memory").queryName("joined").trigger(availableNow=True).start()
    query.awaitTermination(120)
    # u2 was fetched too late, u3 before its item
    assert [(r.item_id, r.html) for r in rocks.table("joined").collect()] == [(1, "x")]
    closed = pagekeys.closed_redirects(rocks.createDataFrame([("u1", "u9"), ("u9", "u10")], "request_url string, response_url string"))
    known = extractor.resolved_stream(stream_of("pages", pages), closed, "request_url")
    query = known.writeStream.format("memory").queryName("resolved").trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert {(r.request_url, r.html) for r in rocks.table("resolved").collect()} == {("u10", "x"), ("u2", "y"), ("u3", "z")}


def test_similarity_hash_joins_blocks_that_differ_a_little(spark):
    rows = [(k, k, f"http://site.org/{k}", f"<p>Subscribe to our weekly letter of all the news from the region and beyond, number {word}</p><p>story {word * 9}</p>") for k, word in enumerate(["one", "two", "six", "ten", "four", "five"], 1)]
    pages = pagekeys.with_page_key(spark.createDataFrame(rows, "page_id long, seq long, url string, html string"), title=F.lit("t"))
    exact, similar = (C.classify(B.tokenised_once(pages, h), C.STRICT_DOMAIN) for h in (H.block_hash, B.similar_hash(8)))
    assert exact.where("is_content").count() == 12
    assert {(r.page_id, r.block_no) for r in similar.where("not is_content").collect()} >= {(k, 0) for k in (4, 5, 6)} and similar.where("block_no = 1 and is_content").count() >= 5


def test_learned_rules_keep_what_tells_pages_apart(spark):
    page = lambda k, q, t: (k, k, f"http://s.org/show?{q}", f"<title>{t}</title><p>x</p>")
    pages = spark.createDataFrame([page(1, "id=1&from=a", "A"), page(2, "id=2&from=a", "B"), page(3, "id=1&from=b", "A"), page(4, "id=2&from=b", "B")], "page_id long, seq long, url string, html string")
    rules = pagekeys.learned_rules(pages.where("page_id <> 3 and page_id <> 4"))
    assert [(r.pattern, r.retain) for r in rules] == [("://s\\.org([:/?#]|$)", ("id",))]
    assert pagekeys.unique_pages(pages, U.Scheme(rules=rules)).count() == 2 and pagekeys.unique_pages(pages, U.Scheme()).count() == 1


def test_chunked_rankings_equal_plain_ones(spark, sf_dir):
    pages = unique(spark, sf_dir)
    branches = trie.branch(pages)
    plain = trie.arrival_rank(branches, ["node"], "n", 10**6)
    for chunk in (1, 7):
        assert trie.arrival_rank(branches, ["node"], "n", chunk).exceptAll(plain.select(*trie.arrival_rank(branches, ["node"], "n", chunk).columns)).count() == 0
    a = spark.createDataFrame([(k, 10 * k) for k in range(40)], "id long, t long")
    b = spark.createDataFrame([(35, "x"), (130, "y"), (131, None), (290, "z")], "t long, v string")
    want = {k: None if 10 * k < 35 else "x" if 10 * k < 130 else "y" if 10 * k < 290 else "z" for k in range(40)}
    for width in (1, 25, 1000):
        assert {r.id: r.v for r in relops.asof_join(a, b, "t", "v", width=width).collect()} == want


def test_regions_by_tags_classes_and_marks(spark):
    html = '<div class="top-menu"><a href="x">Home</a></div><aside class="sponsor box"><p>Buy</p></aside><article><p>Story © 2</p></article><div id="legal"><p>Terms</p></div><p>© Us</p><div><p>Rest</p></div>'
    rows = B.regions(spark.createDataFrame([(1, html)], "page_id long, html string")).orderBy("block_no").collect()
    assert [(r.text, r.region) for r in rows] == [("Home", "nav"), ("Buy", "ad"), ("Story © 2", "article"), ("Terms", "footer"), ("© Us", "footer"), ("Rest", "other")]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_no_text_among_the_counters(spark, sf_dir):
    """Texts meet their decisions by page; what is dealt by node or hash has no text, and the root is no window."""
    pages = B.tokenised_once(unique(spark, sf_dir))
    plan = plan_of(C.classify(pages))
    dealt = [line for line in plan.splitlines() if "Exchange hashpartitioning(" in line]
    assert dealt and all("node#" in line or "page_id#" in line or " h#" in line or "(h#" in line for line in dealt)
    assert plan.count("texts#") and "html#" not in plan
