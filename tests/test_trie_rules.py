"""Trie and rules: the worked site, plans against each other and against a plain Python trie, invariants, plans' shape."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

import reference
from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.operators import classify as C
from pagestream.operators import trie
from pagestream.operators.blocks import block_sets, hashed_blocks, parse_blocks, to_blocks
from pagestream.operators.pagekeys import unique_pages, with_page_key
from pagestream.operators.retention import Bounds, classify_bounded, life_intervals
from pagestream.queries import unique
from pagestream.sources.tables import load


def site(spark, pages):
    """Pages (seq, path, blocks) of one domain."""
    rows = [(k, k, f"http://site.org{path}", "".join(f"<p>{b}</p>" for b in blocks)) for k, path, blocks in pages]
    df = spark.createDataFrame(rows, "page_id long, seq long, url string, html string")
    return with_page_key(df, title=F.lit("t"))


WORKED = [(1, "/a/1", "N P X"), (2, "/a/2", "N Q X"), (3, "/b/1", "N R"), (4, "/a/3", "N Q Q S"), (5, "/b/2", "N Q T")]


def kept(df):
    out = {}
    for r in df.orderBy("page_id", "block_no").collect():
        out.setdefault(r.page_id, "")
        out[r.page_id] += r.text if r.is_content else ""
    return out


@pytest.mark.parametrize("plan", ["replay", "index"])
def test_worked_site(spark, plan):
    pages = site(spark, [(k, p, b.split()) for k, p, b in WORKED])
    rule = C.Rule(n_min=2)
    assert kept(C.classify(pages, rule, plan)) == {1: "NPX", 2: "Q", 3: "R", 4: "S", 5: "QT"}
    assert kept(C.classify(pages, C.STRICT_DOMAIN, plan))[5] == "T"
    relaxed = kept(C.classify(pages, C.relaxed(4, "domain"), plan))
    assert relaxed[5] == "T" and relaxed[4] == "S"
    assert kept(C.classify(pages, rule, "final"))[1] == "P" if plan == "replay" else True


def test_support_equal_and_above(spark):
    pages = site(spark, [(k, f"/a/{k}", ["N"]) for k in range(1, 5)])
    level = {r.page_id: r.level for r in C.choose_node(trie.support_at_arrival(trie.branch(pages)), C.Rule(n_min=3)).collect()}
    above = {r.page_id: r.level for r in C.choose_node(trie.support_at_arrival(trie.branch(pages)), C.strict_support(3)).collect()}
    assert level == {1: 0, 2: 0, 3: 3, 4: 3} and above == {1: 0, 2: 0, 3: 0, 4: 3}


def as_rows(spark, sf_dir, labels=2):
    pages = unique(spark, sf_dir, labels)
    blocks = {}
    for r in hashed_blocks(pages).orderBy("page_id", "block_no").collect():
        blocks.setdefault(r.page_id, []).append(r.h)
    meta = pages.select("page_id", "domain", "host", U.path_of(F.col("page_key")).alias("path")).orderBy("page_id").collect()
    return pages, [(r.page_id, r.domain, r.host, r.path, blocks.get(r.page_id, [])) for r in meta]


RULES = [C.STRICT, C.strict_support(20), C.STRICT_DOMAIN, C.relaxed(50), C.relaxed(50, "domain"), C.ROOT_ONLY, C.Rule(n_min=1, c_max=0)]


@pytest.mark.parametrize("rule", RULES, ids=lambda r: r.name + str(r.n_min))
def test_plans_equal_the_plain_trie(spark, rule):
    pages, rows = as_rows(spark, "/root/testdata/sf0.01")
    want = {p: flags for p, _, flags in reference.classify(rows, rule)}
    for plan in ("replay", "index"):
        got = {}
        for r in C.classify(pages, rule, plan).orderBy("page_id", "block_no").collect():
            got.setdefault(r.page_id, []).append(r.is_content)
        assert got == want, plan


def test_invariants(spark, sf_dir):
    pages = unique(spark, sf_dir)
    branches, sets = trie.branch(pages), block_sets(pages)
    support = {(r.level, r.node): r.n_s for r in trie.node_support(branches).collect()}
    assert sum(n for (level, _), n in support.items() if level == 0) == pages.count() == sum(n for (level, _), n in support.items() if level == 99)
    over = trie.node_blocks(branches, sets).join(trie.node_support(branches).select("node", "n_s"), "node").where("c > n_s")
    assert over.count() == 0
    assert C.classify(pages, C.Rule(c_max=0)).where("is_content").count() == 0
    strict = C.classify(pages).where("is_content").select("page_id", "block_no")
    loose = C.classify(pages, C.Rule(c_max=2)).where("is_content").select("page_id", "block_no")
    assert strict.subtract(loose).count() == 0 and loose.count() > strict.count()


def test_bounds(spark):
    pages, rows = as_rows(spark, "/root/testdata/sf0.01")
    timed = pages.withColumn("ts", (F.lit("2024-01-01").cast("timestamp") + F.make_dt_interval(hours=F.col("seq").cast("int"))).cast("timestamp_ntz"))
    endless = classify_bounded(timed, Bounds(10**6, 10**4, 10**6))
    assert endless.select("page_id", "block_no", "is_content").exceptAll(C.classify(timed).select("page_id", "block_no", "is_content")).count() == 0
    b = Bounds(30, 1.5, 8)
    got = {r.page_id: r.seq_out for r in life_intervals(timed, b).collect()}
    held, want = {}, {r[0]: None for r in rows}
    for page_id, domain, *_ in rows:
        h = held.setdefault(domain, [])
        h.append(page_id)
        while len(h) > b.cap or (len(h) > b.floor and page_id - h[0] > b.age_days * 24):
            want[h.pop(0)] = page_id
    assert got == want


def test_saved_trie(spark, sf_dir, tmp_path):
    pages = unique(spark, sf_dir)
    trie.save_trie(trie.branch(pages), block_sets(pages), str(tmp_path / "t"), buckets=4)
    frozen = trie.load_trie(spark, str(tmp_path / "t"))
    a = C.classify(pages, plan="frozen", frozen=frozen).select("page_id", "block_no", "c", "is_content")
    assert a.exceptAll(C.classify(pages, plan="final").select("page_id", "block_no", "c", "is_content")).count() == 0
    halves = [pages.where(f"page_id % 2 = {k}") for k in (0, 1)]
    merged = trie.merge_tries(*(trie.node_blocks(trie.branch(p), block_sets(p)) for p in halves))
    assert merged.exceptAll(trie.node_blocks(trie.branch(pages), block_sets(pages)).select(*merged.columns)).count() == 0


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plan_shapes(spark, sf_dir):
    branches = trie.branch(unique(spark, sf_dir))
    assert "WindowGroupLimit" in plan_of(trie.kth_arrival(branches, ["node"], 5))
    keys = plan_of(unique_pages(load(spark, sf_dir, "pages").withColumn("seq", F.col("page_id"))).select("page_id"))
    assert all("html" not in line for line in keys.splitlines() if "Exchange hashpartitioning" in line)
    scan = plan_of(load(spark, sf_dir, "pages").select("page_id").where("page_id > 3"))
    assert "PushedFilters" in scan and "html" not in scan


def test_blocks_of_awkward_pages(spark):
    html = '<!DOCTYPE html><title>A &amp; B</title><script>var t="</p>";</script><p>one <b>b</b>old<br>x &lt;i&gt; y<p>12 34</p><!-- <p>no</p> --><p>one <a href="q">b</a>old</p>'
    pages = spark.createDataFrame([(1, html), (2, ""), (3, None)], "page_id long, html string")
    assert [r.text for r in to_blocks(pages).orderBy("block_no").collect()] == ["A & B", "one bold", "x <i> y", "12 34", "one bold"]
    assert [r.text for r in parse_blocks(pages).orderBy("block_no").collect()] == ["A & B", "one bold", "x <i> y", "12 34", "one bold"]
    hashes = [r.h for r in hashed_blocks(pages).orderBy("block_no").collect()]
    assert hashes[1] == hashes[4] and len(hashed_blocks(pages, drop_empty=True).collect()) == 4
    assert {r.page_id: len(r.hashes or []) for r in block_sets(pages).collect()}[1] == 4


def test_parser_equals_expressions_on_all_pages(spark):
    pages = load(spark, "/root/testdata/sf0.01", "pages")
    a, b = to_blocks(pages), parse_blocks(pages).select("page_id", "block_no", "text")
    assert a.exceptAll(b).count() == 0 and a.count() == b.count()


def test_page_keys(spark):
    rules = (U.Rule(1, "://a\\.site\\.org", ("id",)), U.Rule(2, "://a\\.site\\.org/x", ("ref", "_cid_")))
    rows = [(1, "https://A.site.org/x?ref=2&id=%7e1#f"), (2, "https://a.site.org/x?id=~1&ref=9"), (3, "http://b.site.co.uk/y?id=3"), (4, "nonsense")]
    df = spark.createDataFrame(rows, "page_id long, url string")

    def keys(scheme):
        return {r.page_id: (r.domain, r.page_key) for r in with_page_key(df, scheme, title=F.lit("T")).collect()}

    first = keys(U.Scheme(rules=rules, suffixes=("co.uk",)))
    assert first[2][1] == "https://a.site.org/x?id=~1" and first[3] == ("site.co.uk", "http://b.site.co.uk/y") and first[4][0] is None
    union = keys(U.Scheme(rules=rules, multi="union"))
    assert union[2][1].startswith("https://a.site.org/x?_cid_=") and union[2][1].endswith("&id=~1&ref=9")
    assert keys(U.Scheme(rules=rules, multi="successive"))[2][1] == "https://a.site.org/x"
    assert keys(U.Scheme(keep_scheme=False))[3][1] == "b.site.co.uk/y" and keys(U.Scheme(domain_labels=3))[3][0] == "site.co.uk"
    again = df.select(H.norm(F.lit("A-b 1 É")).alias("n")).first().n
    assert again == "abé"
