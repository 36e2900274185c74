"""Queries over all rows against their DuckDB oracles."""

from __future__ import annotations

import collections
import re
import time

import duckdb
import pytest
from pyspark.sql import DataFrameWriter
from pyspark.sql import functions as F

from pagestream import queries, queries_relational
from pagestream.functions import lcs as L
from pagestream.operators import blocks as B
from pagestream.operators import classify as C
from pagestream.operators import metrics, relops
from pagestream.operators.baselines import domscore, ngram, shallow, stopctx
from pagestream.operators.features import block_features
from pagestream.plans import workloads
from pagestream.sources.tables import load
from pagestream.storage import BRIEF, saved
from test_oracles import duck
from test_oracles import test_query_equals_oracle as equals_oracle

assert duck and queries_relational


def test_every_query_vector_is_answered(spark, duck, sf_dir):
    equals_oracle(spark, duck, sf_dir, "q_cosine_topk")
    want = {r[0] for r in duck.execute("SELECT vec_id FROM embeddings WHERE vec_id % 20 = 0").fetchall()}
    rows = queries_relational._cosine_every_20(spark, sf_dir, block=7).collect()
    whole = queries.QUERIES["q_cosine_topk"](spark, sf_dir).collect()
    assert {r.q for r in rows} == want and len(rows) == 3 * len(want) and sorted(rows) == sorted(whole)


@pytest.mark.parametrize("name", ["q_filter_lang", "q_full_diff", "q_interval_join"])
def test_every_row_is_read(spark, duck, sf_dir, name):
    equals_oracle(spark, duck, sf_dir, name)


def test_no_page_id_is_left_out(spark, duck, tmp_path):
    """Pages beyond the ids of the small tables, and ids not divisible by 10, are answered."""
    rows = [(i, f"http://a{i % 2}.x.org/{'de' if i % 3 else 'en'}/{i}", "<p>t</p>") for i in (1, 2, 7, 2500, 2501, 90001)]
    spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    got = {r.page_id for r in queries.QUERIES["q_filter_lang"](spark, str(tmp_path)).collect()}
    assert got == {i for i, u, _ in rows if "/de/" in u}


def test_references_without_a_semicolon_stay(spark, duck, tmp_path):
    """Cut references, those the engine does not list and blanks that SQL takes for text are the same for parser and SQL."""
    pages = ["<p>cut &amp", "<p>a &copy b &amp;amp; &lt;i&gt; &eacute; &#65;</p>", "<p>x  y &nbsp; z</p><p> </p>", "<p class='a&amp;b'>k<a href='?a&amp=b'>l &l</a>t;</p>"]
    spark.createDataFrame([(k, f"http://a.org/{k}", h) for k, h in enumerate(pages)], "page_id long, url string, html string").coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    own = duckdb.connect()
    own.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages.parquet/*.parquet')")
    for name in ("q_blocks_parsed", "q_udtf_blocks"):
        equals_oracle(spark, own, str(tmp_path), name)


def test_salted_join_repeats_rows_of_hot_keys_only(spark):
    """No side is broadcast after its rows were repeated, and a hot key meets all its rows."""
    left = spark.range(3000).select(F.when(F.col("id") < 2000, 1).otherwise(F.col("id")).alias("k"), F.col("id").alias("v"))
    right = spark.range(4000).select(F.col("id").alias("k"), (F.col("id") * 2).alias("w")).unionByName(spark.createDataFrame([(1, -1), (None, 0)], "k long, w long"))
    out = relops.salted_join(left, right, "k", limit=100)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert not any("BroadcastHashJoin" in line and "_s#" in line for line in plan.splitlines()) and "SortMergeJoin" in plan
    assert sorted(out.collect()) == sorted(left.join(right, "k").collect()) and out.columns == ["k", "v", "w"]


def test_similarity_hashes_of_long_blocks(spark):
    """The majority of each bit of Spark's own hashes; time in proportion to the text."""
    texts = ["", "ab", "Ünder the 12 trees", "abcd efgh ijkl " * 4_000]
    runs = spark.createDataFrame([(k, norm[i : i + 4]) for k, t in enumerate(texts[:3]) for norm in ["".join(c for c in t if c.isalpha()).lower()] for i in range(max(len(norm) - 4, 0) + 1)], "k int, run string")
    got = [r.s for r in spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "k int, t string").select("k", B.simhash(F.col("t")).alias("s")).orderBy("k").collect()]
    hashes = collections.defaultdict(list)
    for r in runs.select("k", F.xxhash64("run").alias("h")).collect():
        hashes[r.k].append(r.h & (1 << 64) - 1)
    for k, hs in hashes.items():
        want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))
        assert got[k] & (1 << 64) - 1 == want
    assert got[3] == B.simhash_of("abcdefghijkl" * 4_000)


def test_recursion_reads_a_table(spark, duck, sf_dir):
    equals_oracle(spark, duck, sf_dir, "q_recursive")
    rows = queries.QUERIES["q_recursive"](spark, sf_dir)
    assert "lineitem.parquet" in " ".join(rows.inputFiles())
    assert max(r.lines for r in rows.collect()) == spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()


def test_common_bags_need_no_row_for_a_word(spark):
    gold = spark.createDataFrame([(1, "a b b c"), (2, "x"), (3, "")], "page_id long, gold string")
    out = metrics.score_bags(spark.createDataFrame([(1, "b a b b d"), (3, "")], "page_id long, text string"), gold)
    assert {r.page_id: (r.n_gold, r.n_out, r.common) for r in out.collect()} == {1: (4, 5, 3), 2: (1, 0, 0), 3: (0, 0, 0)}
    assert "Generate explode" not in out._jdf.queryExecution().executedPlan().toString()


def test_counts_and_scores_need_no_row_for_a_gram_or_word(spark, sf_dir):
    """Training texts become no rows of grams or words, and model and decisions are those of the exploded form."""
    texts = spark.createDataFrame([("ab  cd", True), ("xx", False), (None, False), ("Ünd 12.", False), ("ab cd😀e", False)], "text string, clean boolean")
    for lexical in (True, False):
        model = ngram.train_ngrams(texts, lexical=lexical)
        assert "Generate explode" not in model._jdf.queryExecution().executedPlan().toString()
        rows = texts.select("clean", F.explode(ngram.grams(ngram.prepared(F.col("text"), lexical))).alias("gram")).where("gram not like '?%'")
        plain = rows.groupBy("gram").agg(F.count_if("clean").alias("c"), F.count_if(~F.col("clean")).alias("d"))
        counted = ngram.count_grams(texts, lexical=lexical)
        assert sorted(counted.collect()) == sorted(plain.collect())
        if lexical:
            assert sorted(ngram.shaped(counted).collect()) == sorted(ngram.count_grams(texts, lexical=False).collect())
        blocks = spark.createDataFrame([(1, 0, "ab cd"), (1, 1, "Und 34."), (2, 0, "x"), (2, 1, "qqqq"), (2, 2, "")], "page_id long, block_no int, text string")
        want = {(r.page_id, r.block_no): r.is_content for r in ngram.ngram_score(blocks, model, lexical=lexical).collect()}
        for held in (0, ngram.HELD):
            got = ngram.with_ngrams(blocks, model, lexical, held=held)
            assert {(r.page_id, r.block_no): r.is_content for r in got.collect()} == want
    assert "Generate explode" not in stopctx.stop_lists(load(spark, sf_dir, "documents"))._jdf.queryExecution().executedPlan().toString()


def test_tree_scores_do_not_depend_on_where_nodes_come_from(spark):
    """Groups over a union stay whole when its parts are dealt unlike by adaptive plans."""
    pages = saved(load(spark, "/root/testdata/sf0.01", "pages").limit(60))
    nodes = B.dom_nodes(pages)
    assert sorted(domscore.domscore(saved(nodes)).collect()) == sorted(domscore.domscore(nodes).collect())


def test_pages_are_scored_within_their_rows(spark):
    """Texts of a page are not repeated for each output, and scores are those of the plain form."""
    rows = [(1, "a b c", ["x y", "a b", "c"], [0, 1, 3], ["a"]), (2, "", [], [], None), (3, None, ["z", None], [2, None], ["", None])]
    pages = spark.createDataFrame(rows, "page_id long, gold string, texts array<string>, bits array<int>, more array<string>")
    groups = [("texts", "bits", ("p", "q")), ("more", None, ("r",))]
    got = metrics.score_pages(pages, groups)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert all("gold#" not in line and "texts#" not in line for line in plan.splitlines() if "Generate posexplode" in line)
    gold = pages.select("page_id", "gold")
    outputs = {"p": [(1, "a b\nc"), (2, "")], "q": [(1, "c"), (3, "z")], "r": [(1, "a"), (3, "")]}
    columns = ["page_id", "n_gold", "n_out", "common", "recall", "precision", "f1"]
    for name, texts in outputs.items():
        plain = metrics.score(spark.createDataFrame(texts, "page_id long, text string"), gold)
        assert sorted(got.where(F.col("method") == name).select(columns).collect()) == sorted(plain.select(columns).collect())


def test_subsequences_are_found_in_one_pass():
    page = [f"w{k}" for k in range(60_000)]
    assert L.lcs_len(page[::2], ["nav", *page, "end"]) == 30_000
    assert L.lcs_len([*page[::2], "own"], ["nav", *page[::3]]) == 10_000


def test_many_rules_at_once_equal_the_plain_sweep(spark):
    """Bits of kept blocks for some pages, of all rules, are the decisions of the sweep over all pages."""
    pages = saved(workloads.stream(spark, "/root/testdata/sf0.01"))
    rules = (*workloads.RULES, C.ROOT_ONLY, C.Rule("never", c_max=0))
    got = C.kept_bits(pages, rules, pages.where("page_id % 3 = 0").select("page_id")).select("page_id", F.posexplode("bits").alias("block_no", "bits"))
    want = C.sweep(pages, list(rules)).where("page_id % 3 = 0")
    name = F.create_map(*(F.lit(x) for k, r in enumerate(rules) for x in (r.name, k)))
    both = want.join(got, ["page_id", "block_no"], "full")
    assert both.where(~F.col("is_content").eqNullSafe(F.getbit("bits", name[F.col("rule")]) == 1)).count() == 0
    assert both.select("page_id").distinct().count() == 84 == got.select("page_id").distinct().count()


def test_comparison_writes_and_keeps_texts_once(spark, monkeypatch):
    """Only the table of pages holds texts, no shuffle file outlives its query, and scores are those of the plain extractors."""
    sf_dir, texts, write = "/root/testdata/sf0.01", [], DataFrameWriter.parquet

    def spied(self, *args, **more):
        texts.extend(c for c in ("html", "text", "texts", "blocks", "gold", "cut") if c in self._df.columns)
        return write(self, *args, **more)

    def shuffles():
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {n for k in range(files.size()) if (n := files.apply(k).getName()).startswith("shuffle_") and n.endswith(".data")}

    before = shuffles()
    with monkeypatch.context() as m:
        m.setattr(DataFrameWriter, "parquet", spied)
        scores = workloads.compare(spark, sf_dir, warm=True)
    assert texts == ["html"]
    until = time.time() + 20
    while (left := shuffles() - before) and time.time() < until:
        time.sleep(0.5)
    assert not left and spark.conf.get(BRIEF) != "true"
    test = saved(workloads.stream(spark, sf_dir).where(F.col("seq") >= workloads.split_at(spark, sf_dir)))
    gold, nodes = saved(workloads.gold_of(spark, sf_dir, test)), saved(B.dom_nodes(test))
    plain = {v.name: domscore.domscore(nodes, v) for v in workloads.ON_TREES}
    plain[workloads.SENTENCES] = C.extract_text(shallow.sentences(block_features(test), shallow.titles_of(test)))
    for name, output in plain.items():
        columns = ["page_id", "seq", "domain", "n_gold", "n_out", "common", "f1"]
        assert sorted(scores.where(F.col("method") == name).select(columns).collect()) == sorted(metrics.score(output, gold).select(columns).collect())


def test_trees_are_scored_within_their_rows(spark):
    """The nodes that every variant keeps are those of the plain form, and no row is dealt or joined."""
    prose = "A long sentence, with commas, that goes on for quite a while, so that it counts as prose. "
    hand = [
        f"<div class='content'><p>{prose * 2}</p><ul><li>{prose}</li></ul><ol><li>a, b, c, d, e, f, g, h, i, j, k, l</li></ol></div><p>{prose}</p><div class='Ad&#10;'><p>{prose}</p></div>",
        f"<table><tr><td>{prose}<td><a href='x'>{prose}</a><p>{prose}<p>{prose * 5}</table><blockquote>{prose}</blockquote>",
        f"{prose}<pre>{prose * 4}</pre><h1 id='main'>x<p>{prose}</p></h1>",
        "<p>short</p><div>no paragraph at all</div>",
        "",
        None,
    ]
    given = load(spark, "/root/testdata/sf0.01", "pages").select("page_id", "html").limit(120)
    pages = saved(given.unionByName(spark.createDataFrame([(-1 - k, html) for k, html in enumerate(hand)], "page_id long, html string")))
    variants = [*workloads.ON_TREES, domscore.Variant("c", 1, 0.0, True)]
    got = pages.select("page_id", domscore.node_bits(F.col("html"), variants).alias("t"))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Join" not in plan
    rows = {r.page_id: r.t for r in got.collect()}
    nodes = saved(B.dom_nodes(pages))
    texts = {(r.page_id, r.node): r.text for r in nodes.collect()}
    assert texts == {(i, node): text for i, t in rows.items() for node, text in enumerate(t.texts)}
    for k, variant in enumerate(variants):
        want = {(r.page_id, r.node) for r in domscore.kept_nodes(nodes, variant).collect()}
        assert want == {(i, node) for i, t in rows.items() for node, bits in enumerate(t.bits) if bits >> k & 1}


def test_comparison_plans_are_small(spark, monkeypatch):
    """No query of the comparison is one that the driver plans anew, after each of its stages, over dozens of joins."""
    joins, write = [], DataFrameWriter.parquet

    def spied(self, *args, **more):
        joins.append(len(re.findall("[+:]- .*Join", self._df._jdf.queryExecution().optimizedPlan().toString())))
        return write(self, *args, **more)

    monkeypatch.setattr(DataFrameWriter, "parquet", spied)
    workloads.compare(spark, "/root/testdata/sf0.001")
    assert max(joins) <= 12, joins


def test_stop_lists_do_not_depend_on_what_a_task_holds(spark):
    documents = spark.createDataFrame([("en" if k % 3 else None, " ".join(f"w{j}" for j in range(k % 17))) for k in range(300)], "lang string, text string")
    assert sorted(stopctx.stop_lists(documents, 5, held=3).collect(), key=repr) == sorted(stopctx.stop_lists(documents, 5).collect(), key=repr)
