"""The experiments on the derived streams."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.operators import blocks as B
from pagestream.operators import classify as C
from pagestream.operators import metrics, pagekeys, retention
from pagestream.operators.baselines import domscore, ngram, related, shallow, stopctx
from pagestream.operators.features import block_features, featured_texts
from pagestream.plans import tuning
from pagestream.session import prepare
from pagestream.sources import streams
from pagestream.sources.tables import load
from pagestream.storage import alone, brief_shuffles, saved, scratch

#: Grids of N: as published, and scaled to the given tables.
GRID, SMALL_GRID = tuple(range(100, 1001, 100)), tuple(range(5, 51, 5))
#: The language in a page's address.
LANG = "/(en|de|fr|es)/[0-9]"


def stream(spark: SparkSession, sf_dir: str, labels: int = 2) -> DataFrame:
    """Unique pages with order and time."""
    return pagekeys.unique_pages(streams.page_stream(spark, sf_dir), U.Scheme(domain_labels=labels))


def stream_once(spark: SparkSession, sf_dir: str, labels: int = 2) -> DataFrame:
    """`stream` without its clock: pages are dealt, keyed and written once, and later copies are found by their keys alone."""
    keyed = pagekeys.with_page_key(dealt(streams.page_stream(spark, sf_dir).drop("ts")), U.Scheme(domain_labels=labels)).where("domain is not null")
    keyed = saved(keyed, codec="zstd")
    first = saved(pagekeys.dedup_first(keyed.drop("url", "html")).select("page_id"), narrow=True)
    n = first.count()
    unique = keyed.join(streams.small(first, n), "page_id", "left_semi")
    return unique if n <= streams.HELD else saved(unique, codec="zstd")


def split_at(spark: SparkSession, sf_dir: str, share: float = streams.TUNING_SHARE) -> int:
    """The sequence number at which testing begins."""
    return int(load(spark, sf_dir, "pages").count() * share)


def funnel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Duplicates found by each step of the key, over the feed log."""
    return pagekeys.dup_funnel(streams.feed_items(spark, sf_dir), streams.redirects(spark, sf_dir))


def gold_of(spark: SparkSession, sf_dir: str, pages: DataFrame, rate: float = 1.0, unique_only: bool = False) -> DataFrame:
    """Gold texts of pages in the annotated windows, sampled by the md5 of the id."""
    gold = streams.gold(spark, sf_dir).where("in_gold")
    gold = gold.where("unique_gold") if unique_only else gold
    if rate < 1:
        gold = gold.where(F.conv(F.substring(F.md5(F.col("page_id").cast("string")), 1, 8), 16, 10).cast("long") < int(rate * 2**32))
    return gold.join(streams.small(pages.select("page_id", "domain"), load(spark, sf_dir, "pages").count()), "page_id")


def per_domain_curve(spark: SparkSession, sf_dir: str, labels: int = 3, rule: C.Rule = C.STRICT, bags: bool = False) -> DataFrame:
    """Running mean F1 of a rule over the whole stream, at the gold pages of each domain."""
    pages = stream(spark, sf_dir, labels)
    score = metrics.score_bags if bags else metrics.score
    return metrics.running_mean(score(C.extract_text(C.classify(pages, rule)), gold_of(spark, sf_dir, pages)), by=("domain",))


def tuned(spark: SparkSession, sf_dir: str, grid: tuple[int, ...] = SMALL_GRID, labels: int = 2, bags: bool = False) -> DataFrame:
    """The best N of each parametric family on the tuning prefix."""
    cut = split_at(spark, sf_dir)
    pages = stream(spark, sf_dir, labels).where(F.col("seq") < cut)
    return tuning.tune(tuning.sweep_scores(pages, gold_of(spark, sf_dir, pages), tuning.families(list(grid)), bags))


def ngram_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(text, clean): prose of documents that no page shows, and template of the first pages."""
    cut = split_at(spark, sf_dir)
    shown = load(spark, sf_dir, "pages").select(streams.doc_id_of(F.col("url")).alias("doc_id"))
    shown = streams.small(shown, shown.count())
    clean = load(spark, sf_dir, "documents").join(shown, "doc_id", "left_anti").select("text", F.lit(True).alias("clean"))
    early = load(spark, sf_dir, "pages").where(F.col("page_id") < cut)
    html = F.regexp_replace("html", "(?is)<article>.*</article>", "")
    dirty = B.to_blocks(early.select("page_id", html.alias("html"))).select("text", F.lit(False).alias("clean"))
    return clean.unionByName(dirty)


def page_langs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, lang from the address."""
    return load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", LANG, 1).alias("lang"))


#: The control and the extractors that decide on blocks, and those that score document trees.
ON_BLOCKS = ("keep_all", "shallow_tree", "shallow_news", "shallow_largest", "shallow_words", "stopctx", "ngram_lex", "ngram_nonlex")
SENTENCES, ON_TREES = "shallow_sentences", (domscore.A, domscore.B)
BASELINES = (*ON_BLOCKS, SENTENCES, *(v.name for v in ON_TREES))
#: The features that the extractors of `ON_BLOCKS` compare.
NUMBERS = ("words", "chars", "link_density", "text_density", "stop_share")


def baseline_bits(spark: SparkSession, sf_dir: str, pages: DataFrame) -> DataFrame:
    """page_id, kept: a set of bits for each block of `featured_texts`; bit k says that extractor k of `ON_BLOCKS` keeps it.

    What is asked of texts is asked where they lie; numbers alone are dealt by page, once for all extractors.
    """
    texts = ngram_texts(spark, sf_dir)
    counted = saved(ngram.count_grams(texts))
    models = {True: saved(ngram.model_of(counted)), False: saved(ngram.model_of(ngram.shaped(counted)))}
    lang, title = F.regexp_extract("url", LANG, 1).alias("lang"), H.title_of(F.col("html")).alias("title")
    features = block_features(pages.select("page_id", "html", lang, title), ("lang", "title"))
    for lexical, model in models.items():
        features = ngram.with_ngrams(features, model, lexical, name="ngram_lex" if lexical else "ngram_nonlex")
    rows = stopctx.stop_share(features, None, stopctx.stop_lists(load(spark, sf_dir, "documents")))
    rows = shallow.with_marks(rows).withColumn("rights", F.col("text").contains("©"))
    rows = dealt(rows.select("page_id", "block_no", *NUMBERS, "marker", "titled", "rights", "ngram_lex", "ngram_nonlex"))
    rows = shallow.with_word_counts(shallow.with_tree(rows, name="shallow_tree"), name="shallow_words").withColumn("keep_all", F.lit(True))
    rows = shallow.with_largest(shallow.with_news(rows, name="shallow_news"), name="shallow_largest")
    rows = stopctx.with_context(rows, name="stopctx")
    bits = sum((F.when(F.col(k), 1 << i).otherwise(0) for i, k in enumerate(ON_BLOCKS)), F.lit(0))
    of_page = rows.groupBy("page_id").agg(F.sort_array(F.collect_list(F.struct("block_no", bits.alias("kept")))).alias("b"))
    return of_page.select("page_id", F.col("b.kept").alias("kept"))


def hashed(pages: DataFrame) -> DataFrame:
    """Keys of pages and the hashes of their blocks, without texts."""
    return B.with_blocks(pages).select("page_id", "seq", "host", "domain", "page_key", "hashes")


def dealt(rows: DataFrame) -> DataFrame:
    """`rows` dealt by page to all shuffle partitions, also if few bytes are to cost much time."""
    return rows.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), "page_id")


#: The rules compared, with N scaled to the given tables, and with the published N.
RULES = (C.STRICT, C.strict_support(20), C.STRICT_DOMAIN, C.relaxed(100), C.relaxed(100, "domain"))
PUBLISHED = (C.STRICT, C.strict_support(100), C.STRICT_DOMAIN, C.relaxed(500), C.relaxed(500, "domain"))


def rule_texts(pages: DataFrame, rules: tuple[C.Rule, ...] = RULES) -> dict[str, DataFrame]:
    """Extracted texts under each rule; counts are made once for all."""
    texts = saved(tuning.swept_texts(pages, list(rules)))
    return {r.name: texts.where(F.col("rule") == r.name).select("page_id", "text") for r in rules}


def compare(spark: SparkSession, sf_dir: str, labels: int = 2, rules: tuple[C.Rule, ...] | None = RULES, warm: bool = False, unique_only: bool = False, bags: bool = False, baselines: tuple[str, ...] | None = None) -> DataFrame:
    """Scores of all rules and baselines on the test part: method, page_id, seq, f1 and the rest; written once.

    Rules and extractors give sets of bits; html and gold text move once, to meet them, and texts are made again in the page's row.

    A cold trie sees test pages only; a warm one has seen the tuning pages too. Without `rules`, those with the
    N that is best on the tuning part are run. `baselines` names the comparison extractors, or all are run.
    """
    if rules is None:
        rules = tuning.tuned_rules(tuned(spark, sf_dir, labels=labels))
    cut = split_at(spark, sf_dir)
    prepare(spark)
    with scratch(spark) as keep, brief_shuffles(spark):
        pages = stream_once(spark, sf_dir, labels)  # unique pages serve every method
        test = pages.where(F.col("seq") >= cut)
        gold = gold_of(spark, sf_dir, test, unique_only=unique_only)
        asked = saved(gold.select("page_id").distinct(), narrow=True)
        shown = test.join(streams.small(asked, asked.count()), "page_id", "left_semi")  # extractors look at one page at a time
        bits = alone(spark, lambda: C.kept_bits(saved(hashed(pages if warm else test), codec="zstd"), rules, asked))
        kept = alone(spark, lambda: baseline_bits(spark, sf_dir, shown))
        html, groups = F.col("html"), [("texts", "bits", tuple(r.name for r in rules)), ("blocks", "kept", ON_BLOCKS), ("cut", None, (SENTENCES,))]
        made = [H.block_texts(html).alias("texts"), "bits", featured_texts(html).alias("blocks"), "kept"]
        news = F.lit(1 << ON_BLOCKS.index("shallow_news"))
        derived = {"cut": F.zip_with("blocks", "kept", lambda t, k: F.when(k.bitwiseAND(news) != 0, shallow.up_to_sentence(t)))}
        rows = dealt(gold).join(shown.select("page_id", "html"), "page_id", "left").join(bits, "page_id", "left").join(kept, "page_id", "left")
        if trees := [v for v in ON_TREES if v.name in (baselines or BASELINES)]:
            made.append(domscore.node_bits(html, trees).alias("tree"))
            derived |= {"nodes": F.col("tree.texts"), "of_node": F.col("tree.bits")}
            groups.append(("nodes", "of_node", tuple(v.name for v in trees)))
        scores = metrics.score_pages(rows.select(*gold.columns, *made).withColumns(derived).drop("tree"), groups, bags)
        return keep(saved(scores.where(F.col("method").isin(*(r.name for r in rules), *(baselines or BASELINES)))))


def scored_methods(texts: dict[str, DataFrame], gold: DataFrame, bags: bool = False) -> DataFrame:
    """Scores of the texts of several methods against the same gold; texts are united before they are scored once."""
    named = [t.select(F.concat(F.lit(k + "|"), F.col("page_id").cast("string")).alias("page_id"), "text") for k, t in texts.items()]
    output = reduce(lambda a, b: a.unionByName(b), named)
    methods = F.explode(F.array(*(F.lit(k) for k in texts)))
    spread = gold.withColumnRenamed("page_id", "page").withColumn("method", methods).withColumn("page_id", F.concat("method", F.lit("|"), F.col("page").cast("string")))
    scores = (metrics.score_bags if bags else metrics.score)(output, spread)
    return scores.withColumn("page_id", F.col("page")).drop("page")


def final_table(scores: DataFrame) -> DataFrame:
    """method, n_gold, precision, recall, f1 after all test pages."""
    return scores.groupBy("method").agg(F.count("*").alias("n_gold"), *(F.avg(c).alias(c) for c in ("precision", "recall", "f1")))


def curves(scores: DataFrame) -> DataFrame:
    """method, seq, j, mean along the test stream."""
    return metrics.running_mean(scores, by=("method",))


def crossovers(scores: DataFrame, baseline: str = "keep_all") -> DataFrame:
    """When each method's running mean first, and for good, exceeds a baseline's."""
    curve = curves(scores)
    base = curve.where(F.col("method") == baseline).drop("method")
    ours = curve.where(F.col("method") != baseline)
    both = ours.join(base.select("seq", F.col("mean").alias("b")), "seq")
    above, n = F.col("mean") > F.col("b") + metrics.EVEN, F.max("j")
    out = both.groupBy("method").agg(n.alias("n_gold_pages"), F.min(F.when(above, F.col("j"))).alias("first_above"), F.coalesce(F.max(F.when(~above, F.col("j"))), F.lit(0)).alias("below"))
    return out.select("method", "n_gold_pages", "first_above", F.when(F.col("below") < F.col("n_gold_pages"), F.col("below") + 1).alias("above_for_good"))


def domain_crossovers(spark: SparkSession, sf_dir: str, labels: int = 3, rule: C.Rule = C.STRICT, bags: bool = False) -> DataFrame:
    """Per domain, the number of gold pages after which a rule's running mean is above that of keeping every block."""
    pages = saved(stream(spark, sf_dir, labels))
    gold = gold_of(spark, sf_dir, pages)
    score = metrics.score_bags if bags else metrics.score
    ours, keep = (metrics.running_mean(score(C.extract_text(x), gold), by=("domain",)) for x in (C.classify(pages, rule), shallow.keep_all(block_features(pages))))
    return metrics.crossover(ours, keep, by=("domain",))


def similar_effect(spark: SparkSession, sf_dir: str, labels: int = 2, bands: int = 4, bags: bool = False) -> DataFrame:
    """Mean F1 of the strict rule on exact hashes and on similarity hashes."""
    pages = saved(stream(spark, sf_dir, labels))
    gold = gold_of(spark, sf_dir, pages)
    outputs = {"exact": C.classify(pages), "similar": C.classify(B.tokenised_once(pages, B.similar_hash(bands)))}
    score = metrics.score_bags if bags else metrics.score
    parts = [score(C.extract_text(x), gold).agg(F.lit(k).alias("hash"), F.count("*").alias("n_gold"), F.avg("f1").alias("mean_f1")) for k, x in outputs.items()]
    return parts[0].unionByName(parts[1])


def learned_scheme(spark: SparkSession, sf_dir: str, labels: int = 2) -> U.Scheme:
    """A rule list learned from the pages: per host, the parameters that tell its pages apart, ahead of no rule at all."""
    return U.Scheme(domain_labels=labels, rules=pagekeys.learned_rules(load(spark, sf_dir, "pages")))


def funnel_under(spark: SparkSession, sf_dir: str, scheme: U.Scheme) -> DataFrame:
    """Duplicates found by each step of the key under a rule list."""
    return pagekeys.dup_funnel(streams.feed_items(spark, sf_dir), streams.redirects(spark, sf_dir), scheme)


def retention_effect(spark: SparkSession, sf_dir: str, bounds: retention.Bounds, labels: int = 2, bags: bool = False) -> DataFrame:
    """Mean F1 of a bounded and of an unbounded trie."""
    pages = B.tokenised_once(stream(spark, sf_dir, labels))
    gold = gold_of(spark, sf_dir, pages)
    outputs = {"unbounded": C.classify(pages), "bounded": retention.classify_bounded(pages, bounds)}
    score = metrics.score_bags if bags else metrics.score
    parts = [score(C.extract_text(x), gold).agg(F.lit(k).alias("trie"), F.count("*").alias("n_gold"), F.avg("f1").alias("mean_f1")) for k, x in outputs.items()]
    return parts[0].unionByName(parts[1])


def wrappers() -> dict[str, str]:
    """Per-site wrappers of the given pages, as gold texts are made."""
    return {"example\\.(com|net|org)": "(?is)<article>(.*)</article>"}


def hosted_blocks(pages: DataFrame) -> DataFrame:
    """Parsed blocks with host, tag path and hash, for the template detectors."""
    hosts = pagekeys.with_domain(pages.select("page_id", "url")).select("page_id", "host")
    return B.parse_blocks(pages).withColumn("h", H.block_hash(F.col("text"))).join(hosts, "page_id")


def related_texts(spark: SparkSession, pages: DataFrame) -> dict[str, DataFrame]:
    """Extracted texts of the earlier template detectors."""
    prepare(spark)
    blocks = hosted_blocks(pages)
    decisions = {"dom_invariant": related.dom_invariant(blocks), "entropy": related.block_entropy(blocks), "style": related.style_blocks(blocks)}
    return {"wrapper": related.wrapper_extract(pages, wrappers())} | {k: C.extract_text(v).select("page_id", "text") for k, v in decisions.items()}
