"""Queries of the comparison extractors and of the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestream import oracles as O
from pagestream.functions import urls as U
from pagestream.operators import blocks as B
from pagestream.operators import classify as C
from pagestream.operators import metrics, retention
from pagestream.operators.baselines import domscore, ngram, related, shallow, stopctx
from pagestream.operators.features import block_features
from pagestream.plans import tuning, workloads
from pagestream.queries import ORACLES, SMALL_BOUNDS, _life, add, rounded
from pagestream.session import prepare
from pagestream.sources import streams
from pagestream.sources.tables import load

# ---- features

_FEATURES = f"""WITH uq AS (SELECT page_id, html FROM pages), ma AS (SELECT page_id, {O.pieces(marks=True)} AS texts FROM uq),
mb AS (SELECT page_id, unnest(range(len(texts))) AS block_no, unnest(texts) AS marked FROM ma),
mc AS (SELECT page_id, block_no, trim(regexp_replace(replace(replace(marked, chr(57344), ''), chr(57345), ''), '\\s+', ' ', 'g')) AS text,
  {O.words("array_to_string(regexp_extract_all(marked, chr(57344) || '([^' || chr(57345) || ']*)', 1), ' ')")} AS lw FROM mb),
md AS (SELECT page_id, block_no, text, len(lw) AS link_words, len({O.words('text')}) AS words, length(text) AS chars,
  len(regexp_extract_all(text, '\\p{{Lu}}')) AS uppers, len(regexp_extract_all(text, '[.!?…]')) AS sentences FROM mc),
ft AS (SELECT *, CASE WHEN words = 0 THEN 0.0::DOUBLE ELSE link_words / words END AS link_density, words / greatest(1, ceil(chars / 80)) AS text_density, CASE WHEN chars = 0 THEN 0.0::DOUBLE ELSE uppers / chars END AS upper FROM md)"""
_C = shallow.Cuts()
_PAGE = "OVER (PARTITION BY page_id ORDER BY block_no)"


def _lag(c: str, default: str = "0") -> str:
    return f"lag({c}, 1, {default}) {_PAGE}"


def _lead(c: str, default: str = "0") -> str:
    return f"lead({c}, 1, {default}) {_PAGE}"


_SAID_WORDS = f"""CASE WHEN link_density > {_C.link!r} THEN false WHEN {_lag('link_density', '0.0')} > {_C.link_before!r} THEN words > {_C.words_after_links} OR {_lead('words')} > {_C.words_next_after_links}
  ELSE words > {_C.words} OR {_lead('words')} > {_C.words_next} OR {_lag('words')} > {_C.words_before} END"""
_SAID_TREE = f"""CASE WHEN link_density > {_C.link!r} THEN false WHEN {_lag('link_density', '0.0')} > {_C.link_before!r} THEN {_lead('text_density', '0.0')} > {_C.density_after_links}
  WHEN text_density > {_C.density} THEN {_lead('text_density', '0.0')} > 0 ELSE {_lead('text_density', '0.0')} > {_C.density_next} OR {_lag('text_density', '0.0')} > {_C.density_before} END"""
_MARK = "regexp_matches(lower(trim(text)), '^(" + "|".join(shallow.END_MARKERS) + ")')"
_NEWS = f"""{_FEATURES}, ti AS (SELECT page_id, {O.title()} AS title FROM pages), n0 AS (SELECT ft.*, title, {_SAID_WORDS} AS said0, max(CASE WHEN {_MARK} THEN 1 ELSE 0 END) {_PAGE} AS ended FROM ft LEFT JOIN ti USING (page_id)),
n1 AS (SELECT *, said0 AND ended = 0 AND NOT coalesce(text = title, false) AS said FROM n0),
n2 AS (SELECT *, last_value(CASE WHEN said THEN block_no END IGNORE NULLS) OVER (PARTITION BY page_id ORDER BY block_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM n1),
n3 AS (SELECT *, sum(CASE WHEN said AND (prev IS NULL OR block_no - prev > 2) THEN 1 ELSE 0 END) {_PAGE} AS run FROM n2),
n4 AS (SELECT *, sum(CASE WHEN said THEN words ELSE 0 END) OVER (PARTITION BY page_id, run) AS size FROM n3),
nw AS (SELECT page_id, block_no, text, said AND size >= {_C.region_share} * max(size) OVER (PARTITION BY page_id) AS is_content FROM n4)"""
_OUT = "page_id, CAST(block_no AS INTEGER) AS block_no, text, is_content"


def _pages(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "pages")


add("q_block_features", lambda s, d: rounded(block_features(_pages(s, d)), "link_density", "text_density", "upper"),
    f"{_FEATURES} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, words, chars, link_words, round(link_density, 6) AS link_density, round(text_density, 6) AS text_density, round(upper, 6) AS upper, sentences FROM ft")
add("q_keep_all", lambda s, d: shallow.keep_all(block_features(_pages(s, d))), f"{_FEATURES} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, true AS is_content FROM ft")
add("q_shallow_tree", lambda s, d: shallow.tree(block_features(_pages(s, d))), f"{_FEATURES} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, {_SAID_TREE} AS is_content FROM ft")
add("q_shallow_words", lambda s, d: shallow.word_counts(block_features(_pages(s, d))), f"{_FEATURES} SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, {_SAID_WORDS} AS is_content FROM ft")
add("q_shallow_news", lambda s, d: shallow.news(block_features(_pages(s, d)), shallow.titles_of(_pages(s, d))), f"{_NEWS} SELECT {_OUT} FROM nw")
add("q_shallow_sentences", lambda s, d: shallow.sentences(block_features(_pages(s, d)), shallow.titles_of(_pages(s, d))),
    f"{_NEWS}, se AS (SELECT page_id, block_no, rtrim(regexp_extract(text, '(?s)^(.*[.!?…])', 1)) AS text, is_content AS said FROM nw) SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, said AND text <> '' AS is_content FROM se")
add("q_shallow_largest", lambda s, d: shallow.largest(block_features(_pages(s, d))),
    f"""{_FEATURES}, l0 AS (SELECT *, {_SAID_WORDS} AS said FROM ft), l1 AS (SELECT *, CASE WHEN said AND NOT lag(said, 1, false) {_PAGE} THEN 1 ELSE 0 END AS starts FROM l0), l2 AS (SELECT *, sum(starts) {_PAGE} AS run FROM l1),
l3 AS (SELECT *, sum(CASE WHEN said THEN words ELSE 0 END) OVER (PARTITION BY page_id, run) AS size FROM l2), l4 AS (SELECT page_id, run, row_number() OVER (PARTITION BY page_id ORDER BY size DESC, run) AS r FROM (SELECT DISTINCT page_id, run, size FROM l3 WHERE said))
SELECT l3.page_id, CAST(block_no AS INTEGER) AS block_no, text, said AND l4.run IS NOT NULL AS is_content FROM l3 LEFT JOIN l4 ON l4.page_id = l3.page_id AND l4.run = l3.run AND r = 1""")  # fmt: skip

# ---- stop words in context

_STOPS = f"""tk AS (SELECT lang, unnest({O.words("lower(coalesce(text, ''))")}) AS token FROM documents), tc AS (SELECT lang, token, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, token) AS r FROM tk GROUP BY lang, token),
st AS (SELECT lang, token FROM tc WHERE r <= 100)"""
add("q_stoplists", lambda s, d: stopctx.stop_lists(load(s, d, "documents")), f"WITH {_STOPS} SELECT lang, token FROM st")


def _shared(s: SparkSession, d: str) -> DataFrame:
    return stopctx.stop_share(block_features(_pages(s, d)), workloads.page_langs(s, d), stopctx.stop_lists(load(s, d, "documents")))


def _near(kind: str, back: bool) -> str:
    frame = "ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING" if back else "ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING"
    return f"coalesce({'last' if back else 'first'}_value({kind} IGNORE NULLS) OVER (PARTITION BY page_id ORDER BY block_no {frame}), 'bad')"


_DEC, _DEC2, _NS = "CASE WHEN kind IN ('good', 'bad') THEN kind END", "CASE WHEN kind2 IN ('good', 'bad') THEN kind2 END", "CASE WHEN kind <> 'short' THEN kind END"
add("q_stopctx", lambda s, d: stopctx.stopctx(_shared(s, d)),
    f"""{_FEATURES}, {_STOPS}, pl AS (SELECT page_id, regexp_extract(url, '/(en|de|fr|es)/[0-9]', 1) AS lang FROM pages), sl AS (SELECT lang, list(token) AS stops FROM st GROUP BY lang),
s0 AS (SELECT ft.*, coalesce(len(list_filter({O.words('lower(text)')}, lambda w: list_contains(stops, w))), 0) / words AS s FROM ft LEFT JOIN pl USING (page_id) LEFT JOIN sl USING (lang)),
s1 AS (SELECT *, CASE WHEN link_density > 0.2 OR contains(text, '©') THEN 'bad' WHEN chars < 70 THEN CASE WHEN link_density > 0 THEN 'bad' ELSE 'short' END WHEN s >= 0.32 THEN CASE WHEN chars > 200 THEN 'good' ELSE 'near' END WHEN s >= 0.3 THEN 'near' ELSE 'bad' END AS kind FROM s0),
s2 AS (SELECT *, {_near(_DEC, True)} AS b, {_near(_DEC, False)} AS a, {_near(_NS, True)} = 'near' AS nb, {_near(_NS, False)} = 'near' AS na FROM s1),
s3 AS (SELECT *, CASE WHEN kind <> 'short' THEN kind WHEN a = b THEN a WHEN (b = 'bad' AND nb) OR (a = 'bad' AND na) THEN 'good' ELSE 'bad' END AS kind2 FROM s2),
s4 AS (SELECT *, {_near(_DEC2, True)} AS b2, {_near(_DEC2, False)} AS a2 FROM s3)
SELECT page_id, CAST(block_no AS INTEGER) AS block_no, text, CASE WHEN kind2 <> 'near' THEN kind2 = 'good' ELSE a2 = 'good' OR b2 = 'good' END AS is_content FROM s4""")  # fmt: skip

# ---- character n-grams


def _ngram(lexical: bool) -> tuple:
    def run(s: SparkSession, d: str) -> DataFrame:
        blocks = block_features(_pages(s, d)).select("page_id", "block_no", "text")
        model = ngram.train_ngrams(workloads.ngram_texts(s, d), lexical=lexical)
        return rounded(ngram.ngram_score(blocks, model, lexical=lexical).drop("text"), "score")

    def made(x: str) -> str:
        x = f"regexp_replace({x}, '\\s+', ' ', 'g')"
        return x if lexical else f"regexp_replace(regexp_replace(regexp_replace(regexp_replace({x}, '\\p{{Lu}}', chr(1), 'g'), '\\p{{L}}', 'a', 'g'), '[0-9]', '0', 'g'), chr(1), 'A', 'g')"

    sql = f"""{_FEATURES}, cut AS (SELECT CAST(floor(count(*) * {streams.TUNING_SHARE}) AS BIGINT) AS n FROM pages), sh AS (SELECT CAST(nullif(regexp_extract(url, '/(?:en|de|fr|es)/([0-9]+)', 1), '') AS BIGINT) AS doc_id FROM pages),
ea AS (SELECT page_id, regexp_replace(html, '(?is)<article>.*</article>', '', 'g') AS html FROM pages, cut WHERE page_id < n), eb AS (SELECT unnest({O.pieces()}) AS text FROM ea),
tx AS (SELECT text, true AS clean FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM sh WHERE doc_id IS NOT NULL) UNION ALL SELECT text, false FROM eb),
tp AS (SELECT clean, {made('text')} AS t FROM tx), tg AS (SELECT clean, substr(t, CAST(i AS INTEGER), 3) AS gram FROM (SELECT clean, t, unnest(range(1, length(t) - 1)) AS i FROM tp)),
tc AS (SELECT gram, count(*) FILTER (WHERE clean) AS c, count(*) FILTER (WHERE NOT clean) AS d FROM tg GROUP BY gram), tt AS (SELECT sum(c) AS tc, sum(d) AS td, count(*) AS v FROM tc),
mo AS (SELECT gram, ln((c + 1) / (tt.tc + v)) - ln((d + 1) / (td + v)) AS lo FROM tc, tt), un AS (SELECT ln(td + v) - ln(tt.tc + v) AS u FROM tt),
bp AS (SELECT page_id, block_no, {made('text')} AS t FROM ft), bg AS (SELECT page_id, block_no, substr(t, CAST(i AS INTEGER), 3) AS gram FROM (SELECT *, unnest(range(1, length(t) - 1)) AS i FROM bp)),
bs AS (SELECT page_id, block_no, avg(coalesce(lo, u)) AS score FROM bg LEFT JOIN mo USING (gram), un GROUP BY page_id, block_no)
SELECT ft.page_id, CAST(ft.block_no AS INTEGER) AS block_no, round(score, 6) AS score, coalesce(score > 0, false) AS is_content FROM ft LEFT JOIN bs USING (page_id, block_no)"""
    return run, sql


add("q_ngram_lex", *_ngram(True))
add("q_ngram_nonlex", *_ngram(False))

# ---- document trees and earlier detectors


def _nodes(variant: domscore.Variant):
    return lambda s, d: domscore.domscore(B.dom_nodes(_pages(s, d)), variant)


add("q_domscore_a", _nodes(domscore.A))
add("q_domscore_b", _nodes(domscore.B))
add("q_wrapper_gold", lambda s, d: related.wrapper_extract(_pages(s, d), workloads.wrappers()),
    f"WITH w AS (SELECT page_id, CASE WHEN regexp_matches(url, 'example\\.(com|net|org)') THEN regexp_extract(html, '(?is)<article>(.*)</article>', 1) END AS html FROM pages) SELECT page_id, array_to_string({O.pieces().replace('regexp_split_to_array(', 'regexp_split_to_array(')}, chr(10)) AS text FROM (SELECT page_id, coalesce(html, '') AS html FROM w)")


def _related(fn):
    def run(s: SparkSession, d: str) -> DataFrame:
        prepare(s)
        return fn(workloads.hosted_blocks(_pages(s, d)))

    return run


add("q_dom_invariant", _related(related.dom_invariant))
add("q_style_blocks", _related(related.style_blocks))


def _entropy(s: SparkSession, d: str) -> DataFrame:
    from pagestream.operators.pagekeys import with_domain

    pages = _pages(s, d)
    blocks = B.to_blocks(pages).join(with_domain(pages.select("page_id", "url")).select("page_id", "host"), "page_id")
    return rounded(related.block_entropy(blocks).drop("text"), "entropy")


add("q_entropy_blocks", _entropy,
    f"""WITH uq AS (SELECT page_id, html FROM pages), {O.BLOCKS}, ho AS (SELECT page_id, {O.host()} AS host FROM pages), te AS (SELECT DISTINCT page_id, block_no, host, unnest({O.words('lower(text)')}) AS term FROM blk JOIN ho USING (page_id)),
pp AS (SELECT host, term, page_id, count(*) AS n FROM te GROUP BY host, term, page_id), sh AS (SELECT host, term, n / sum(n) OVER (PARTITION BY host, term) AS p FROM pp), hp AS (SELECT host, count(DISTINCT page_id) AS np FROM ho JOIN blk USING (page_id) GROUP BY host),
en AS (SELECT host, term, CASE WHEN any_value(np) > 1 THEN -sum(p * ln(p)) / ln(any_value(np)) ELSE 0 END AS e FROM sh JOIN hp USING (host) GROUP BY host, term), me AS (SELECT page_id, block_no, avg(e) AS entropy FROM te JOIN en USING (host, term) GROUP BY page_id, block_no)
SELECT blk.page_id, CAST(blk.block_no AS INTEGER) AS block_no, round(entropy, 6) + 0.0 AS entropy, coalesce(entropy, 1.0) < 0.8 AS is_content FROM blk LEFT JOIN me USING (page_id, block_no)""")  # fmt: skip

# ---- experiments

add("q_funnel_workload", workloads.funnel, f"{O.staged()} {O.FUNNEL}")
add("q_funnel_rules", lambda s, d: workloads.funnel_under(s, d, U.Scheme(rules=streams.RULES)), f"{O.staged(rules=streams.RULES)} {O.FUNNEL}")
add("q_funnel_learned_rules", lambda s, d: workloads.funnel_under(s, d, workloads.learned_scheme(s, d)), f"{O.staged(learned=True)} {O.FUNNEL}")
add("q_per_domain_curve", lambda s, d: rounded(workloads.per_domain_curve(s, d), "mean"))
add("q_tuning_sweep", lambda s, d: rounded(workloads.tuned(s, d), "mean_f1"))
add("q_tuning_sweep_default_grid", lambda s, d: rounded(workloads.tuned(s, d, workloads.GRID), "mean_f1"))
add("q_compare_final", lambda s, d: rounded(workloads.final_table(workloads.compare(s, d)), "precision", "recall", "f1"))
add("q_compare_unique_gold", lambda s, d: rounded(workloads.final_table(workloads.compare(s, d, labels=3, unique_only=True)), "precision", "recall", "f1"))
add("q_compare_curves", lambda s, d: rounded(workloads.curves(workloads.compare(s, d)), "mean"))
add("q_compare_tuned", lambda s, d: rounded(workloads.final_table(workloads.compare(s, d, rules=None)), "precision", "recall", "f1"))
add("q_crossover", lambda s, d: workloads.crossovers(workloads.compare(s, d, warm=True)))
add("q_crossover_domain", lambda s, d: workloads.domain_crossovers(s, d))
add("q_similar_hash_effect", lambda s, d: rounded(workloads.similar_effect(s, d), "mean_f1"))
add("q_retention_default", lambda s, d: rounded(workloads.retention_effect(s, d, retention.Bounds(), labels=3), "mean_f1"))


def _related_final(s: SparkSession, d: str) -> DataFrame:
    pages = workloads.stream(s, d)
    gold = workloads.gold_of(s, d, pages)
    return rounded(workloads.final_table(workloads.scored_methods(workloads.related_texts(s, pages), gold, True)), "precision", "recall", "f1")


add("q_related_final", _related_final)


# ---- the same with bags of words, which SQL can count

#: The comparison extractors that have SQL; scoring of document trees has none.
IN_SQL = {
    "keep_all": f"{_FEATURES} SELECT page_id, block_no, text, true AS is_content FROM ft",
    "shallow_tree": f"{_FEATURES} SELECT page_id, block_no, text, {_SAID_TREE} AS is_content FROM ft",
    "shallow_words": f"{_FEATURES} SELECT page_id, block_no, text, {_SAID_WORDS} AS is_content FROM ft",
    "shallow_news": f"{_NEWS} SELECT page_id, block_no, text, is_content FROM nw",
    "shallow_sentences": ORACLES["q_shallow_sentences"],
    "shallow_largest": ORACLES["q_shallow_largest"],
    "stopctx": ORACLES["q_stopctx"],
    "ngram_lex": _ngram(True)[1].replace("round(score, 6) AS score", "ft.text"),
    "ngram_nonlex": _ngram(False)[1].replace("round(score, 6) AS score", "ft.text"),
}
_TEST, _TUNING = f"page_id >= {O.CUT}", f"page_id < {O.CUT}"


def _bag_scores(rules, warm: bool = False) -> tuple:
    """Scores of rules and extractors on the test part, in both engines."""
    seen = "true" if warm else _TEST
    sql = O.method_scores({r.name: O.blocks_of_rule(r, only=seen) for r in rules} | IN_SQL, only=_TEST)
    return lambda s, d: workloads.compare(s, d, rules=rules, warm=warm, bags=True, baselines=tuple(IN_SQL)), sql


_SMALL, _LARGE, _WARM = _bag_scores(workloads.RULES), _bag_scores(workloads.PUBLISHED), _bag_scores(workloads.RULES, True)
_FINAL = "SELECT method, count(*) AS n_gold, round(avg(precision), 6) AS precision, round(avg(recall), 6) AS recall, round(avg(f1), 6) AS f1 FROM sc GROUP BY method"
for _name, (_run, _sql) in (("q_compare_final_bag", _SMALL), ("q_compare_published_bag", _LARGE)):
    add(_name, lambda s, d, run=_run: rounded(workloads.final_table(run(s, d)), "precision", "recall", "f1"), f"{_sql} {_FINAL}")
add("q_compare_view_bag", lambda s, d: rounded(metrics.first_view(workloads.curves(_SMALL[0](s, d))), "mean", "final"),
    f"{_SMALL[1]}, {O.CURVE.format('method')} SELECT method, j, round(mean, 6) AS mean, round(last_value(mean) OVER (PARTITION BY method ORDER BY j ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), 6) AS final FROM cu QUALIFY j <= 20000")
_ABOVE = "count(*) AS n_gold_pages, min(a.j) FILTER (WHERE a.mean > b.mean + {e}) AS first_above, CASE WHEN coalesce(max(a.j) FILTER (WHERE a.mean <= b.mean + {e}), 0) < max(a.j) THEN coalesce(max(a.j) FILTER (WHERE a.mean <= b.mean + {e}), 0) + 1 END AS above_for_good".format(e="1e-12")
add("q_crossover_bag", lambda s, d: workloads.crossovers(_WARM[0](s, d)), f"{_WARM[1]}, {O.CURVE.format('method')} SELECT a.method, {_ABOVE} FROM cu a JOIN cu b ON a.seq = b.seq AND b.method = 'keep_all' WHERE a.method <> 'keep_all' GROUP BY a.method")
_SITE = O.method_scores({"strict": O.blocks_of_rule(C.STRICT, 3), "keep_all": IN_SQL["keep_all"]}, 3)
add("q_crossover_domain_bag", lambda s, d: workloads.domain_crossovers(s, d, bags=True),
    f"{_SITE}, {O.CURVE.format('method, domain')} SELECT a.domain, {_ABOVE} FROM cu a JOIN cu b ON a.seq = b.seq AND a.domain = b.domain AND b.method = 'keep_all' WHERE a.method = 'strict' GROUP BY a.domain")
add("q_per_domain_curve_bag", lambda s, d: rounded(workloads.per_domain_curve(s, d, bags=True), "mean"),
    f"{O.method_scores({'strict': O.blocks_of_rule(C.STRICT, 3)}, 3)}, {O.CURVE.format('domain')} SELECT domain, seq, page_id, j, round(mean, 6) AS mean FROM cu")
_FAMILIES = tuning.families(list(workloads.SMALL_GRID))
add("q_tuning_sweep_bag", lambda s, d: rounded(workloads.tuned(s, d, bags=True), "mean_f1"),
    f"""{O.method_scores({r.name: O.blocks_of_rule(r, only=_TUNING) for r in _FAMILIES}, only=_TUNING)}, mn AS (SELECT regexp_replace(method, '_[0-9]+$', '') AS family, CAST(regexp_extract(method, '([0-9]+)$', 1) AS INTEGER) AS n, avg(f1) AS mean_f1, count(*) AS n_gold FROM sc GROUP BY method)
SELECT family, n, round(mean_f1, 6) AS mean_f1, n_gold FROM mn QUALIFY row_number() OVER (PARTITION BY family ORDER BY round(mean_f1, 12) DESC, n) = 1""")  # fmt: skip


def _bounded_sql(bounds: retention.Bounds, labels: int = 2) -> str:
    """Blocks as the strict rule decides them on a trie held within bounds."""
    live = "SELECT *, sum(delta) OVER (PARTITION BY {keys} ORDER BY pos RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n FROM (SELECT *, seq_in AS pos, 1 AS delta FROM {rows} UNION ALL SELECT *, seq_out, -1 FROM {rows} WHERE seq_out IS NOT NULL)"
    return f"""WITH {_life(bounds)}, {O.BLOCKS}, {O.BRANCH}, sr AS (SELECT br.page_id, br.level, br.node, seq_in, seq_out FROM br JOIN life USING (page_id)),
sup AS (SELECT page_id, level, node, n AS n_s FROM ({live.format(keys='node', rows='sr')}) WHERE delta = 1), {O.pick(C.STRICT)},
rw AS (SELECT sr.*, hs.h FROM sr JOIN hs USING (page_id)), cnt AS (SELECT page_id, node, h, n AS c FROM ({live.format(keys='node, h', rows='rw')}) WHERE delta = 1)
SELECT hb.page_id, hb.block_no, hb.text, c.c <= p.c_max AS is_content FROM hb JOIN pick p USING (page_id) JOIN cnt c ON c.page_id = hb.page_id AND c.h = hb.h AND c.node = p.node"""


add("q_retention_effect_bag", lambda s, d: rounded(workloads.retention_effect(s, d, SMALL_BOUNDS, bags=True), "mean_f1"),
    f"{O.method_scores({'unbounded': O.blocks_of_rule(C.STRICT), 'bounded': _bounded_sql(SMALL_BOUNDS)})} SELECT method AS trie, count(*) AS n_gold, round(avg(f1), 6) AS mean_f1 FROM sc GROUP BY method")
