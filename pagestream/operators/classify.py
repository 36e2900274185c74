"""Choice of a node of the branch and the decision on every block, by rule and by plan.

Plans: `index`, the default, compares arrival ranks; `replay` counts as of each arrival, gives the same
decisions and shows supports and counts; `final` uses the counts of the whole corpus (hindsight); `frozen`
those of a saved trie. Only hashes travel to the counters; a page's decisions come back to it as arrays, and
its texts move once, to meet them.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagestream.operators import trie
from pagestream.operators.blocks import block_sets, hashed_blocks, tokenised_once
from pagestream.storage import saved


@dataclass(frozen=True)
class Rule:
    """A classification rule.

    base: `climb` (deepest node with enough support), `domain` or `root`. Support is enough from `n_min`
    on, or above `n_min` if `above`. A block is template if its count exceeds `c_max`, or `relaxed_c_max`
    where the domain's support exceeds `relax_at`.
    """

    name: str = "strict"
    base: str = "climb"
    n_min: int = 5
    above: bool = False
    c_max: int = 1
    relax_at: int | None = None
    relaxed_c_max: int = 2

    @property
    def least(self) -> int:
        return self.n_min + 1 if self.above else self.n_min


STRICT = Rule()
STRICT_DOMAIN = Rule("strict_domain", base="domain")
ROOT_ONLY = Rule("root_only", base="root")


def strict_support(n: int = 100) -> Rule:
    return Rule(f"strict_support_{n}", n_min=n, above=True)


def relaxed(n: int = 500, base: str = "climb") -> Rule:
    return Rule(f"relaxed_{base}_{n}", base=base, relax_at=n)


def _eligible(rule: Rule, enough: Column) -> Column:
    level = F.col("level")
    if rule.base == "root":
        return level == 0
    if rule.base == "domain":
        return level == 1
    return (level == 0) | enough


def choose_node(supports: DataFrame, rule: Rule = STRICT) -> DataFrame:
    """page_id, level, node, n_s, c_max: the deepest eligible node of each branch; the root always is one.

    Supports grow towards the root, so climbing until there is enough support is one maximum.
    """
    best, limit = _choice(rule)
    out = supports.groupBy("page_id").agg(best.alias("b"), limit.alias("c_max"))
    return out.select("page_id", "b.level", "b.node", "b.n_s", "c_max")


def _choice(rule: Rule) -> tuple[Column, Column]:
    """The node and the limit of a page as aggregates over its branch with supports."""
    fits = _eligible(rule, F.col("n_s") >= rule.least)
    best = F.max_by(F.struct("level", "node", "n_s"), F.when(fits, F.col("level")))
    limit = F.lit(rule.c_max)
    if rule.relax_at is not None:
        limit = F.when(F.max(F.when(F.col("level") == 1, F.col("n_s"))) > rule.relax_at, F.lit(rule.relaxed_c_max)).otherwise(limit)
    return best, limit.cast("int")


def _decided(pages: DataFrame, counts: DataFrame, chosen: DataFrame) -> DataFrame:
    """Blocks of pages against counts (page_id, h, c) and choices; counts come to the page as one map."""
    by_page = counts.groupBy("page_id").agg(F.map_from_entries(F.collect_list(F.struct("h", "c"))).alias("counts"))
    rows = pages.select("page_id", "texts", "hashes").join(chosen.join(by_page, "page_id"), "page_id")
    both = F.posexplode(F.arrays_zip("texts", "hashes")).alias("block_no", "b")
    out = rows.select("page_id", both, "level", "node", "n_s", "c_max", "counts")
    h = F.col("b.hashes")
    out = out.select("page_id", "block_no", F.col("b.texts").alias("text"), h.alias("h"), "level", "node", "n_s", F.col("counts")[h].alias("c"), "c_max")
    return out.withColumn("is_content", F.col("c") <= F.col("c_max"))


def classify(pages: DataFrame, rule: Rule = STRICT, plan: str = "index", frozen: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Decisions on all blocks of `pages` (page_id, seq, html, host, domain, page_key), unique by key.

    Columns: page_id, block_no, text, h, level, node, n_s, c, c_max, is_content; the index plan has no
    n_s and c. Pages may bring `texts` and `hashes` in place of `html`; else they are tokenised and written first.
    """
    pages = tokenised_once(pages)
    if plan == "index":
        return _by_index(pages, rule)
    branched = trie.with_branch(pages).select("page_id", "seq", "domain", "nodes")
    branches, sets = trie.branch(pages), block_sets(pages)
    if plan == "replay":
        chosen = choose_node(trie.support_at_arrival(branches), rule)
        return _decided(pages, trie.counts_at_choice(branched, sets, chosen, rule.least > 1), chosen)
    if plan == "final":
        support, blocks = trie.node_support(branches), trie.node_blocks(branches, sets)
    elif plan == "frozen" and frozen is not None:
        support, blocks = frozen
    else:
        raise ValueError(f"unknown plan {plan}, or no frozen trie given")
    known = branches.join(support.drop("level"), "node", "left").withColumn("n_s", F.coalesce("n_s", F.lit(0)))
    chosen = choose_node(known, rule)
    own = sets.select("page_id", F.explode("hashes").alias("h")).join(chosen.select("page_id", "node"), "page_id")
    counts = own.join(blocks.select("node", "h", "c"), ["node", "h"], "left").select("page_id", "h", F.coalesce("c", F.lit(0)).alias("c"))
    return _decided(pages, counts, chosen)


def chosen_by_rank(branches: DataFrame, rule: Rule) -> DataFrame:
    """page_id, seq, level, node, c_max from ranks of arrival: a support reaches k with the k-th arrival.

    The root always fits, so its arrivals are not looked at; a popular node sends at most k rows from a task.
    """
    below = branches.where("level > 0")
    enough = trie.kth_arrival(below, ["node"], rule.least).select("node", F.col("seq_k").alias("since"))
    known = branches.join(enough, "node", "left")
    fits = _eligible(rule, F.col("since") <= F.col("seq"))
    limit = F.lit(rule.c_max)
    if rule.relax_at is not None:
        crowd = trie.kth_arrival(branches.where("level = 1"), ["node"], rule.relax_at + 1).select("node", F.col("seq_k").alias("relaxed_since"))
        known = known.join(crowd, "node", "left")
        limit = F.when(F.max(F.when(F.col("level") == 1, F.col("relaxed_since") <= F.col("seq"))), F.lit(rule.relaxed_c_max)).otherwise(limit)
    out = known.groupBy("page_id").agg(F.max_by(F.struct("level", "node"), F.when(fits, F.col("level"))).alias("b"), limit.cast("int").alias("c_max"), F.max("seq").alias("seq"))
    return out.select("page_id", "seq", "b.level", "b.node", "c_max")


def _by_index(pages: DataFrame, rule: Rule) -> DataFrame:
    """Decisions from arrival ranks: a count exceeds k once the (k + 1)-th arrival has come.

    Template hashes of a page come back to it as one array; its blocks are decided inside its row.
    """
    branches, sets = trie.branch(pages), block_sets(pages)
    chosen = chosen_by_rank(branches, rule)
    rows = trie.occurrences(branches.where(F.col("level") < trie.LEAF) if rule.least > 1 else branches, sets)
    # only nodes that some page chose need an index
    rows = rows.join(chosen.select("node").distinct(), "node", "left_semi")
    limits = [rule.c_max] if rule.relax_at is None else [rule.c_max, rule.relaxed_c_max]
    full = trie.kth_arrival(rows, ["node", "h"], [c + 1 for c in limits]).select("node", "h", (F.col("k") - 1).alias("c_max"), "seq_k")
    asked = chosen.join(sets.select("page_id", F.explode("hashes").alias("h")), "page_id")
    template = asked.join(full, ["node", "h", "c_max"]).where("seq_k <= seq").groupBy("page_id").agg(F.collect_list("h").alias("template"))
    told = chosen.drop("seq").join(template, "page_id", "left").withColumn("template", F.coalesce("template", F.array().cast("array<string>")))
    both = F.posexplode(F.arrays_zip("texts", "hashes")).alias("block_no", "b")
    out = pages.select("page_id", "texts", "hashes").join(told, "page_id").select("page_id", both, "level", "node", "c_max", "template")
    return out.select("page_id", "block_no", F.col("b.texts").alias("text"), F.col("b.hashes").alias("h"), "level", "node", "c_max", (~F.array_contains("template", F.col("b.hashes"))).alias("is_content"))


def extract_text(decisions: DataFrame, sep: str = "\n") -> DataFrame:
    """page_id, text, n_blocks, n_kept: content blocks in order."""
    kept = F.sort_array(F.collect_list(F.when(F.col("is_content"), F.struct("block_no", "text"))))
    out = decisions.groupBy("page_id").agg(kept.alias("kept"), F.count("*").alias("n_blocks"))
    return out.select("page_id", F.array_join(F.transform("kept", lambda x: x["text"]), sep).alias("text"), "n_blocks", F.size("kept").cast("long").alias("n_kept"))


def sweep(pages: DataFrame, rules: list[Rule]) -> DataFrame:
    """Decisions under many climbing or domain rules: rule, page_id, block_no, is_content.

    Supports and counts at every node are computed once; the rules multiply narrow rows only.
    """
    pages = tokenised_once(pages)
    branches = trie.branch(pages)
    supports = trie.support_at_arrival(branches)
    chosen = None
    for rule in rules:
        one = choose_node(supports, rule).withColumn("rule", F.lit(rule.name))
        chosen = one if chosen is None else chosen.unionByName(one)
    counts = trie.count_at_arrival(branches, block_sets(pages)).select("page_id", "node", "h", "c")
    decided = counts.join(chosen, ["page_id", "node"]).select("rule", "page_id", "h", (F.col("c") <= F.col("c_max")).alias("is_content"))
    return hashed_blocks(pages).select("page_id", "block_no", "h").join(decided, ["page_id", "h"]).select("rule", "page_id", "block_no", "is_content")


def kept_bits(pages: DataFrame, rules: tuple[Rule, ...], asked: DataFrame) -> DataFrame:
    """page_id, bits of the asked pages (`asked`: page_id) under many rules: bit k of a block says that rule k keeps it.

    All pages count; those with `hashes` need no texts. Decisions come from arrival ranks as in the index plan, for all rules at once; hashes that occur on
    no more pages than any rule allows are template nowhere and are left out first.
    """
    pages = pages if "hashes" in pages.columns else tokenised_once(pages)
    branches, sets = trie.branch(pages), block_sets(pages).select("page_id", F.explode("hashes").alias("h"))
    every = [c for r in rules for c in ([r.c_max] if r.relax_at is None else [r.c_max, r.relaxed_c_max])]
    supports = trie.support_at_arrival(branches).join(asked, "page_id", "left_semi")
    made = [(*_choice(r), 1 << k) for k, r in enumerate(rules)]
    picks = F.array(*(F.struct(best["node"].alias("node"), limit.alias("c_max"), F.lit(bit).alias("bit")) for best, limit, bit in made))
    chosen = supports.groupBy("page_id").agg(F.max("seq").alias("seq"), picks.alias("p")).select("page_id", "seq", F.explode("p").alias("p"))
    chosen = saved(chosen.groupBy("page_id", "seq", "p.node", "p.c_max").agg(F.bit_or("p.bit").alias("bit")))
    often = sets.groupBy("h").agg(F.count("*").alias("n")).where(F.col("n") > min(every)).select("h")
    often = saved(sets.join(often, "h", "left_semi"))
    low = branches.where(F.col("level") < trie.LEAF) if min(r.least for r in rules) > 1 else branches
    rows = low.join(chosen.select("node").distinct(), "node", "left_semi").join(often, "page_id")
    full = trie.kth_arrival(rows, ["node", "h"], [c + 1 for c in every]).select("node", "h", (F.col("k") - 1).alias("c_max"), "seq_k")
    template = chosen.join(often, "page_id").join(full, ["node", "h", "c_max"]).where("seq_k <= seq")
    template = template.groupBy("page_id", "h").agg(F.bit_or("bit").alias("bit")).groupBy("page_id").agg(F.map_from_entries(F.collect_list(F.struct("h", "bit"))).alias("template"))
    own = pages.join(asked, "page_id", "left_semi").select("page_id", "hashes").join(template, "page_id", "left")
    dropped = F.transform("hashes", lambda h: F.coalesce(F.try_element_at("template", h), F.lit(0)))
    return own.select("page_id", F.transform(dropped, lambda x: F.lit((1 << len(rules)) - 1).bitwiseAND(F.bitwise_not(x))).alias("bits"))
