"""Scoring of document-tree containers by the paragraphs in them, in two variants."""

from __future__ import annotations

import math
import re
from collections import defaultdict
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagestream.operators.blocks import nodes_of

NEGATIVE = "(?i)(^| )(ad|ads|nav|footer|menu|comment|comments|sidebar|sponsor|banner|promo)( |$)"
POSITIVE = "(?i)(^| )(article|body|content|entry|main|page|post|text)( |$)"


@dataclass(frozen=True)
class Variant:
    """Length from which a paragraph counts, share of the best score from which siblings join, and cleaning."""

    name: str
    least_chars: int = 25
    sibling: float = 0.2
    cleaning: bool = False


A, B = Variant("domscore_a"), Variant("domscore_b", 50, 0.25, True)
PARAGRAPHS = ("p", "pre", "td", "blockquote")


def kept_nodes(nodes: DataFrame, variant: Variant = A) -> DataFrame:
    """page_id, node: the best container with its good siblings, and what is under them. Texts are not read.

    Everything happens within a page, so all joins and windows share one distribution by page_id.
    """
    nodes = nodes.repartition("page_id")
    paragraph = F.col("tag").isin(*PARAGRAPHS) & (F.col("chars") >= variant.least_chars)
    points = F.when(paragraph, 1 + F.col("commas") + F.least(F.col("chars") / 100, F.lit(3.0)))
    rows = nodes.withColumn("points", points)
    up = nodes.select("page_id", F.col("node").alias("parent"), F.col("parent").alias("grand"))
    given = rows.where("points is not null").join(up, ["page_id", "parent"], "left")
    to_parent = given.select("page_id", F.col("parent").alias("node"), F.col("points"))
    to_grand = given.where("grand >= 0").select("page_id", F.col("grand").alias("node"), (F.col("points") / 2).alias("points"))
    earned = to_parent.unionByName(to_grand).groupBy("page_id", "node").agg(F.sum("points").alias("earned"))
    # link density of a container: over its own and its children's text
    parts = nodes.select("page_id", F.col("parent").alias("node"), "words", "link_words").unionByName(nodes.select("page_id", "node", "words", "link_words"))
    links = parts.groupBy("page_id", "node").agg(F.coalesce(F.try_divide(F.sum("link_words"), F.sum("words")), F.lit(0.0)).alias("ld"))
    bonus = F.when(F.col("tag") == "div", 5).when(F.col("tag").isin("pre", "td", "blockquote"), 3).when(F.col("tag").isin("ul", "ol", "dl", "form", "li"), -3).when(F.col("tag").rlike("^h[1-6]$"), -5).otherwise(0)
    named = F.concat_ws(" ", F.col("tag"), F.col("cls"))
    hint = F.when(named.rlike(NEGATIVE), -25).otherwise(0) + F.when(named.rlike(POSITIVE), 25).otherwise(0)
    scored = nodes.join(earned, ["page_id", "node"]).join(links, ["page_id", "node"]).withColumn("score", (F.col("earned") + bonus + hint) * (1 - F.col("ld")))
    first = F.row_number().over(Window.partitionBy("page_id").orderBy(F.desc("score"), "node"))
    best = scored.withColumn("r", first).where("r = 1").select("page_id", F.col("node").alias("top"), F.col("parent").alias("top_parent"), F.col("score").alias("best"))
    siblings = nodes.join(best, "page_id").where("parent = top_parent").join(scored.select("page_id", "node", "score"), ["page_id", "node"], "left").join(links, ["page_id", "node"], "left")
    strong = F.col("score") >= F.greatest(F.lit(10.0), variant.sibling * F.col("best"))
    prose = (F.col("tag") == "p") & (F.coalesce("ld", F.lit(0.0)) < 0.25) & (F.col("chars") > 80)
    kept = siblings.where((F.col("node") == F.col("top")) | strong | prose).select("page_id", "node")
    # the kept nodes and all their descendants, which follow them up to `last`; kept nodes are siblings
    tops = nodes.join(kept, ["page_id", "node"], "left_semi").select("page_id", F.col("node").alias("from"), F.col("last").alias("to"))
    under = nodes.join(tops, "page_id").where((F.col("node") > F.col("from")) & (F.col("node") <= F.col("to")))
    below = under.select("page_id", "node")
    if variant.cleaning:
        dense = F.coalesce(F.try_divide(F.col("link_words"), F.col("words")), F.lit(0.0)) > 0.5
        lists = F.col("tag").isin("ul", "ol", "form", "table", "li")
        cut = under.where(lists & (dense | (F.col("commas") < 10))).select(F.col("page_id").alias("_page"), F.col("node").alias("_from"), F.col("last").alias("_to"))
        below = below.join(cut, (F.col("page_id") == F.col("_page")) & (F.col("node") >= F.col("_from")) & (F.col("node") <= F.col("_to")), "left_anti")
    return kept.unionByName(below).distinct()


#: The bonus of a container by its tag.
BONUS = {"div": 5, **dict.fromkeys(("pre", "td", "blockquote"), 3), **dict.fromkeys(("ul", "ol", "dl", "form", "li"), -3), **dict.fromkeys(("h1", "h2", "h3", "h4", "h5", "h6"), -5)}
LISTS = frozenset(("ul", "ol", "form", "table", "li"))
#: The hints as SQL takes them: letters without a mark alone match in either case, and a line's end may follow.
_ENDED = "( |(?=(?:\r\n|[\n\r\u0085\u2028\u2029])?\\Z))"
_NEGATIVE, _POSITIVE = (re.compile(hint.replace("( |$)", _ENDED), re.ASCII) for hint in (NEGATIVE, POSITIVE))


def _share(links: int, words: int) -> float:
    return links / words if words else 0.0


def kept_of(nodes: list[tuple], variant: Variant = A) -> list[int]:
    """The nodes of one page that `kept_nodes` keeps, from the page's rows of `dom_nodes` in document order; linear in the nodes."""
    earned: dict[int, list[float]] = defaultdict(list)
    words, links = [0] * len(nodes), [0] * len(nodes)
    for node, parent, tag, _, _, n_words, commas, chars, n_links, _ in nodes:
        for at in {node, parent} - {-1}:  # own text and that of the children
            words[at] += n_words
            links[at] += n_links
        if tag in PARAGRAPHS and chars >= variant.least_chars:
            points = 1 + commas + min(chars / 100, 3.0)
            earned[parent].append(points)
            if (grand := nodes[parent][1]) >= 0:
                earned[grand].append(points / 2)
    if not earned:
        return []
    density = list(map(_share, links, words))
    scores = {}
    for at, points in earned.items():
        named = f"{nodes[at][2]} {nodes[at][3]}"
        hint = (25 if _POSITIVE.search(named) else 0) - (25 if _NEGATIVE.search(named) else 0)
        scores[at] = (math.fsum(points) + BONUS.get(nodes[at][2], 0) + hint) * (1 - density[at])
    top = min(scores, key=lambda at: (-scores[at], at))
    enough, kept = max(10.0, variant.sibling * scores[top]), []
    for node, parent, tag, _, _, _, _, chars, _, last in nodes:
        if parent != nodes[top][1]:
            continue
        prose = tag == "p" and density[node] < 0.25 and chars > 80
        if not (node == top or scores.get(node, -math.inf) >= enough or prose):
            continue
        kept.append(node)
        at = node + 1
        while at <= last:
            _, _, tag, _, _, n_words, commas, _, n_links, end = nodes[at]
            if variant.cleaning and tag in LISTS and (_share(n_links, n_words) > 0.5 or commas < 10):
                at = end + 1
                continue
            kept.append(at)
            at += 1
    return kept


def node_bits(html: Column, variants: list[Variant]) -> Column:
    """texts, bits: the own texts of a page's nodes in document order, and for each a set of bits, of which bit k says that variant k keeps the node.

    A page is parsed once, and all variants decide within its row: nothing is dealt or joined.
    """

    def run(pages: pa.Array) -> pa.Array:
        texts, bits = [], []
        for nodes in map(nodes_of, pages.to_pylist()):
            of_page = [0] * len(nodes)
            for k, variant in enumerate(variants):
                for node in kept_of(nodes, variant):
                    of_page[node] |= 1 << k
            texts.append([n[4] for n in nodes])
            bits.append(of_page)
        return pa.StructArray.from_arrays([pa.array(texts, pa.list_(pa.string())), pa.array(bits, pa.list_(pa.int32()))], names=["texts", "bits"])

    return F.arrow_udf(run, "texts array<string>, bits array<int>")(html)


def domscore(nodes: DataFrame, variant: Variant = A) -> DataFrame:
    """page_id, text: the text of the kept nodes, in document order."""
    nodes = nodes.repartition("page_id")
    texts = nodes.join(kept_nodes(nodes, variant), ["page_id", "node"], "left_semi").where("text <> ''")
    out = texts.groupBy("page_id").agg(F.sort_array(F.collect_list(F.struct("node", "text"))).alias("t"))
    return out.select("page_id", F.array_join(F.transform("t", lambda x: x["text"]), "\n").alias("text"))
