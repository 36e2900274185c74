"""Choosing rule parameters on the first part of the stream."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagestream.operators import classify as C
from pagestream.operators import metrics
from pagestream.operators.blocks import hashed_blocks, tokenised_once
from pagestream.storage import saved


def families(grid: list[int]) -> list[C.Rule]:
    """The parametric rules over a grid of N, the relaxed one with either base node."""
    return [C.strict_support(n) for n in grid] + [C.relaxed(n, base) for base in ("climb", "domain") for n in grid]


def swept_texts(pages: DataFrame, rules: list[C.Rule]) -> DataFrame:
    """rule, page_id, text: extracted texts under every rule."""
    pages = tokenised_once(pages)
    kept = C.sweep(pages, rules).join(hashed_blocks(pages).select("page_id", "block_no", "text"), ["page_id", "block_no"])
    content = F.sort_array(F.collect_list(F.when(F.col("is_content"), F.struct("block_no", "text"))))
    return kept.groupBy("rule", "page_id").agg(F.array_join(F.transform(content, lambda x: x["text"]), "\n").alias("text"))


def sweep_scores(pages: DataFrame, gold: DataFrame, rules: list[C.Rule], bags: bool = False) -> DataFrame:
    """rule, page_id, seq and scores of gold pages under every rule."""
    texts = swept_texts(pages, rules)
    spread = saved(texts.select(F.concat_ws("|", "rule", F.col("page_id").cast("string")).alias("page_id"), "rule", "text", F.col("page_id").alias("page")))
    golds = gold.select(F.col("page_id").alias("page"), "seq", "gold").join(spread.select("page_id", "rule", "page"), "page")
    score = metrics.score_bags if bags else metrics.score
    out = score(spread.select("page_id", "text"), golds.select("page_id", "rule", "page", "seq", "gold"))
    return out.withColumn("page_id", F.col("page")).drop("page")


def tune(scores: DataFrame) -> DataFrame:
    """Per family the rule of the best mean F1, the smallest N on ties: family, n, mean_f1."""
    means = scores.groupBy("rule").agg(F.avg("f1").alias("mean_f1"), F.count("*").alias("n_gold"))
    parts = means.select(F.regexp_replace("rule", "_[0-9]+$", "").alias("family"), F.regexp_extract("rule", "([0-9]+)$", 1).cast("int").alias("n"), "mean_f1", "n_gold")
    best = Window.partitionBy("family").orderBy(F.desc(F.round("mean_f1", 12)), "n")
    return parts.withColumn("r", F.row_number().over(best)).where("r = 1").drop("r")


def rule_of(family: str, n: int) -> C.Rule:
    """The rule that a tuning row stands for."""
    found = re.fullmatch(r"relaxed_(climb|domain)", family)
    return C.relaxed(n, found[1]) if found else C.strict_support(n)


def tuned_rules(tuned: DataFrame) -> tuple[C.Rule, ...]:
    """The rules of the tuning rows, one of each family, with the two that have no parameter."""
    found = [rule_of(r.family, r.n) for r in tuned.select("family", "n").orderBy("family").collect()]
    return (C.STRICT, C.STRICT_DOMAIN, *found)
