"""Accuracy measures over extracted and gold texts, and their running means along the stream."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import lcs as L
from pagestream.session import prepare


def tokens(text: Column, fold: bool = False) -> Column:
    text = F.coalesce(text, F.lit(""))
    return H.words(F.lower(text) if fold else text)


def paired(output: DataFrame, gold: DataFrame, fold: bool = False) -> DataFrame:
    """Token lists of output and gold of every gold page; a page without output has none."""
    both = gold.join(output.select("page_id", "text"), "page_id", "left")
    return both.select(*gold.columns, tokens(F.col("gold"), fold).alias("gold_tokens"), tokens(F.col("text"), fold).alias("out_tokens")).drop("gold")


def prf(common: Column, n_gold: Column, n_out: Column) -> tuple[Column, Column, Column]:
    """Recall, precision and F1. Nothing in both texts is perfect; nothing in one of them is 0."""
    both_empty = (n_gold == 0) & (n_out == 0)
    r = F.when(both_empty, 1.0).otherwise(F.coalesce(F.try_divide(common, n_gold), F.lit(0.0)))
    p = F.when(both_empty, 1.0).otherwise(F.coalesce(F.try_divide(common, n_out), F.lit(0.0)))
    return r, p, F.coalesce(F.try_divide(2 * p * r, p + r), F.lit(0.0))


def _scored(rows: DataFrame) -> DataFrame:
    r, p, f1 = prf(F.col("common"), F.col("n_gold"), F.col("n_out"))
    return rows.select("*", r.alias("recall"), p.alias("precision"), f1.alias("f1"))


def score(output: DataFrame, gold: DataFrame, method: str = "lcs", fold: bool = False) -> DataFrame:
    """Per gold page: n_gold, n_out, common (longest common subsequence), recall, precision, f1.

    method `blocks` takes the standard library's matching blocks instead, `bag` the common bag of words.
    """
    prepare(output.sparkSession)
    rows = paired(output, gold, fold)
    same = {"lcs": L.lcs, "bag": L.common_bag}.get(method, L.matching)("gold_tokens", "out_tokens")
    return _scored(rows.select("*", F.size("gold_tokens").cast("long").alias("n_gold"), F.size("out_tokens").cast("long").alias("n_out"), same.alias("common")).drop("gold_tokens", "out_tokens"))


def score_bags(output: DataFrame, gold: DataFrame, fold: bool = False) -> DataFrame:
    """The same with the size of the common bag of words, an upper bound of the subsequence; no word becomes a row."""
    return score(output, gold, "bag", fold)


def score_pages(pages: DataFrame, groups: list[tuple[str, str | None, tuple[str, ...]]], bags: bool = False) -> DataFrame:
    """Scores of many outputs of a page within its row: the gold page's columns, method, and the columns of `score`.

    A group names an array column of block texts, one of bits for each block (or None: all are kept), and the outputs
    that the bits stand for. Texts are not repeated for each output.
    """
    prepare(pages.sparkSession)
    sizes = [len(names) for _, _, names in groups]

    def counted(gold: pa.Array, *columns: pa.Array) -> pa.Array:
        rows = zip(gold.to_pylist(), *(c.to_pylist() for c in columns), strict=True)
        return pa.array([L.page_counts(g, [(c[k] or [], c[len(sizes) + k] if c[k] else [], n) for k, n in enumerate(sizes)], bags) for g, *c in rows], type=pa.list_(pa.int64()))

    none = F.lit(None).cast("array<int>")
    bits = [none if b is None else F.col(b).cast("array<int>") for _, b, _ in groups]
    counts = F.arrow_udf(counted, "array<long>")("gold", *(F.col(t) for t, _, _ in groups), *bits)
    names = F.array(*(F.lit(name) for _, _, names in groups for name in names))
    used = {"gold", *(c for t, b, _ in groups for c in (t, b))}
    own = [c for c in pages.columns if c not in used]
    rows = pages.select(*own, counts.alias("counts")).select(*own, "counts", F.posexplode(names).alias("k", "method"))
    of = F.col("counts")
    return _scored(rows.select(*own, "method", of[0].alias("n_gold"), of[2 * F.col("k") + 1].alias("n_out"), of[2 * F.col("k") + 2].alias("common")))


def token_counts(output: DataFrame, gold: DataFrame) -> DataFrame:
    rows = paired(output, gold)
    return rows.select("page_id", F.size("gold_tokens").cast("long").alias("n_gold"), F.size("out_tokens").cast("long").alias("n_out"))


def running_mean(scores: DataFrame, value: str = "f1", by: tuple[str, ...] = (), chunk: int = 100_000) -> DataFrame:
    """by, seq, page_id, j, mean: the mean over the first j gold pages (of each key), at each of them.

    One window over everything, or over all of a method, would be one task. Rows are instead summed in
    chunks of sequence numbers; the few chunk sums are accumulated and added to windows within chunks.
    """
    rows = scores.withColumn("_chunk", F.floor(F.col("seq") / chunk))
    sums = rows.groupBy(*by, "_chunk").agg(F.count("*").alias("_n"), F.sum(value).alias("_s"))
    before = Window.partitionBy(*(by or [F.lit(0)])).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*by, "_chunk", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_n0"), F.coalesce(F.sum("_s").over(before), F.lit(0.0)).alias("_s0"))
    inside = Window.partitionBy(*by, "_chunk").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.join(offsets, [*by, "_chunk"]).withColumn("_j", F.count("*").over(inside)).withColumn("_v", F.sum(value).over(inside))
    return out.select(*by, "seq", "page_id", (F.col("_n0") + F.col("_j")).alias("j"), ((F.col("_s0") + F.col("_v")) / (F.col("_n0") + F.col("_j"))).alias("mean"))


def first_view(curve: DataFrame, first: int = 20_000, by: tuple[str, ...] = ("method",)) -> DataFrame:
    """The first points of each curve, with the value after the last gold page beside them."""
    ends = final_means(curve, by).select(*by, F.col("mean").alias("final"))
    return curve.where(F.col("j") <= first).join(ends, list(by)).select(*by, "j", "mean", "final")


def final_means(curve: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """The last point of each curve."""
    return curve.groupBy(*by).agg(F.max("j").alias("n_gold_pages"), F.max_by("mean", "j").alias("mean"))


def domain_thresholds(curve: DataFrame, cuts: tuple[float, ...] = (0.7, 0.84, 0.9), by: str = "domain") -> DataFrame:
    """How many domains, and which share, end above each cut."""
    ends = final_means(curve, (by,))
    stacked = ends.select(F.explode(F.array(*(F.lit(c) for c in cuts))).alias("cut"), "mean")
    return stacked.groupBy("cut").agg(F.count("*").alias("n_domains"), F.count_if(F.col("mean") > F.col("cut")).alias("n_above")).withColumn("share", F.round(F.col("n_above") / F.col("n_domains"), 6))


def extreme_domains(curve: DataFrame, n: int = 3, by: str = "domain") -> DataFrame:
    """The best and the worst `n` domains."""
    ends = final_means(curve, (by,))
    best = ends.orderBy(F.desc("mean"), by).limit(n).withColumn("side", F.lit("best"))
    worst = ends.orderBy("mean", by).limit(n).withColumn("side", F.lit("worst"))
    return best.unionByName(worst)


#: Means that differ by less are equal; sums of the same numbers in another order differ by far less.
EVEN = 1e-12


def crossover(ours: DataFrame, baseline: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """The number of gold pages after which our running mean is above the baseline's: first time, and for good."""
    keys = [*by, "seq"]
    both = ours.select(*keys, "j", F.col("mean").alias("a")).join(baseline.select(*keys, F.col("mean").alias("b")), keys)
    above = F.col("a") > F.col("b") + EVEN
    first = F.min(F.when(above, F.col("j")))
    last_below = F.max(F.when(~above, F.col("j")))
    n = F.max("j")
    return both.groupBy(*by).agg(n.alias("n_gold_pages"), first.alias("first_above"), F.when(F.coalesce(last_below, F.lit(0)) < n, F.coalesce(last_below, F.lit(0)) + 1).alias("above_for_good"))


def block_confusion(decisions: DataFrame, truth: DataFrame) -> DataFrame:
    """Blocks by decision and by region gold (article is content)."""
    both = decisions.join(truth.select("page_id", "block_no", "region"), ["page_id", "block_no"])
    real, said = F.col("region") == "article", F.col("is_content")
    return both.agg(F.count_if(real & said).alias("tp"), F.count_if(~real & said).alias("fp"), F.count_if(real & ~said).alias("fn"), F.count_if(~real & ~said).alias("tn"))


def region_removal(decisions: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of blocks removed by kind of region."""
    both = decisions.join(truth.select("page_id", "block_no", "region"), ["page_id", "block_no"])
    out = both.groupBy("region").agg(F.count("*").alias("n_blocks"), F.count_if(~F.col("is_content")).alias("n_removed"))
    return out.withColumn("share", F.round(F.col("n_removed") / F.col("n_blocks"), 6))
