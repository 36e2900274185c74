"""Extractors on shallow text features: a decision tree, word counts, news regions, sentences, the largest block.

Thresholds follow the general published work on such features and are parameters; the kind of rule is
re-created, not any one program.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.operators.features import beside

#: Phrases after which a news page holds no more content, by language of the given texts and in general.
END_MARKERS = ("comments", "kommentare", "commentaires", "comentarios", "read more", "all rights reserved", "©")


@dataclass(frozen=True)
class Cuts:
    """Thresholds of the two decision rules and of the region rule."""

    link: float = 1 / 3
    link_before: float = 5 / 9
    density_after_links: float = 11.0
    density: float = 9.0
    density_next: float = 10.0
    density_before: float = 4.0
    words_after_links: int = 40
    words_next_after_links: int = 17
    words: int = 16
    words_next: int = 15
    words_before: int = 4
    region_share: float = 0.5


def keep_all(features: DataFrame) -> DataFrame:
    """Control: every block is content."""
    return features.select("page_id", "block_no", "text", F.lit(True).alias("is_content"))


def _tree(cuts: Cuts) -> Column:
    ld, td = F.col("link_density"), F.col("text_density")
    ld_before, td_before, td_next = beside("link_density", -1, 0.0), beside("text_density", -1, 0.0), beside("text_density", 1, 0.0)
    return (
        F.when(ld > cuts.link, F.lit(False))
        .when(ld_before > cuts.link_before, td_next > cuts.density_after_links)
        .when(td > cuts.density, td_next > 0)
        .otherwise((td_next > cuts.density_next) | (td_before > cuts.density_before))
    )


def _words(cuts: Cuts) -> Column:
    ld, w = F.col("link_density"), F.col("words")
    ld_before, before, after = beside("link_density", -1, 0.0), beside("words", -1), beside("words", 1)
    return (
        F.when(ld > cuts.link, F.lit(False))
        .when(ld_before > cuts.link_before, (w > cuts.words_after_links) | (after > cuts.words_next_after_links))
        .otherwise((w > cuts.words) | (after > cuts.words_next) | (before > cuts.words_before))
    )


def tree(features: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """Link and text density of the block and its neighbours in a fixed decision tree."""
    return with_tree(features, cuts).select("page_id", "block_no", "text", "is_content")


def with_tree(features: DataFrame, cuts: Cuts = Cuts(), name: str = "is_content") -> DataFrame:
    """Features with the decisions of `tree` as the column `name`."""
    return features.withColumn(name, _tree(cuts))


def word_counts(features: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """Word counts of the block and its neighbours."""
    return with_word_counts(features, cuts).select("page_id", "block_no", "text", "is_content")


def with_word_counts(features: DataFrame, cuts: Cuts = Cuts(), name: str = "is_content") -> DataFrame:
    """Features with the decisions of `word_counts` as the column `name`."""
    return features.withColumn(name, _words(cuts))


def with_marks(rows: DataFrame, markers: tuple[str, ...] = END_MARKERS) -> DataFrame:
    """Features that have `title`, with what `with_news` asks of a text: whether it is an end marker or the title."""
    marker = F.lower(F.trim("text")).rlike("^(" + "|".join(markers) + ")")
    return rows.withColumns({"marker": marker, "titled": F.coalesce(F.col("text") == F.col("title"), F.lit(False))})


def with_news(rows: DataFrame, cuts: Cuts = Cuts(), name: str = "is_content") -> DataFrame:
    """Features of `with_marks`, with the decisions of `news` as the column `name`; texts and titles are not read."""
    page = Window.partitionBy("page_id").orderBy("block_no")
    rows = rows.withColumn("said", _words(cuts))
    ended = F.max(F.when(F.col("marker"), 1).otherwise(0)).over(page)
    rows = rows.withColumn("said", F.col("said") & (ended == 0) & ~F.col("titled"))
    # a run goes on over one block that is no content
    last = F.last(F.when(F.col("said"), F.col("block_no")), ignorenulls=True).over(page.rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("starts", (F.col("said") & (last.isNull() | (F.col("block_no") - last > 2))).cast("int"))
    rows = rows.withColumn("run", F.sum("starts").over(page))
    size = F.sum(F.when(F.col("said"), F.col("words")).otherwise(0)).over(Window.partitionBy("page_id", "run"))
    rows = rows.withColumn("size", size)
    best = F.max("size").over(Window.partitionBy("page_id"))
    return rows.withColumn(name, F.col("said") & (F.col("size") >= cuts.region_share * best)).drop("said", "starts", "run", "size")


def news(features: DataFrame, titles: DataFrame, cuts: Cuts = Cuts(), markers: tuple[str, ...] = END_MARKERS) -> DataFrame:
    """Word counts, without title blocks and what follows an end marker; then the runs of content with most words.

    Runs are separated by more than one other block. `titles` has page_id and title.
    """
    return with_news(with_marks(features.join(titles, "page_id", "left"), markers), cuts).select("page_id", "block_no", "text", "is_content")


def up_to_sentence(text: Column) -> Column:
    """The text up to its last sentence's end, empty if there is none."""
    return F.regexp_replace(F.regexp_extract(text, "(?s)^(.*[.!?…])", 1), "\\s+$", "")


def sentences(features: DataFrame, titles: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """News, cut down to text that ends like a sentence; blocks without any vanish."""
    whole = up_to_sentence(F.col("text"))
    return news(features, titles, cuts).select("page_id", "block_no", whole.alias("text"), (F.col("is_content") & (whole != "")).alias("is_content"))


def with_largest(features: DataFrame, cuts: Cuts = Cuts(), name: str = "is_content") -> DataFrame:
    """Features with the decisions of `largest` as the column `name`."""
    page = Window.partitionBy("page_id").orderBy("block_no")
    rows = features.withColumn("said", _words(cuts))
    before = F.lag("said", 1, False).over(page)
    rows = rows.withColumn("starts", (F.col("said") & ~before).cast("int")).withColumn("run", F.sum("starts").over(page))
    rows = rows.withColumn("size", F.sum(F.when(F.col("said"), F.col("words")).otherwise(0)).over(Window.partitionBy("page_id", "run")))
    best = F.max(F.when(F.col("said"), F.struct("size", (-F.col("run")).alias("first")))).over(Window.partitionBy("page_id"))
    return rows.withColumn(name, F.col("said") & F.coalesce(-F.col("run") == best.getField("first"), F.lit(False))).drop("said", "starts", "run", "size")


def largest(features: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """The one run of adjacent content blocks with most words, the earliest of equals."""
    return with_largest(features, cuts).select("page_id", "block_no", "text", "is_content")


def titles_of(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", H.title_of(F.col("html")).alias("title"))
