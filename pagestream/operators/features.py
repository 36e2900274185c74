"""Shallow features of blocks: words, links, density, sentences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagestream.functions import html as H

LINE = 80
#: Marks that end a sentence.
ENDS = "[.!?…]"


def unmarked(marked: Column) -> Column:
    """A block's text without the marks of links."""
    return F.trim(F.regexp_replace(F.regexp_replace(marked, f"[{H.LINK_OPEN}{H.LINK_CLOSE}]", ""), "\\s+", " "))


def featured_texts(html: Column) -> Column:
    """The texts of the blocks that have features, in order, as an array."""
    return F.transform(H.block_texts(html, marks=True), unmarked)


def block_features(pages: DataFrame, also: tuple[str, ...] = ()) -> DataFrame:
    """page_id, block_no, text, words, chars, link_words, link_density, text_density, upper, sentences; and the pages' columns `also`.

    Links are marked by two private characters while inline tags go, counted, and unmarked.
    """
    marked = pages.select("page_id", *also, F.posexplode(H.block_texts(F.col("html"), marks=True)).alias("block_no", "marked"))
    links = F.regexp_extract_all("marked", F.lit(f"{H.LINK_OPEN}([^{H.LINK_CLOSE}]*)"), F.lit(1))
    out = marked.select("page_id", *also, "block_no", unmarked(F.col("marked")).alias("text"), F.size(H.words(F.array_join(links, " "))).cast("long").alias("link_words"))
    words, chars = F.size(H.words(F.col("text"))).cast("long"), F.length("text").cast("long")
    out = out.withColumns({"words": words, "chars": chars})
    density = F.coalesce(F.try_divide(F.col("link_words"), F.col("words")), F.lit(0.0))
    lines = F.greatest(F.lit(1), F.ceil(F.col("chars") / LINE))
    return out.select(
        "page_id", *also, "block_no", "text", "words", "chars", "link_words", density.alias("link_density"), (F.col("words") / lines).alias("text_density"),
        F.coalesce(F.try_divide(F.regexp_count("text", F.lit("\\p{Lu}")), F.col("chars")), F.lit(0.0)).alias("upper"), F.regexp_count("text", F.lit(ENDS)).cast("long").alias("sentences"),
    )


def beside(name: str, step: int, default: Column | float | int = 0) -> Column:
    """A feature of the block `step` places on (before, if negative) within the page."""
    w = Window.partitionBy("page_id").orderBy("block_no")
    return F.lead(name, step, default).over(w) if step > 0 else F.lag(name, -step, default).over(w)
