"""Stop-word classification of blocks without context, refined by the decided neighbours."""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.session import prepare


@dataclass(frozen=True)
class Cuts:
    link: float = 0.2
    short_chars: int = 70
    long_chars: int = 200
    stop_low: float = 0.30
    stop_high: float = 0.32


#: Counts that a task holds before it sends them on.
HELD = 200_000


def stop_lists(documents: DataFrame, k: int = 100, held: int = HELD) -> DataFrame:
    """lang, token: the k most frequent tokens per language; at most k rows a language.

    A task counts over its batches, so a token is sent once for every `held` counts, not once a batch.
    """
    prepare(documents.sparkSession)

    def told(found: dict[str | None, Counter]) -> pa.RecordBatch:
        langs = pa.array([lang for lang, tokens in found.items() for _ in tokens], type=pa.string())
        tokens = pa.array([token for of_lang in found.values() for token in of_lang], type=pa.binary()).cast(pa.string())
        times = pa.array([n for of_lang in found.values() for n in of_lang.values()], type=pa.int64())
        return pa.RecordBatch.from_arrays([langs, tokens, times], names=["lang", "token", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[str | None, Counter] = defaultdict(Counter)
        for batch in batches:
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist(), strict=True):
                found[lang].update(text.encode().split())  # the white space of bytes is that of `html.words`
            if sum(map(len, found.values())) > held:
                yield told(found)
                found.clear()
        yield told(found)

    lowered = documents.select("lang", F.lower(F.coalesce("text", F.lit(""))).alias("text"))
    counted = lowered.mapInArrow(run, "lang string, token string, n long").groupBy("lang", "token").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "token"))
    return counted.withColumn("r", rank).where(F.col("r") <= k).select("lang", "token")


def stop_share(features: DataFrame, langs: DataFrame | None, stops: DataFrame) -> DataFrame:
    """Features with `stop_share`, the part of a block's words on its page's list. `langs`: page_id, lang; or features bring `lang`."""
    lists = stops.groupBy("lang").agg(F.collect_set("token").alias("stops"))
    rows = (features if langs is None else features.join(langs, "page_id", "left")).join(F.broadcast(lists), "lang", "left")
    hits = F.size(F.filter(H.words(F.lower("text")), lambda w: F.array_contains("stops", w)))
    return rows.withColumn("stop_share", F.coalesce(F.try_divide(hits, F.col("words")), F.lit(0.0))).drop("stops", "lang")


def context_free(shared: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """`shared` with `kind`: good, near, short or bad. `rights`, if there is one, stands for the text."""
    ld, s = F.col("link_density"), F.col("stop_share")
    rights = F.col("rights") if "rights" in shared.columns else F.col("text").contains("©")
    kind = (
        F.when((ld > cuts.link) | rights, "bad")
        .when(F.col("chars") < cuts.short_chars, F.when(ld > 0, "bad").otherwise("short"))
        .when(s >= cuts.stop_high, F.when(F.col("chars") > cuts.long_chars, "good").otherwise("near"))
        .when(s >= cuts.stop_low, "near")
        .otherwise("bad")
    )
    return shared.withColumn("kind", kind)


def stopctx(shared: DataFrame, cuts: Cuts = Cuts()) -> DataFrame:
    """Decisions after the context pass; page borders count as bad."""
    return with_context(shared, cuts).select("page_id", "block_no", "text", "is_content")


def with_context(shared: DataFrame, cuts: Cuts = Cuts(), name: str = "is_content") -> DataFrame:
    """`shared` with the decisions of `stopctx` as the column `name`."""
    # either way the frame only grows: what follows a block is what precedes it in the reverse order
    back = Window.partitionBy("page_id").orderBy("block_no").rowsBetween(Window.unboundedPreceding, -1)
    ahead = Window.partitionBy("page_id").orderBy(F.desc("block_no")).rowsBetween(Window.unboundedPreceding, -1)

    def nearest(kind: str, window) -> Column:
        decided = F.when(F.col(kind).isin("good", "bad"), F.col(kind))
        return F.coalesce(F.last(decided, ignorenulls=True).over(window), F.lit("bad"))

    def beyond(window) -> Column:
        """Whether a near block stands between here and the nearest decided one."""
        marked = F.when(F.col("kind") != "short", F.col("kind"))
        return F.coalesce(F.last(marked, ignorenulls=True).over(window), F.lit("bad")) == "near"

    rows = context_free(shared, cuts).withColumns({"b": nearest("kind", back), "a": nearest("kind", ahead), "nb": beyond(back), "na": beyond(ahead)})
    mixed = F.when((F.col("b") == "bad") & F.col("nb") | (F.col("a") == "bad") & F.col("na"), "good").otherwise("bad")
    second = F.when(F.col("kind") != "short", F.col("kind")).when(F.col("a") == F.col("b"), F.col("a")).otherwise(mixed)
    rows = rows.withColumn("kind2", second)
    rows = rows.withColumns({"b": nearest("kind2", back), "a": nearest("kind2", ahead)})
    final = F.when(F.col("kind2") != "near", F.col("kind2") == "good").otherwise((F.col("a") == "good") | (F.col("b") == "good"))
    return rows.withColumn(name, final).drop("kind", "kind2", "a", "b", "na", "nb")
