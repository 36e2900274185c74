"""Character n-gram models of clean and of dirty text; a block goes with the likelier one."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagestream.session import prepare

N = 3
#: A character of a gram takes this many bits of its code, so codes hold up to three characters.
BITS = 21
#: Models of up to this many grams go to every worker; larger ones are joined to the grams.
HELD = 1_000_000


def shape(text: Column) -> Column:
    """Class symbols in place of letters and digits; punctuation and blanks stay."""
    text = F.regexp_replace(text, "\\p{Lu}", "A")
    text = F.regexp_replace(text, "[\\p{L}&&[^A]]", "a")
    return F.regexp_replace(text, "[0-9]", "0")


def prepared(text: Column, lexical: bool) -> Column:
    text = F.regexp_replace(text, "\\s+", " ")
    return text if lexical else shape(text)


def grams(text: Column, n: int = N) -> Column:
    """Overlapping runs of n characters, in one pass over the text; none for a shorter text."""
    return F.regexp_extract_all(text, F.lit(f"(?s)(?=(.{{{n}}}))"), F.lit(1))


def codes_of(texts: list[str | None], n: int = N) -> tuple[np.ndarray, np.ndarray]:
    """The grams of all texts as codes, one after the other, and how many each text has."""
    sizes = np.array([len(t or "") for t in texts], dtype=np.int64)
    chars = np.frombuffer("".join(t or "" for t in texts).encode("utf-32-le"), dtype="<u4").astype(np.int64)
    held = np.maximum(sizes - n + 1, 0)
    if len(chars) < n:
        return np.empty(0, dtype=np.int64), held
    codes = np.zeros(len(chars) - n + 1, dtype=np.int64)
    for k in range(n):
        codes = codes << BITS | chars[k : len(chars) - n + 1 + k]
    inside = np.ones(len(chars), dtype=bool)
    ends = np.cumsum(sizes)
    for k in range(1, n):  # no gram begins among the last n - 1 characters of a text
        inside[(ends - k)[sizes >= k]] = False
    return codes[inside[: len(codes)]], held


def gram_of(code: int, n: int = N) -> str:
    return "".join(chr(code >> BITS * (n - 1 - k) & (1 << BITS) - 1) for k in range(n))


def count_grams(texts: DataFrame, n: int = N, lexical: bool = True) -> DataFrame:
    """gram, c, d: how often a gram occurs in clean and in other texts; a batch sends a gram once, not a row for each."""
    prepare(texts.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            clean = np.array(batch.column("clean").to_pylist(), dtype=np.int64)
            codes, held = codes_of(batch.column("text").to_pylist(), n)
            found, times = np.unique(codes.astype("<u8") << 1 | np.repeat(clean, held).astype("<u8"), return_counts=True)
            of_clean = (found & 1).astype(np.int64) * times
            yield pa.RecordBatch.from_pydict({"gram": [gram_of(x >> 1, n) for x in found.tolist()], "c": of_clean, "d": times - of_clean}, schema=pa.schema([("gram", pa.string()), ("c", pa.int64()), ("d", pa.int64())]))

    counted = texts.select(prepared(F.col("text"), lexical).alias("text"), "clean").mapInArrow(run, "gram string, c long, d long")
    return counted.groupBy("gram").agg(F.sum("c").alias("c"), F.sum("d").alias("d"))


def shaped(counted: DataFrame) -> DataFrame:
    """Counts of the shapes of grams, from those of the grams: a shape is taken character by character."""
    return counted.groupBy(shape(F.col("gram")).alias("gram")).agg(F.sum("c").alias("c"), F.sum("d").alias("d"))


def train_ngrams(texts: DataFrame, n: int = N, lexical: bool = True) -> DataFrame:
    """gram, log_odds from rows (text, clean): add-one smoothing over the grams of both sides."""
    return model_of(count_grams(texts, n, lexical))


def model_of(counted: DataFrame) -> DataFrame:
    """gram, log_odds, unseen from counts."""
    totals = counted.agg(F.sum("c").alias("tc"), F.sum("d").alias("td"), F.count("*").alias("v"))
    p = F.log((F.col("c") + 1) / (F.col("tc") + F.col("v"))) - F.log((F.col("d") + 1) / (F.col("td") + F.col("v")))
    return counted.join(F.broadcast(totals), F.lit(True)).select("gram", p.alias("log_odds"), (-F.log(F.col("tc") + F.col("v")) + F.log(F.col("td") + F.col("v"))).alias("unseen"))


def ngram_score(blocks: DataFrame, model: DataFrame, n: int = N, lexical: bool = True, theta: float = 0.0) -> DataFrame:
    """Decisions by the mean log odds of a block's grams; unseen grams take the smoothed value."""
    unseen = model.agg(F.first("unseen").alias("u"))
    rows = blocks.select("page_id", "block_no", F.explode(grams(prepared(F.col("text"), lexical), n)).alias("gram"))
    counted = rows.groupBy("page_id", "block_no", "gram").agg(F.count("*").alias("n"))
    scored = counted.join(model.select("gram", "log_odds"), "gram", "left").join(F.broadcast(unseen), F.lit(True))
    means = scored.groupBy("page_id", "block_no").agg((F.sum(F.col("n") * F.coalesce("log_odds", "u")) / F.sum("n")).alias("score"))
    out = blocks.join(means, ["page_id", "block_no"], "left")
    return out.select("page_id", "block_no", "text", "score", F.coalesce(F.col("score") > theta, F.lit(False)).alias("is_content"))


def with_ngrams(blocks: DataFrame, model: DataFrame, lexical: bool = True, theta: float = 0.0, name: str = "is_content", held: int = HELD) -> DataFrame:
    """`blocks` with the decisions of `ngram_score` as the column `name`; within the row unless the model is too large for it."""
    if model.count() > held:
        said = ngram_score(blocks.select("page_id", "block_no", "text"), model, lexical=lexical, theta=theta)
        return blocks.join(said.select("page_id", "block_no", F.col("is_content").alias(name)), ["page_id", "block_no"])
    rows = model.toPandas()
    known, _ = codes_of(rows.gram.tolist())
    order = np.argsort(known)
    shared = blocks.sparkSession.sparkContext.broadcast((known[order], rows.log_odds.to_numpy()[order], rows.unseen.max() if len(rows) else 0.0))

    def above(texts: pa.Array) -> pa.Array:
        known, odds, unseen = shared.value
        codes, held = codes_of(texts.to_pylist())
        values = np.full(len(codes), unseen)
        if len(known):
            at = np.minimum(np.searchsorted(known, codes), len(known) - 1)
            values = np.where(known[at] == codes, odds[at], unseen)
        sums = np.bincount(np.repeat(np.arange(len(held)), held), weights=values, minlength=len(held))
        return pa.array((held > 0) & (sums > theta * held))

    return blocks.withColumn(name, F.arrow_udf(above, "boolean")(prepared(F.col("text"), lexical)))
