"""Quality rules and a hashed n-gram log-likelihood ratio, with DataFrame functions only.

Base rules count words, symbols, repeated lines and words in repeated five-word windows. The verdict of
the method compares two multinomials over hashed n-grams of one and two words: a trusted target, the
documents labelled good in the training folds, and the raw corpus, all documents. The target is smoothed
towards the raw corpus by PULL n-grams, so that a small target says little. A document's score is the sum of
log(target / raw) over its n-grams, divided by their number and EVEN more, which evens out very short texts;
every document is held against the same threshold. Both multinomials have BUCKETS parameters, whatever the
data; only these come to the driver, once summed.

Defined cases: a null text has no words, fails the base rule, scores 0 and is not kept; without labelled
good documents every score is 0 and the base rules alone decide; several labels of a document count each;
repeated rows are counted and rated each; extra columns, of any name, are not read.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import fold

BUCKETS = 8_192
#: N-grams of the raw corpus that smooth the target, and those without evidence that are added to each document.
PULL, EVEN = 262_144, 20
#: Mean log ratio per n-gram from which a document is kept; set on folds 1 to 4 of the labels, see the README.
THRESHOLD = -0.05
#: Ids of trusted documents broadcast at most, 16 bytes each.
BROADCAST_IDS = 1_000_000
#: Of all documents this part of the words, in percent, may lie in repeated windows.
REPEATED_PERCENT, LEAST_WORDS, RUN = 20, 10, 5

BLANKS = "[ \\t\\n\\x0B\\f\\r]+"


def words_column(text: str = "text") -> Column:
    """The words of a text; null has none."""
    return F.filter(F.split(F.coalesce(F.col(text), F.lit("")), BLANKS), lambda w: w != "")


def _let(value: Column, body) -> Column:
    """Bind a value once, for use inside nested lambdas."""
    return F.transform(F.array(value), body)[0]


def repeated_words(words: Column) -> Column:
    """Words that lie in RUN-word windows found twice or more in the text."""

    def counted(w: Column) -> Column:
        def windows(h: Column) -> Column:
            made = F.transform(F.sequence(F.lit(1), F.size(h) - (RUN - 1)), lambda i: F.xxhash64(*(F.element_at(h, i + k) for k in range(RUN))))
            return _let(made, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), F.lit(0)).otherwise(covered(g)))

        return _let(F.transform(w, lambda x: F.xxhash64(x)), windows)

    def covered(g: Column) -> Column:
        ordered = F.array_sort(F.transform(g, lambda x, i: F.struct(x.alias("g"), i.alias("i"))))

        def places(s: Column) -> Column:
            n = F.size(s)
            return F.array_sort(
                F.transform(
                    F.filter(
                        F.transform(s, lambda x, i: F.struct(x["i"].alias("i"), ((i > 0) & (x["g"] == F.get(s, i - 1)["g"])).alias("a"), ((i < n - 1) & (x["g"] == F.get(s, i + 1)["g"])).alias("b"))),
                        lambda x: x["a"] | F.coalesce(x["b"], F.lit(False)),
                    ),
                    lambda x: x["i"],
                )
            )

        # a window covers RUN words, or as many as there are before the next repeated window
        def covers(p: Column) -> Column:
            later = F.slice(p, 2, F.greatest(F.size(p) - 1, F.lit(0)))
            return F.aggregate(F.zip_with(p, later, lambda a, b: F.least(F.lit(RUN), F.coalesce(b - a, F.lit(RUN)))), F.lit(0), lambda acc, x: acc + x)

        return _let(_let(ordered, places), covers)

    return F.when(F.size(words) < RUN, F.lit(0)).otherwise(_let(words, counted)).cast("long")


def base_rules(docs: DataFrame) -> DataFrame:
    """`docs` with `words` and the four base measures."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.trim(F.translate(x, "\t\x0b\x0c\r", "    ")) != "")
    out = docs.withColumn("words", words_column())
    return out.withColumns(
        {
            "n_words": F.size("words").cast("long"),
            "word_chars": F.length(F.regexp_replace(text, BLANKS, "")).cast("long"),
            "n_symbols": F.regexp_count(text, F.lit("[#*$%&|<>]")).cast("long"),
            "n_dup_lines": _let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
            "n_repeat_words": repeated_words(F.col("words")),
        }
    )


def features(words: Column) -> Column:
    """Buckets of the one- and two-word n-grams of a text."""

    def buckets(h: Column) -> Column:
        one = F.transform(h, lambda x: F.pmod(x, F.lit(BUCKETS)).cast("int"))
        two = F.zip_with(h, F.slice(h, 2, F.greatest(F.size(h) - 1, F.lit(1))), lambda a, b: F.pmod(F.xxhash64(a, b), F.lit(BUCKETS)).cast("int"))
        return F.concat(one, F.slice(two, 1, F.greatest(F.size(h) - 1, F.lit(0))))

    return _let(F.transform(words, lambda w: F.xxhash64(w)), buckets)


def log_ratios(docs: DataFrame, labels: DataFrame) -> list[float]:
    """log(target / raw) per bucket, from counts over all documents and over all trusted ones.

    Buckets are counted in each task before the shuffle, so it holds BUCKETS rows a task at most. The trusted
    ids are broadcast up to BROADCAST_IDS, and texts shuffled only beyond that.
    """
    trusted = labels.where((F.col("quality") == 1) & (fold() != 0)).groupBy("doc_id").agg(F.count("*").alias("times"))
    few = trusted.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    marked = docs.select("doc_id", "text").join(F.broadcast(trusted) if few else trusted, "doc_id", "left").select(F.coalesce("times", F.lit(0)).alias("times"), F.explode(features(words_column())).alias("bucket"))
    rows = marked.groupBy("bucket").agg(F.count("*").alias("raw"), F.sum("times").alias("target")).collect()
    raw, target = sum(r.raw for r in rows), sum(r.target for r in rows)
    ratios = [0.0] * BUCKETS
    for r in rows:
        ratios[r.bucket] = math.log((r.target * raw / r.raw + PULL) / (target + PULL))
    return ratios


def rate_documents(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, the base measures, base_failed, the score and the verdict of every row of `docs`."""
    ratios = log_ratios(docs, labels)
    table = F.from_json(F.lit("[" + ",".join(f"{x:.9f}" for x in ratios) + "]"), "array<double>")
    out = base_rules(docs.selectExpr("cast(doc_id as long) doc_id", "text")).withColumn("buckets", features(F.col("words")))
    total = F.aggregate("buckets", F.lit(0.0), lambda acc, b: acc + F.get(table, b))
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEATED_PERCENT * F.col("n_words"))
    score = total / (F.size("buckets") + EVEN)
    out = out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), F.round(score, 6).alias("score"))
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("score") >= threshold))
