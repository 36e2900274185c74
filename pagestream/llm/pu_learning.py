"""Non-negative positive-unlabelled learning of text classifiers, in numpy.

Trusted positives P and unlabelled texts U train a linear model g under the class-prior-corrected risk

    pi * mean_P l(g) + max(0, mean_U l(-g) - pi * mean_P l(-g)),   l(z) = log(1 + exp(-z)).

When the second term falls below zero the step goes against it, so that the model cannot fit the
unlabelled positives as negatives. The class prior pi is estimated from P and U alone (`estimated_prior`):
rows labelled 0 take no part in anything, unless P or U is too small to estimate it from.

Features of a text are the words it holds (hashed, presence only), the beginnings of words that are a part
of at least 1 / DENSE of its words, which stand for stems whatever their endings, and bands of a few shape
measures; of all of them only those whose share differs most between P and U keep a weight. Text is the
only input. Training takes a bounded sample of labelled and unlabelled training rows (`Sample`), the rows of
least hash, the same at any partitioning; every document is scored, once. The model is timid about
positives, so its threshold is moved: over a histogram of the scores of all rows of the training folds,
each copy counted, to the widest gap near the rank that the prior names (`_cut`).

Defined cases: a null text is empty and scored as such; without positives or unlabelled rows every
score is the prior (0.5 without labels); a document with several labels counts each of them; repeated rows
are scored each.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from itertools import islice
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from pagestream.llm.common import bounded, fold, map_batches, map_stream, saved, texts_of, unused

#: Hash space of the words; shape bands follow after it.
BUCKETS = 1 << 18
#: Bands of a shape measure.
BANDS = 12
#: Bytes of a word's beginning, and the part of a text's words, 1 in so many, from which a beginning counts.
STEM, DENSE = 6, 128
STRIP = bytes(b for b in range(128) if not chr(b).isalnum())
DIGITS = bytes(b"0123456789")
UPPER = bytes(range(65, 91))
MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum())
SHAPES = ("upper", "marks", "digits", "mean_word", "distinct", "repeated_lines", "bare_marks", "non_ascii", "line_words", "size", "echo")


@dataclass(frozen=True)
class Sample:
    """Most rows used for training; a documented bound that does not grow with the data."""

    positives: int = 12_000
    unlabelled: int = 24_000


def shapes(text: bytes, words: list[bytes], distinct: int) -> list[float]:
    """Shape measures between 0 and 1."""
    n = max(1, len(text))
    w = max(1, len(words))
    letters = n - (n - len(text.translate(None, UPPER)))
    lines = [x for x in text.split(b"\n") if x.strip()]
    return [
        1 - letters / n,
        1 - len(text.translate(None, MARKS)) / n,
        1 - len(text.translate(None, DIGITS)) / n,
        min(1.0, n / w / 24),
        distinct / w,
        1 - len(set(lines)) / max(1, len(lines)),
        sum(not x.strip(STRIP) for x in words) / w,
        sum(text.count(bytes([b])) for b in (0xC3, 0xC5, 0xE2)) / n,
        min(1.0, w / max(1, len(lines)) / 200),
        min(1.0, np.log2(n + 1) / 20),
        sum(map(eq, words, islice(words, 1, None))) / w,
    ]


class Features:
    """Feature ids of texts; remembers the hashes of each word it has met, up to a bound."""

    def __init__(self, bound: int = 120_000) -> None:
        self.known: dict[bytes, tuple[int, int]] = {}
        self.bound = bound

    def word(self, word: bytes) -> tuple[int, int]:
        """Hash of the word, and of its beginning if it is longer than that, else -1."""
        if len(self.known) >= self.bound:
            self.known.clear()
        plain = word.strip(STRIP).lower()
        stem = zlib.crc32(b"^" + plain[:STEM]) & (BUCKETS - 1) if len(plain) > STEM else -1
        self.known[word] = h = (zlib.crc32(plain) & (BUCKETS - 1), stem)
        return h

    def ids(self, text: bytes) -> np.ndarray:
        words = text.split()
        get, make = self.known.get, self.word
        counts = Counter(words)
        found, stems = set(), {}
        for w, n in counts.items():
            h, stem = get(w) or make(w)
            found.add(h)
            if stem >= 0:
                stems[stem] = stems.get(stem, 0) + n
        least = len(words) / DENSE
        found.update(s for s, n in stems.items() if n >= least)
        found.update(BUCKETS + k * BANDS + min(BANDS - 1, int(v * BANDS)) for k, v in enumerate(shapes(text, words, len(counts))))
        return np.fromiter(found, dtype=np.int32, count=len(found))


@dataclass
class Model:
    """Weights of the kept features, as a table over the feature space."""

    bias: float
    prior: float
    kept: np.ndarray = field(default_factory=lambda: np.zeros(0, dtype=np.int32))
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def table(self) -> np.ndarray:
        table = np.zeros(BUCKETS + BANDS * len(SHAPES))
        table[self.kept] = self.weights
        return table


def _matrix(rows: list[np.ndarray], column: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row starts and kept columns of presence features."""
    mapped = [c[c >= 0] for c in (column[r] for r in rows)]
    starts = np.concatenate([[0], np.cumsum([len(m) for m in mapped])])
    return starts, np.concatenate(mapped) if mapped else np.zeros(0, dtype=np.int64)


def risk(gp: np.ndarray, gu: np.ndarray, prior: float) -> tuple[float, float]:
    """The two terms of the risk of scores of P and U, the second before it is held at zero."""
    return prior * float(np.logaddexp(0, -gp).mean()), float(np.logaddexp(0, gu).mean() - prior * np.logaddexp(0, gp).mean())


def slopes(gp: np.ndarray, gu: np.ndarray, prior: float) -> tuple[np.ndarray, np.ndarray]:
    """What a step descends, by score: the sum of both terms, or the second term turned round where it is negative."""
    sp, su = 1 / (1 + np.exp(-gp)), 1 / (1 + np.exp(-gu))
    if risk(gp, gu, prior)[1] >= 0:
        return prior * (sp - 1) / len(gp) - prior * sp / len(gp), su / len(gu)
    return prior * sp / len(gp), -su / len(gu)


def train(
    positive: Iterable[np.ndarray], unlabelled: Iterable[np.ndarray], prior: float, keep: int = 1_500, least: int = 6, strong: float = 3.5, threshold: float = 0.5, epochs: int = 60, rate: float = 0.05, decay: float = 1e-3, seed: int = 7
) -> Model:
    """Minimise the non-negative risk by Adam over random blocks; the same feature ids give the same model.

    Rows of equal features are fitted once, so that a large group of copies does not outweigh the rest; the
    prior, a share of rows, is carried over to them for the risk. The threshold counts every row again.
    """
    (p, p_copies), (u, u_copies) = map(_distinct, (positive, unlabelled))
    prior = share = min(max(prior, 0.01), 0.99)
    if not p or not u:
        return Model(float(np.log(prior / (1 - prior))), prior)
    prior = min(max(share * (len(p) / p_copies.sum()) / (len(u) / u_copies.sum()), 0.01), 0.99)
    space = BUCKETS + BANDS * len(SHAPES)
    in_p, in_u = (np.bincount(np.concatenate(rows), minlength=space) for rows in (p, u))
    a, b = (in_p + 0.5) / (len(p) + 1), (in_u + 0.5) / (len(u) + 1)
    strength = np.abs(a - b) / np.sqrt(a * (1 - a) / len(p) + b * (1 - b) / len(u))
    strength[in_p + in_u < least] = 0
    order = np.argsort(-strength, kind="stable")[:keep]
    kept = np.sort(order[strength[order] >= strong]).astype(np.int32)
    column = np.full(space, -1, dtype=np.int64)
    column[kept] = np.arange(len(kept))
    (ps, pc), (us, uc) = _matrix(p, column), _matrix(u, column)
    weights, bias = np.zeros(len(kept)), float(np.log(prior / (1 - prior)))
    m, v, step = np.zeros(len(kept) + 1), np.zeros(len(kept) + 1), 0
    rng = np.random.default_rng(seed)
    blocks = max(1, min(20, len(p) // 50, len(u) // 50))

    def pick(starts: np.ndarray, columns: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lengths = starts[rows + 1] - starts[rows]
        at = np.repeat(starts[rows] - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths) + np.arange(lengths.sum())
        return np.repeat(np.arange(len(rows)), lengths), columns[at]

    for epoch in range(epochs):
        p_parts, u_parts = np.array_split(rng.permutation(len(p)), blocks), np.array_split(rng.permutation(len(u)), blocks)
        for p_rows, u_rows in zip(p_parts, u_parts, strict=True):
            (pr, pcol), (ur, ucol) = pick(ps, pc, p_rows), pick(us, uc, u_rows)
            gp = bias + np.bincount(pr, weights[pcol], len(p_rows))
            gu = bias + np.bincount(ur, weights[ucol], len(u_rows))
            dp, du = slopes(gp, gu, prior)
            grad = np.concatenate([np.bincount(pcol, dp[pr], len(kept)) + np.bincount(ucol, du[ur], len(kept)) + decay * weights, [dp.sum() + du.sum()]])
            step += 1
            m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
            move = rate * (0.5 ** (epoch / 20)) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
            weights, bias = weights - move[:-1], bias - move[-1]
    if not len(kept):
        return Model(float(np.log(share / (1 - share))), share)
    g = bias + np.bincount(np.repeat(np.arange(len(u)), np.diff(us)), weights[uc], len(u))
    return Model(float(bias + np.log(threshold / (1 - threshold)) - _cut(g, u_copies, share)), share, kept, weights)


def _distinct(rows: Iterable[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray]:
    """Rows of different features, and how often each occurs."""
    found: dict[bytes, list] = {}
    for ids in rows:
        found.setdefault(np.sort(ids).tobytes(), [ids, 0])[1] += 1
    return [ids for ids, _ in found.values()], np.array([n for _, n in found.values()], dtype=np.int64)


def _cut(values: np.ndarray, counts: np.ndarray, prior: float, slack: float = 0.3, grain: float = 1e-6) -> float:
    """The value above which about `prior` of the unlabelled rows lie, moved to the widest gap nearby.

    A model fitted to unlabelled texts is timid about positives; this sets its threshold by the prior.
    Each value stands for `counts` rows; values less than `grain` apart are one.
    """
    order = np.argsort(-values, kind="stable")
    values, ends = values[order], np.cumsum(counts[order])
    n = int(ends[-1])
    at = lambda ranks: values[np.searchsorted(ends, ranks, side="right")]
    rare = slack * min(prior, 1 - prior)
    width = max(1, int(0.02 * rare / slack * n))
    low, high = max(width, int((prior - rare) * n)), min(n - 1 - width, int((prior + rare) * n))
    if high <= low:
        return float(at(min(n - 1, int(prior * n))))
    # steps of far less than `width` when there are many rows
    ranks = np.unique(np.linspace(low, high, min(high - low + 1, 20_001)).astype(np.int64))
    gaps = (at(ranks - width) - at(ranks + width)) / (1 + 2 * np.abs(ranks / n - prior) / max(rare, 1e-9))
    best = ranks[int(np.argmax(gaps))]
    cut = float((at(best - width) + at(best + width)) / 2)
    if gaps.max() < 1e-9:  # ties across the whole range: all of them fall on the side nearer to the prior
        counts = counts[order]
        above, from_here = counts[values > cut + 1e-9].sum() / n, counts[values >= cut - 1e-9].sum() / n
        cut += grain if abs(above - prior) < abs(from_here - prior) else -grain
    return cut


_IDS = pa.schema([("part", pa.string()), ("doc_id", pa.int64()), ("ids", pa.list_(pa.int32()))])


def ratio_prior(positive: np.ndarray, unlabelled: np.ndarray, least: int = 30) -> float:
    """The class prior from scores of positive and unlabelled rows that took no part in training.

    Above any threshold lie at least `prior` times the share of the positives there, so the share of the
    unlabelled rows over the share of the positives bounds the prior from above; of all thresholds with
    `least` positives the one whose bound, widened by the deviation of both shares, is lowest gives it.
    """
    cuts = np.unique(np.quantile(positive, np.linspace(0, 1, 201)))
    p, u = np.sort(positive), np.sort(unlabelled)
    above_p, above_u = len(p) - np.searchsorted(p, cuts), len(u) - np.searchsorted(u, cuts)
    deep = above_p >= min(least, len(p))
    share_p, share_u = above_p[deep] / len(p), above_u[deep] / len(u)
    slack = 0.5 / np.sqrt(len(p)) + 0.5 / np.sqrt(len(u))
    best = int(np.argmin((share_u + slack) / share_p))
    return float(min(0.99, max(0.01, share_u[best] / share_p[best])))


def estimated_prior(positive: list[np.ndarray], unlabelled: list[np.ndarray], least: int = 60) -> float | None:
    """The class prior from positives and unlabelled rows: each half is scored by a model of the other one.

    None if there are fewer than `least` rows of either kind, or no feature tells them apart.
    """
    if min(len(positive), len(unlabelled)) < least:
        return None
    found = []
    for k in (0, 1):
        model = train(positive[k::2], unlabelled[k::2], 0.5)
        if not len(model.kept):
            return None
        table = model.table()
        p, u = (np.array([table[ids].sum() for ids in rows[1 - k :: 2]]) for rows in (positive, unlabelled))
        found.append(ratio_prior(p, u))
    return float(np.mean(found))


@dataclass(frozen=True)
class Training:
    """Features of trusted positives and of unlabelled rows, and the class prior by both ways."""

    positive: list[np.ndarray]
    unlabelled: list[np.ndarray]
    labelled_share: float
    estimated: float | None

    @property
    def prior(self) -> float:
        return self.labelled_share if self.estimated is None else self.estimated


def training_rows(docs: DataFrame, labels: DataFrame, target: str, sample: Sample = Sample()) -> Training:
    """Features of trusted positives and of unlabelled rows of the training folds, and the class prior.

    Ids are chosen first, on narrow rows, by a top-k of their hashes; whole texts become feature ids on
    the executors, and only these, of at most `Sample` rows, come to the driver. The positives' share of the
    labelled rows is kept for comparison and for tables too small to estimate the prior from.
    """
    order = F.xxhash64(F.col("doc_id"), F.lit(target))
    marked = labels.where((fold() != 0) & F.col(target).isNotNull() & F.col("doc_id").isNotNull())
    total = marked.agg(F.count("*").alias("n"), F.sum((F.col(target) == 1).cast("long")).alias("p")).first()
    share = (total.p + 1) / (total.n + 2) if total.n else 0.5
    ids = docs.select("doc_id").where((fold() != 0) & F.col("doc_id").isNotNull())
    chosen_p = marked.where(F.col(target) == 1).select("doc_id").dropDuplicates().orderBy(order, "doc_id").limit(sample.positives)
    chosen_u = ids.dropDuplicates().orderBy(order, "doc_id").limit(sample.unlabelled)
    wanted = chosen_p.withColumn("part", F.lit("p")).unionByName(chosen_u.withColumn("part", F.lit("u")))
    texts = docs.select("doc_id", "text").join(F.broadcast(wanted), "doc_id").selectExpr("part", "cast(doc_id as long) doc_id", "text")
    cache: dict = {}

    def batch(b: pa.RecordBatch) -> dict:
        features = cache.setdefault("f", Features())
        return {"part": b.column("part"), "doc_id": b.column("doc_id"), "ids": [features.ids(t) for t in texts_of(b)]}

    got = map_batches(texts, batch, "part string, doc_id long, ids array<int>", _IDS).toArrow()
    found: dict[str, list[tuple[int, np.ndarray]]] = {"p": [], "u": []}
    for part, doc_id, row in zip(got.column("part").to_pylist(), got.column("doc_id").to_pylist(), got.column("ids"), strict=True):
        found[part].append((doc_id, row.values.to_numpy()))
    p, u = ([row for _, row in sorted(rows, key=lambda x: x[0])] for rows in found.values())
    return Training(p, u, share, estimated_prior(p, u))


def fitted(docs: DataFrame, labels: DataFrame, target: str, threshold: float, sample: Sample = Sample()) -> Model:
    """The model of a target, its threshold still set by the sample."""
    rows = training_rows(docs, labels, target, sample)
    return train(rows.positive, rows.unlabelled, rows.prior, threshold=threshold)


_SUMS = pa.schema([("doc_id", pa.int64()), ("z", pa.float64())])


def _sums(model: Broadcast) -> Callable[[list[bytes]], np.ndarray]:
    """Values of the linear model; the table and the word memory are made once a task."""
    cache: dict = {}

    def sums(texts: list[bytes]) -> np.ndarray:
        if not cache:
            cache["f"], cache["t"] = Features(), model.value.table()
        f, t, bias = cache["f"], cache["t"], model.value.bias
        return np.array([bias + t[f.ids(x)].sum() for x in texts])

    return sums


#: Bins of the score histogram: so many in a unit of the linear model, which is cut off beyond LIMIT.
FINE, LIMIT = 1024, 64


def linear_sums(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id and the linear model's value `z` of every document, written once; a map-only plan.

    The model is broadcast; it has at most `keep` weights whatever the data.
    """
    sums = _sums(docs.sparkSession.sparkContext.broadcast(model))

    def batch(b: pa.RecordBatch) -> dict:
        return {"doc_id": b.column("doc_id"), "z": sums(texts_of(b))}

    return saved(map_batches(docs.selectExpr("cast(doc_id as long) doc_id", "text"), batch, "doc_id long, z double", _SUMS))


def placed(summed: DataFrame, model: Model, threshold: float) -> float:
    """What to add to `z` so that the threshold follows the prior over all rows of the training folds.

    A histogram of the rows' values comes to the driver; its size does not grow with the data.
    """
    if not len(model.kept):
        return 0.0
    rows = summed.where((fold() != 0) & F.col("doc_id").isNotNull())
    bins = F.floor(F.greatest(F.least("z", F.lit(float(LIMIT))), F.lit(-float(LIMIT))) * FINE).alias("bin")
    got = rows.groupBy(bins).agg(F.count("*").alias("n")).toArrow()
    if not got.num_rows:
        return 0.0
    values = (got.column("bin").to_numpy() + 0.5) / FINE
    return float(np.log(threshold / (1 - threshold)) - _cut(values, got.column("n").to_numpy(), model.prior, grain=0.5 / FINE))


def score_documents(docs: DataFrame, model: Model, threshold: float) -> DataFrame:
    """doc_id, held_out, score and predicted of every document; texts are read once."""
    summed = linear_sums(docs, model)
    z = F.greatest(F.least(F.col("z") + F.lit(placed(summed, model, threshold)), F.lit(30.0)), F.lit(-30.0))
    scored = summed.select("doc_id", (fold() == 0).alias("held_out"), (1 / (1 + F.exp(-z))).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def filter_documents(docs: DataFrame, model: Model, threshold: float) -> DataFrame:
    """The rows of `docs` that score `threshold` or more, with all columns.

    The value is computed once, in the row's own task, and written beside the row, so nothing is joined and
    repeated ids stay apart.
    """
    (name,) = unused(docs, "_z")
    sums = _sums(docs.sparkSession.sparkContext.broadcast(model))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterable[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                yield b.append_column(name, pa.array(sums(texts_of(b)), pa.float64()))

    bounded(docs.sparkSession)
    valued = saved(map_stream(docs, run, StructType([*docs.schema.fields, StructField(name, DoubleType())])))
    shift = placed(valued.select("doc_id", F.col(name).alias("z")), model, threshold)
    return valued.where(F.col(name) + shift >= float(np.log(threshold / (1 - threshold)))).drop(name)
