"""Language-model scoring by prediction by partial matching over bytes, pretrained on the whole corpus.

A text is read as its bytes, A-Z lower-cased, white space as it stands, with an end symbol; contexts are the
ORDER symbols before. The context trie is a table of its deepest level, (context, symbol) -> count, from
all training documents; a shallower level counts in how many deeper contexts a symbol follows (update
exclusion). Escape is estimated by method C: with N counts over d symbols a seen symbol costs c / (N + d),
the escape d / (N + d). After an escape the symbols seen in the deeper context are excluded from N and d
(symbol exclusion); below order 0 the symbols left are equally likely.

Beside it stands the base model, additive smoothing (0.1) over words and one end token per document.

Plan, the same at every size: every task turns its texts into symbol and word codes and counts them before
the shuffle; Spark sums the counts of each code, of training and of all documents, so that the cost of every
code that occurs anywhere is known before scoring. Costs are computed by groups of the three last context
symbols, which hold all levels below them; levels 0 to 2 have a row for each byte triple at most and are
broadcast. The HEAD most frequent codes of each kind are broadcast and priced where the texts are read; of
the rest, a task writes the codes and their numbers of each document, which meet their costs by a join on
the code and are summed by document. No code of the rest is frequent, texts never move, and what is
broadcast does not grow with the corpus.

Defined cases: a null text is its end symbol alone; a null id belongs to no training fold; without training
documents every symbol is equally likely and c is 0; repeated rows are counted and scored each; extra
columns, of any name, are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import LOWER, bounded, fold, released, saved, scratch, texts_of

ORDER = 5
# 256 bytes, the end of a text, and what stands before it
END, BEFORE, SYMBOLS = 256, 257, 257
BITS = 9
FOLDS, ALPHA = 10, 0.1
#: Codes of symbols, and of words, that are broadcast for scoring: 16 bytes each in the driver, twice that in a worker.
HEAD = 1_000_000
#: Codes of a group of costs.
GROUP_CODES = 500_000

_U = np.uint64
_MASK = [(1 << BITS * k) - 1 for k in range(8)]


def symbols_of(text: bytes) -> bytes:
    return text.translate(LOWER)


def codes_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """One code per symbol of every text (ORDER symbols of context, then the symbol), and the texts' lengths."""
    sizes = np.array([len(t) + 1 + ORDER for t in texts])
    flat = np.full(int(sizes.sum()), BEFORE, dtype=np.int64)
    ends = np.cumsum(sizes)
    for t, end in zip(texts, ends, strict=True):
        flat[end - 1 - len(t) : end - 1] = np.frombuffer(t, dtype=np.uint8)
        flat[end - 1] = END
    code = np.zeros(len(flat) - ORDER, dtype=np.int64)
    for k in range(ORDER + 1):
        code <<= BITS
        code |= flat[k : len(flat) - ORDER + k]
    # drop the codes whose symbol is padding
    at = np.repeat(ends - sizes, sizes - ORDER) + np.arange(int((sizes - ORDER).sum())) - np.repeat(np.concatenate([[0], np.cumsum(sizes - ORDER)[:-1]]), sizes - ORDER)
    return code[at], sizes - ORDER


def pieces(texts: list[bytes], most: int = 2_000_000) -> Iterator[list[bytes]]:
    """Runs of texts of about `most` bytes, one text at least."""
    run, size = [], 0
    for t in texts:
        if run and size + len(t) > most:
            yield run
            run, size = [], 0
        run.append(t)
        size += len(t) + 1 + ORDER
    if run:
        yield run


def word_code(word: bytes) -> int:
    """A negative code, apart from all symbol codes and from the end token's."""
    return min(-2, (xxhash.xxh64_intdigest(word) >> 1) - (1 << 63))


END_TOKEN = -1
_COUNTS = pa.schema([("code", pa.int64()), ("n", pa.int64()), ("m", pa.int64())])


def _merged(rows: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
    """Distinct codes with the sums of their counts."""
    code, first = np.unique(np.concatenate([r[0] for r in rows]), return_inverse=True)
    return code, *(np.bincount(first, np.concatenate([r[k] for r in rows]), len(code)).astype(np.int64) for k in (1, 2))


def code_counts(docs: DataFrame) -> DataFrame:
    """(code, n, m): symbol and word codes of all documents, n counting those of training documents, m all."""

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        words: list[dict[bytes, int]] = [{}, {}]  # of other documents, of training documents
        ends = [0, 0]

        def out() -> Iterator[pa.RecordBatch]:
            if held:
                rows = _merged(held)
                for k in range(0, len(rows[0]), 200_000):
                    yield pa.RecordBatch.from_arrays([pa.array(r[k : k + 200_000]) for r in rows], schema=_COUNTS)
                held.clear()
            for trains, counts in enumerate(words):
                if counts:
                    keys = np.fromiter(map(word_code, counts), dtype=np.int64, count=len(counts))
                    n = np.fromiter(counts.values(), dtype=np.int64, count=len(counts))
                    yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(n * trains), pa.array(n)], schema=_COUNTS)
                    counts.clear()

        for b in batches:
            marks = b.column("trains").to_pylist()
            texts = [symbols_of(t) for t in texts_of(b)]
            for trains in (0, 1):
                chosen = [t for t, yes in zip(texts, marks, strict=True) if yes == bool(trains)]
                ends[trains] += len(chosen)
                for piece in pieces(chosen):
                    code, n = np.unique(codes_of(piece)[0], return_counts=True)
                    held.append((code, n * trains, n))
                counts = words[trains]
                get = counts.get
                for t in chosen:
                    for w in t.split():
                        counts[w] = get(w, 0) + 1
            if len(words[0]) + len(words[1]) > 400_000:
                yield from out()
            elif sum(len(r[0]) for r in held) > 3_000_000:
                held[:] = [_merged(held)]
                if len(held[0][0]) > 2_000_000:
                    yield from out()
        yield from out()
        yield pa.RecordBatch.from_arrays([pa.array([END_TOKEN]), pa.array([ends[1]]), pa.array([sum(ends)])], schema=_COUNTS)

    bounded(docs.sparkSession)
    rows = docs.select((F.coalesce(fold(folds=FOLDS), F.lit(0)) != 0).alias("trains"), "text").mapInArrow(stream, "code long, n long, m long")
    return rows.groupBy("code").agg(F.sum("n").alias("n"), F.sum("m").alias("m"))


def _grouped(context: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct contexts (sorted input), the sums of their weights and their numbers of rows."""
    start = np.flatnonzero(np.concatenate([[True], context[1:] != context[:-1]])) if len(context) else np.zeros(0, dtype=np.int64)
    if not len(start):
        return context, weight, start
    return context[start], np.add.reduceat(weight, start), np.diff(np.append(start, len(context)))


def _find(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Places of `wanted` in sorted `keys`, -1 where missing."""
    if not len(keys):
        return np.full(len(wanted), -1)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[at] == wanted, at, -1)


class Level:
    """The level of the trie of one order: (context, symbol) codes with counts, and sums per context."""

    def __init__(self, order: int, code: np.ndarray, count: np.ndarray) -> None:
        self.order, self.code, self.count = order, code, count
        self.context, self.total, self.kinds = _grouped(code >> BITS, count)
        self.excluded = np.zeros(len(self.context), dtype=np.int64)

    def shallower(self) -> Level:
        """The next level down: each of its codes counts the contexts of this level that have it."""
        return Level(self.order - 1, *np.unique(self.code & _MASK[self.order], return_counts=True))

    def exclude(self, below: Level) -> None:
        """Per context, the counts that its own symbols have one level below."""
        at = _find(below.code, self.code & _MASK[self.order])
        counts = np.where(at >= 0, np.append(below.count, 0)[at], 0)
        _, self.excluded, _ = _grouped(self.code >> BITS, counts)


def trie(code: np.ndarray, count: np.ndarray, triples: tuple[np.ndarray, np.ndarray] | None = None) -> list[Level]:
    """Levels ORDER .. 0 of sorted codes; level 2 is taken from `triples` if these codes are only a group."""
    levels = [Level(ORDER, code, count)]
    while levels[-1].order > 0:
        levels.append(Level(2, *triples) if levels[-1].order == 3 and triples is not None else levels[-1].shallower())
    for above, below in zip(levels, levels[1:], strict=False):
        above.exclude(below)
    return levels


def costs(codes: np.ndarray, levels: list[Level]) -> np.ndarray:
    """log10 probability of the symbol of each code after its context."""
    out = np.zeros(len(codes))
    open_ = np.arange(len(codes))
    gone_count = np.zeros(len(codes), dtype=np.int64)  # excluded at this level: counts and kinds
    gone_kinds = np.zeros(len(codes), dtype=np.int64)
    for level in levels:
        code = codes[open_] & _MASK[level.order + 1]
        context = _find(level.context, code >> BITS)
        there = context >= 0
        at = np.maximum(context, 0)
        if len(level.context):
            total = level.total[at] - gone_count[open_]
            kinds = level.kinds[at] - gone_kinds[open_]
            seen = _find(level.code, code)
            hit = there & (seen >= 0)
            # a context with nothing left to exclude escapes for sure
            scale = np.where(there & (kinds > 0), total + kinds, 1)
            out[open_[hit]] += np.log10(level.count[seen[hit]] / scale[hit])
            miss = there & ~hit & (kinds > 0)
            out[open_[miss]] += np.log10(kinds[miss] / scale[miss])
            gone_count[open_] = np.where(there, level.excluded[at], 0)
            gone_kinds[open_] = np.where(there, level.kinds[at], 0)
            open_ = open_[~hit]
    left = np.maximum(SYMBOLS - gone_kinds[open_], 1)
    out[open_] -= np.log10(left)
    return out


def cost_table(counts: DataFrame) -> DataFrame:
    """(code, value, m): the cost of every symbol code, and the count of every word code that training has."""
    symbols = counts.where("code >= 0")
    fours = symbols.where("n > 0").select(F.col("code").bitwiseAND(_MASK[4]).alias("c")).distinct()
    rows = fours.groupBy(F.col("c").bitwiseAND(_MASK[3]).alias("c")).agg(F.count("*").alias("n")).toArrow().sort_by("c")
    triples = counts.sparkSession.sparkContext.broadcast(tuple(rows.column(c).to_numpy().astype(np.int64) for c in ("c", "n")))
    groups = max(1, math.ceil(symbols.count() / GROUP_CODES))
    group = F.pmod(F.xxhash64(F.shiftright("code", BITS).bitwiseAND(_MASK[3])), F.lit(groups)).alias("g")
    schema = pa.schema([("code", pa.int64()), ("value", pa.float64()), ("m", pa.int64())])

    def of(rows: pa.Table) -> pa.Table:
        code, n, m = (rows.column(c).to_numpy() for c in ("code", "n", "m"))
        order = np.argsort(code)
        code, n = code[order], n[order]
        levels = trie(code[n > 0], n[n > 0], triples.value)
        return pa.Table.from_arrays([pa.array(code), pa.array(costs(code, levels)), pa.array(m[order])], schema=schema)

    priced = symbols.select(group, "code", "n", "m").groupBy("g").applyInArrow(of, "code long, value double, m long")
    words = counts.where("code < 0 and n > 0").select("code", F.col("n").cast("double").alias("value"), "m")
    return priced.unionByName(words)


def floors(counts: DataFrame, most: int = HEAD) -> tuple[int, int]:
    """The least m of the codes that are broadcast, of symbols and of words: `most` of them at most.

    From a histogram of m, exact for small values; a few hundred rows come to the driver.
    """
    step = F.when(F.col("m") < 64, F.col("m")).otherwise(64 + F.floor(F.log2(F.col("m") / 64) * 16))
    rows = counts.groupBy((F.col("code") < 0).alias("word"), step.alias("step")).agg(F.count("*").alias("codes"), F.min("m").alias("least")).collect()

    def floor(word: bool) -> int:
        least, total = (1 << 63) - 1, 0
        for r in sorted((r for r in rows if r.word == word), key=lambda r: -r.step):
            total += r.codes
            if total > most:
                break
            least = r.least
        return least

    return floor(False), floor(True)


class HeadTable:
    """Values of frequent codes: symbols by open addressing, words by binary search."""

    def __init__(self, code: np.ndarray, value: np.ndarray) -> None:
        is_word = code < 0
        order = np.argsort(code[is_word])
        self.words, self.counts = code[is_word][order], value[is_word][order]
        self.code, self.value = code[~is_word], value[~is_word]
        self.bits, self.slots = 0, np.zeros(0, dtype=np.int64)

    def _hash(self, code: np.ndarray) -> np.ndarray:
        return ((code.view(_U) * _U(0x9E3779B97F4A7C15)) >> _U(64 - self.bits)).view(np.int64)

    def _build(self) -> None:
        self.bits = max(4, int(2 * len(self.code) + 1).bit_length())
        self.slots = np.full(1 << self.bits, -1, dtype=np.int64)
        values = np.zeros(1 << self.bits)
        rest, at = np.arange(len(self.code)), self._hash(self.code)
        while len(rest):
            free = self.slots[at] == -1
            self.slots[at[free]] = self.code[rest[free]]
            done = self.slots[at] == self.code[rest]
            values[at[done]] = self.value[rest[done]]
            rest, at = rest[~done], (at[~done] + 1) & (1 << self.bits) - 1
        self.code, self.value = np.zeros(0, dtype=np.int64), values

    def costs(self, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Costs of symbol codes, 0 for those that are not here, and which these are."""
        if not self.bits:
            self._build()
        at = self._hash(code)
        found = self.slots[at]
        away = np.flatnonzero((found != code) & (found != -1))
        while len(away):
            at[away] = (at[away] + 1) & (1 << self.bits) - 1
            found = self.slots[at[away]]
            away = away[(found != code[away]) & (found != -1)]
        missing = self.slots[at] == -1
        return np.where(missing, 0.0, self.value[at]), missing

    def known(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Training counts of word codes, 0 for those that are not here, and which these are."""
        at = _find(self.words, codes)
        return np.append(self.counts, 0.0)[at], at < 0


def _runs(doc: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (document, code) pairs in order, and how often each occurs."""
    order = np.lexsort((code, doc))
    doc, code = doc[order], code[order]
    start = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (code[1:] != code[:-1])])) if len(doc) else np.zeros(0, dtype=np.int64)
    return doc[start], code[start], np.diff(np.append(start, len(doc)))


def score_heads(texts: list[bytes], table: HeadTable, scale: float) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """Scores of texts as far as frequent codes go, and (text, code, times) of the other codes."""
    norm = [symbols_of(t) for t in texts]
    score, at = np.zeros(len(norm)), 0
    rest: list[tuple[np.ndarray, np.ndarray]] = []
    for piece in pieces(norm):
        code, sizes = codes_of(piece)
        cost, missing = table.costs(code)
        score[at : at + len(piece)] = np.add.reduceat(cost, np.concatenate([[0], np.cumsum(sizes)[:-1]]))
        where = np.flatnonzero(missing)
        rest.append((at + np.searchsorted(np.cumsum(sizes), where, side="right"), code[where]))
        at += len(piece)
    ids: dict[bytes, int] = {}
    lists = [[ids.setdefault(w, len(ids)) for w in t.split()] for t in norm]
    lengths = np.array([len(x) for x in lists], dtype=np.int64)
    place = np.fromiter((i for x in lists for i in x), dtype=np.int64, count=int(lengths.sum()))
    codes = np.append(np.fromiter(map(word_code, ids), dtype=np.int64, count=len(ids)), END_TOKEN)
    counts, missing = table.known(codes)
    cost = np.where(missing, 0.0, np.log10(counts + ALPHA) - scale)
    owner = np.repeat(np.arange(len(norm)), lengths)
    away = missing[place]
    rest.append((owner[away], codes[place[away]]))
    # the end token of every text
    known = np.bincount(owner, (counts[place] > 0).astype(float), len(norm)).astype(np.int64) + int(counts[-1] > 0)
    base = np.bincount(owner, cost[place], len(norm)) + cost[-1]
    if missing[-1]:
        rest.append((np.arange(len(norm)), np.full(len(norm), END_TOKEN)))
    doc, code = (np.concatenate([r[k] for r in rest]) for k in (0, 1))
    return {"n_tokens": lengths + 1, "n_known": known, "base_score": base, "score": score}, *_runs(doc, code)


_PARTS = pa.schema([("row", pa.int64()), ("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64()), ("codes", pa.list_(pa.int64())), ("times", pa.list_(pa.int64()))])
_PARTS_SQL = "row long, doc_id long, n_tokens long, n_known long, base_score double, score double, codes array<long>, times array<long>"


def _parts(docs: DataFrame, table: HeadTable, scale: float) -> DataFrame:
    """Every row of `docs` with a number, its scores by frequent codes, and its other codes; written once."""
    held = bounded(docs.sparkSession).sparkContext.broadcast(table)

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        row = (task.partitionId() if task else 0) << 40
        for b in batches:
            if not b.num_rows:
                continue
            out, doc, code, times = score_heads(texts_of(b), held.value, scale)
            offsets = pa.array(np.searchsorted(doc, np.arange(b.num_rows + 1)), pa.int32())
            lists = [pa.ListArray.from_arrays(offsets, pa.array(x, pa.int64())) for x in (code, times)]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(row, row + b.num_rows)), b.column("doc_id"), *(pa.array(v) for v in out.values()), *lists], schema=_PARTS)
            row += b.num_rows

    return saved(docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(stream, _PARTS_SQL))


def score_documents(docs: DataFrame, head: int = HEAD) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score: one row for each row of `docs`."""
    with scratch(bounded(docs.sparkSession)) as keep:
        counts = saved(code_counts(docs))
        first = counts.where("code < 0 and n > 0").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("total"), F.count("*").alias("kinds")).first()
        total, kinds = int(first.total), int(first.kinds)
        scale = math.log10(total + ALPHA * (kinds + 1))
        least = floors(counts, head)
        table = saved(cost_table(counts))
        released(counts)
        frequent = F.col("m") >= F.when(F.col("code") < 0, F.lit(least[1])).otherwise(F.lit(least[0]))
        got = table.where(frequent).select("code", "value").toArrow()
        parts = _parts(docs, HeadTable(got.column("code").to_numpy(), got.column("value").to_numpy()), scale)
        rest = parts.select("row", F.explode(F.arrays_zip("codes", "times")).alias("x")).select("row", F.col("x.codes").alias("code"), F.col("x.times").alias("times"))
        # a word that training lacks has no row in the table
        met = rest.join(table.where(~frequent).select("code", "value"), "code", "left")
        is_word, n = F.col("code") < 0, F.coalesce("value", F.lit(0.0))
        sums = met.groupBy("row").agg(
            F.sum(F.when(~is_word, F.col("times") * n).otherwise(0.0)).alias("s"),
            F.sum(F.when(is_word, F.col("times") * (F.log10(n + ALPHA) - scale)).otherwise(0.0)).alias("b"),
            F.sum(F.when(is_word & (n > 0), F.col("times")).otherwise(0)).alias("k"),
        )
        plus = lambda c, d: (F.col(c) + F.coalesce(d, F.lit(0))).alias(c)
        out = parts.drop("codes", "times").join(sums, "row", "left")
        out = out.select("doc_id", (fold(folds=FOLDS) == 0).alias("held_out"), "n_tokens", plus("n_known", "k"), F.lit(total).cast("long").alias("train_tokens"), plus("base_score", "b"), plus("score", "s"))
        return keep(saved(out))
