"""Benchmark decontamination: an FM-index per training shard, searched for the windows of the test items.

Words are runs of ASCII letters and digits and of all other non-ASCII characters, with A-Z lower-cased.
A window is WINDOW consecutive words of an item; an item of fewer words, but not none, is one window.
A shard is one Arrow batch of documents. Its words become ids of its own vocabulary, and an FM-index is
built over all words of its distinct texts, so it serves any benchmark. All windows of one length are
searched backwards at once through wavelet-matrix ranks, their occurrences located by sampled suffix
positions, and hit words merged into removal spans. With `prefilter`, stretches that cannot hold a window
(foreign words, or word pairs that no window has) are cut out before indexing, which loses nothing.

The benchmark is broadcast in blocks of at most BLOCK_CHARS characters, one at a time; one block is a
map-only plan, several are several passes, each written, whose hits are merged per document.

Defined cases: a null text has no words; a null item id is the empty string; rows of one item id are one item;
an item or document without words hits nothing; rows of `docs` stay apart, also of one doc_id; extra
columns, of any name, are kept by `clean_documents`.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import bounded, map_batches, map_stream, released, saved, scratch, texts_of
from pagestream.llm.fm_index import FMIndex

WINDOW = 10
#: Characters of benchmark text in one broadcast block.
BLOCK_CHARS = 24_000_000

#: ASCII letters lower-cased, digits and bytes of other characters kept, all else a blank.
FOLD = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))
WORD = re.compile(rb"[^ ]+")
_PAIR_BITS = 22


def words_of(text: bytes) -> list[bytes]:
    return text.translate(FOLD).split()


def _pair(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return ((a.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + b.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(64 - _PAIR_BITS)).astype(np.int64)


@dataclass
class Windows:
    """The distinct windows of a block of items: by length, the ids of their words and the items that have them."""

    vocabulary: dict[bytes, int]
    by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]  # windows, starts into items, items
    items: list[str]
    pairs: np.ndarray

    @classmethod
    def of(cls, rows: Iterable[tuple[object, str | None]], width: int = WINDOW) -> Windows:
        vocabulary: dict[bytes, int] = {}
        found: dict[int, dict[tuple[int, ...], set[int]]] = {}
        items: dict[str, int] = {}
        pairs = np.zeros(1 << _PAIR_BITS, dtype=bool)
        for item_id, text in rows:
            ids = [vocabulary.setdefault(w, len(vocabulary) + 1) for w in words_of((text or "").encode())]
            if not ids:
                continue
            item = items.setdefault("" if item_id is None else str(item_id), len(items))
            n = min(width, len(ids))
            at = np.array(ids)
            pairs[_pair(at[:-1], at[1:])] = True
            for i in range(len(ids) - n + 1):
                found.setdefault(n, {}).setdefault(tuple(ids[i : i + n]), set()).add(item)
        by_length = {}
        for n, windows in sorted(found.items()):
            owners = [sorted(x) for x in windows.values()]
            starts = np.concatenate([[0], np.cumsum([len(x) for x in owners])])
            by_length[n] = (np.array(list(windows), dtype=np.int64), starts, np.concatenate(owners))
        return cls(vocabulary, by_length, list(items), pairs)


def _stretches(ids: np.ndarray, windows: Windows) -> tuple[np.ndarray, np.ndarray]:
    """The words that may belong to a window, with a 0 between stretches, and their places in `ids`.

    `ids` has a 0 after every document, and for every word that no window has.
    """
    known = ids > 0
    linked = known[:-1] & known[1:]
    linked[linked] = windows.pairs[_pair(ids[:-1][linked], ids[1:][linked])]
    # stretches of linked words; a single known word is a stretch by itself
    begins = known & ~np.concatenate([[False], linked])
    ends = known & ~np.concatenate([linked, [False]])
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    keep = end - start >= min(windows.by_length)
    start, end = start[keep], end[keep]
    lengths = end - start + 1  # and the gap after it
    offsets = np.concatenate([[0], np.cumsum(lengths)])
    places = np.arange(offsets[-1]) - np.repeat(offsets[:-1] - start, lengths)
    places[offsets[1:] - 1] = -1
    return np.where(places >= 0, ids[np.maximum(places, 0)], 0), places


class Shard:
    """Words of a batch of texts as ids, equal texts once, with a 0 after each text."""

    def __init__(self, texts: list[bytes], vocabulary: dict[bytes, int] | None = None) -> None:
        """With a `vocabulary` its ids are taken and other words are 0, else the texts give their own."""
        seen: dict[bytes, int] = {}
        self.of = [seen.setdefault(t, len(seen)) for t in texts]
        split = [words_of(t) for t in seen]
        self.sizes = np.array([len(w) for w in split], dtype=np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.sizes + 1)])
        self.ids = np.zeros(int(self.starts[-1]), dtype=np.int64)
        self.vocabulary = {} if vocabulary is None else vocabulary
        known = self.vocabulary
        for at, words in zip(self.starts, split, strict=False):
            if vocabulary is None:
                self.ids[at : at + len(words)] = [known.setdefault(w, len(known) + 1) for w in words]
            else:
                self.ids[at : at + len(words)] = [known.get(w, 0) for w in words]


def shard_hits(texts: list[bytes], windows: Windows, prefilter: bool = False) -> list[tuple[int, np.ndarray, list[str]]]:
    """(words, hit words as a mask, items with an occurring window) of every text of the shard."""
    shard = Shard(texts, windows.vocabulary if prefilter else None)
    places, symbols = np.arange(len(shard.ids)), shard.ids
    edge = np.zeros(len(shard.ids) + 1, dtype=np.int64)
    owners: list[np.ndarray] = []
    if prefilter and windows.by_length and len(symbols):
        symbols, places = _stretches(symbols, windows)
    if windows.by_length and len(symbols):
        index = FMIndex(symbols, len(shard.vocabulary))
        # ids of the benchmark's words in the shard, 0 if they are not there
        here = np.array([0, *(k + 1 for k in range(len(windows.vocabulary)))] if prefilter else [0, *(shard.vocabulary.get(w, 0) for w in windows.vocabulary)])
        for n, (patterns, item_starts, items) in windows.by_length.items():
            wanted = here[patterns]
            at_all = np.flatnonzero((wanted > 0).all(1))
            found, low, high = index.search(wanted[at_all])
            found = at_all[found]
            counts = high - low
            rows = np.repeat(low - np.concatenate([[0], np.cumsum(counts)[:-1]]), counts) + np.arange(counts.sum())
            at = places[index.locate(rows)]
            np.add.at(edge, at, 1)
            np.add.at(edge, at + n, -1)
            # distinct (text, window), then the items of each
            doc = np.searchsorted(shard.starts, at, side="right") - 1
            once = np.unique(doc * len(patterns) + np.repeat(found, counts))
            doc, window = np.divmod(once, len(patterns))
            many = item_starts[window + 1] - item_starts[window]
            slots = np.repeat(item_starts[window] - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(many.sum())
            owners.append(np.unique(np.repeat(doc, many) * len(windows.items) + items[slots]))
    hit = np.cumsum(edge[:-1]) > 0
    by_doc: dict[int, list[str]] = {}
    for pair in np.unique(np.concatenate(owners)).tolist() if owners else []:
        by_doc.setdefault(pair // len(windows.items), []).append(windows.items[pair % len(windows.items)])
    made = [(int(n), hit[at : at + n], by_doc.get(k, [])) for k, (at, n) in enumerate(zip(shard.starts, shard.sizes, strict=False))]
    return [made[k] for k in shard.of]


def without_hits(text: bytes, windows: Windows) -> bytes:
    """The text without the spans of hit words, each replaced by a blank, until no window is left."""
    while True:
        hit = shard_hits([text], windows)[0][1]
        if not hit.any():
            return text
        runs = np.flatnonzero(np.diff(np.concatenate([[0], hit.astype(np.int8), [0]])))
        spans = [m.span() for m in WORD.finditer(text.translate(FOLD))]
        out, at = [], 0
        for first, last in zip(runs[0::2], runs[1::2], strict=True):
            out += [text[at : spans[first][0]], b" "]
            at = spans[last - 1][1]
        text = b"".join([*out, text[at:]])


def block_count(benchmark: DataFrame, block_chars: int = BLOCK_CHARS) -> int:
    """Blocks of the benchmark, of `block_chars` characters at most on average."""
    return 1 + benchmark.agg(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("n")).first().n // block_chars


def block_windows(benchmark: DataFrame, blocks: int, k: int, width: int = WINDOW) -> Windows:
    """The windows of one block, of a checked size."""
    items = benchmark.select("item_id", "text")
    return Windows.of([(r.item_id, r.text) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).collect()], width)


_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("n_items", pa.int64()), ("items_sha256", pa.string()), ("contaminated", pa.bool_())])
_OUT_SQL = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
_HITS = pa.schema([("row", pa.string()), ("doc_id", pa.int64()), ("n_words", pa.int64()), ("hit", pa.binary()), ("items", pa.list_(pa.string()))])


def _row(doc_id: int | None, n: int, hit: np.ndarray, items: Iterable[str]) -> tuple:
    items = sorted(items)
    return doc_id, n, int(hit.sum()), len(items), hashlib.sha256(",".join(items).encode()).hexdigest(), bool(hit.any())


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW, block_chars: int = BLOCK_CHARS, prefilter: bool = False) -> DataFrame:
    """One row of counts for each row of `docs`."""
    blocks = block_count(benchmark, block_chars)
    plain = docs.selectExpr("cast(doc_id as long) doc_id", "text")
    context = bounded(docs.sparkSession).sparkContext
    if blocks == 1:
        held = context.broadcast(block_windows(benchmark, 1, 0, width))

        def batch(b: pa.RecordBatch) -> dict:
            rows = [_row(i, *h) for i, h in zip(b.column("doc_id").to_pylist(), shard_hits(texts_of(b), held.value, prefilter), strict=True)]
            return dict(zip(_OUT.names, zip(*rows, strict=True), strict=True))

        return map_batches(plain, batch, _OUT_SQL, _OUT)

    # several blocks: a pass each; only documents with hits travel, as packed masks
    keyed = plain.withColumn("row", F.concat_ws(":", "doc_id", F.xxhash64("text")))

    def pass_of(k: int) -> DataFrame:
        held = context.broadcast(block_windows(benchmark, blocks, k, width))

        def batch(b: pa.RecordBatch) -> dict:
            got = shard_hits(texts_of(b), held.value, prefilter)
            return {"row": b.column("row"), "doc_id": b.column("doc_id"), "n_words": [n for n, _, _ in got], "hit": [zlib.compress(np.packbits(h).tobytes()) if h.any() else None for _, h, _ in got], "items": [i for _, _, i in got]}

        hits = map_batches(keyed, batch, "row string, doc_id long, n_words long, hit binary, items array<string>", _HITS)
        out = saved(hits if k == 0 else hits.where("hit is not null"))
        held.destroy()
        return out

    with scratch(docs.sparkSession) as keep:
        merged = pass_of(0)
        for k in range(1, blocks):
            merged = merged.unionByName(pass_of(k))
        # equal rows of `docs` give equal hits, so merging them is harmless; their number is kept
        total = merged.groupBy("row", "doc_id", "n_words").agg(F.collect_set("hit").alias("hit"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"))
        copies = plain.groupBy(F.concat_ws(":", "doc_id", F.xxhash64("text")).alias("row")).count()

        def finish(b: pa.RecordBatch) -> dict:
            rows = []
            for doc_id, n, masks, items in zip(*(b.column(c).to_pylist() for c in ("doc_id", "n_words", "hit", "items")), strict=True):
                hit = np.zeros(n, dtype=bool)
                for m in masks:
                    hit |= np.unpackbits(np.frombuffer(zlib.decompress(m), dtype=np.uint8), count=n).astype(bool)
                rows.append(_row(doc_id, n, hit, items))
            return {"count": b.column("count"), **dict(zip(_OUT.names, zip(*rows, strict=True), strict=True))}

        counted = map_batches(total.join(copies, "row").drop("row"), finish, "count long, " + _OUT_SQL, pa.schema([("count", pa.int64()), *_OUT]))
        return keep(saved(counted.withColumn("count", F.explode(F.sequence(F.lit(1).cast("long"), "count"))).drop("count")))


def _cleaned(docs: DataFrame, windows: Windows) -> DataFrame:
    """`docs` without the passages of one block."""
    held = bounded(docs.sparkSession).sparkContext.broadcast(windows)
    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            texts = texts_of(b)
            dirty = [k for k, (_, h, _) in enumerate(shard_hits(texts, held.value)) if h.any()]
            if not dirty:
                yield b
                continue
            new = {k: without_hits(texts[k], held.value).decode() for k in dirty}
            arrays = []
            for c in columns:
                old = b.column(c)
                if c == "text":
                    old = pa.array([new.get(k, t) for k, t in enumerate(old.to_pylist())], old.type)
                elif c == "n_chars":
                    old = pa.array([len(new[k]) if k in new else n for k, n in enumerate(old.to_pylist())], old.type)
                arrays.append(old)
            yield pa.RecordBatch.from_arrays(arrays, names=columns)

    return map_stream(docs, run, docs.schema)


def clean_documents(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """`docs` with benchmark passages cut out of `text`; `n_chars`, if there, follows. All rows stay.

    Several blocks are several passes, each written, until none of them finds a window any more: a cut can
    bring together words that are a window of another block.
    """
    blocks = block_count(benchmark, block_chars)
    if blocks == 1:
        return _cleaned(docs, block_windows(benchmark, 1, 0, width))
    with scratch(docs.sparkSession) as keep:
        own = None
        while True:
            for k in range(blocks):
                made = saved(_cleaned(docs if own is None else own, block_windows(benchmark, blocks, k, width)))
                if own is not None:
                    released(own)
                own = made
            if decontaminate(own, benchmark, width, block_chars).where("contaminated").isEmpty():
                return keep(own)
