"""Line dedup: range-partitioned line hashes, streamed in order, and keep bitmaps per document.

The key of a line is the line without white space at both ends and with A-Z lower-cased. Keys of LEAST
code points or more that occur in DOCUMENTS documents or more lose their lines everywhere but in the
largest doc_id that holds them. Only 128-bit hashes with ids and positions are shuffled; they are dealt
by ranges of (hash, doc_id), so a line of a third of all documents spreads over many tasks, and sorted,
largest id first. A task streams its rows and holds a few per open key. Keys that reach the border of a
range may go on in the next one; of each such key the task gives a summary besides, its largest doc_id and
DOCUMENTS of its ids at most. The summaries, a few a task whatever the data, decide these rows: they are
broadcast, so no row of a common line moves again.

Results are compressed keep bitmaps (zlib over packed bits, one bit a line), not texts; they apply to a
text by (doc_id, hash of the text), so repeated ids with different texts stay apart.

Defined cases: a null or empty text is one empty line, kept; a document counts once for a key however
often it holds it; a null doc_id is one document, smaller than all others; repeated rows of a document lose
the same lines each; extra columns, of any name, are kept by `deduped_documents`.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import LOWER, SPACE, bounded, map_batches, map_stream, released, saved, strings_of, texts_of, unused

LEAST, DOCUMENTS = 40, 5
_NO_ID = -(1 << 63)


def long_lines(text: bytes, least: int = LEAST) -> dict[int, list[int]]:
    """Positions by 128-bit hash of every line whose key has `least` code points or more."""
    found: dict[int, list[int]] = {}
    for at, line in enumerate(text.translate(LOWER).split(b"\n")):
        if len(line) < least:
            continue
        key = line.strip(SPACE)
        if len(key) >= least and (key.isascii() or len(key.decode()) >= least):
            found.setdefault(xxhash.xxh3_128_intdigest(key), []).append(at)
    return found


_LINES = pa.schema([("high", pa.int64()), ("low", pa.int64()), ("doc_id", pa.int64()), ("text_hash", pa.int64()), ("n_lines", pa.int32()), ("at", pa.list_(pa.int32()))])
_LINES_SQL = "high long, low long, doc_id long, text_hash long, n_lines int, at array<int>"


def occurrences(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """One narrow row per document and key."""

    def batch(b: pa.RecordBatch) -> dict:
        out: dict = {n: [] for n in _LINES.names}
        for doc_id, text_hash, text in zip(b.column("doc_id").to_pylist(), b.column("text_hash").to_pylist(), texts_of(b), strict=True):
            n = text.count(b"\n") + 1
            for h, at in long_lines(text, least).items():
                out["high"].append((h >> 64) - (1 << 63))
                out["low"].append((h & (1 << 64) - 1) - (1 << 63))
                out["doc_id"].append(_NO_ID if doc_id is None else doc_id)
                out["text_hash"].append(text_hash)
                out["n_lines"].append(n)
                out["at"].append(at)
        return out

    return map_batches(docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), "text"), batch, _LINES_SQL, _LINES)


#: Rows of one key that a task holds before it lets them go on to the summaries.
HELD = 50_000
DROPPED, OPEN, SUMMARY = 0, 1, 2


def _decided(rows: DataFrame, documents: int) -> DataFrame:
    """Rows by `state`: of lines to drop, of keys that may go on in another range, and the summaries of these.

    Of a key inside the range the rows of the first document stay and later ones go once `documents`
    documents have been seen. A summary has the largest id in `doc_id` and the first ids in `ids`.
    """
    schema = pa.schema([*_LINES, ("state", pa.int32()), ("ids", pa.list_(pa.int64()))])

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail: list[pa.RecordBatch] = []  # rows of the key that is read, while they wait
        held = 0
        now: tuple[int, int] | None = None
        ids: list[int] = []  # its documents so far, largest first, `documents` at most
        is_open = True  # its rows cannot be decided here, as for the first key of the range

        def marked(b: pa.RecordBatch, state: int) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(b.num_rows, state, dtype=np.int32)), pa.nulls(b.num_rows, pa.list_(pa.int64()))], schema=schema)

        def summary() -> pa.RecordBatch:
            return pa.RecordBatch.from_pylist([{"high": now[0], "low": now[1], "doc_id": ids[0], "state": SUMMARY, "ids": ids}], schema=schema)

        def closed(last: bool) -> Iterator[pa.RecordBatch]:
            if now is not None and (is_open or last):
                yield from (marked(t, OPEN) for t in tail)
                yield summary()
            elif now is not None and len(ids) >= documents:
                yield from (marked(t.filter(pa.array(t.column("doc_id").to_numpy() != ids[0])), DROPPED) for t in tail)

        for b in batches:
            if not b.num_rows:
                continue
            high, low, doc = (b.column(c).to_numpy() for c in ("high", "low", "doc_id"))
            starts = np.flatnonzero(np.concatenate([[True], (high[1:] != high[:-1]) | (low[1:] != low[:-1])]))
            for s, e in zip(starts, [*starts[1:], b.num_rows], strict=True):
                key = (int(high[s]), int(low[s]))
                if key != now:
                    yield from closed(False)
                    is_open = now is None
                    tail, held, ids, now = [], 0, [], key
                if len(ids) < documents:
                    ids = list(dict.fromkeys([*ids, *doc[s:e].tolist()]))[:documents]
                tail.append(b.slice(s, e - s))
                held += int(e - s)
                if is_open or held > HELD:
                    yield from (marked(t, OPEN) for t in tail)
                    tail, is_open = [], True
        yield from closed(True)

    return map_stream(rows, stream, _LINES_SQL + ", state int, ids array<long>")


def keep_bitmaps(docs: DataFrame, least: int = LEAST, documents: int = DOCUMENTS) -> DataFrame:
    """(doc_id, text_hash, n_lines, n_dropped, bitmap) of every text that loses lines, written once."""
    bounded(docs.sparkSession)
    rows = occurrences(docs, least)
    spread = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = rows.repartitionByRange(spread, "high", "low", F.desc("doc_id")).sortWithinPartitions("high", "low", F.desc("doc_id"))
    marked = saved(_decided(rows, documents))
    # at most two summaries a task, and one for each HELD rows
    told = marked.where(F.col("state") == SUMMARY).groupBy("high", "low").agg(F.max("doc_id").alias("last"), F.array_distinct(F.flatten(F.collect_list("ids"))).alias("ids"))
    border = told.where(F.size("ids") >= documents).select("high", "low", "last")
    late = marked.where(F.col("state") == OPEN).join(F.broadcast(border), ["high", "low"]).where("doc_id < last")
    dropped = marked.where(F.col("state") == DROPPED).select(*_LINES.names).unionByName(late.select(*_LINES.names))
    # equal rows of a document give equal positions, which are one before the shuffle
    lines = dropped.groupBy("doc_id", "text_hash", "n_lines").agg(F.array_distinct(F.flatten(F.collect_set("at"))).alias("at"))
    arrow = pa.schema([("doc_id", pa.int64()), ("text_hash", pa.int64()), ("n_lines", pa.int32()), ("n_dropped", pa.int64()), ("bitmap", pa.binary())])

    def batch(b: pa.RecordBatch) -> dict:
        bitmaps, n = [], []
        for size, at in zip(b.column("n_lines").to_pylist(), b.column("at"), strict=True):
            keep = np.ones(size, dtype=bool)
            keep[at.values.to_numpy()] = False
            n.append(int(size - keep.sum()))
            bitmaps.append(zlib.compress(np.packbits(keep).tobytes()))
        ids = [None if i == _NO_ID else i for i in b.column("doc_id").to_pylist()]
        return {"doc_id": pa.array(ids, pa.int64()), "text_hash": b.column("text_hash"), "n_lines": b.column("n_lines"), "n_dropped": n, "bitmap": bitmaps}

    out = saved(map_batches(lines, batch, "doc_id long, text_hash long, n_lines int, n_dropped long, bitmap binary", arrow), narrow=True)
    released(marked)
    return out


def kept_text(text: str, bitmap: bytes | None) -> tuple[str, int, int]:
    """The text without dropped lines, its lines before, and the lines dropped."""
    if bitmap is None:
        return text, text.count("\n") + 1, 0
    lines = text.split("\n")
    keep = np.unpackbits(np.frombuffer(zlib.decompress(bitmap), dtype=np.uint8), count=len(lines)).astype(bool)
    return "\n".join([x for x, k in zip(lines, keep.tolist(), strict=True) if k]), len(lines), int(len(lines) - keep.sum())


def _with_bitmaps(docs: DataFrame, least: int, documents: int) -> tuple[DataFrame, str]:
    """`docs` with a column of bitmaps, null where nothing goes, and that column's name.

    The bitmaps are broadcast up to BROADCAST_BYTES, else both sides are shuffled.
    """
    made = keep_bitmaps(docs, least, documents)
    doc_id, text_hash, name = unused(docs, "_doc_id", "_text_hash", "_bitmap")
    bitmaps = made.select(F.col("doc_id").alias(doc_id), F.col("text_hash").alias(text_hash), F.col("bitmap").alias(name))
    few = bitmaps.agg(F.coalesce(F.sum(F.length(name) + 64), F.lit(0)).alias("n")).first().n <= BROADCAST_BYTES
    on = F.col("doc_id").cast("long").eqNullSafe(F.col(doc_id)) & (F.xxhash64("text") == F.col(text_hash))
    return docs.join(F.broadcast(bitmaps) if few else bitmaps, on, "left").drop(doc_id, text_hash), name


#: Bitmaps broadcast at most; beyond that they are joined by a shuffle.
BROADCAST_BYTES = 48 << 20

_OUT = pa.schema([("doc_id", pa.int64()), ("n_lines", pa.int64()), ("n_dropped", pa.int64()), ("kept_sha256", pa.string())])


def dedup_lines(docs: DataFrame, least: int = LEAST, documents: int = DOCUMENTS) -> DataFrame:
    """doc_id, n_lines, n_dropped and a digest of the kept text, one row for each row of `docs`."""

    def batch(b: pa.RecordBatch) -> dict:
        made = [kept_text(t, m) for t, m in zip(strings_of(b), b.column(name).to_pylist(), strict=True)]
        return {"doc_id": b.column("doc_id"), "n_lines": [n for _, n, _ in made], "n_dropped": [d for _, _, d in made], "kept_sha256": [hashlib.sha256(t.encode()).hexdigest() for t, _, _ in made]}

    joined, name = _with_bitmaps(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), least, documents)
    return map_batches(joined, batch, "doc_id long, n_lines long, n_dropped long, kept_sha256 string", _OUT)


def deduped_documents(docs: DataFrame, least: int = LEAST, documents: int = DOCUMENTS) -> DataFrame:
    """`docs` with the dropped lines taken out of `text`; `n_chars`, if there, follows. All rows stay."""
    joined, name = _with_bitmaps(docs, least, documents)
    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            bitmaps = b.column(name).to_pylist()
            texts = b.column("text").to_pylist()
            new = [t if m is None else kept_text(t, m)[0] for t, m in zip(texts, bitmaps, strict=True)]
            arrays = []
            for c in columns:
                old = b.column(c)
                if c == "text":
                    old = pa.array(new, old.type)
                elif c == "n_chars":
                    old = pa.array([n if m is None else len(t) for n, t, m in zip(old.to_pylist(), new, bitmaps, strict=True)], old.type)
                arrays.append(old)
            yield pa.RecordBatch.from_arrays(arrays, names=columns)

    return map_stream(joined, run, docs.schema)
