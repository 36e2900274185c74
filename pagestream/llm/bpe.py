"""Byte-level BPE with a rank queue built on a hierarchical bitmap.

Pairs wait in one bucket per merge rank. A three-level bitmap marks the buckets that hold entries, so
the next rank is found by three find-first-set steps whatever the length of the piece; an entry whose
pair has changed since is skipped when it comes up. A piece is a linked list of byte positions.
A piece of n bytes takes O(n log n) time, so very long pieces without white space are safe.

Defined cases: a null text is empty and gives no id; special tokens are ordinary text.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from heapq import heappop, heappush

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import kept, map_batches, strings_of

#: Pieces kept with their ids in each of two generations, and the longest piece kept; others are encoded anew.
CACHED_PIECES, CACHED_LENGTH = 300_000, 64
#: Single bits, and the rank of pairs that are no token: it comes after all others.
BIT, NONE = [1 << k for k in range(64)], 1 << 40


class RankQueue:
    """Positions by rank; `pop` gives the leftmost position of the lowest rank.

    A queue is empty again once all is popped, so one serves all pieces that a worker encodes.
    """

    __slots__ = ("buckets", "leaf", "mid", "top")

    def __init__(self, ranks: int) -> None:
        self.buckets: dict[int, list[int]] = {}
        self.leaf = [0] * ((ranks >> 6) + 1)
        self.mid = [0] * ((ranks >> 12) + 1)
        self.top = 0

    def push(self, rank: int, position: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is not None:
            heappush(bucket, position)
            return
        self.buckets[rank] = [position]
        low, high = rank >> 6, rank >> 12
        self.leaf[low] |= 1 << (rank & 63)
        self.mid[high] |= 1 << (low & 63)
        self.top |= 1 << high

    def pop(self) -> tuple[int, int]:
        high = (self.top & -self.top).bit_length() - 1
        bits = self.mid[high]
        low = high << 6 | (bits & -bits).bit_length() - 1
        bits = self.leaf[low]
        rank = low << 6 | (bits & -bits).bit_length() - 1
        bucket = self.buckets[rank]
        if len(bucket) > 1:
            return rank, heappop(bucket)
        del self.buckets[rank]
        self.leaf[low] = bits = bits & (bits - 1)
        if not bits:
            self.mid[high] &= self.mid[high] - 1
            if not self.mid[high]:
                self.top &= self.top - 1
        return rank, bucket[0]


class ByteBPE:
    """Encoder and decoder over a rank file (one base64 token and its rank a line)."""

    def __init__(self, rank_file: bytes, pattern: str) -> None:
        self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, rank_file.splitlines())}
        self.tokens = {b: a for a, b in self.ranks.items()}
        self.pieces = regex.compile(pattern).findall
        self.queue = RankQueue(max(self.tokens))
        #: Rank of the pair of two bytes, or `NONE`.
        self.pairs = [self.ranks.get(bytes((x, y)), NONE) for x in range(256) for y in range(256)]
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one piece."""
        find, queue = self.ranks.get, self.queue
        if (whole := find(piece)) is not None:
            return [whole]
        n = len(piece)
        # node i begins at byte i; its span ends where the next node begins
        after, before = list(range(1, n + 2)), list(range(-1, n))
        pairs = self.pairs
        waiting = [pairs[x << 8 | y] for x, y in zip(piece, piece[1:])]
        waiting += (NONE, NONE)
        # Only pairs that come before both neighbours wait in the queue; the lowest rank is always among them.
        # The steps of push and pop stand here, as calls would take as much time as the steps.
        buckets, leaf, mid, top = queue.buckets, queue.leaf, queue.mid, 0
        left, fresh = NONE, []
        for i, rank in enumerate(waiting):
            if rank < left and rank <= waiting[i + 1]:
                fresh.append(i)
            left = rank
        while True:
            for i in fresh:
                rank = waiting[i]
                if rank in buckets:
                    heappush(buckets[rank], i)
                else:
                    buckets[rank] = [i]
                    leaf[rank >> 6] |= BIT[rank & 63]
                    mid[rank >> 12] |= BIT[rank >> 6 & 63]
                    top |= BIT[rank >> 12]
            if not top:
                break
            fresh = []
            high = (top & -top).bit_length() - 1
            bits = mid[high]
            low = high << 6 | (bits & -bits).bit_length() - 1
            bits = leaf[low]
            rank = low << 6 | (bits & -bits).bit_length() - 1
            bucket = buckets[rank]
            if len(bucket) > 1:
                i = heappop(bucket)
            else:
                i = bucket[0]
                del buckets[rank]
                leaf[low] = bits = bits & (bits - 1)
                if not bits:
                    mid[high] = bits = mid[high] & (mid[high] - 1)
                    if not bits:
                        top &= top - 1
            if waiting[i] != rank:  # stale: this pair is gone or has grown
                continue
            j = after[i]
            end = after[i] = after[j]
            was, waiting[j] = waiting[j], NONE
            if end < n:
                before[end] = i
                grown = find(piece[i : after[end]], NONE)
                right = waiting[end]
                if was <= right < grown and right <= waiting[after[end]]:
                    fresh.append(end)
            else:
                grown = right = NONE
            waiting[i] = grown
            left = NONE
            if i:
                j = before[i]
                was = waiting[j]
                waiting[j] = left = find(piece[j:end], NONE)
                k = before[j]
                other = waiting[k] if j else NONE
                if left < other:
                    if left <= grown:
                        fresh.append(j)
                elif was < other <= left and other < (waiting[before[k]] if k else NONE):
                    fresh.append(k)
            if grown < left and grown <= right:
                fresh.append(i)
        ids, i, find = [], 0, self.ranks.__getitem__
        while i < n:
            ids.append(find(piece[i : after[i]]))
            i = after[i]
        return ids

    def _packed(self, piece: str) -> bytes:
        if (packed := self.older.get(piece)) is None:
            ids = self.merge(piece.encode())
            packed = struct.pack(f"<{len(ids)}I", *ids)
        if len(piece) <= CACHED_LENGTH:
            if len(self.cache) >= CACHED_PIECES:
                self.older, self.cache = self.cache, {}
            self.cache[piece] = packed
        return packed

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        get, make = self.cache.get, self._packed
        return b"".join([get(p) or make(p) for p in self.pieces(text)])

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


OPERATOR = "byte_bpe"


def _codec(rank_file: bytes, pattern: str) -> ByteBPE:
    """The worker's codec with its pieces, until another operator runs there."""
    codecs = kept(OPERATOR)
    if (key := (rank_file, pattern)) not in codecs:
        codecs.clear()
        codecs[key] = ByteBPE(rank_file, pattern)
    return codecs[key]


SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
_ARROW = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def _shared(docs: DataFrame, rank_path: str):
    """The rank file, at most a few MB, to every worker; executors need no copy of it."""
    with open(rank_path, "rb") as f:
        return docs.sparkSession.sparkContext.broadcast(f.read())


def encode_documents(docs: DataFrame, rank_path: str, pattern: str, ids: bool = False) -> DataFrame:
    """Encode every whole text, decode the ids again, and return digests; `ids` adds the id array itself.

    A map-only plan; `decoded_sha256` is of the bytes decoded from the ids.
    """
    held = _shared(docs, rank_path)
    arrow = _ARROW.append(pa.field("ids", pa.list_(pa.int64()))) if ids else _ARROW

    def batch(b: pa.RecordBatch) -> dict:
        codec = _codec(held.value, pattern)
        encoded = [codec.encode(t) for t in strings_of(b)]
        out = {
            "doc_id": b.column("doc_id"),
            "n_tokens": [len(e) // 4 for e in encoded],
            "ids_sha256": [hashlib.sha256(e).hexdigest() for e in encoded],
            "decoded_sha256": [hashlib.sha256(codec.decode(e)).hexdigest() for e in encoded],
        }
        return out | ({"ids": [np.frombuffer(e, dtype="<u4").astype(np.int64) for e in encoded]} if ids else {})

    return map_batches(docs.selectExpr("cast(doc_id as long) doc_id", "text"), batch, SCHEMA + ", ids array<long>" * ids, arrow, OPERATOR)


def decode_documents(encoded: DataFrame, rank_path: str, pattern: str) -> DataFrame:
    """Texts from rows with `doc_id` and `ids`; bytes that are no UTF-8 become replacement characters."""
    held = _shared(encoded, rank_path)
    arrow = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])

    def batch(b: pa.RecordBatch) -> dict:
        codec = _codec(held.value, pattern)
        rows = b.column("ids").to_pylist()
        return {"doc_id": b.column("doc_id"), "text": [codec.decode(np.array(r or [], dtype="<u4").tobytes()).decode("utf-8", "replace") for r in rows]}

    return map_batches(encoded.select(F.col("doc_id").cast("long"), "ids"), batch, "doc_id long, text string", arrow, OPERATOR)
