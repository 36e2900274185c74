"""Near-duplicate documents: tensored MinHash tables, candidate checks on full shingle sets, components.

A document's set holds the hashes of its distinct runs of SHINGLE words. Documents of equal sets form a
class, a node, represented by its row of the least doc_id. Two collections of HALF keys each, a key made of
two minhashes, are computed per node; table (i, j) is keyed by key i of the first and key j of the second
collection. So HALF * HALF tables of four minhashes need 4 * HALF minhashes, not 4 * HALF * HALF.
At similarity 0.8 a pair shares a table with probability (1 - (1 - 0.64)^HALF)^2, 0.99993 for HALF = 10.

Rows of the tables are dealt by ranges of (key, node), so a bucket of any size spreads over tasks. No group
emits its pairs; candidates are taken in three rounds, and links join components after each:
1. each member of a bucket with the least member in its range, and these least members with the least of all;
2. where a bucket still holds several components, each member outside its largest one with one member of
   that, another one in every bucket;
3. where a bucket still holds several components, its nodes meet again in the HALF tables of the first
   collection, which hold every pair that shares a bucket: there the members outside the largest component
   are compared with all members of other components, if they also share a key of the second collection,
   each pair in its first common table only: a task holds a block of BLOCK members and streams a wider one
   of those outside past it, so that few copies of a member travel.
Sizes and a sketch of the sets (one hash a bin) sort out pairs that cannot reach the similarity, all others
are confirmed on the full sets (100 * common >= 80 * all). Joins on nodes or keys of more than CHUNK rows
take these, which are few, by broadcast. Intermediate tables are deleted.

Defined cases: a document without words, or a null text, has an empty set, links with nothing and is its own
component; fewer than SHINGLE words make one shingle of them all; rows of one doc_id are one document: their
sets are linked with each other, and each row is a row of the result; a null doc_id links with nothing, has
no component and is kept; extra columns, of any name, are kept by `without_near_duplicates`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import LOWER, bounded, map_batches, map_stream, released, saved, scratch, texts_of, unused

SHINGLE, HALF, PERCENT = 4, 10, 80
#: Bins of the sketch, and the standard deviations below the similarity at which its estimate still passes
#: (a pair at the similarity is missed with probability below 0.00001).
BINS, DEVIATIONS = 128, 4.5
#: Rows of ids broadcast at most (up to 24 bytes each); beyond that the join is shuffled.
BROADCAST_IDS = 2_000_000
#: Members compared with one node in a task; keys of more rows than that are joined by broadcast.
CHUNK = 256
#: Members of a bucket that a task of the third round holds; WIDER times as many are streamed past them.
BLOCK, WIDER = 512, 2

_U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Shingler:
    """Shingle sets of texts, as sorted arrays of 64-bit hashes; remembers word hashes up to a bound."""

    def __init__(self, width: int = SHINGLE, bound: int = 120_000) -> None:
        self.width, self.bound, self.known = width, bound, {}

    def _word(self, word: bytes) -> int:
        if len(self.known) >= self.bound:
            self.known.clear()
        self.known[word] = h = xxhash.xxh64_intdigest(word)
        return h

    def set_of(self, text: bytes) -> np.ndarray:
        words = text.translate(LOWER).split()
        if not words:
            return np.zeros(0, dtype=_U)
        get, make = self.known.get, self._word
        h = np.array([x if (x := get(w)) is not None else make(w) for w in words], dtype=_U)
        width = min(self.width, len(h))
        out = h[: len(h) - width + 1] + _U(width)
        for j in range(1, width):
            out = mix(out) * _U(0x9E3779B97F4A7C15) + h[j : len(h) - width + 1 + j]
        return np.unique(mix(out))


_SEEDS = mix(np.arange(1, 8 * HALF + 1, dtype=_U) * _U(0x9E3779B97F4A7C15)) | _U(1)


def minhashes(shingles: np.ndarray) -> np.ndarray:
    """4 * HALF minhashes, 32 bits of each."""
    out = np.empty(4 * HALF, dtype=np.uint32)
    for k in range(4 * HALF):
        x = shingles * _SEEDS[2 * k]
        x = (x ^ (x >> _U(29))) * _SEEDS[2 * k + 1]
        out[k] = x.min() >> _U(32)
    return out


def sketch(shingles: np.ndarray) -> np.ndarray:
    """One byte per bin: a hash of the least shingle whose first bits name the bin; 0 for an empty bin."""
    out = np.zeros(BINS, dtype=np.uint8)
    bins = (shingles >> _U(57)).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], bins[1:] != bins[:-1]])) if len(bins) else bins
    out[bins[first]] = (shingles[first] & _U(0xFFFFFF)) % _U(255) + _U(1)
    return out


def alike(sketches: np.ndarray, others: np.ndarray, percent: int) -> np.ndarray:
    """Which sketches allow the similarity with the others, row by row or with one for all."""
    held = ((sketches > 0) | (others > 0)).sum(1)
    same = ((sketches == others) & (others > 0)).sum(1)
    p = percent / 100
    return same >= p * held - DEVIATIONS * np.sqrt(p * (1 - p) * held)


def halves(mins: np.ndarray) -> np.ndarray:
    """The 2 * HALF keys of two minhashes each; the first HALF are the first collection."""
    m = mins.astype(_U)
    return m[:, 0::2] << _U(32) | m[:, 1::2]


def half_keys(mins: np.ndarray) -> np.ndarray:
    """Keys of the HALF tables of the first collection alone."""
    return mix(halves(mins)[:, :HALF] + np.arange(1, HALF + 1, dtype=_U) * _U(0xD1B54A32D192ED03))


def table_keys(mins: np.ndarray) -> np.ndarray:
    """Keys of all HALF * HALF tables, one row per document."""
    h = halves(mins)
    a = half_keys(mins)
    b = mix(h[:, HALF:] + np.arange(1, HALF + 1, dtype=_U) * _U(0xABC98388FB8FAC03))
    return mix(a[:, :, None] + (b[:, None, :] << _U(1))).reshape(len(mins), -1)


def _unpack(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint32).reshape(-1, 4 * HALF)


def _sketches(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint8).reshape(-1, BINS)


_SIGNED = pa.schema([("doc_id", pa.int64()), ("text_hash", pa.int64()), ("n_shingles", pa.int64()), ("fp_high", pa.int64()), ("fp_low", pa.int64()), ("mins", pa.binary()), ("sketch", pa.binary())])
_SIGNED_SQL = "doc_id long, text_hash long, n_shingles long, fp_high long, fp_low long, mins binary, sketch binary"
SET = ["fp_high", "fp_low", "n_shingles"]


def plain(docs: DataFrame) -> DataFrame:
    """doc_id, text and its hash, which together name a row."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text")


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, hash of the text, set size, 128-bit digest of the set, minhashes and sketch of every row."""
    cache: dict = {}

    def batch(b: pa.RecordBatch) -> dict:
        shingler = cache.setdefault("s", Shingler())
        n, high, low, mins, sketches = [], [], [], [], []
        for text in texts_of(b):
            s = shingler.set_of(text)
            digest = xxhash.xxh3_128_intdigest(s.tobytes())
            n.append(len(s))
            high.append((digest >> 64) - (1 << 63))
            low.append((digest & (1 << 64) - 1) - (1 << 63))
            mins.append(minhashes(s).tobytes() if len(s) else None)
            sketches.append(sketch(s).tobytes() if len(s) else None)
        return {"doc_id": b.column("doc_id"), "text_hash": b.column("text_hash"), "n_shingles": n, "fp_high": high, "fp_low": low, "mins": mins, "sketch": sketches}

    return map_batches(plain(docs), batch, _SIGNED_SQL, _SIGNED)


def classes(signed: DataFrame) -> DataFrame:
    """One row per distinct set: a number `node`, its row of the least doc_id, its copies, minhashes and sketch.

    Written once, so that the numbers stay.
    """
    full = signed.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    made = full.groupBy(*SET).agg(F.min(F.struct("doc_id", "text_hash")).alias("r"), F.count("*").alias("copies"), F.first("mins").alias("mins"), F.first("sketch").alias("sketch"))
    return saved(made.select(F.monotonically_increasing_id().alias("node"), *SET, "r.doc_id", "r.text_hash", "copies", "mins", "sketch"))


def small(df: DataFrame, most: int = BROADCAST_IDS) -> DataFrame:
    """`df` marked for broadcast if it has at most `most` rows."""
    return F.broadcast(df) if df.count() <= most else df


def join_unique(many: DataFrame, one: DataFrame, on: list[str], rows: int | None = None) -> DataFrame:
    """`many` joined with `one`, a written table with one row per key and the number `n` of its rows in `many`.

    Keys of more than CHUNK rows, which are few, are broadcast, so that their rows stay where they are. With
    no more than CHUNK `rows` in all there are none.
    """
    hot = one.where(F.col("n") > CHUNK)
    count = 0 if rows is not None and rows <= CHUNK else hot.count()
    if not 0 < count <= BROADCAST_IDS:
        return many.join(one.drop("n"), on)
    keys = F.broadcast(hot.select(*on))
    rest = many.join(keys, on, "left_anti").join(one.where(F.col("n") <= CHUNK).drop("n"), on)
    return rest.unionByName(many.join(F.broadcast(hot.drop("n")), on))


_KEYS = pa.schema([("key", pa.int64()), ("node", pa.int64())])
_MEMBERS = pa.schema([("key", pa.int64()), ("head", pa.int64()), ("node", pa.int64()), ("border", pa.bool_())])


def bucket_members(nodes: DataFrame) -> DataFrame:
    """(key, head, node, border) of every bucket with two members or more, and of those at a border of ranges.

    `head` is the least member in the range. Rows are dealt by ranges of (key, node) and sorted; a bucket
    streams through its tasks, of which only the head is held.
    """

    def keys(b: pa.RecordBatch) -> dict:
        k = table_keys(_unpack(b.column("mins")))
        return {"key": k.ravel().view(np.int64), "node": np.repeat(b.column("node").to_numpy(), k.shape[1])}

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # the last row so far waits, for only the next row tells whether its bucket has more members
        last: tuple[int, int, int, bool] | None = None  # key, head, node, known to be shared
        first = 0  # the key that opens the range

        def made(key: np.ndarray, head: np.ndarray, node: np.ndarray, border: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(key), pa.array(head), pa.array(node), pa.array(border)], schema=_MEMBERS)

        for b in batches:
            if not b.num_rows:
                continue
            key, node = b.column("key").to_numpy(), b.column("node").to_numpy()
            if last is None:
                first = key[0]
            else:
                key, node = np.concatenate([[last[0]], key]), np.concatenate([[last[2]], node])
            new = np.concatenate([[True], key[1:] != key[:-1]])
            head = node[np.flatnonzero(new)][np.cumsum(new) - 1]
            if last is not None:
                head[: int(np.argmax(new[1:])) + 1 if new[1:].any() else len(head)] = last[1]
            shared = ~new
            shared[:-1] |= ~new[1:]
            shared[0] |= last is not None and last[3]
            keep = shared | (key == first)
            yield made(key[:-1][keep[:-1]], head[:-1][keep[:-1]], node[:-1][keep[:-1]], (key == first)[:-1][keep[:-1]])
            last = (int(key[-1]), int(head[-1]), int(node[-1]), bool(shared[-1]))
        if last is not None:
            yield made(*(np.array([x]) for x in last[:3]), np.array([True]))

    rows = map_batches(nodes.select("node", "mins"), keys, "key long, node long", _KEYS)
    spread = max(1, int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = rows.repartitionByRange(spread, "key", "node").sortWithinPartitions("key", "node")
    return map_stream(dealt, stream, "key long, head long, node long, border boolean")


def head_pairs(members: DataFrame) -> DataFrame:
    """(a, b) of round 1: members with the head of their range, and heads of a bucket's ranges with the least one."""
    inside = members.where("node <> head").select(F.col("head").alias("a"), F.col("node").alias("b"))
    # a range has two keys at its borders; the last row tells of the last one
    heads = members.where("border").groupBy("key").agg(F.collect_set("head").alias("heads")).where(F.size("heads") > 1)
    across = heads.select(F.array_min("heads").alias("a"), F.explode("heads").alias("b")).where("a <> b")
    return inside.unionByName(across).distinct()


def likely(pairs: DataFrame, nodes: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose sizes and sketches allow the similarity."""

    def batch(b: pa.RecordBatch) -> dict:
        x, y = b.column("na").to_numpy(), b.column("nb").to_numpy()
        keep = (100 * x >= percent * y) & (100 * y >= percent * x)
        keep[keep] = alike(_sketches(b.column("sa").filter(pa.array(keep))), _sketches(b.column("sb").filter(pa.array(keep))), percent)
        return {"a": b.column("a").filter(pa.array(keep)), "b": b.column("b").filter(pa.array(keep))}

    sides = [nodes.select(F.col("node").alias(c), F.col("n_shingles").alias(f"n{c}"), F.col("sketch").alias(f"s{c}")) for c in ("a", "b")]
    heads = saved(pairs.groupBy("a").agg(F.count("*").alias("n")).join(sides[0], "a"))
    rows = join_unique(pairs, heads, ["a"]).join(sides[1], "b")
    return map_batches(rows.select("a", "b", "na", "nb", "sa", "sb"), batch, "a long, b long", pa.schema([("a", pa.int64()), ("b", pa.int64())]))


def texts_for(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(node, text) of the nodes (node, doc_id, text_hash) that are wanted, written once.

    The wanted rows are broadcast up to BROADCAST_IDS, so that only their texts move; else both sides are shuffled.
    """
    found = plain(docs).join(small(wanted), ["doc_id", "text_hash"])
    return saved(found.groupBy("node").agg(F.first("text").alias("text")))


def confirmed(pairs: DataFrame, texts: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose full sets reach the similarity. `texts` has one row (node, text) per node.

    Pairs are dealt by `a` in chunks of about CHUNK partners, so that a popular `a` spreads over tasks;
    a task holds one set of `a` and streams its partners.
    """
    hubs = saved(pairs.groupBy("a").agg(F.ceil(F.count("*") / CHUNK).alias("parts")).where("parts > 1"), narrow=True)
    part = F.pmod(F.xxhash64("b"), F.coalesce("parts", F.lit(1))).alias("part")
    dealt = saved(pairs.join(small(hubs), "a", "left").select("a", part, "b"))
    partner = dealt.join(texts.withColumnRenamed("node", "b"), "b").select("a", "part", "b", "text")
    head = dealt.select("a", "part").distinct().join(texts.withColumnRenamed("node", "a"), "a").select("a", "part", F.lit(None).cast("long").alias("b"), "text")

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, held = Shingler(), np.zeros(0, dtype=_U)
        for batch in batches:
            out_a, out_b = [], []
            for a, b, text in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), texts_of(batch), strict=True):
                s = shingler.set_of(text)
                if b is None:
                    held = s
                    continue
                common = len(np.intersect1d(held, s, assume_unique=True))
                if 100 * common >= percent * (len(held) + len(s) - common):
                    out_a.append(a)
                    out_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["a", "b"])

    rows = head.unionByName(partner).repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
    links = saved(map_stream(rows, stream, "a long, b long"))
    released(hubs, dealt)
    return links


def links_of(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs that reach the similarity: by size and sketch first, then on the full sets; written once."""
    pairs = saved(pairs)
    chosen = saved(likely(pairs, nodes, percent))
    released(pairs)
    ids = chosen.select(F.col("a").alias("node")).unionByName(chosen.select(F.col("b").alias("node"))).distinct()
    texts = texts_for(docs, saved(nodes.select("node", "doc_id", "text_hash").join(small(ids), "node", "left_semi")))
    links = confirmed(chosen, texts, percent)
    released(chosen, texts)
    return links


def mixed(members: DataFrame, components: DataFrame, least: int = 3) -> DataFrame:
    """(key, node, component, held, u, top, pick) of the members of buckets that hold several components, written once.

    `held` members, `least` or more, of which u are outside the largest component `top`; `pick` is one member of that.
    """
    marked = members.select("key", "node").join(small(components), "node", "left").withColumn("component", F.coalesce("component", "node"))
    marked = saved(marked)
    parts = marked.groupBy("key", "component").agg(F.count("*").alias("m"), F.max(F.struct(F.xxhash64("key", "node"), "node"))["node"].alias("pick"))
    keys = parts.groupBy("key").agg(F.sum("m").alias("n"), F.count("*").alias("k"), F.max(F.struct("m", "component", "pick")).alias("t")).where((F.col("k") > 1) & (F.col("n") >= least))
    keys = saved(keys.select("key", "n", F.col("n").alias("held"), (F.col("n") - F.col("t.m")).alias("u"), F.col("t.component").alias("top"), F.col("t.pick").alias("pick")))
    out = saved(join_unique(marked, keys, ["key"]))
    released(marked, keys)
    return out


def half_members(nodes: DataFrame, wanted: DataFrame) -> DataFrame:
    """(key, node): the wanted nodes in the HALF tables of the first collection."""

    def keys(b: pa.RecordBatch) -> dict:
        k = half_keys(_unpack(b.column("mins")))
        return {"key": k.ravel().view(np.int64), "node": np.repeat(b.column("node").to_numpy(), k.shape[1])}

    return map_batches(nodes.select("node", "mins").join(small(wanted), "node", "left_semi"), keys, "key long, node long", _KEYS)


def _groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...]) -> Iterator[pa.Table]:
    """The groups of a sorted stream, one table each."""
    waiting: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        columns = [b.column(k).to_numpy() for k in keys]
        if waiting and any(waiting[0].column(k)[0].as_py() != c[0] for k, c in zip(keys, columns, strict=True)):
            yield pa.Table.from_batches(waiting)
            waiting = []
        new = np.any([c[1:] != c[:-1] for c in columns], axis=0)
        cuts = [0, *(np.flatnonzero(new) + 1).tolist(), b.num_rows]
        for start, end in zip(cuts[:-2], cuts[1:-1], strict=True):
            yield pa.Table.from_batches([*waiting, b.slice(start, end - start)])
            waiting = []
        waiting.append(b.slice(cuts[-2]))
    if waiting:
        yield pa.Table.from_batches(waiting)


GROUP = ("key", "xb", "yb")
_ROW = (*GROUP, "streamed", "x", "node", "component", "top")


def blocks_of(rows: DataFrame) -> DataFrame:
    """Rows of `mixed` by pairs of blocks (xb, yb): all members are held (streamed 0), those outside the largest component stream past.

    Each block of one side meets each of the other; in a bucket of one pair of blocks a held row serves both
    sides (x is 1). Blocks of the streamed side are wider, as there are more copies of the smaller side then.
    """
    nx, ny = F.ceil(F.col("u") / (WIDER * BLOCK)), F.ceil(F.col("held") / BLOCK)
    outside, one = F.col("component") != F.col("top"), nx * ny == 1
    block = lambda n: F.pmod(F.xxhash64("node"), n)
    all_of = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), n - 1))
    y = rows.select("*", block(ny).alias("yb"), all_of(nx).alias("xb"), F.lit(0).cast("long").alias("streamed"), (outside & one).cast("long").alias("x"))
    x = rows.where(outside & ~one).select("*", block(nx).alias("xb"), all_of(ny).alias("yb"), F.lit(1).cast("long").alias("streamed"), F.lit(1).cast("long").alias("x"))
    return y.unionByName(x).select(*_ROW)


def _candidates(group: pa.Table, percent: int) -> Iterator[tuple[int, np.ndarray]]:
    """(x, ys): places of the pairs of one pair of blocks to check: across components, in the pair's first table, allowed by sizes and sketches."""
    streamed, x_side, node, comp, top, size = (group.column(c).to_numpy() for c in ("streamed", "x", "node", "component", "top", "n_shingles"))
    xs, all_ys = np.flatnonzero(x_side), np.flatnonzero(streamed == 0)
    if not len(xs) or not len(all_ys):
        return
    mins, sketches = _unpack(group.column("mins")), _sketches(group.column("sketch"))
    half = halves(mins)
    table = int(np.flatnonzero(half_keys(mins[:1])[0].view(np.int64) == int(group.column("key")[0].as_py()))[0])
    for x in xs:
        # a pair outside the largest component is taken once
        ys = all_ys[(comp[all_ys] != comp[x]) & ((comp[all_ys] == top[all_ys]) | (node[all_ys] > node[x]))]
        ys = ys[(100 * size[ys] >= percent * size[x]) & (100 * size[x] >= percent * size[ys])]
        if len(ys):
            ys = ys[~(half[ys, :table] == half[x, :table]).any(1) & (half[ys, HALF:] == half[x, HALF:]).any(1)]
        if len(ys):
            ys = ys[alike(sketches[ys], sketches[x], percent)]
        if len(ys):
            yield int(x), ys


def _cross_members(rows: DataFrame, percent: int) -> DataFrame:
    """The rows of pairs of blocks that have a pair to check."""
    schema = pa.schema([(c, pa.int64()) for c in _ROW])

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(batches, GROUP):
            found = np.zeros(group.num_rows, dtype=bool)
            for x, ys in _candidates(group, percent):
                found[x] = True
                found[ys] = True
            if found.any():
                yield from group.select(list(_ROW)).filter(pa.array(found)).cast(schema).to_batches()

    return map_stream(rows, stream, ", ".join(f"{c} long" for c in _ROW))


def _cross_links(rows: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) of each pair of blocks, confirmed on full sets; one per joined component.

    An inverted index of the held sets gives the common shingles of one member with all of them at once; the
    sets of streamed members are made one at a time.
    """
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler()
        for group in _groups(batches, (*GROUP, "streamed")):
            names, components = group.column("node").to_numpy(), group.column("component").to_numpy()
            if not group.column("streamed")[0].as_py():
                node, now, joined = names, components.copy(), {}
                sets = [shingler.set_of(t) for t in texts_of(group)]
                size = np.array([len(s) for s in sets])
                flat, owner = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype=np.int32), size)
                order = np.argsort(flat, kind="stable")
                flat, owner = flat[order], owner[order]
                tested = [(n, c, s) for n, c, s, x in zip(names, components, sets, group.column("x").to_pylist(), strict=True) if x]
                del sets, order
            else:
                tested = ((n, c, shingler.set_of(t)) for n, c, t in zip(names, components, texts_of(group), strict=True))
            a, b = [], []
            for name, component, s in tested:
                mine = joined.get(component, component)
                low, high = np.searchsorted(flat, s, "left"), np.searchsorted(flat, s, "right")
                n = high - low
                at = np.repeat(low - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
                common = np.bincount(owner[at], minlength=len(node))
                for y in np.flatnonzero((100 * common >= percent * (size + len(s) - common)) & (now != mine)):
                    if (other := now[y]) != mine:
                        a.append(int(min(name, node[y])))
                        b.append(int(max(name, node[y])))
                        now[now == other] = mine
                        joined = {k: mine if v == other else v for k, v in joined.items()} | {other: mine}
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], schema=schema)

    return map_stream(rows, stream, "a long, b long")


def cross_links(again: DataFrame, components: DataFrame, docs: DataFrame, nodes: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Confirmed links between components, of nodes that share a bucket (`again`, of `mixed`); written once."""
    rows = mixed(half_members(nodes, saved(again.select("node").distinct())), components, 2)
    signs = nodes.select("node", "n_shingles", "mins", "sketch")
    dealt = blocks_of(rows).join(signs, "node").repartition(*GROUP).sortWithinPartitions(*GROUP, "streamed", "node")
    chosen = saved(_cross_members(dealt, percent))
    texts = texts_for(docs, saved(nodes.select("node", "doc_id", "text_hash").join(small(chosen.select("node").distinct()), "node", "left_semi")))
    full = chosen.join(texts, "node").repartition(*GROUP).sortWithinPartitions(*GROUP, "streamed", "node")
    links = saved(_cross_links(full, percent))
    released(rows, chosen, texts)
    return links


def connected_components(edges: DataFrame, rounds: int = 40) -> DataFrame:
    """(node, component) of every end of an edge (a, b); a component's name is its least node. Written once.

    Stars are contracted in turn: every node points its larger neighbours to the least node of its
    neighbourhood, then its smaller ones, until nothing changes. Each round is written to the shared
    checkpoint folder; no labels come to the driver but a count and a checksum.
    """
    now = saved(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), narrow=True)
    before, size = None, now.count()
    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = saved(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("n")), narrow=True)
        large = join_unique(both, least, ["u"], 2 * size).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = saved(large.where("u <> v").distinct(), narrow=True)
        low = saved(large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")), narrow=True)
        rest = join_unique(large, low, ["u"], 2 * size).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = saved(rest.unionByName(low.select("u", F.col("m").alias("v"))).distinct(), narrow=True)
        released(now, least, large, low)
        now = after
        state = now.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("h")).first()
        if state == before:
            return now.select(F.col("u").alias("node"), F.col("v").alias("component"))
        before, size = state, state.n
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def stars(components: DataFrame) -> DataFrame:
    """Components as edges (a, b), to go on from."""
    return components.select(F.col("component").alias("a"), F.col("node").alias("b"))


def same_document(signed: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges (a, b) between the sets of rows that have one doc_id; none where ids are unique. Written once."""
    rows = signed.where((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()).select("doc_id", *SET)
    digest = F.xxhash64(*SET)
    several = saved(rows.groupBy("doc_id").agg(F.min(digest).alias("x"), F.max(digest).alias("y")).where("x <> y").select("doc_id"))
    ends = rows.join(small(several), "doc_id", "left_semi").distinct().join(nodes.select("node", *SET), SET).select("doc_id", "node")
    ends = saved(ends)
    least = ends.groupBy("doc_id").agg(F.min("node").alias("a"))
    out = saved(ends.join(least, "doc_id").where("a <> node").select("a", F.col("node").alias("b")))
    released(several, ends)
    return out


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row for each row of `docs`."""
    with scratch(bounded(docs.sparkSession)) as keep:
        signed = saved(signatures(docs))
        nodes = classes(signed)
        members = saved(bucket_members(nodes))
        edges = links_of(head_pairs(members), docs, nodes, percent).unionByName(same_document(signed, nodes))
        components = connected_components(edges)
        again = mixed(members, components)
        if not again.isEmpty():
            picked = again.where("component <> top").select(F.col("pick").alias("a"), F.col("node").alias("b")).distinct()
            new = links_of(picked, docs, nodes, percent)
            if not new.isEmpty():
                components = connected_components(stars(components).unionByName(new))
                released(again)
                again = mixed(members, components)
            new = cross_links(again, components, docs, nodes, percent)
            if not new.isEmpty():
                components = connected_components(stars(components).unionByName(new))
        released(members, again)
        return keep(_rows(signed, nodes, components))


def _rows(signed: DataFrame, nodes: DataFrame, components: DataFrame) -> DataFrame:
    """The result: the least doc_id of each component, brought back to the sets and to the rows; written once."""
    labelled = saved(nodes.select("node", *SET, "doc_id", "copies").join(small(components), "node", "left").withColumn("component", F.coalesce("component", "node")))
    ids = saved(labelled.groupBy("component").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("n")))
    named = saved(join_unique(labelled, ids, ["component"]).select(*SET, "component_id", F.col("copies").alias("n")))
    rows, linked = signed.select("doc_id", *SET), F.expr("n_shingles > 0 and doc_id is not null")
    out = join_unique(rows.where(linked), named, SET).unionByName(rows.where(~linked).withColumn("component_id", F.col("doc_id")))
    return saved(out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("component_id") == F.col("doc_id"), F.lit(True)).alias("kept")))


def without_near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One document of each component, the one of the least doc_id, with all its columns and rows.

    The dropped ids are broadcast up to BROADCAST_IDS, and shuffled beyond.
    """
    (name,) = unused(docs, "_doc_id")
    found = near_duplicates(docs, percent)
    dropped = saved(found.where(~F.col("kept")).select(F.col("doc_id").alias(name)).distinct(), narrow=True)
    released(found)
    return docs.join(small(dropped), F.col("doc_id").cast("long") == F.col(name), "left_anti")
