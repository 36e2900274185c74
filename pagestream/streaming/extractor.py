"""Continuous extraction: a keyed trie in state, fed by a stream of pages.

Pages are dealt by domain. Within a micro-batch they are taken in order of `seq`; a page that arrives late
counts as arriving now. A first stage holds supports and block counts of all nodes below the root and
decides every block whose page chose such a node. A second stage, dealt by block hash, holds the global
counts; every accepted block feeds it, and it decides the blocks of pages that chose the root. Under
bounds, pages that leave a domain's trie are told to the second stage too, so the root forgets them as well.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.operators import trie
from pagestream.operators.classify import STRICT, Rule
from pagestream.operators.pagekeys import with_page_key
from pagestream.operators.retention import DAY, Bounds
from pagestream.session import prepare

PAGE_SCHEMA = "page_id long, seq long, ts timestamp_ntz, url string, html string"
#: `delta` is 1 for a block and -1 for a hash of a page that leaves at the insertion of the page `page_id`.
_DECIDED = "page_id long, seq long, block_no int, text string, h string, level int, c long, c_max int, delta int"


def read_pages(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """Pages from parquet files as they appear."""
    return spark.readStream.schema(PAGE_SCHEMA).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def dedup(pages: DataFrame, watermark: str = "30 days") -> DataFrame:
    """First page per (domain, page_key) within the watermark; keyed state, dropped as time passes."""
    keyed = pages.withColumn("event_time", F.col("ts").cast("timestamp")).withWatermark("event_time", watermark)
    return keyed.dropDuplicatesWithinWatermark(["domain", "page_key"]).drop("event_time")


def tokenised(pages: DataFrame, scheme: U.Scheme = U.Scheme()) -> DataFrame:
    """Stateless part: keys, branch, block texts and hashes; html goes no further."""
    keyed = trie.with_branch(with_page_key(pages, scheme).where("domain is not null"))
    texts = H.block_texts(F.col("html"))
    return keyed.withColumn("texts", texts).select(
        "page_id", "seq", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "ts", "domain", "page_key",
        F.transform("nodes", lambda x: x["level"]).alias("levels"), F.transform("nodes", lambda x: x["node"]).alias("node_ids"),
        "texts", F.transform("texts", H.block_hash).alias("hashes"),
    )


class TrieProcessor(StatefulProcessor):
    """Updates, then classifies, page by page, with keyed state per domain.

    State: support per node, count per (node, hash), and the pages that bounds may evict, each under its
    place in the order of arrival, with the first and the next place. Counters and pages live in the state
    store, so a domain need not fit in memory, and a page reads and writes its own entries only.
    """

    def __init__(self, rule: Rule = STRICT, bounds: Bounds | None = None) -> None:
        self.rule, self.bounds = rule, bounds

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.supports = handle.getMapState("supports", "node string", "n long")
        self.counts = handle.getMapState("counts", "node string, h string", "c long")
        self.held = handle.getMapState("held", "place long", "us long, nodes array<string>, hashes array<string>")
        self.places = handle.getValueState("places", "first long, next long")

    def _add(self, state, key: tuple, by: int) -> int:
        now = (state.getValue(key)[0] if state.containsKey(key) else 0) + by
        if now > 0:
            state.updateValue(key, (now,))
        elif by < 0:
            state.removeKey(key)
        return now

    def _evicted(self, us: int, nodes: list[str], hashes: list[str], ends: list[int]) -> Iterator[list[str]]:
        """Take in a page, and forget those that leave; yields the hashes of each."""
        b = self.bounds
        self.held.updateValue((ends[1],), (us, nodes, hashes))
        ends[1] += 1
        while ends[1] - ends[0] > b.floor:
            at, old_nodes, old = self.held.getValue((ends[0],))
            if ends[1] - ends[0] <= b.cap and us - at <= b.age_days * DAY:
                break
            self.held.removeKey((ends[0],))
            ends[0] += 1
            for node in old_nodes:
                self._add(self.supports, (node,), -1)
                for h in old:
                    self._add(self.counts, (node, h), -1)
            yield list(old)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        pages = pd.concat(list(rows)).sort_values(["seq", "page_id"])
        ends = list(self.places.get()) if self.bounds and self.places.exists() else [0, 0]
        out = []
        for p in pages.itertuples(index=False):
            branch = [(int(a), b) for a, b in zip(p.levels, p.node_ids, strict=True) if a > 0]
            distinct = list(dict.fromkeys(p.hashes))
            if self.bounds:
                for old in self._evicted(int(p.us), [n for _, n in branch], distinct, ends):
                    out += [(int(p.page_id), int(p.seq), -1, None, h, 0, None, 0, -1) for h in old]
            support = {level: self._add(self.supports, (node,), 1) for level, node in branch}
            count = {node: {h: self._add(self.counts, (node, h), 1) for h in distinct} for _, node in branch}
            level, node = self._choose(branch, support)
            limit = self.rule.c_max
            if self.rule.relax_at is not None and support.get(1, 0) > self.rule.relax_at:
                limit = self.rule.relaxed_c_max
            for k, (text, h) in enumerate(zip(p.texts, p.hashes, strict=True)):
                out.append((int(p.page_id), int(p.seq), k, text, h, level, None if level == 0 else count[node][h], limit, 1))
        if self.bounds:
            self.places.update(tuple(ends))
        yield pd.DataFrame(out, columns=[c.split()[0] for c in _DECIDED.split(", ")]).astype({"c": "Int64"})

    def _choose(self, branch: list, support: dict) -> tuple[int, str]:
        if self.rule.base == "root":
            return 0, ""
        for level, node in reversed(branch):
            if self.rule.base == "domain" and level == 1 or self.rule.base == "climb" and support[level] >= self.rule.least:
                return level, node
        return 0, ""

    def close(self) -> None:
        pass


class RootProcessor(StatefulProcessor):
    """Global count of a block hash, in pages that are held; decides blocks of pages that chose the root."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "c long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        # departures come before the blocks of the page that causes them
        blocks = pd.concat(list(rows)).sort_values(["seq", "page_id", "block_no"])
        now = self.count.get()[0] if self.count.exists() else 0
        last, kept = None, []
        for b in blocks.itertuples(index=False):
            if b.delta < 0:
                now -= 1
                continue
            now += b.page_id != last
            last = b.page_id
            kept.append(bool((now if b.level == 0 else b.c) <= b.c_max))
        if now > 0:
            self.count.update((now,))
        else:
            self.count.clear()
        yield blocks[blocks.delta > 0].assign(is_content=kept)[["page_id", "seq", "block_no", "text", "level", "is_content"]]

    def close(self) -> None:
        pass


def decisions(pages: DataFrame, rule: Rule = STRICT, bounds: Bounds | None = None, scheme: U.Scheme = U.Scheme(), watermark: str | None = "30 days") -> DataFrame:
    """Streaming decisions (page_id, seq, block_no, text, level, is_content) on a stream of pages."""
    prepare(pages.sparkSession)
    rows = with_page_key(pages, scheme).where("domain is not null")
    rows = dedup(rows, watermark) if watermark else rows
    rows = tokenised(rows.select("page_id", "seq", "ts", "url", "html"), scheme)
    first = rows.groupBy("domain").transformWithStateInPandas(TrieProcessor(rule, bounds), _DECIDED, "append", "none")
    out = "page_id long, seq long, block_no int, text string, level int, is_content boolean"
    return first.groupBy("h").transformWithStateInPandas(RootProcessor(), out, "append", "none")


def run_extractor(pages: DataFrame, sink: str, checkpoint: str, rule: Rule = STRICT, bounds: Bounds | None = None, **more) -> StreamingQuery:
    """Write decisions as parquet, exactly once by the file sink's log; `availableNow` unless a trigger is given.

    The session needs the RocksDB state store: spark.sql.streaming.stateStore.providerClass.
    """
    trigger = more.pop("trigger", {"availableNow": True})
    out = decisions(pages, rule, bounds, **more)
    return out.writeStream.format("parquet").outputMode("append").option("path", sink).option("checkpointLocation", checkpoint).trigger(**trigger).start()


def state_figures(query: StreamingQuery) -> list[dict]:
    """Rows and bytes of each stateful operator after the last micro-batch, the measured counterpart of the trie's size, and late rows of all batches known."""
    progress = query.recentProgress
    late: dict[str, int] = {}
    for batch in progress:
        for s in batch.get("stateOperators", []):
            late[s["operatorName"]] = late.get(s["operatorName"], 0) + s["numRowsDroppedByWatermark"]
    last = progress[-1].get("stateOperators", []) if progress else []
    return [{"operator": s["operatorName"], "rows": s["numRowsTotal"], "bytes": s["memoryUsedBytes"], "dropped_late": late[s["operatorName"]]} for s in last]


def late_pages(pages: DataFrame, newest: str) -> DataFrame:
    """Pages older than a time, for a side output: what the duplicate filter would drop as late."""
    return pages.where(F.col("ts") < F.lit(newest).cast("timestamp_ntz"))


def resolved_stream(pages: DataFrame, closed: DataFrame, url: str = "url") -> DataFrame:
    """Stream-static join: pages with the address that a table of closed redirects (request_url, response_url) names."""
    known = closed.select(F.col("request_url").alias(url), F.col("response_url").alias("_response"))
    return pages.join(known, url, "left").withColumn(url, F.coalesce("_response", url)).drop("_response")


def joined_feed(items: DataFrame, fetched: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join of feed items (request_url, ts) and fetched pages (request_url, fetched_at) with a time bound."""
    a = items.withColumn("item_time", F.col("ts").cast("timestamp")).withWatermark("item_time", within)
    b = fetched.withColumn("fetch_time", F.col("fetched_at").cast("timestamp")).withWatermark("fetch_time", within).withColumnRenamed("request_url", "_url")
    bound = (F.col("request_url") == F.col("_url")) & (F.col("fetch_time") >= F.col("item_time")) & (F.col("fetch_time") <= F.col("item_time") + F.expr(f"interval {within}"))
    return a.join(b, bound).drop("_url")


def pages_per_domain(pages: DataFrame, width: str = "1 day", slide: str | None = None, watermark: str = "1 day") -> DataFrame:
    """Pages per domain in tumbling or sliding windows; rows behind the watermark are counted as dropped by the engine."""
    keyed = with_page_key(pages).withColumn("event_time", F.col("ts").cast("timestamp")).withWatermark("event_time", watermark)
    return keyed.groupBy("domain", F.window("event_time", width, slide) if slide else F.window("event_time", width)).count()
