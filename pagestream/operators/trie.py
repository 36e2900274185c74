"""The address trie: branches of page keys, supports and block counts, final or as of each arrival.

Levels: 0 root, 1 domain, 2 host (unless it is the domain), 3 and up directories, FILE for the file of a
key that retains parameters, LEAF for the whole key. A node's id is the md5 of its prefix.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pagestream.functions import urls as U

FILE, LEAF = 90, 99
ROOT = "root"


def branch_nodes(page_key: Column, host: Column, domain: Column) -> Column:
    """The branch of a key as an array of (level, node), root first; nodes are prefixes, not yet hashed."""
    path = U.path_of(page_key)
    parts = F.filter(F.split(path, "/"), lambda x: x != "")
    dirs = F.slice(parts, 1, F.greatest(F.size(parts) - 1, F.lit(0)))

    def node(level: Column | int, label: Column) -> Column:
        level = F.lit(level) if isinstance(level, int) else level
        return F.struct(level.cast("int").alias("level"), label.alias("node"))

    top = F.array(node(0, F.lit(ROOT)), node(1, F.concat(F.lit("d:"), domain)))
    own_host = F.when(host != domain, F.array(node(2, F.concat(F.lit("h:"), host)))).otherwise(F.array().cast("array<struct<level:int,node:string>>"))
    below = F.transform(dirs, lambda _, i: node(i + 3, F.concat(F.lit("h:"), host, F.lit("/"), F.array_join(F.slice(dirs, F.lit(1), i + 1), "/"))))
    file = F.when(F.instr(page_key, "?") > 0, F.array(node(FILE, F.concat(F.lit("f:"), host, path)))).otherwise(F.array().cast("array<struct<level:int,node:string>>"))
    leaf = F.array(node(LEAF, F.concat(F.lit("k:"), page_key)))
    return F.transform(F.concat(top, own_host, below, file, leaf), lambda x: F.struct(x["level"].alias("level"), F.md5(x["node"]).alias("node")))


def with_branch(pages: DataFrame) -> DataFrame:
    """Pages with keys (host, domain, page_key) and their branch as an array column `nodes`."""
    return pages.withColumn("nodes", branch_nodes(F.col("page_key"), F.col("host"), F.col("domain")))


def branch(pages: DataFrame) -> DataFrame:
    """page_id, seq, domain, level, node: one row per node of each page's branch."""
    return with_branch(pages).select("page_id", "seq", "domain", F.explode("nodes").alias("n")).select("page_id", "seq", "domain", "n.level", "n.node")


def node_support(branches: DataFrame) -> DataFrame:
    """Final number of pages per node."""
    return branches.groupBy("node", "level").agg(F.count("*").alias("n_s"))


def occurrences(branches: DataFrame, sets: DataFrame) -> DataFrame:
    """page_id, seq, domain, level, node, h: each distinct block hash of a page at each node of its branch."""
    return branches.join(sets.select("page_id", F.explode("hashes").alias("h")), "page_id")


def node_blocks(branches: DataFrame, sets: DataFrame) -> DataFrame:
    """Final number of pages per node and block hash."""
    return occurrences(branches, sets).groupBy("node", "level", "h").agg(F.count("*").alias("c"))


#: Sequence numbers in one chunk of a ranking: the longest run of a key that one task orders.
CHUNK = 1_000_000


def with_before(rows: DataFrame, keys: list[str], value: Column) -> DataFrame:
    """`rows`, which have `_chunk`, with `_before`: the aggregate summed over the earlier chunks of the same key.

    Chunks of a key are few and are accumulated on their own; the rows stay dealt by key and chunk.
    """
    parts = rows.groupBy(*keys, "_chunk").agg(value.alias("_part"))
    earlier = Window.partitionBy(*keys).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("_before", F.coalesce(F.sum("_part").over(earlier), F.lit(0))).drop("_part")
    return rows.join(parts, [*keys, "_chunk"])


def arrival_rank(rows: DataFrame, keys: list[str], name: str, chunk: int | None = None) -> DataFrame:
    """`rows` with `name`, their place among the rows of the key by `seq`, from 1.

    No key is one task: rows are ranked within chunks of sequence numbers, on top of what earlier chunks hold.
    """
    rows = rows.withColumn("_chunk", F.floor(F.col("seq") / (chunk or CHUNK)))
    inside = Window.partitionBy(*keys, "_chunk").orderBy("seq")
    ranked = with_before(rows, keys, F.count("*")).withColumn(name, F.col("_before") + F.row_number().over(inside))
    return ranked.withColumn(name, F.col(name).cast("long")).drop("_chunk", "_before")


def support_at_arrival(branches: DataFrame) -> DataFrame:
    """Branches with `n_s`, the support of each node just after the page's own insertion."""
    return arrival_rank(branches, ["node"], "n_s").select(*branches.columns, "n_s")


def count_at_arrival(branches: DataFrame, sets: DataFrame) -> DataFrame:
    """Occurrences with `c`, the block's count at each node just after the page's own insertion."""
    rows = occurrences(branches, sets)
    return arrival_rank(rows, ["node", "h"], "c").select(*rows.columns, "c")


def kth_arrival(df: DataFrame, keys: list[str], ks: int | list[int]) -> DataFrame:
    """keys, k, seq of the k-th arrival per key, for one or more k.

    The rank filter becomes a limit per group before the shuffle, so a popular key sends at most max(ks)
    rows from each task.
    """
    ks = [ks] if isinstance(ks, int) else sorted(set(ks))
    ranked = df.select(*keys, "seq").withColumn("k", F.row_number().over(Window.partitionBy(*keys).orderBy("seq")))
    return ranked.where(F.col("k") <= max(ks)).where(F.col("k").isin(*ks)).select(*keys, "k", F.col("seq").alias("seq_k"))


def counts_at_choice(pages: DataFrame, sets: DataFrame, chosen: DataFrame, prune_leaf: bool = True) -> DataFrame:
    """page_id, h, c: the block counts as of arrival, at the chosen node of each page only.

    `pages` has page_id, seq, domain, nodes; `chosen` has page_id, level, node. Occurrences at nodes that no
    page chose are left out before they are ranked; those of the root count only hashes of pages that chose it.
    """
    low = LEAF if prune_leaf else LEAF + 1
    nodes = F.filter("nodes", lambda x: x["level"] < low)
    picks = chosen.select("page_id", F.col("node").alias("pick"))
    single = pages.select("page_id", "seq", F.explode(nodes).alias("n")).select("page_id", "seq", F.col("n.node").alias("node"))
    single = single.join(chosen.select("node").distinct(), "node", "left_semi").join(sets.select("page_id", F.explode("hashes").alias("h")), "page_id")
    root = F.md5(F.lit(ROOT))
    at_root = picks.where(F.col("pick") == root).join(sets, "page_id").select(F.explode("hashes").alias("h")).distinct()
    asked = single.where(F.col("node") != root).unionByName(single.where(F.col("node") == root).join(at_root, "h", "left_semi").select("page_id", "node", "seq", "h"))
    ranked = arrival_rank(asked, ["node", "h"], "c")
    return ranked.join(picks, "page_id").where("node = pick").select("page_id", "h", "c")


#: Bytes of a counter (a 16-byte hash and an 8-byte count) and of a node, for the memory estimate.
COUNTER_BYTES, NODE_BYTES = 24, 64


def trie_stats(branches: DataFrame, sets: DataFrame) -> DataFrame:
    """Nodes, counters, leaf share and estimated bytes by level, and bytes per 1,000 inserted pages."""
    counters = node_blocks(branches, sets).groupBy("level").agg(F.count("*").alias("n_counters"), F.sum("c").alias("sum_counts"))
    nodes = node_support(branches).groupBy("level").agg(F.count("*").alias("n_nodes"), F.max("n_s").alias("max_support"))
    pages = branches.where("level = 0").agg(F.count("*").alias("n_pages"))
    out = nodes.join(counters, "level", "left").join(F.broadcast(pages), F.lit(True))
    size = F.coalesce("n_counters", F.lit(0)) * COUNTER_BYTES + F.col("n_nodes") * NODE_BYTES
    return out.select("level", "n_nodes", "max_support", F.coalesce("n_counters", F.lit(0)).alias("n_counters"), F.coalesce("sum_counts", F.lit(0)).alias("sum_counts"), size.alias("bytes"), F.round(size * 1000 / F.col("n_pages"), 3).alias("bytes_per_1000_pages"))


def merge_tries(*tries: DataFrame) -> DataFrame:
    """Sum of tables (node, level, h, c); counters of distributed builds or of days add up."""
    together = reduce(lambda a, b: a.unionByName(b), tries)
    return together.groupBy("node", "level", "h").agg(F.sum("c").alias("c"))


def save_trie(branches: DataFrame, sets: DataFrame, path: str, buckets: int = 256, mode: str = "errorifexists") -> None:
    """Supports and counts as parquet, in folders of a node bucket."""
    for name, df in (("support", node_support(branches)), ("blocks", node_blocks(branches, sets))):
        df.withColumn("bucket", F.pmod(F.xxhash64("node"), F.lit(buckets))).repartition("bucket").write.mode(mode).partitionBy("bucket").parquet(f"{path}/{name}")


def load_trie(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(supports, block counts) of a saved trie."""
    support = spark.read.schema("node string, level int, n_s long, bucket int").parquet(f"{path}/support").drop("bucket")
    blocks = spark.read.schema("node string, level int, h string, c long, bucket int").parquet(f"{path}/blocks").drop("bucket")
    return support, blocks
