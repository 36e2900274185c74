"""Relational helpers that Spark lacks or that need care at scale: as-of, interval and salted joins, top-k, samples."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, on: str, value: str, by: tuple[str, ...] = (), width: int = 86_400) -> DataFrame:
    """`left` with the last `value` of `right` at or before `on`: one union and windows, no pairs.

    Rows are ordered within stretches of `width` (seconds, or units of a number) of each key, so no key and
    no global order is one task; the last value of a stretch is carried over the stretches that follow it.
    """
    order, stretch = "_o", "_w"
    a = left.withColumn(order, F.lit(1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(*by, on, F.lit(0).alias(order), F.col(value).alias("_v"))
    number = F.unix_seconds(F.col(on).cast("timestamp")) if left.schema[on].dataType.typeName().startswith(("timestamp", "date")) else F.col(on)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(stretch, F.floor(number / width))
    last = F.max_by("_v", F.when(F.col("_v").isNotNull(), F.struct(on, order)))
    ends = both.groupBy(*by, stretch).agg(last.alias("_end"))
    before = Window.partitionBy(*(by or [F.lit(0)])).orderBy(stretch).rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.withColumn("_carried", F.last("_end", ignorenulls=True).over(before)).drop("_end")
    names = {c: f"_k{k}" for k, c in enumerate((*by, stretch))}
    carried = carried.withColumnsRenamed(names)
    rows = both.join(carried, reduce(lambda x, y: x & y, (F.col(c).eqNullSafe(F.col(k)) for c, k in names.items()))).drop(*names.values())
    inside = Window.partitionBy(*by, stretch).orderBy(on, order).rowsBetween(Window.unboundedPreceding, 0)
    found = F.coalesce(F.last("_v", ignorenulls=True).over(inside), F.col("_carried"))
    return rows.withColumn(value, found).where(F.col(order) == 1).drop(order, "_v", stretch, "_carried")


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """Points inside half-open spans (a null end is open), by an equi-join on buckets of `width`.

    An open span goes to every bucket from its start to the last point, so `width` should match long spans.
    """
    last = points.agg(F.coalesce(F.max(at), F.lit(0)).alias("_last"))
    buckets = F.sequence(F.floor(F.col(start) / width), F.floor(F.greatest(F.col(start), F.least(F.coalesce(F.col(end) - 1, F.col("_last")), F.col("_last"))) / width))
    spread = spans.join(F.broadcast(last), F.lit(True)).withColumn("_b", F.explode(buckets)).drop("_last")
    inside = (F.col(at) >= F.col(start)) & (F.col(end).isNull() | (F.col(at) < F.col(end)))
    return points.withColumn("_b", F.floor(F.col(at) / width)).join(spread, "_b").where(inside).drop("_b")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16, limit: int = 10_000) -> DataFrame:
    """Inner join that spreads a key with more than `limit` rows of `left` over up to `salts` tasks.

    `right` is repeated for these keys only, which are few enough to be broadcast; both sides are shuffled, as
    the engine does not see how often rows are repeated when it picks a side to broadcast.
    """
    hot = left.groupBy(key).agg(F.count("*").alias("_n")).where((F.col("_n") > limit) & F.col(key).isNotNull())
    hot = F.broadcast(hot.select(key, F.least(F.ceil(F.col("_n") / limit), F.lit(salts)).cast("long").alias("_n")))
    count = F.coalesce("_n", F.lit(1).cast("long"))
    a = left.join(hot, key, "left").withColumn("_s", F.pmod(F.xxhash64(*left.columns), count)).drop("_n")
    b = right.join(hot, key, "left").withColumn("_s", F.explode(F.sequence(F.lit(0).cast("long"), count - 1))).drop("_n")
    return a.join(b.hint("merge"), [key, "_s"]).drop("_s")


def top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    """The first k rows per key; the rank filter limits groups before the shuffle."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def hash_sample(df: DataFrame, key: str, share: float) -> DataFrame:
    """A deterministic sample by the md5 of a key, the same in any engine and at any partitioning."""
    return df.where(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 6), 16, 10).cast("long") < int(share * 16**6))
