"""Intermediate tables in the shared folder: lineage is cut by writing, and tables go when they are done with."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

#: Shuffle partitions, sized for texts, that share one file of a narrow table.
NARROW = 16
#: Names of the folders written here begin like this.
PREFIX = "pagestream-"


#: Folders written inside the innermost `scratch`.
_written: ContextVar[list[str] | None] = ContextVar("written", default=None)


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder for cut lineage: the session's own setting, or one for local tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found is None and spark.sparkContext.master.startswith("local["):
        found = "/tmp/checkpoints"
    if found is None:
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return found.rstrip("/")


def saved(df: DataFrame, narrow: bool = False, codec: str | None = None) -> DataFrame:
    """Write `df` once as parquet in the shared checkpoint folder and read it back.

    A narrow table, of ids and small values, is written to fewer files, in proportion to the partitions. `codec` is
    another one than the session's.
    """
    spark = df.sparkSession
    if narrow:
        df = df.coalesce(max(1, int(spark.conf.get("spark.sql.shuffle.partitions")) // NARROW))
    path = f"{checkpoint_dir(spark)}/{PREFIX}{uuid.uuid4().hex}"
    if (mine := _written.get()) is not None:
        mine.append(path)
    df.write.parquet(path, compression=codec)
    return spark.read.schema(df.schema).parquet(path)


def _folders(df: DataFrame) -> set[str]:
    """The folders of `saved` that a frame reads."""
    roots = {f.rpartition("/")[0] for f in df.inputFiles()}
    return {r for r in roots if f"/{PREFIX}" in r}


def _delete(spark: SparkSession, folder: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def alone(spark: SparkSession, make: Callable[[], DataFrame]) -> DataFrame:
    """The frame that `make` returns, written; what was written on the way to it goes at once."""
    with scratch(spark) as keep:
        return keep(saved(make()))


#: Whether the shuffle files of a query go with the query, and not when the driver happens to collect its garbage.
BRIEF = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def brief_shuffles(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the queries run inside the block are deleted as each one ends; a frame is run once here."""
    before = spark.conf.get(BRIEF, None)
    spark.conf.set(BRIEF, "true")
    try:
        yield
    finally:
        spark.conf.unset(BRIEF) if before is None else spark.conf.set(BRIEF, before)


def released(*frames: DataFrame) -> None:
    """Delete what `saved` has written, once nothing reads it any more."""
    for df in frames:
        for folder in _folders(df):
            _delete(df.sparkSession, folder)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables written by `saved` inside the block go when it ends, also if it fails, but for those that `keep` names."""
    mine: list[str] = []
    token = _written.set(mine)
    kept: set[str] = set()

    def keep(df: DataFrame) -> DataFrame:
        kept.update(f.rpartition("/")[2] for f in _folders(df))
        return df

    try:
        yield keep
    finally:
        _written.reset(token)
        outer = _written.get()
        for path in mine:
            if path.rpartition("/")[2] not in kept:
                _delete(spark, path)
            elif outer is not None:
                outer.append(path)
