"""Shared parts of the text operators: reading, Arrow batches, folds, names of columns."""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from pagestream.session import prepare
from pagestream.storage import checkpoint_dir, released, saved, scratch

__all__ = ["BATCH_BYTES", "BATCH_ROWS", "LOWER", "SPACE", "bounded", "checkpoint_dir", "fold", "kept", "map_batches", "map_stream", "released", "saved", "scratch", "strings_of", "table", "texts_of", "unused"]

#: The white space of the contracts: space and the five ASCII controls from tab to carriage return.
SPACE = b" \t\n\x0b\x0c\r"
#: Bytes with A-Z lower-cased; other bytes, so also other letters of UTF-8 text, stay.
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
#: Limits of an Arrow batch, so that a few very long texts do not fill a worker.
BATCH_ROWS, BATCH_BYTES = 1_000, 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The named parquet table under `sf_dir`, read by Spark so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bounded(spark: SparkSession) -> SparkSession:
    """Keep Arrow batches small and let workers import the package."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return prepare(spark)


def texts_of(batch: pa.RecordBatch | pa.Table, column: str = "text") -> list[bytes]:
    """UTF-8 bytes of a string column; a null is the empty text."""
    return [x or b"" for x in batch.column(column).cast(pa.binary()).to_pylist()]


def strings_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    """Strings of a column; a null is the empty text."""
    return [x or "" for x in batch.column(column).to_pylist()]


#: What the operator that runs in this Python worker keeps over its tasks, by the operator's name.
_kept: dict[str, dict] = {}


def kept(operator: str) -> dict:
    """What `operator` keeps in this worker over its tasks; what any other one has kept goes."""
    if operator not in _kept:
        _kept.clear()
        _kept[operator] = {}
        _give_back()
    return _kept[operator]


#: The C library's way to give free memory back, where it has one.
_trim = getattr(ctypes.CDLL(None), "malloc_trim", None) if sys.platform == "linux" else None


def _give_back() -> None:
    """Free memory, which Arrow and the C library hold on to, goes back to the system."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def map_stream(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str | StructType, operator: str = "") -> DataFrame:
    """`df.mapInArrow(run, schema)` in workers that hold nothing of other operators.

    Workers outlive their tasks, and an executor's memory has to hold them beside its heap.
    """

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept(operator)
        try:
            yield from run(batches)
        finally:
            _give_back()

    return df.mapInArrow(task, schema)


def map_batches(df: DataFrame, fn: Callable[[pa.RecordBatch], dict], schema: str, arrow: pa.Schema, operator: str = "") -> DataFrame:
    """Apply `fn` to every Arrow batch; it returns columns by name, in the layout of `arrow`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield pa.RecordBatch.from_pydict(fn(batch), schema=arrow)

    bounded(df.sparkSession)
    return map_stream(df, run, schema, operator)


def fold(doc_id: str = "doc_id", folds: int = 5) -> Column:
    """crc32 of the id as text, modulo `folds`; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % folds


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with underscores in front until no column of `df` has it, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out
