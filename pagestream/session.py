"""Session helpers: a local builder for tests and benches, and package shipping for clusters."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parent

#: Runtime settings the engine prefers; all of them may be set on a running session.
RUNTIME = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.execution.arrow.pyspark.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    # ranks up to 1,000 are limited before the shuffle (support thresholds of 1,000 documents)
    "spark.sql.optimizer.windowGroupLimitThreshold": "2048",
}


def local_session(cores: int | str = "*", partitions: int = 8, memory: str = "8g", **more: str) -> SparkSession:
    """A local session with the engine's settings; clusters bring their own session."""
    builder = (
        SparkSession.builder.master(f"local[{cores}]")
        .appName("pagestream")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", str(partitions))
    )
    for key, value in {**RUNTIME, **more}.items():
        builder = builder.config(key, value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def prepare(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package, also where executors have no copy of it.

    Nothing is shipped when the workers inherit a path that holds the package already. Arrow batches are kept small, and
    a union does not claim the partitioning of its parts: with adaptive plans, which deal the parts unlike, groups of it break up.
    """
    for key, value in (("spark.sql.unionOutputPartitioning", "false"), ("spark.sql.execution.arrow.maxRecordsPerBatch", "1000"), ("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))):
        spark.conf.set(key, value)
    inherited = [os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)]
    if any(p and Path(p).resolve() == ROOT.parent for p in inherited):
        return spark
    context = spark.sparkContext
    if not getattr(context, "_pagestream_shipped", False):
        target = Path(tempfile.mkdtemp()) / "pagestream_pkg.zip"
        with zipfile.ZipFile(target, "w") as archive:
            for path in sorted(ROOT.rglob("*.py")):
                archive.write(path, path.relative_to(ROOT.parent))
        context.addPyFile(str(target))
        context._pagestream_shipped = True
    return spark
