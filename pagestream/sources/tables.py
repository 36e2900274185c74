"""Given tables with declared schemas, and plain readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the schema is declared, so no file is opened to plan the query."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temp views of all given tables, for the SQL surface."""
    for name in SCHEMAS:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """Text files, one row a line, with the file they come from."""
    return spark.read.text(path).withColumn("file", F.input_file_name())


def read_table(spark: SparkSession, path: str, fmt: str, schema: str, **options: str) -> DataFrame:
    """csv, json, orc or parquet with a declared schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def write_table(df: DataFrame, path: str, fmt: str = "parquet", by: tuple[str, ...] = (), mode: str = "errorifexists", **options: str) -> None:
    """Write in any of the formats, optionally in one folder per value of `by`."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_by_domain(df: DataFrame, path: str, buckets: int = 1024, mode: str = "errorifexists") -> None:
    """Parquet in folders of a domain bucket, for pruning by domain at any number of domains."""
    bucketed = df.withColumn("bucket", F.pmod(F.xxhash64("domain"), F.lit(buckets)))
    bucketed.repartition("bucket").sortWithinPartitions("bucket", "domain").write.mode(mode).partitionBy("bucket").parquet(path)


def write_plain_text(df: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Extracted texts as JSON lines of (page_id, text)."""
    df.select("page_id", "text").write.mode(mode).json(path)
