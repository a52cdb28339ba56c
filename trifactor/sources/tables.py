"""Declared schemas, readers and writers; nothing is inferred."""

from __future__ import annotations

from collections.abc import Sequence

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
    "labels": "doc_id long, quality int, toxic int",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "conversations": "conv_id long, turn long, role string, text string",
}


def read_table(spark: SparkSession, folder: str, name: str, columns: Sequence[str] | None = None, where=None) -> DataFrame:
    """A given table with its declared schema; ``columns`` and ``where`` reach the scan."""
    df = spark.read.schema(SCHEMAS[name]).parquet(f"{folder}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """CSV with a header; bad rows keep their text in ``_corrupt``."""
    return spark.read.schema(f"{schema}, _corrupt string").option("header", True).option("columnNameOfCorruptRecord", "_corrupt").csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(f"{schema}, _corrupt string").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def write_table(df: DataFrame, path: str, fmt: str = "parquet", partition_by: Sequence[str] = (), mode: str = "error") -> None:
    """Write as Parquet, ORC, CSV (with header), JSON lines or text, split by columns if asked."""
    writer = df.write.mode(mode)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if fmt == "csv":
        writer = writer.option("header", True)
    writer.format(fmt).save(path)


def write_buckets(df: DataFrame, table: str, by: str, buckets: int, path: str | None = None) -> None:
    """A saved table bucketed by a key, so that later joins on it need no exchange; below ``path``, or in the warehouse."""
    writer = df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by)
    (writer.option("path", path) if path else writer).saveAsTable(table)


def require(df: DataFrame, schema: str) -> DataFrame:
    """Check names and types on the plan alone; no job runs."""
    want = dict(df.sparkSession.createDataFrame([], schema).dtypes)
    have = dict(df.dtypes)
    missing = {k: v for k, v in want.items() if have.get(k) != v}
    if missing:
        raise TypeError(f"columns missing or of another type: {missing}")
    return df


def pseudonymise(df: DataFrame, column: str, salt: str) -> DataFrame:
    """Replace an identity by its salted SHA-256."""
    return df.withColumn(column, F.sha2(F.concat(F.lit(salt), F.col(column).cast("string")), 256))
