"""The given tables, by explicit schema where a method relies on it, and index tables on storage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
POINT_SCHEMA = "pid LONG, x DOUBLE, y DOUBLE, txt STRING"
QUERY_SCHEMA = "qid INT, x_lo DOUBLE, x_hi DOUBLE, y_lo DOUBLE, y_hi DOUBLE, pattern STRING, tau INT"
EDGE_SCHEMA = "n1 LONG, n2 LONG, len LONG, edge_no LONG"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Points from Parquet, CSV (with header) or JSON lines."""
    return spark.read.schema(POINT_SCHEMA).option("header", True).format(fmt).load(path)


def read_queries(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.schema(QUERY_SCHEMA).option("header", True).format(fmt).load(path)


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.schema(EDGE_SCHEMA).option("header", True).format(fmt).load(path)


def write_index(df: DataFrame, path: str, partition: list[str] | None = None, sort: list[str] | None = None) -> None:
    """An index table: partitioned in directories, sorted inside its files so that footers prune."""
    if sort:
        df = df.sortWithinPartitions(*(partition or []), *sort)
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition) if partition else writer).parquet(path)
