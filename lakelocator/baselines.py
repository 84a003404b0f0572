"""What the index is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .index.lookup import Locator


def scan(lake: DataFrame, column: str, values: list) -> DataFrame:
    """All files of the lake."""
    return lake.where(F.col(column).isin(*values))


def register_lake(spark: SparkSession, name: str, root: str, fmt: str = "parquet") -> None:
    spark.sql(f"drop table if exists {name}")
    spark.catalog.createTable(name, path=root, source=fmt)
    if any(f.isPartition for f in spark.catalog.listColumns(name)):
        spark.sql(f"msck repair table {name}")


def catalog_scan(spark: SparkSession, name: str, column: str, values: list) -> DataFrame:
    """The same through a catalog table over the same files."""
    return spark.table(name).where(F.col(column).isin(*values))


def kv_build(postings: DataFrame, table: str, buckets: int = 8) -> None:
    """A hash-distributed key-value table: bucketed and sorted by key, so that a lookup prunes to one bucket."""
    postings.sparkSession.sql(f"drop table if exists {table}")
    postings.write.bucketBy(buckets, "key").sortBy("key").mode("overwrite").saveAsTable(table)


def kv_locate(spark: SparkSession, table: str, keys: list) -> DataFrame:
    return spark.table(table).where(F.col("key").isin(*keys))


def flat_locate(flat: DataFrame, keys: list) -> DataFrame:
    """The inverted index as one unsorted table: every one of its files is read."""
    return flat.where(F.col("key").isin(*keys))


def without_directory(root: str, column: str) -> Locator:
    return Locator(root, column, use_directory=False)


def without_blocks(root: str, column: str) -> Locator:
    return Locator(root, column, use_blocks=False)


def stats_scan(spark: SparkSession, root: str, column: str, value, pushdown: bool = True) -> DataFrame:
    """Row groups skipped by the statistics of the format alone; each file's footer is still read."""
    spark.conf.set("spark.sql.parquet.filterPushdown", str(pushdown).lower())
    return spark.read.parquet(root).where(F.col(column) == value)


def partition_scan(lake: DataFrame, labels: dict, column: str, value) -> DataFrame:
    """The files of one partition."""
    for k, v in labels.items():
        lake = lake.where(F.col(k) == v)
    return lake.where(F.col(column) == value)
