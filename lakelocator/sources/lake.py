"""Lakes: directories of files, cut by label expressions; their files have 1-based ids in a registry."""

from __future__ import annotations

import os
import tempfile
from dataclasses import dataclass
from urllib.parse import unquote

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class LakeSpec:
    """A table, the (directory column, SQL expression) pairs that cut it into files, and columns it has beside its own."""

    name: str
    table: str
    labels: tuple[tuple[str, str], ...]
    fmt: str = "parquet"
    adds: tuple[tuple[str, str], ...] = ()


LAKES = {
    s.name: s
    for s in (
        LakeSpec("orders_lake", "orders", (("year", "year(o_orderdate)"), ("month", "month(o_orderdate)"), ("part", "o_orderkey % 2"))),
        LakeSpec("lineitem_lake", "lineitem", (("year", "year(l_shipdate)"), ("month", "month(l_shipdate)"), ("part", "l_partkey % 2"))),
        LakeSpec("orders_fine_lake", "orders", (("year", "year(o_orderdate)"), ("month", "month(o_orderdate)"), ("part", "o_orderkey % 32"))),
        LakeSpec("lineitem_str_lake", "lineitem", (("year", "year(l_shipdate)"), ("month", "month(l_shipdate)"), ("part", "l_partkey % 16")), adds=(("strkey", "concat('ORD-', lpad(l_orderkey, 10, '0'))"),)),
        LakeSpec("events_lake", "events", (("day", "date_format(ts, 'yyyy-MM-dd')"), ("part", "event_id % 4"))),
        LakeSpec("documents_lake", "documents", (("language", "lang"), ("part", "doc_id % 8"))),
        LakeSpec("pages_lake", "pages", (("part", "page_id % 16"),)),
        LakeSpec("customer_lake", "customer", (("part", "c_custkey % 16"),)),
        LakeSpec("conversations_lake", "conversations", (("part", "conv_id % 8"),)),
        LakeSpec("conversations_scattered", "conversations", (("part", "turn % 8"),)),
        LakeSpec("part_lake", "part", (("part", "p_partkey % 8"),), "orc"),
        LakeSpec("supplier_lake", "supplier", (("part", "s_suppkey % 8"),)),
        LakeSpec("embeddings_lake", "embeddings", (("part", "vec_id % 8"),)),
        LakeSpec("labels_lake", "labels", (("part", "doc_id % 8"),)),
        LakeSpec("benchmark_lake", "benchmark", (("part", "item_id % 8"),)),
        LakeSpec("nation_lake", "nation", ()),
        LakeSpec("region_lake", "region", (), "csv"),
    )
}


def scratch_root(spark: SparkSession) -> str:
    """LAKELOCATOR_HOME or spark.checkpoint.dir, a folder shared by driver and executors. Where neither is set, a temporary
    one in local mode; on a cluster that is an error."""
    shared = os.environ.get("LAKELOCATOR_HOME") or spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that the driver and all executors share")
        global _own
        _own = _own or tempfile.mkdtemp(prefix="lakelocator-")
        shared = _own
    return shared.rstrip("/")


_own: str | None = None


def write_lake(df: DataFrame, spec: LakeSpec, root: str) -> None:
    """One file for each combination of labels. Rows of a label are brought together before the write."""
    names = [n for n, _ in spec.labels]
    out = df.withColumns({n: F.expr(e) for n, e in (*spec.adds, *spec.labels)})
    out = out.repartition(*names) if names else out.coalesce(1)
    w = out.write.format(spec.fmt).mode("append")
    (w.partitionBy(*names) if names else w).option("header", "true").save(root)


def open_lake(spark: SparkSession, root: str, schema: T.StructType | None = None, fmt: str = "parquet") -> DataFrame:
    r = spark.read.format(fmt).option("header", "true")
    return (r.schema(schema) if schema else r).load(root)


def open_files(spark: SparkSession, schema: T.StructType, base: str, paths: list[str], fmt: str = "parquet") -> DataFrame:
    """The named files alone: no listing of the lake and no inference. No path gives an empty frame."""
    if not paths:
        return spark.createDataFrame([], schema)
    return spark.read.format(fmt).schema(schema).option("header", "true").option("basePath", base).load(paths)


def with_file_identity(df: DataFrame) -> DataFrame:
    return df.select("*", F.col("_metadata.file_path").alias("file_path"), F.col("_metadata.file_size").alias("file_size"))


def label_of(path):
    """The directories below the lake's root, such as year=1998/month=10/part=1."""
    return F.regexp_extract(path, r"((?:[^/=]+=[^/]*/)+)[^/]*$", 1)


def partition_layout(df: DataFrame) -> DataFrame:
    """(label, n_rows, n_files) of a lake."""
    return df.groupBy(label_of(F.col("_metadata.file_path")).alias("label")).agg(F.count("*").alias("n_rows"), F.countDistinct("_metadata.file_path").alias("n_files"))


def lake_files(df: DataFrame) -> dict[str, str]:
    """Files of a scan, without a job: path as readers take it -> path as _metadata.file_path gives it (URL-encoded)."""
    return {unquote(p): p for p in sorted(df.inputFiles())}
