"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import store
from .index.store import IndexHandle

#: Dollars for a TB and year: fixed values, list prices of the comparison. Upkeep, request fees and compression are left out.
PRICES = {"vm_kv": 16164, "managed_kv": 2925, "object_store": 276}


def scan_cost(n_files: int, c_r: float = 1.0) -> float:
    return c_r * n_files


def index_cost(hits: int, c_r: float = 1.0, index_reads: int = 3) -> float:
    return c_r * (hits + index_reads)


def speedup(n_files: int, hits: int, index_reads: int = 3) -> float:
    """Above 1 the index pays; the break-even is at hits + index_reads files."""
    return n_files / (hits + index_reads)


def money(n_bytes: float, kind: str) -> float:
    """Dollars a year."""
    return n_bytes / 1e12 * PRICES[kind]


def size_report(h: IndexHandle) -> dict:
    return {"segments": len(h.rows), "segment_bytes": sum(r.bytes for r in h.rows), "root_bytes": len(store.directory_bytes(h)), "n_values": sum(r.n_values for r in h.rows)}


def storage_overhead(h: IndexHandle, lake_bytes: int) -> float:
    r = size_report(h)
    return (r["segment_bytes"] + r["root_bytes"]) / lake_bytes


def lake_bytes(lake: DataFrame) -> int:
    return lake.select(F.col("_metadata.file_path").alias("p"), F.col("_metadata.file_size").alias("s")).distinct().agg(F.sum("s")).first()[0] or 0


def hit_set_quality(got: set, truth: set) -> tuple[float, float]:
    """Precision and recall."""
    both = len(got & truth)
    return (both / len(got) if got else 1.0), (both / len(truth) if truth else 1.0)


def bloom_fpr(levels: list[str]) -> float:
    """Share of absent keys, within a block's borders, that still cost a block read."""
    asked = [x for x in levels if x in ("block", "bloom")]
    return asked.count("block") / len(asked) if asked else 0.0


def predicted_speedup(postings: DataFrame, n_files: int) -> DataFrame:
    """(key, hits, predicted) for every key."""
    hits = F.size("files")
    return postings.select("key", hits.cast("long").alias("hits"), F.round(F.lit(float(n_files)) / (hits + 3), 6).alias("predicted"))


def money_table(df: DataFrame, by: str, text: str) -> DataFrame:
    """(by, store, n_bytes, per_tb_year, per_year): what the UTF-8 bytes of each group's texts cost in each store."""
    prices = df.sparkSession.createDataFrame([(k, float(p)) for k, p in PRICES.items()], "store string, per_tb_year double")
    sizes = df.groupBy(by).agg(F.coalesce(F.sum(F.octet_length(text).cast("long")), F.lit(0)).alias("n_bytes"))
    return sizes.crossJoin(F.broadcast(prices)).select(by, "store", "n_bytes", "per_tb_year", (F.col("n_bytes") / F.lit(1e12) * F.col("per_tb_year")).alias("per_year"))
