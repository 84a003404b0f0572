"""Incremental refresh: new postings find their segments, those alone are merged, rewritten and published."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.lake import lake_files
from . import store
from .build import collect_postings, order_postings, posting_frame, registry_frame, release, sorted_rows, write_segments
from .keys import key_column


#: Batches whose names a generation remembers; an older one that comes again still finds all its files registered.
REMEMBERED = 100


@dataclass
class RefreshReport:
    delta_pairs: int
    touched: int
    n_segments: int
    rewritten_bytes: int
    split: int
    generation: int
    seconds: float = 0.0

    def locality(self) -> float:
        """Touched segments of all."""
        return self.touched / self.n_segments if self.n_segments else 0.0


def ranges(spark: SparkSession, h: store.IndexHandle) -> DataFrame:
    """(lo, hi, segment): half-open, without holes; null is no bound."""
    mins = h.mins()
    rows = [(None if i == 0 else k, mins[i + 1] if i + 1 < len(mins) else None, r.segment) for i, (k, r) in enumerate(zip(mins, h.rows, strict=True))]
    return spark.createDataFrame(rows, f"lo {h.kind}, hi {h.kind}, segment string")


def label_delta(delta: DataFrame, h: store.IndexHandle, strategy: str = "bisect") -> DataFrame:
    """delta (key, ...) with its segment. bnlj: range join with the broadcast borders. bisect: binary search in them, for
    many segments. asof: union with the borders and the last border at or before each key, ordered within hash-free range
    partitions by a window; for tests and small borders."""
    spark = delta.sparkSession
    if strategy == "bnlj":
        return delta.join(F.broadcast(ranges(spark, h)), F.expr("(lo is null or key >= lo) and (hi is null or key < hi)")).drop("lo", "hi")
    names, mins = [r.segment for r in h.rows], h.mins()
    if strategy == "bisect":
        kind = {"long": np.int64, "double": np.float64}.get(h.kind, object)

        @F.pandas_udf("string")
        def segment_of(keys: pd.Series) -> pd.Series:
            at = np.searchsorted(np.array(mins, kind), keys.to_numpy(kind), "right") - 1  # NaN is above all
            return pd.Series(np.array(names, object)[np.maximum(at, 0)])

        return delta.withColumn("segment", segment_of("key"))
    borders = spark.createDataFrame([(k, n) for k, n in zip(mins, names, strict=True)], f"key {h.kind}, border string")
    both = delta.withColumn("border", F.lit(None).cast("string")).withColumn("own", F.lit(True)).unionByName(borders.withColumn("own", F.lit(False)), allowMissingColumns=True)
    last = F.last("border", ignorenulls=True).over(Window.orderBy("key", "own").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("segment", F.coalesce(last, F.lit(names[0]))).where("own").drop("own", "border")


def unregistered_files(files: list[str], h: store.IndexHandle) -> list[str]:
    known = set(store.read_registry(h.root, h.column, None).values())
    return [f for f in files if f not in known]


def refresh_index(spark: SparkSession, h: store.IndexHandle, new: DataFrame, strategy: str = "bisect", batch: str | None = None, publish: str = "versioned") -> tuple[store.IndexHandle, RefreshReport]:
    """Takes in the files that the scan `new` has and the registry lacks. The same files or batch again change nothing.
    Keys above the greatest border go to the last segment; a segment over twice its target is cut in order. publish:
    versioned keeps the generations before, for lookups that are under way; replace leaves the new one alone, so that a
    lookup that began before may find its segments gone."""
    began, files = time.perf_counter(), lake_files(new)
    paths = unregistered_files(list(files), h)
    if not paths or (batch and batch in h.batches):
        return h, RefreshReport(0, 0, len(h.rows), 0, 0, h.generation)
    first = h.n_files + 1
    ids = dict(enumerate(paths, first))
    scan = spark.read.schema(h.schema).format(h.fmt).option("header", "true").option("basePath", h.lake).load(paths)
    t = scan.select(F.expr(h.expr)).schema[0].dataType
    delta = collect_postings(scan, key_column(F.expr(h.expr), t), registry_frame(spark, {i: files[p] for i, p in ids.items()}), len(ids), replace(h.opts, max_posting=0)).persist()
    generation = h.generation + 1
    kind = h.rows[0].kind if h.rows else {"bigint": "long", "string": "string", "double": "double"}[delta.schema["key"].dataType.simpleString()]
    if not h.rows:  # nothing indexed yet: a build
        ordered = order_postings(delta, h.opts)
        rows = write_segments(ordered, h.column, kind, h.folder, generation, h.opts, ids)
        release(ordered)
        keep, touched, old_bytes = [], [], 0
    else:
        labelled = label_delta(delta, h, strategy).persist()
        touched = [r[0] for r in labelled.select("segment").distinct().collect()]
        # names turn into ids as they are read: in a join one side or the other would be broadcast, from the driver
        known = store.read_registry(h.root, h.column, None)
        old = posting_frame(spark, h, touched, {p: i for i, p in known.items()})
        merged = old.unionByName(labelled.select("key", "files", "segment"))
        gone_all = F.max(F.col("files").isNull().cast("int")) == 1
        merged = merged.groupBy("segment", "key").agg(F.when(gone_all, F.lit(None)).otherwise(F.sort_array(F.array_distinct(F.flatten(F.collect_list("files"))))).alias("files"))
        if h.opts.max_posting:
            merged = merged.withColumn("files", F.when(F.size("files") <= h.opts.max_posting, F.col("files")))
        place = F.broadcast(spark.createDataFrame([(s, i) for i, s in enumerate(touched)], "segment string, part int"))
        ordered = merged.join(place, "segment").repartition(len(touched), "part").sortWithinPartitions("part", "key")
        target = max(1, sum(r.n_values for r in h.rows) // len(h.rows))
        rows = write_segments(ordered, h.column, kind, h.folder, generation, h.opts, known | ids, int(target * h.opts.split_factor))
        keep = [r for r in h.rows if r.segment not in touched]
        labelled.unpersist()
    report = RefreshReport(delta.count(), len(touched), len(h.rows), sum(r.bytes for r in rows), len(rows) - len(touched), generation, time.perf_counter() - began)
    store.write_registry(h.root, h.column, first, paths)
    out = replace(h, generation=generation, rows=sorted_rows(keep + rows), n_files=h.n_files + len(paths), batches=[*h.batches, *([batch] if batch else [])][-REMEMBERED:])
    delta.unpersist()
    store.publish(out)
    if publish == "replace":
        store.gc_generations(out)
    return out, report


def drop_files(spark: SparkSession, h: store.IndexHandle, files: list[str]) -> store.IndexHandle:
    """Takes erased files out of all postings; keys without a file go. Only segments that name them are rewritten. The ids
    to drop are a relation, joined with the postings' ids: their number is not bounded by what a plan can hold."""
    known = store.read_registry(h.root, h.column, None)
    erased = set(files)
    names = h.opts.posting_codec == "names"
    gone = [(p if names else i,) for i, p in known.items() if p in erased]
    if not gone:
        return h
    ids = spark.createDataFrame(gone, "id string" if names else "id int")
    listed = lambda segments: posting_frame(spark, h, segments).select("key", "segment", F.explode_outer("files").alias("id"))
    touched = [r[0] for r in listed(None).join(ids, "id", "left_semi").select("segment").distinct().collect()]
    if not touched:
        return h
    left = listed(touched).join(ids, "id", "left_anti")
    if names:
        back = spark.createDataFrame([(p, i) for i, p in known.items()], "id string, i int")
        left = left.join(back, "id", "left").select("key", "segment", F.col("i").alias("id"))
    kept = left.groupBy("segment", "key").agg(F.when(F.count("id") > 0, F.sort_array(F.collect_list("id"))).alias("files"))
    place = F.broadcast(spark.createDataFrame([(s, i) for i, s in enumerate(touched)], "segment string, part int"))
    ordered = kept.join(place, "segment").repartition(len(touched), "part").sortWithinPartitions("part", "key")
    rows = write_segments(ordered, h.column, h.kind, h.folder, h.generation + 1, h.opts, known)
    return store.publish(replace(h, generation=h.generation + 1, rows=sorted_rows([r for r in h.rows if r.segment not in touched] + rows)))
