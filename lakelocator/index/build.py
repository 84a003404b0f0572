"""Bulk build: pairs of key and file, folded, ordered, cut into segments, and the directory that the writers' rows make."""

from __future__ import annotations

from dataclasses import replace

from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.lake import lake_files
from ..sources.storage import RangeReader, at
from . import store
from .keys import key_column, kind_of, printed
from .segments import DIRECTORY_SCHEMA, BuildOptions, DirectoryRow, FooterTable, footer_place, writing

#: Registry rows up to which paths become ids by a broadcast; beyond it by a shuffled join.
BROADCAST_FILES = 200_000


def registry_frame(spark: SparkSession, paths: dict[int, str]) -> DataFrame:
    """(file_id, file_path) with paths as _metadata gives them."""
    return spark.createDataFrame(list(paths.items()), "file_id int, file_path string")


def emit_pairs(df: DataFrame, key: Column) -> DataFrame:
    """(key, file_path) for each row: a projection, so the scan reads the key's columns alone."""
    return df.select(key.alias("key"), F.col("_metadata.file_path").alias("file_path"))


def attach_file_ids(pairs: DataFrame, registry: DataFrame, n_files: int) -> DataFrame:
    """Ids for paths before any shuffle, where the registry may be broadcast; beyond that, pairs are folded before their
    paths are moved, so a file's rows don't meet in one task."""
    short = registry.withColumn("file_path", F.regexp_replace("file_path", "^file:/+", "/"))
    asked = pairs.withColumn("file_path", F.regexp_replace("file_path", "^file:/+", "/"))
    if n_files > BROADCAST_FILES:
        return asked.distinct().join(short, "file_path").select("key", "file_id")
    return asked.join(F.broadcast(short), "file_path").select("key", "file_id")


def fold_pairs(pairs: DataFrame, unique: bool = False) -> DataFrame:
    """(key, files): sorted distinct file ids. Null keys have no posting."""
    pairs = pairs.where("key is not null")
    if unique:
        return pairs.select("key", F.array("file_id").alias("files"))
    return pairs.groupBy("key").agg(F.sort_array(F.collect_set("file_id")).alias("files"))


def bounded_pairs(pairs: DataFrame, most: int) -> DataFrame:
    """(key, files) as by fold_pairs, with null, the ALL marker, for keys of more than `most` files: these are counted, their
    files never gathered."""
    distinct = pairs.where("key is not null").distinct()
    wide = distinct.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > most).select("key")
    listed = distinct.join(wide, "key", "left_anti").groupBy("key").agg(F.sort_array(F.collect_list("file_id")).alias("files"))
    return listed.unionByName(wide.select("key", F.lit(None).cast("array<int>").alias("files")))


def collect_postings(df: DataFrame, key: Column, registry: DataFrame, n_files: int, opts: BuildOptions = BuildOptions()) -> DataFrame:
    """The inverted index as a relation. Postings over max_posting are null, the ALL marker."""
    pairs = attach_file_ids(emit_pairs(df, key), registry, n_files)
    return bounded_pairs(pairs, opts.max_posting) if opts.max_posting else fold_pairs(pairs, opts.assume_unique)


def segments_for(postings: DataFrame, opts: BuildOptions) -> int:
    """How many segments make each about target_segment_bytes before compression."""
    width = F.length("key") + 16 if dict(postings.dtypes)["key"] == "string" else F.lit(24)
    total = postings.agg(F.sum(width + 4 * F.coalesce(F.size("files"), F.lit(0)))).first()[0] or 0
    return max(1, -(-int(total) // opts.target_segment_bytes))


def order_postings(postings: DataFrame, opts: BuildOptions) -> DataFrame:
    """(part, key, files) in key order; part is the segment. Sampled borders take one range shuffle. Exact ones rank the
    keys first: a row's rank is its place in its range partition and the counts of those before it."""
    ranged = postings.repartitionByRange(opts.n_segments, "key").sortWithinPartitions("key")
    if opts.split != "exact":
        return ranged.withColumn("part", F.spark_partition_id())
    # counts and rows must come from one shuffle: a second sampling may cut elsewhere
    kept = ranged.withColumn("p", F.spark_partition_id()).withColumn("i", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)).persist()
    counts = dict(kept.groupBy("p").count().collect())
    total = sum(counts.values())
    before, so_far = {}, 0
    for p in sorted(counts):
        before[p], so_far = so_far, so_far + counts[p]
    rows = kept.sparkSession.createDataFrame(list(before.items()) or [(0, 0)], "p int, before long")
    per = max(1, -(-total // opts.n_segments))
    ranked = kept.join(F.broadcast(rows), "p").withColumn("part", F.floor((F.col("i") + F.col("before")) / per).cast("int"))
    out = ranked.select("part", "key", "files").repartition(opts.n_segments, "part").sortWithinPartitions("part", "key")
    out._kept = kept
    return out


def release(ordered: DataFrame) -> None:
    """What order_postings keeps until its rows are written."""
    if kept := getattr(ordered, "_kept", None):
        kept.unpersist()


def write_segments(ordered: DataFrame, column: str, kind: str, folder: str, generation: int, opts: BuildOptions, names: dict[int, str] | None = None, most: int = 0) -> list[DirectoryRow]:
    """Writes all segments in one job; S rows come back."""
    if opts.container == "parquet":
        return write_parquet_segments(ordered, column, kind, folder, generation, opts)
    run = writing(column, kind, folder, generation, opts, names if opts.posting_codec == "names" else None, most)
    return [DirectoryRow(**r.asDict()) for r in ordered.select("part", "key", "files").mapInArrow(run, DIRECTORY_SCHEMA).collect()]


def write_parquet_segments(ordered: DataFrame, column: str, kind: str, folder: str, generation: int, opts: BuildOptions) -> list[DirectoryRow]:
    """Snappy Parquet written by the JVM: a row group is a block, the footer its table. The driver reads S footers."""
    name = f"parquet-{generation:06d}"
    w = ordered.select("key", "files").write.option("compression", "snappy").option("parquet.block.size", str(opts.block_bytes)).option("parquet.block.row.count.limit", str(min(opts.block_values, 2**31 - 1)))
    w.parquet(f"{folder}/{name}")
    rows = []
    f, p = at(f"{folder}/{name}")
    for info in f.get_file_info(fs.FileSelector(p)):
        if not info.base_name.endswith(".parquet"):
            continue
        segment = f"{name}/{info.base_name}"
        offset, length = footer_place(f"{folder}/{segment}", info.size)
        table = FooterTable.of_footer(RangeReader().read("table", f"{folder}/{segment}", offset, length), info.size, kind)
        if table.counts:
            rows.append(DirectoryRow(column, kind, printed(table.mins[0]), printed(table.maxs[-1]), segment, generation, sum(table.counts), len(table.counts), info.size, offset, length, 0, 0))
    return rows


def sorted_rows(rows: list[DirectoryRow]) -> list[DirectoryRow]:
    from .keys import order, parsed

    return sorted(rows, key=lambda r: order(parsed(r.min_key, r.kind)))


def build_index(spark: SparkSession, lake: str, column: str, root: str, opts: BuildOptions = BuildOptions(), expr: str | None = None, fmt: str = "parquet", df: DataFrame | None = None) -> store.IndexHandle:
    """Indexes a column, or an expression under the column's name, of the lake at that path."""
    df = spark.read.format(fmt).option("header", "true").load(lake) if df is None else df
    files = lake_files(df)
    paths = dict(enumerate(files, 1))
    t = df.select(F.expr(expr or column)).schema[0].dataType
    kind = kind_of(t)
    postings = collect_postings(df, key_column(F.expr(expr or column), t), registry_frame(spark, dict(enumerate(files.values(), 1))), len(paths), opts)
    sized = opts
    if opts.target_segment_bytes:
        postings = postings.persist()
        sized = replace(opts, n_segments=segments_for(postings, opts))
    handle = store.IndexHandle(root, column, 1, [], lake, fmt, df.schema, expr or column, len(paths), opts)
    ordered = order_postings(postings, sized)
    rows = write_segments(ordered, column, kind, handle.folder, 1, opts, paths)
    release(ordered)
    if opts.target_segment_bytes:
        postings.unpersist()
    store.write_registry(root, column, 1, list(paths.values()))
    return store.publish(replace(handle, rows=sorted_rows(rows)))


def build_indexes(spark: SparkSession, lake: str, columns: dict[str, str | None], root: str, opts: BuildOptions = BuildOptions(), fmt: str = "parquet") -> dict[str, store.IndexHandle]:
    """An index for each column under one root."""
    return {c: build_index(spark, lake, c, root, opts, e, fmt) for c, e in columns.items()}


def posting_frame(spark: SparkSession, h: store.IndexHandle, segments: list[str] | None = None, ids: dict[str, int] | None = None) -> DataFrame:
    """(key, files, segment) of the index as written, read by the executors, a task for each segment. The names come from an
    RDD, whose size Spark doesn't know: after a shuffle of them it would take the postings for as small as their names are, and
    broadcast them all in a join. ids: what postings that hold names are turned into as they are read."""
    names = [r.segment for r in h.rows] if segments is None else segments
    if h.opts.container == "parquet":
        if not names:
            return spark.createDataFrame([], T.StructType().add("key", "long").add("files", "array<int>").add("segment", "string"))
        own = F.regexp_extract("_metadata.file_path", "(parquet-[0-9]+/[^/]+)$", 1)
        return spark.read.parquet(*[f"{h.folder}/{n}" for n in names]).select("key", "files", own.alias("segment"))
    folder = h.folder
    ids = ids if h.opts.posting_codec == "names" else None
    files = "array<string>" if h.opts.posting_codec == "names" and ids is None else "array<int>"

    def run(batches):
        import pyarrow as pa

        from .segments import numbering, read_arrays

        number = numbering(ids) if ids is not None else lambda x: x
        for b in batches:
            for s in b.column("segment").to_pylist():
                for keys, postings in read_arrays(f"{folder}/{s}"):
                    postings = number(postings)
                    yield pa.record_batch([keys, postings, pa.array([s] * len(keys))], names=["key", "files", "segment"])

    rows = spark.createDataFrame(spark.sparkContext.parallelize([(n,) for n in names], max(1, min(len(names), 512))), "segment string")
    return rows.mapInArrow(run, f"key {h.kind}, files {files}, segment string")
