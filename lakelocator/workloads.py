"""The experiment workloads on lakes made from the given tables. Each lake and index is built once for a scale folder."""

from __future__ import annotations

import hashlib
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, costs
from .functions import pick
from .index import build, store
from .index.keys import encode
from .index.lookup import Locator, MetadataCache
from .index.segments import BuildOptions
from .plans.planner import Planner
from .sources.lake import LAKES, open_lake, scratch_root, write_lake

_made: dict[tuple, object] = {}


def home(spark: SparkSession, sf_dir: str) -> str:
    return f"{scratch_root(spark)}/lakes-{hashlib.md5(sf_dir.encode()).hexdigest()[:8]}-{spark.sparkContext.applicationId}"


def lake_root(spark: SparkSession, sf_dir: str, name: str, where: str | None = None) -> str:
    """The lake's folder, written on first use; `where` keeps rows of a first wave only."""
    key = ("lake", spark.sparkContext.applicationId, sf_dir, name, where)
    if key not in _made:
        root = f"{home(spark, sf_dir)}/{name}" + (f"-{hashlib.md5(where.encode()).hexdigest()[:6]}" if where else "")
        df = spark.read.parquet(f"{sf_dir}/{LAKES[name].table}.parquet")
        write_lake(df.where(where) if where else df, LAKES[name], root)
        _made[key] = root
    return _made[key]


def lake(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return open_lake(spark, lake_root(spark, sf_dir, name), fmt=LAKES[name].fmt)


def index(spark: SparkSession, sf_dir: str, name: str, column: str, expr: str | None = None, opts: BuildOptions = BuildOptions()) -> store.IndexHandle:
    key = ("index", spark.sparkContext.applicationId, sf_dir, name, column, expr, opts)
    if key not in _made:
        root = f"{home(spark, sf_dir)}/index-{name}-{hashlib.md5(repr((expr, opts)).encode()).hexdigest()[:8]}"
        _made[key] = build.build_index(spark, lake_root(spark, sf_dir, name), column, root, opts, expr, LAKES[name].fmt)
    return _made[key]


def planner(spark: SparkSession, sf_dir: str, name: str, columns: list[str], opts: BuildOptions = BuildOptions()) -> Planner:
    return Planner(spark, lake(spark, sf_dir, name), {c: index(spark, sf_dir, name, c, opts=opts).root for c in columns})


def kv_table(spark: SparkSession, sf_dir: str, name: str, column: str) -> str:
    """A table name of this application and scale folder alone: what an earlier one left in the warehouse is not in the way."""
    own = hashlib.md5(f"{sf_dir} {spark.sparkContext.applicationId}".encode()).hexdigest()[:10]
    return f"kv_{name}_{column}_{own}"


def registry(spark: SparkSession, h: store.IndexHandle) -> DataFrame:
    return spark.createDataFrame(list(store.read_registry(h.root, h.column, None).items()), "file_id int, path string")


def labels_of(path: str) -> str:
    return "/".join(p for p in path.split("/")[:-1] if "=" in p)


def decoded(spark: SparkSession, h: store.IndexHandle) -> DataFrame:
    """(key, n_files, labels) as the written index has them."""
    names = {i: labels_of(p) for i, p in store.read_registry(h.root, h.column, None).items()}
    pairs = build.posting_frame(spark, h).select("key", F.explode("files").alias("file_id"))
    if h.opts.posting_codec == "names":
        pairs = pairs.select("key", F.col("file_id").alias("label"))
    else:
        pairs = pairs.join(F.broadcast(spark.createDataFrame(list(names.items()), "file_id int, label string")), "file_id")
    return pairs.groupBy("key").agg(F.count("*").alias("n_files"), F.array_join(F.sort_array(F.collect_set("label")), ",").alias("labels"))


def located(spark: SparkSession, h: store.IndexHandle, keys: list, **how) -> DataFrame:
    """(key, label) of lookups one by one."""
    at = Locator(h.root, h.column, **how)
    rows = [(k, labels_of(f)) for k in keys for f in at.locate(k).files]
    return spark.createDataFrame(rows, f"key {h.kind}, label string")


def point_latency(spark: SparkSession, sf_dir: str, name: str, column: str, mode: str, k: int = 10) -> tuple[DataFrame, float]:
    """Rows of k picked values by equality, one query each, and the mean seconds. mode: index, kv, scan or catalog."""
    df = lake(spark, sf_dir, name)
    values = pick(df, column, k)
    own = planner(spark, sf_dir, name, [column]) if mode == "index" else None
    if mode == "kv":
        h, table = index(spark, sf_dir, name, column), kv_table(spark, sf_dir, name, column)
        baselines.kv_build(build.posting_frame(spark, h).select("key", "files"), table)
        names = store.read_registry(h.root, h.column, None)
    if mode == "catalog":
        baselines.register_lake(spark, f"cat_{name}", lake_root(spark, sf_dir, name))
    rows, spent = [], 0.0
    for v in values:
        began = time.perf_counter()
        if mode == "index":
            q = own.point_query(column, v)
        elif mode == "kv":
            from .sources.lake import open_files

            got = baselines.kv_locate(spark, table, [encode(v, df.schema[column].dataType)]).collect()
            q = open_files(spark, df.schema, h.lake, [names[i] for r in got for i in r.files]).where(F.col(column) == v)
        elif mode == "catalog":
            q = baselines.catalog_scan(spark, f"cat_{name}", column, [v])
        else:
            q = baselines.scan(df, column, [v])
        rows += q.select(df.columns).collect()
        spent += time.perf_counter() - began
    return spark.createDataFrame(rows, df.schema), spent / max(1, len(values))


def locate_latency(spark: SparkSession, sf_dir: str, name: str, column: str, mode: str, k: int = 10) -> float:
    """Mean seconds to find the files of a value: kv, or index with no, root or all metadata cached."""
    h = index(spark, sf_dir, name, column)
    df = lake(spark, sf_dir, name)
    keys = [encode(v, df.schema[column].dataType) for v in pick(df, column, k)]
    if mode == "kv":
        table = kv_table(spark, sf_dir, name, column)
        if not spark.catalog.tableExists(table):
            baselines.kv_build(build.posting_frame(spark, h).select("key", "files"), table)
        run = lambda key: baselines.kv_locate(spark, table, [key]).collect()
    else:
        at = Locator(h.root, column, {"none": None, "root": MetadataCache(True, False), "all": MetadataCache(True, True)}[mode])
        run = at.locate
    run(keys[0])
    began = time.perf_counter()
    for key in keys:
        run(key)
    return (time.perf_counter() - began) / len(keys)


def build_compare(spark: SparkSession, sf_dir: str, name: str, column: str) -> DataFrame:
    """(mode, seconds, objects, bytes, root_bytes, overhead) of our index and of the key-value index."""
    root = lake_root(spark, sf_dir, name)
    total = costs.lake_bytes(lake(spark, sf_dir, name))
    began = time.perf_counter()
    h = build.build_index(spark, root, column, f"{home(spark, sf_dir)}/timed-{time.time_ns()}", fmt=LAKES[name].fmt)
    ours, r = time.perf_counter() - began, costs.size_report(h)
    began = time.perf_counter()
    files = build.lake_files(lake(spark, sf_dir, name))
    folded = build.collect_postings(lake(spark, sf_dir, name), F.col(column), build.registry_frame(spark, dict(enumerate(files.values(), 1))), len(files))
    timed = kv_table(spark, sf_dir, "timed", column)
    baselines.kv_build(folded, timed)
    kv = time.perf_counter() - began
    names = spark.table(timed).inputFiles()
    size = spark.table(timed).select(F.col("_metadata.file_path").alias("p"), F.col("_metadata.file_size").alias("s")).distinct().agg(F.sum("s")).first()[0]
    rows = [("index", ours, len(h.rows), r["segment_bytes"], r["root_bytes"], (r["segment_bytes"] + r["root_bytes"]) / total), ("kv", kv, len(names), size, 0, size / total)]
    return spark.createDataFrame(rows, "mode string, seconds double, objects int, bytes long, root_bytes int, overhead double")


def point_writes(spark: SparkSession, sf_dir: str, name: str, column: str, batch: int = 500) -> DataFrame:
    """(mode, seconds, writes, seconds_each) of building our index and of putting its postings one by one, in batches, into
    an embedded key-value store: d point writes, as a store without bulk load takes them."""
    import sqlite3
    import tempfile

    root = lake_root(spark, sf_dir, name)
    began = time.perf_counter()
    h = build.build_index(spark, root, column, f"{home(spark, sf_dir)}/timed-{time.time_ns()}", fmt=LAKES[name].fmt)
    ours = time.perf_counter() - began
    with tempfile.NamedTemporaryFile(suffix=".kv") as f:  # on the driver only: what stands in for the store's one node
        con = sqlite3.connect(f.name)
        con.execute("create table kv (k primary key, v) without rowid")
        began, n = time.perf_counter(), 0
        for r in build.posting_frame(spark, h).select("key", "files").toLocalIterator():
            con.execute("insert or replace into kv values (?, ?)", (r.key, repr(r.files)))
            n += 1
            if n % batch == 0:
                con.commit()
        con.commit()
        theirs = time.perf_counter() - began
        con.close()
    return spark.createDataFrame([("index", ours, len(h.rows), ours / max(n, 1)), ("point_writes", theirs, n, theirs / max(n, 1))], "mode string, seconds double, writes long, seconds_each double")


def absent_keys(h: store.IndexHandle) -> dict[str, object]:
    """One absent key of each kind that the index allows, from its own borders (long keys with gaps)."""
    from .index.segments import read_segment

    first = [k for k, _ in read_segment(f"{h.folder}/{h.rows[0].segment}")]
    out = {"below": first[0] - 1, "above": int(h.rows[-1].max_key) + 1}
    per = h.opts.block_values
    for i, (a, b) in enumerate(zip(first, first[1:], strict=False)):
        if b - a > 1:
            out.setdefault("block_gap" if (i + 1) % per == 0 else "in_block", a + 1)
    for a, b in zip(h.rows, h.rows[1:], strict=False):
        if int(b.min_key) - int(a.max_key) > 1:
            out.setdefault("segment_gap", int(a.max_key) + 1)
    return out
