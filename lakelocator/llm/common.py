"""What the operators share: staging, whole groups from sorted batches, gapless ranks, components."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Words of the query contracts: runs of anything but ASCII white space.
SPACE = "\\x20\\x09-\\x0D"
WORD = f"[^{SPACE}]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Where it is unset, a temporary one in local mode;
    on a cluster that is an error, as each executor would write to a disk of its own."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if not found:
        now = sc._jsc.sc().getCheckpointDir()
        found = now.get() if now.isDefined() else None
    if not found:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="llm-stage-")
        sc.setCheckpointDir(found)
    return found.rstrip("/")


#: Shuffle files go when the job that wrote a table ends, not when the driver next collects garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_written: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """A new folder in the shared one. What is not removed before goes when the driver's process ends."""
    path = f"{shared_dir(spark)}/llm-{uuid.uuid4().hex}"
    if not _written:
        atexit.register(sweep)
    _written.append((spark, path))
    return path


def staged(df: DataFrame) -> DataFrame:
    """df written as Parquet to the shared folder and read again: lineage is cut, lost executors cost a re-read."""
    spark, path = df.sparkSession, shared_folder(df.sparkSession)
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def remove(spark: SparkSession, *paths: str) -> None:
    for path in paths:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        _written[:] = [x for x in _written if x[1] != path]


def discard(*frames: DataFrame) -> None:
    """Delete what staged() wrote, once nothing reads it any more."""
    for df in frames:
        if path := getattr(df, "_staged_path", None):
            remove(df.sparkSession, path)


def sweep() -> None:
    """Removes what is left; where the session has ended already, what is on a local disk."""
    for spark, path in list(_written):
        if spark.sparkContext._jsc is None:
            if path.startswith(("/", "file:/")):
                shutil.rmtree(path.removeprefix("file:").replace("//", "/"), ignore_errors=True)
        else:
            remove(spark, path)


def give_back() -> None:
    """Returns freed memory to the system, where the C library can: a Python worker lives on from task to task."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def free_name(df: DataFrame, name: str) -> str:
    """The name, with as many underscores behind it as it takes that no column of df is called so."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def named(df: DataFrame) -> list[Column]:
    """All columns of df, whatever they are called."""
    return [F.col("`" + c.replace("`", "``") + "`") for c in df.columns]


def row_numbers(df: DataFrame, key: str, salt: str, name: str) -> DataFrame:
    """Adds a number from 0 without gaps to the rows of each key. Rows are numbered apart by salt and shifted by the counts of
    the salts before, so that no task gets all rows of a key."""
    w = Window.partitionBy(key).orderBy(salt)
    offsets = df.groupBy(key, salt).agg(F.count("*").alias("_n")).select(key, salt, (F.sum("_n").over(w) - F.col("_n")).alias("_offset"))
    place = F.row_number().over(Window.partitionBy(key, salt).orderBy(salt)) - 1
    return df.withColumn("_place", place).join(offsets, [key, salt]).withColumn(name, F.col("_offset") + F.col("_place")).drop("_place", "_offset")


def whole_groups(batches: Iterable[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables of whole groups from batches sorted by keys (never null); what may go on in the next batch waits."""
    held: list[pa.Table] = []

    def marks(t: pa.Table) -> list[np.ndarray]:
        return [t.column(k).to_numpy() for k in keys]

    last = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b])
        cols = marks(t)
        first = tuple(c[0] for c in cols)
        if held and first != last:
            yield pa.concat_tables(held)
            held = []
        change = np.zeros(t.num_rows - 1, bool)
        for c in cols:
            change |= c[1:] != c[:-1]
        cut = int(np.flatnonzero(change)[-1]) + 1 if change.any() else 0
        if cut:
            yield pa.concat_tables([*held, t.slice(0, cut)])
            held = []
        held.append(t.slice(cut))
        last = tuple(c[-1] for c in cols)
    if held:
        yield pa.concat_tables(held)


def group_bounds(cols: list[np.ndarray]) -> np.ndarray:
    """Starts of the groups of equal neighbours, and the length."""
    n = len(cols[0])
    change = np.zeros(max(n - 1, 0), bool)
    for c in cols:
        change |= c[1:] != c[:-1]
    return np.concatenate([[0], np.flatnonzero(change) + 1, [n]]) if n else np.array([0])


def slots(df: DataFrame, group: list[str], order: list[str], name: str, buckets: int = 256) -> DataFrame:
    """Adds a rank from 0 without gaps within group. Each group is cut in hash buckets, which are ranked apart and
    shifted by the sums of the buckets before them: no task gets a whole group. df should be staged."""
    x = df.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    w = Window.partitionBy(*group).orderBy("_bucket")
    counts = x.groupBy(*group, "_bucket").agg(F.count("*").alias("_n"))
    offsets = counts.withColumn("_offset", F.sum("_n").over(w) - F.col("_n")).drop("_n")
    rank = F.row_number().over(Window.partitionBy(*group, "_bucket").orderBy(*order)) - 1
    return x.withColumn("_rank", rank).join(offsets, [*group, "_bucket"]).withColumn(name, F.col("_offset") + F.col("_rank")).drop("_bucket", "_rank", "_offset")


def local_forest(batches: Iterable[pa.RecordBatch], most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) of a partition, thinned to a forest with the same components. Edges are held and thinned together, so
    that what many of them say alike comes out once; a forest of more than so many edges goes out, and a new one begins."""
    x, y, new = np.zeros(0, np.int64), np.zeros(0, np.int64), []

    def thinned() -> tuple[np.ndarray, np.ndarray]:
        a, b = (np.concatenate([old, *[n[i] for n in new]]) for i, old in ((0, x), (1, y)))
        ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = smallest_labels(len(ids), at[: len(a)], at[len(a) :])
        keep = root != np.arange(len(ids))
        return ids[root[keep]], ids[keep]

    for batch in batches:
        if batch.num_rows:
            new.append((batch.column("a").to_numpy(), batch.column("b").to_numpy()))
        if sum(len(n[0]) for n in new) > max(most // 4, len(x)):
            (x, y), new = thinned(), []
            if len(x) > most:
                yield pa.record_batch({"a": x, "b": y})
                x, y = x[:0], y[:0]
    x, y = thinned()
    for i in range(0, len(x), 1 << 16):
        yield pa.record_batch({"a": x[i : i + (1 << 16)], "b": y[i : i + (1 << 16)]})


def smallest_labels(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For each of n nodes the least node of its component, with edges a-b."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        while (up := label[label]).tobytes() != label.tobytes():
            label = up
        more = label[a] != label[b]
        a, b = a[more], b[more]
    return label


def components(edges: DataFrame) -> DataFrame:
    """(v, root) for each node of edges (a, b): root is the least node of v's component.

    Contraction: each node takes its least neighbour, chains are halved, edges between the new nodes stay; every round
    works on aggregates (least neighbour), so a hub's edges are combined before the shuffle. Loops until no edge is left.
    """
    schema = "a long, b long"
    left = staged(edges.where("a <> b").selectExpr("least(a, b) a", "greatest(a, b) b").mapInArrow(local_forest, schema).distinct())
    total = None
    while not left.isEmpty():
        pairs = left.unionByName(left.selectExpr("b a", "a b"))
        up = staged(pairs.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("p")).select("v", F.least("v", "p").alias("p")))
        for _ in range(2):  # halve the chains
            above = up.select(F.col("v").alias("p"), F.col("p").alias("pp"))
            old, up = up, staged(up.join(above, "p", "left").select("v", F.coalesce("pp", "p").alias("p")))
            discard(old)
        if total is None:
            total = up
        else:
            old, total = total, staged(total.join(up.select(F.col("v").alias("p"), F.col("p").alias("pp")), "p", "left").select("v", F.coalesce("pp", "p").alias("p")))
            discard(old)
        to = lambda c: up.select(F.col("v").alias(c), F.col("p").alias(f"p{c}"))
        nxt = left.join(to("a"), "a").join(to("b"), "b").where("pa <> pb").selectExpr("least(pa, pb) a", "greatest(pa, pb) b")
        old, left = left, staged(nxt.mapInArrow(local_forest, schema).distinct())
        discard(old)
    if total is None:
        return left.selectExpr("a v", "b root")
    return total.selectExpr("v", "p root")
