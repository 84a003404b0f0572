"""Refresh from arriving files, and windowed reports on how fresh a lake is."""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..index import store
from ..index.refresh import refresh_index
from ..sources.lake import scratch_root
from ..sources.storage import at


def follow_lake(spark: SparkSession, root: str, column: str, checkpoint: str, max_files: int = 1000) -> store.IndexHandle:
    """Takes in all files that the lake has now, a micro-batch after the other. A batch that is delivered again finds its
    files registered and changes nothing."""
    h = store.load(root, column)
    source = spark.readStream.schema(h.schema).format(h.fmt).option("maxFilesPerTrigger", max_files).load(h.lake)

    def step(df: DataFrame, batch: int) -> None:
        raw = [r[0] for r in df.select("_metadata.file_path").distinct().collect()]
        if raw:
            from urllib.parse import unquote

            now = store.load(root, column)
            files = spark.read.schema(h.schema).format(h.fmt).option("basePath", h.lake).load([unquote(p) for p in raw])
            refresh_index(spark, now, files, batch=f"{checkpoint}#{batch}")

    source.select("*", "_metadata").writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return store.load(root, column)


def drained(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """What a streaming frame gives once all input is read, through files in the shared folder: rows don't come to the
    driver. A micro-batch that is delivered again writes the same folder; in complete mode the last one has the result."""
    spark, paths = df.sparkSession, {}
    home = f"{scratch_root(spark)}/drained-{name}-{uuid.uuid4().hex}"

    def step(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{home}/batch-{batch}")
        paths["last" if mode == "complete" else batch] = f"{home}/batch-{batch}"

    df.writeStream.queryName(name).outputMode(mode).foreachBatch(step).option("checkpointLocation", f"{home}/state").trigger(availableNow=True).start().awaitTermination()
    f, state = at(f"{home}/state")
    f.delete_dir(state)
    return spark.read.schema(df.schema).parquet(*paths.values()) if paths else spark.createDataFrame([], df.schema)


def freshness(df: DataFrame, ts: str, size: str, slide: str | None = None) -> DataFrame:
    """Rows by tumbling or sliding window."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return df.groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(df: DataFrame, by: str, ts: str, gap: str) -> DataFrame:
    return df.groupBy(by, F.session_window(ts, gap).alias("w")).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start"), "n")


def dedupe(df: DataFrame, ts: str, keys: list[str], delay: str) -> DataFrame:
    return df.withWatermark(ts, delay).dropDuplicatesWithinWatermark(keys)


def alert(df: DataFrame, watched: DataFrame, key: str) -> DataFrame:
    """Stream-static join with watched keys."""
    return df.join(watched.select(key).distinct(), key, "left_semi")


def last_seen(df: DataFrame, by: str, ts: str) -> DataFrame:
    """(by, last_us, n): for each key of a micro-batch its latest time and its rows so far, kept as state by key."""

    def step(key: tuple, frames: Iterable[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last, n = state.get if state.exists else (None, 0)
        for f in frames:
            top = int(f["us"].max())
            last, n = top if last is None else max(last, top), n + len(f)
        state.update((last, n))
        yield pd.DataFrame({by: [key[0]], "last_us": [last], "n": [n]})

    rows = df.where(F.col(by).isNotNull() & F.col(ts).isNotNull()).select(F.col(by).cast("long").alias(by), F.unix_micros(ts).alias("us"))
    return rows.groupBy(by).applyInPandasWithState(step, f"{by} long, last_us long, n long", "last_us long, n long", "append", "NoTimeout")
