"""Ordinary relational operators around the index, as thin DataFrame functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def label_counts(df: DataFrame, key: str, label: Column) -> DataFrame:
    return df.groupBy(key).agg(F.count_distinct(label).alias("n_files"), F.count("*").alias("n_rows"))


def folded(df: DataFrame, key: str, value: str) -> DataFrame:
    """Distinct values a key, by collect_set: their number and sum."""
    values = F.collect_set(value)
    return df.groupBy(key).agg(F.size(values).cast("long").alias("n"), F.aggregate(values, F.lit(0).cast("long"), lambda x, y: x + y).alias("total"))


def fanout(df: DataFrame, key: str, label: Column) -> DataFrame:
    """Rows and files a key, least, mean and most."""
    per = label_counts(df, key, label)
    return per.agg(*[f(c).alias(f"{c}_{n}") for c in ("n_rows", "n_files") for n, f in (("min", F.min), ("avg", lambda c: F.round(F.avg(c), 6)), ("max", F.max))], F.count("*").alias("n_keys"))


def wide_postings(df: DataFrame, key: str, label: Column, least: int) -> DataFrame:
    return label_counts(df, key, label).where(F.col("n_files") >= least)


def widest(df: DataFrame, key: str, label: Column, k: int) -> DataFrame:
    return label_counts(df, key, label).orderBy(F.desc("n_files"), key).limit(k)


def rank_keys(df: DataFrame, key: str, label: Column) -> DataFrame:
    """Ranks of the keys by their files. The window sorts one row a key in one task: for columns of few keys."""
    w = Window.orderBy(F.desc("n_files"))
    return label_counts(df, key, label).withColumns({"rank": F.rank().over(w), "dense": F.dense_rank().over(w), "percent": F.round(F.percent_rank().over(w), 6)})


def report(df: DataFrame, dims: list[Column], how: str) -> DataFrame:
    """Counts by rollup, cube or groupBy of up to three dimensions, with the grouping id."""
    g = getattr(df, how)(*dims)
    return g.agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n")) if how != "groupBy" else g.agg(F.count("*").alias("n"))


def pivoted(df: DataFrame, by: str, over: str, values: list[str]) -> DataFrame:
    return df.groupBy(by).pivot(over, values).count().na.fill(0)


def session_gaps(df: DataFrame, by: str, ts: str) -> DataFrame:
    w = Window.partitionBy(by).orderBy(ts)
    return df.withColumn("gap", F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.lag(ts).over(w).cast("timestamp")))


def moving(df: DataFrame, by: str, ts: str, value: str, seconds: int) -> DataFrame:
    w = Window.partitionBy(by).orderBy(F.unix_seconds(F.col(ts).cast("timestamp"))).rangeBetween(-seconds, 0)
    return df.withColumn("moving", F.round(F.sum(value).over(w), 4))


def asof_last(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """For each left row the last right value of its key at or before its time: union and a window, no range join."""
    both = left.withColumn(value, F.lit(None)).withColumn("_side", F.lit(1)).unionByName(right.select(by, ts, value).withColumn("_side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


def within(a: DataFrame, b: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of a key at most that many seconds apart: equality on key and time bucket, then the bound itself."""
    sec = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))
    left = a.withColumn("_b", F.explode(F.array(*[F.floor(sec(ts) / seconds) + d for d in (-1, 0, 1)])))
    right = b.withColumnRenamed(ts, "other_ts").withColumn("_b", F.floor(sec("other_ts") / seconds))
    return left.join(right, [key, "_b"]).where(F.abs(sec(ts) - sec("other_ts")) <= seconds).drop("_b")


def theta_join(a: DataFrame, b: DataFrame, cond: Column) -> DataFrame:
    """All pairs of rows for which any condition holds: a nested loop, over pairs of partitions if no side is small. A null condition keeps no pair."""
    return a.join(b, cond)


def assign_blocks(postings: DataFrame, per_block: int, segments: int) -> DataFrame:
    """(key, segment, block) by rank; one window over all keys, for tests and oracles."""
    n = postings.count()
    rank = F.row_number().over(Window.orderBy("key")) - 1
    per = max(1, -(-n // segments))
    return postings.withColumn("_r", rank).select("key", F.floor(F.col("_r") / per).alias("segment"), F.floor((F.col("_r") % per) / per_block).alias("block"))
