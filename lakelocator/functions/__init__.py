"""Functions for SQL and DataFrames: a lookup as a table function, keys for the tests' picks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..index.lookup import Locator
from ..index.store import IndexHandle
from ..sources.storage import RangeReader


def pick(df: DataFrame, column: str, k: int = 10, seed: int = 42) -> list:
    """The k distinct values with the least md5 of value and seed."""
    rows = df.select(column).where(F.col(column).isNotNull()).distinct().orderBy(F.md5(F.concat(F.col(column).cast("string"), F.lit(str(seed)))), column).limit(k)
    return [r[0] for r in rows.collect()]


def joined(c: Column) -> Column:
    """A list as one sorted, comma-joined string."""
    return F.array_join(F.sort_array(F.array_distinct(c)), ",")


def register_locate(spark: SparkSession, root: str, column: str, name: str = "locate") -> None:
    """SQL: select * from locate(key)."""

    @udtf(returnType="file string, level string")
    class Locate:
        def eval(self, key):
            got = Locator(root, column).locate(key)
            for f in got.files:
                yield f, got.level

    spark.udtf.register(name, Locate)


def register_block_table(spark: SparkSession, h: IndexHandle, name: str = "block_table") -> None:
    """SQL: select * from block_table(segment number), the borders and sizes of the segment's blocks."""
    root, column, generation = h.root, h.column, h.generation

    @udtf(returnType=f"block long, lo {h.kind}, hi {h.kind}, n_values long, offset long, length long")
    class Blocks:
        def __init__(self):
            self.at = Locator(root, column, generation=generation)
            self.handle = self.at.handle(RangeReader())

        def eval(self, segment):
            t = self.at.table(self.handle, segment, RangeReader())
            yield from zip(range(len(t.mins)), t.mins, t.maxs, t.counts, t.offsets, t.lengths, strict=True)

    spark.udtf.register(name, Blocks)
