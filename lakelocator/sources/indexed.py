"""A Python data source over an indexed lake: equality and IN on the indexed column prune the files, for SQL and DataFrames.

A frame of this source keeps the files that the first query's filters left. It is for one query; `indexed` gives a fresh one.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, In, InputPartition
from pyspark.sql.types import StructType

from ..index import store
from ..index.keys import encode
from ..index.lookup import Locator
from .storage import at

PUSHDOWN = "spark.sql.python.filterPushdown.enabled"


@dataclass
class File(InputPartition):
    path: str


class IndexedReader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.root, self.column = schema, options["root"], options["column"]
        self.keys: list | None = None

    def pushFilters(self, filters: list) -> Iterator:
        """Takes what equality the index can answer; Spark still applies every filter to the rows."""
        for f in filters:
            if isinstance(f, (EqualTo, In)) and f.attribute == (self.column,):
                values = {encode(v, self.schema[self.column].dataType) for v in (f.value if isinstance(f, In) else [f.value]) if v is not None}
                self.keys = sorted(values if self.keys is None else values & set(self.keys))
            yield f

    def partitions(self) -> list[File]:
        paths = store.read_registry(self.root, self.column, None)
        if self.keys is None:
            return [File(p) for p in paths.values()]
        found = Locator(self.root, self.column).locate_many(self.keys)
        return [File(p) for p in sorted({p for x in found.values() for p in x})] or [File("")]

    def read(self, partition: File) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        want = to_arrow_schema(self.schema)
        if not partition.path:
            yield from pa.Table.from_batches([], want).to_batches()
            return
        f, p = at(partition.path)
        table = pq.ParquetFile(f.open_input_file(p)).read()
        labels = dict(part.split("=", 1) for part in partition.path.split("/")[:-1] if "=" in part)
        columns = [table.column(x.name) if x.name in table.column_names else pa.array([labels[x.name]] * table.num_rows) for x in want]
        yield from pa.table([c.cast(x.type) for c, x in zip(columns, want, strict=True)], schema=want).to_batches()


class IndexedLake(DataSource):
    """Options: root and column of an index."""

    @classmethod
    def name(cls) -> str:
        return "indexed_lake"

    def schema(self) -> StructType:
        return store.load(self.options["root"], self.options["column"]).schema

    def reader(self, schema: StructType) -> IndexedReader:
        return IndexedReader(schema, self.options)


def indexed(spark: SparkSession, root: str, column: str) -> DataFrame:
    """A fresh frame over the indexed lake, for one query."""
    spark.conf.set(PUSHDOWN, "true")
    spark.dataSource.register(IndexedLake)
    return spark.read.format("indexed_lake").option("root", root).option("column", column).load()
