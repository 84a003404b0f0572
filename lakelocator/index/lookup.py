"""Lookups: a directory read, a block-table read, a block read, all from the driver and counted."""

from __future__ import annotations

from bisect import bisect_left
from collections import OrderedDict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.storage import LookupTrace, RangeReader
from . import bloom, store
from .keys import hashes, order
from .segments import BlockTable, FooterTable


@dataclass
class LookupResult:
    """level: block (found, or searched in vain), block_gap, segment_gap, bloom, or all (a posting too long to list)."""

    found: bool
    files: list[str]
    level: str
    trace: LookupTrace


@dataclass
class MetadataCache:
    """Directories and block tables of lookups, by generation, least recently used out beyond max_bytes. With `charged` a
    lookup that finds one here counts the read which it would make without a cache."""

    root: bool = True
    tables: bool = False
    max_bytes: int = 256 << 20
    charged: bool = False
    items: OrderedDict = field(default_factory=OrderedDict)
    used: int = 0

    def get(self, level: str, key, load, trace: LookupTrace):
        if not getattr(self, level):
            return load()[0]
        if (level, key) not in self.items:
            value, size = load()
            self.items[level, key] = (value, size)
            self.used += size
            while self.used > self.max_bytes and len(self.items) > 1:
                self.used -= self.items.popitem(last=False)[1][1]
        elif self.charged:
            trace.count("root" if level == "root" else "table", self.items[level, key][1])
        self.items.move_to_end((level, key))
        return self.items[level, key][0]


NO_CACHE = MetadataCache(False, False)


class Locator:
    """Lookups in the index of a column at a root. use_directory and use_blocks switch the ablations."""

    def __init__(self, root: str, column: str, cache: MetadataCache | None = None, use_directory: bool = True, use_blocks: bool = True, generation: int | None = None):
        self.root, self.column, self.cache = root, column, cache or NO_CACHE
        self.use_directory, self.use_blocks = use_directory, use_blocks
        self.generation = generation or max(store.generations(root, column))

    def handle(self, reader: RangeReader) -> store.IndexHandle:
        def load():
            before = reader.trace.bytes
            h = store.load(self.root, self.column, reader, self.generation)
            return h, reader.trace.bytes - before

        return self.cache.get("root", (self.root, self.column, self.generation), load, reader.trace)

    def table(self, h: store.IndexHandle, i: int, reader: RangeReader) -> BlockTable:
        r = h.rows[i]

        def load():
            inline = h.opts.bloom_layout == "inline" and r.bloom_bytes
            data = reader.read("table", f"{h.folder}/{r.segment}", r.table_offset, r.table_length + (r.bloom_bytes if inline else 0))
            if h.opts.container == "parquet":
                return FooterTable.of_footer(data, r.bytes, h.kind), len(data)
            return BlockTable.of(data[: r.table_length], data[r.table_length :] if inline else b""), len(data)

        return self.cache.get("tables", (self.root, self.column, r.segment), load, reader.trace)

    def block(self, h: store.IndexHandle, i: int, t: BlockTable, b: int, reader: RangeReader) -> tuple[list, list]:
        return t.decode(b, reader.read("block", f"{h.folder}/{h.rows[i].segment}", t.offsets[b], t.lengths[b]))

    def locate(self, key) -> LookupResult:
        """The hit set of an encoded key."""
        reader = RangeReader()
        h = self.handle(reader)
        asked = [i] if (i := h.find_segment(key)) is not None else []
        if not self.use_directory:
            asked = range(len(h.rows))
        level = "segment_gap"
        for i in asked:
            got = self._in_segment(h, i, key, reader)
            if isinstance(got, str):
                level = got if level == "segment_gap" or got == "block" else level
                continue
            return self._resolved(h, got, reader)
        return LookupResult(False, [], level, reader.trace)

    def _in_segment(self, h, i: int, key, reader: RangeReader):
        r, t = h.rows[i], self.table(h, i, reader)
        blocks = range(len(t.mins)) if not self.use_blocks else [b] if (b := t.block_for(key)) is not None else []
        if not blocks:
            return "block_gap"
        if r.bloom_bytes and self.use_blocks:
            hashed = hashes([key], h.kind)
            if t.bloom:
                maybe = bloom.might_contain(hashed, t.bloom)
            else:  # one lane of the filter, 32 bytes
                at = bloom.lane_offset(hashed, r.bloom_bytes)
                maybe = bloom.in_lane(hashed, reader.read("table", f"{h.folder}/{r.segment}", r.bloom_offset + at, bloom.LANE))
            if not maybe:
                return "bloom"
        for b in blocks:
            keys, postings = self.block(h, i, t, b, reader)
            at = bisect_left(keys, order(key), key=order)
            if at < len(keys) and order(keys[at]) == order(key):
                return [postings[at]]
        return "block"

    def _resolved(self, h, got: list, reader: RangeReader) -> LookupResult:
        posting = got[0]
        if posting is None:
            return LookupResult(True, list(store.read_registry(self.root, self.column, None, reader).values()), "all", reader.trace)
        files = posting if h.opts.posting_codec == "names" else list(store.read_registry(self.root, self.column, posting, reader).values())
        return LookupResult(True, sorted(files), "block", reader.trace)

    def locate_many(self, keys: list) -> dict:
        """Hit sets of many keys: every touched block is read once."""
        reader, out = RangeReader(), {}
        h = self.handle(reader)
        by: dict[tuple[int, int], list] = {}
        for k in sorted(set(keys), key=order):
            i = h.find_segment(k)
            b = self.table(h, i, reader).block_for(k) if i is not None else None
            if b is not None:
                by.setdefault((i, b), []).append(k)
        for (i, b), own in by.items():
            t = self.table(h, i, reader)
            found = dict(zip(*self.block(h, i, t, b, reader), strict=True))
            out |= {k: found[k] for k in own if k in found}
        return {k: self._resolved(h, [p], reader).files for k, p in out.items()}

    def locate_range(self, low, high, max_reads: int | None = None) -> list[str] | None:
        """Files with a key in the closed range; segments and blocks are in order, so both ends are bisected. None, before
        any block is read, where it would take more than max_reads."""
        reader, ids = RangeReader(), set()
        h = self.handle(reader)
        segments = h.segments_for(low, high)
        if max_reads is not None and len(segments) > max_reads:
            return None
        todo = [(i, t, b) for i in segments for t in [self.table(h, i, reader)] for b in t.run_for(low, high)]
        if max_reads is not None and len(todo) > max_reads:
            return None
        for i, t, b in todo:
            for k, p in zip(*self.block(h, i, t, b, reader), strict=True):
                if (low is None or order(low) <= order(k)) and (high is None or order(k) <= order(high)):
                    if p is None:
                        return self._resolved(h, [None], reader).files
                    ids |= set(p)
        return self._resolved(h, [sorted(ids)], reader).files if ids else []


def absent_ranges(spark: SparkSession, h: store.IndexHandle, most: int = 4096) -> DataFrame:
    """(first, last) of runs of absent long keys between the least and the greatest key, `most` keys long at most: a task
    for each segment reads its keys in order, from the greatest of the segment before on."""
    folder, rows = h.folder, [(r.segment, int(h.rows[i - 1].max_key) if i else None) for i, r in enumerate(h.rows)]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from .segments import opened_block, segment_blocks

        for batch in batches:
            for segment, last in zip(*batch.to_pydict().values(), strict=True):
                for block in segment_blocks(f"{folder}/{segment}"):
                    keys = opened_block(block)[0].to_numpy()
                    keys = keys if last is None else np.insert(keys, 0, last)
                    at, last = np.flatnonzero(np.diff(keys) > 1), int(keys[-1])
                    for a, b in zip((keys[at] + 1).tolist(), keys[at + 1].tolist(), strict=True):
                        for i in range(a, b, most * 1024):
                            firsts = np.arange(i, min(b, i + most * 1024), most, np.int64)
                            yield pa.record_batch([pa.array(firsts), pa.array(np.minimum(firsts + most, b) - 1)], names=["first", "last"])

    names = spark.createDataFrame(spark.sparkContext.parallelize(rows, max(1, len(rows))), "segment string, before long")
    return names.mapInArrow(run, "first long, last long")


def locate_each(spark: SparkSession, h: store.IndexHandle, ranges: DataFrame) -> DataFrame:
    """(key, level, found, reads) of a lookup of every key of the given (first, last), one by one. A task keeps the directory
    and the block tables; their reads are counted as without a cache."""
    root, column, generation, parts = h.root, h.column, h.generation, int(spark.conf.get("spark.sql.shuffle.partitions"))

    def run(batches):
        import pyarrow as pa

        at, names = Locator(root, column, MetadataCache(True, True, charged=True), generation=generation), ["key", "level", "found", "reads"]
        made = lambda rows: pa.record_batch([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), (pa.int64(), pa.string(), pa.bool_(), pa.int64()), strict=True)], names=names)
        rows = []
        for b in batches:
            for first, last in zip(b.column("first").to_pylist(), b.column("last").to_pylist(), strict=True):
                for k in range(first, last + 1):
                    got = at.locate(k)
                    rows.append((k, got.level, got.found, got.trace.total))
                if len(rows) >= 4096:
                    yield made(rows)
                    rows = []
        if rows:
            yield made(rows)

    return ranges.repartitionByRange(parts, "first").mapInArrow(run, "key long, level string, found boolean, reads long")


def locate_frame(spark: SparkSession, h: store.IndexHandle, keys: DataFrame) -> DataFrame:
    """(key, files) for a frame of keys, in one distributed pass over the segments those keys touch; Spark broadcasts the
    keys if it measures them as small."""
    from .build import posting_frame

    return posting_frame(spark, h).join(keys.select("key").distinct(), "key").select("key", F.col("files"))
