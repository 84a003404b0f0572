"""Binary segments: blocks of sorted postings, a block table, an optional Bloom section and a fixed tail."""

from __future__ import annotations

import io
import json
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import asdict, dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq

from ..sources.storage import RangeReader, open_object
from . import bloom
from .codecs import POSTINGS, decode_lists, encode_lists, unvarints, varints
from .keys import ARROW, hashes, order, parsed, printed

MAGIC, TAIL = b"LLSEG01\0", 64


@dataclass(frozen=True)
class BuildOptions:
    n_segments: int = 8
    target_segment_bytes: int = 0  # if given, the number of segments follows the size of the postings
    block_values: int = 1000
    block_bytes: int = 10 << 20
    container: str = "binary"  # or parquet
    split: str = "sampled"  # or exact: borders at equal ranks
    posting_codec: str = "delta"  # ids, delta, bitmap or names
    offset_codec: str = "delta"  # or plain
    compression: str = "zstd"
    bloom_fpp: float = 0.0
    bloom_layout: str = "split"  # inline: the whole filter comes with the block table
    max_posting: int = 0  # longer postings become the ALL marker
    assume_unique: bool = False  # no fold; a key that comes twice fails the build
    split_factor: float = 2.0


@dataclass(frozen=True)
class DirectoryRow:
    column: str
    kind: str
    min_key: str
    max_key: str
    segment: str
    generation: int
    n_values: int
    n_blocks: int
    bytes: int
    table_offset: int
    table_length: int
    bloom_offset: int
    bloom_bytes: int


DIRECTORY_SCHEMA = "column string, kind string, min_key string, max_key string, segment string, generation int, n_values long, n_blocks int, bytes long, table_offset long, table_length long, bloom_offset long, bloom_bytes int"


def encode_block(keys: pa.Array | list, postings: pa.ListArray | list, kind: str, opts: BuildOptions, names: dict[int, str] | None = None) -> bytes:
    """One self-contained block. A posting of None is the ALL marker."""
    if opts.compression not in ("zstd", "lz4", "none"):
        raise ValueError(f"blocks are compressed by zstd, lz4 or none, not {opts.compression}")
    keys = pa.array(keys, ARROW[kind]) if isinstance(keys, list) else keys
    postings = pa.array(postings, pa.list_(pa.int32())) if isinstance(postings, list) else postings
    if opts.posting_codec == "names":
        col = pa.array([None if p is None else [names[i] for i in p] for p in postings.to_pylist()], pa.list_(pa.string()))
    else:
        col = encode_lists(postings, opts.posting_codec)
    sink = pa.BufferOutputStream()
    batch = pa.record_batch([keys, col], names=["key", opts.posting_codec])
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression=None if opts.compression == "none" else opts.compression)) as w:
        w.write_batch(batch)
    body = sink.getvalue().to_pybytes()
    return body + struct.pack("<I", zlib.crc32(body))


class Postings:
    """The postings of a block, each decoded when it is asked for."""

    def __init__(self, col: pa.Array, codec: str):
        self.col, self.read = col, POSTINGS[codec][1] if codec != "names" else lambda x: x

    def __len__(self) -> int:
        return len(self.col)

    def __getitem__(self, i: int):
        x = self.col[i].as_py()
        return None if x is None else self.read(x)

    def __iter__(self):
        return (self[i] for i in range(len(self)))


def opened_block(data: bytes) -> tuple[pa.Array, pa.Array, str]:
    """Keys, encoded postings and codec of a block."""
    if zlib.crc32(data[:-4]) != struct.unpack("<I", data[-4:])[0]:
        raise ValueError("block checksum")
    t = pa.ipc.open_stream(data[:-4]).read_all()
    return t.column(0).combine_chunks(), t.column(1).combine_chunks(), t.column_names[1]


def decode_block(data: bytes) -> tuple[list, Postings]:
    """Keys and postings: lists of ids, or of names under the names codec."""
    keys, col, codec = opened_block(data)
    return keys.to_pylist(), Postings(col, codec)


class SegmentWriter:
    """Streams one segment to its object: a block goes out when it is full, what stays are the borders of the blocks."""

    def __init__(self, column: str, kind: str, generation: int, opts: BuildOptions, folder: str, names: dict[int, str] | None = None):
        self.column, self.kind, self.generation, self.opts, self.names = column, kind, generation, opts, names
        self.name = f"segment-{generation:06d}-{uuid.uuid4().hex}"  # attempts never share a name
        self.sink, self.last = open_object(f"{folder}/{self.name}"), None
        self.borders, self.parts, self.count, self.open_bytes, self.size, self.hashes = [], [], 0, 0, 0, []

    def add(self, key, posting: list | None) -> None:
        self.extend(pa.array([key], ARROW[self.kind]), pa.array([posting], pa.list_(pa.int32())))

    def extend(self, keys: pa.Array, files: pa.ListArray) -> None:
        """Rows in order of their keys."""
        width = 24 if self.kind != "string" else pc.add(pc.binary_length(keys), 16).to_numpy(zero_copy_only=False)
        total = np.cumsum(width + 4 * pc.fill_null(pc.list_value_length(files), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at, n = 0, len(keys)
        while at < n:
            before = total[at - 1] if at else 0
            full = int(np.searchsorted(total, before + self.opts.block_bytes - self.open_bytes)) + 1
            end = min(n, at + self.opts.block_values - self.count, full)
            self.parts.append((keys[at:end], files[at:end]))
            self.count, self.open_bytes, at = self.count + end - at, self.open_bytes + int(total[end - 1] - before), end
            if self.count >= self.opts.block_values or self.open_bytes >= self.opts.block_bytes:
                self.close_block()

    def close_block(self) -> None:
        if self.count:
            keys, files = (pa.concat_arrays([p[i] for p in self.parts]) for i in (0, 1))
            first, last = keys[0].as_py(), keys[-1].as_py()
            twice = pc.equal(keys[1:], keys[:-1])
            if pc.any(twice).as_py() or (self.last is not None and self.last == first):
                again = first if self.last == first else keys[pc.index(twice, True).as_py()].as_py()
                raise ValueError(f"{self.column}: key {again!r} comes twice; it is not unique")
            data = encode_block(keys, files, self.kind, self.opts, self.names)
            self.borders.append((printed(first), printed(last), self.size, len(data), len(keys)))
            self.sink.write(data)
            self.size, self.last = self.size + len(data), last
            if self.opts.bloom_fpp:
                self.hashes.append(hashes(keys.to_pylist(), self.kind))
            self.parts, self.count, self.open_bytes = [], 0, 0

    def finish(self) -> DirectoryRow:
        self.close_block()
        lengths = [b[3] for b in self.borders]
        places = {"lengths": varints(lengths).hex()} if self.opts.offset_codec == "delta" else {"offsets": [b[2] for b in self.borders], "ends": [b[2] + b[3] for b in self.borders]}
        table = json.dumps({"kind": self.kind, "min": [b[0] for b in self.borders], "max": [b[1] for b in self.borders], "n": [b[4] for b in self.borders], **places}).encode()
        filt = bloom.build(np.concatenate(self.hashes), self.opts.bloom_fpp) if self.hashes else b""
        at = self.size
        tail = struct.pack("<8sQQQQ", MAGIC, at, len(table), at + len(table), len(filt))
        tail = tail.ljust(TAIL - 4, b"\0") + struct.pack("<I", zlib.crc32(tail))
        self.sink.write(table + filt + tail)
        self.sink.close()
        size = at + len(table) + len(filt) + len(tail)
        return DirectoryRow(self.column, self.kind, self.borders[0][0], self.borders[-1][1], self.name, self.generation, sum(b[4] for b in self.borders), len(self.borders), size, at, len(table), at + len(table), len(filt))


def writing(column: str, kind: str, folder: str, generation: int, opts: BuildOptions, names: dict[int, str] | None, most: int):
    """Sorted (part, key, files) batches to segments; a row for each. A part of more than `most` values is cut."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, part, n, rows = None, None, 0, []
        for b in batches:
            if not b.num_rows:
                continue
            parts = b.column("part").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(parts)) + 1).tolist(), b.num_rows]
            for i, j in zip(cuts, cuts[1:], strict=False):
                while i < j:
                    if writer is None or parts[i] != part or (most and n >= most):
                        if writer:
                            rows.append(writer.finish())
                        writer, part, n = SegmentWriter(column, kind, generation, opts, folder, names), parts[i], 0
                    end = min(j, i + most - n) if most else j
                    writer.extend(b.column("key").slice(i, end - i), b.column("files").slice(i, end - i))
                    n, i = n + end - i, end
        if writer:
            rows.append(writer.finish())
        if rows:
            yield pa.RecordBatch.from_pylist([asdict(r) for r in rows], pa.schema([(f, {"n_blocks": pa.int32(), "generation": pa.int32(), "bloom_bytes": pa.int32()}.get(f, pa.int64() if f in ("n_values", "bytes", "table_offset", "table_length", "bloom_offset") else pa.string())) for f in DirectoryRow.__dataclass_fields__]))

    return run


@dataclass
class BlockTable:
    kind: str
    mins: list
    maxs: list
    offsets: list[int]
    lengths: list[int]
    counts: list[int]
    bloom: bytes = b""

    @classmethod
    def of(cls, data: bytes, filt: bytes = b"") -> BlockTable:
        x = json.loads(data)
        if "lengths" in x:
            lengths = unvarints(bytes.fromhex(x["lengths"]))
            offsets = [sum(lengths[:i]) for i in range(len(lengths))] if len(lengths) < 64 else prefix(lengths)
        else:
            offsets, lengths = x["offsets"], [e - o for o, e in zip(x["offsets"], x["ends"], strict=True)]
        return cls(x["kind"], [parsed(k, x["kind"]) for k in x["min"]], [parsed(k, x["kind"]) for k in x["max"]], offsets, lengths, x["n"], filt)

    def decode(self, b: int, data: bytes) -> tuple[list, list]:
        return decode_block(data)

    def block_for(self, key) -> int | None:
        """The one block whose borders hold the key."""
        from bisect import bisect_right

        i = bisect_right(self.mins, order(key), key=order) - 1
        return i if i >= 0 and order(key) <= order(self.maxs[i]) else None

    def run_for(self, low, high) -> range:
        from bisect import bisect_left, bisect_right

        first = 0 if low is None else bisect_left(self.maxs, order(low), key=order)
        return range(first, len(self.mins) if high is None else bisect_right(self.mins, order(high), key=order))


class Fragment(io.RawIOBase):
    """A file of which some byte ranges are known."""

    def __init__(self, size: int, parts: list[tuple[int, bytes]]):
        self.size, self.parts, self.at = size, parts, 0

    def readable(self) -> bool:
        return True

    def seekable(self) -> bool:
        return True

    def seek(self, offset: int, whence: int = 0) -> int:
        self.at = offset + (0, self.at, self.size)[whence]
        return self.at

    def tell(self) -> int:
        return self.at

    def read(self, n: int = -1) -> bytes:
        n = self.size - self.at if n is None or n < 0 else min(n, self.size - self.at)
        for start, data in self.parts:
            if start <= self.at and self.at + n <= start + len(data):
                out = data[self.at - start : self.at - start + n]
                self.at += n
                return out
            if start + len(data) == self.size and self.at < start:  # the reader asks for more of the end than the footer
                out = bytes(start - self.at) + data if self.at + n == self.size else b""
                if out:
                    self.at += n
                    return out
        raise ValueError(f"bytes {self.at} to {self.at + n} were not read")


@dataclass
class FooterTable(BlockTable):
    """The footer of a Parquet segment as its block table: row groups are the blocks, their statistics the borders."""

    footer: bytes = b""
    size: int = 0

    @classmethod
    def of_footer(cls, footer: bytes, size: int, kind: str) -> FooterTable:
        meta = pq.ParquetFile(Fragment(size, [(size - len(footer), footer)])).metadata
        mins, maxs, offsets, lengths, counts = [], [], [], [], []
        for i in range(meta.num_row_groups):
            g = meta.row_group(i)
            columns = [g.column(c) for c in range(g.num_columns)]
            start = min(c.dictionary_page_offset if c.dictionary_page_offset else c.data_page_offset for c in columns)
            key = next(c for c in columns if c.path_in_schema == "key").statistics
            mins.append(key.min)
            maxs.append(key.max)
            offsets.append(start)
            lengths.append(sum(c.total_compressed_size for c in columns))
            counts.append(g.num_rows)
        return cls(kind, mins, maxs, offsets, lengths, counts, b"", footer, size)

    def decode(self, b: int, data: bytes) -> tuple[list, list]:
        parts = [(self.size - len(self.footer), self.footer), (self.offsets[b], data)]
        t = pq.ParquetFile(Fragment(self.size, parts), pre_buffer=False).read_row_group(b, use_threads=False)
        return t.column("key").to_pylist(), t.column("files").to_pylist()


def footer_place(path: str, size: int) -> tuple[int, int]:
    """(offset, length) of a Parquet file's footer and its tail."""
    tail = RangeReader().read("table", path, size - 8, 8)
    if tail[4:] != b"PAR1":
        raise ValueError(f"{path} does not end as Parquet does")
    n = int.from_bytes(tail[:4], "little") + 8
    return size - n, n


def prefix(lengths: list[int]) -> list[int]:
    out, at = [], 0
    for n in lengths:
        out.append(at)
        at += n
    return out


def segment_blocks(path: str) -> Iterator[bytes]:
    """The blocks of a segment, from its tail on."""
    data = RangeReader().read("block", path)
    _, at, n, _, _ = struct.unpack("<8sQQQQ", data[-TAIL:][:40])
    table = BlockTable.of(data[at : at + n])
    for o, size in zip(table.offsets, table.lengths, strict=True):
        yield data[o : o + size]


def read_segment(path: str) -> Iterator[tuple]:
    """All (key, posting) of a segment."""
    for block in segment_blocks(path):
        yield from zip(*decode_block(block), strict=True)


def numbering(ids: dict[str, int]):
    """Postings of names to those of their ids, in the same order. A name without an id is an error."""
    names, numbers = pa.array(list(ids), pa.string()), pa.array(list(ids.values()), pa.int32())

    def run(postings: pa.ListArray) -> pa.ListArray:
        flat = postings.flatten()  # without what a slice or a null hides
        at = pc.index_in(flat, names)
        if at.null_count:
            raise ValueError(f"{flat.filter(at.is_null())[0].as_py()} is not in the registry")
        ends = np.cumsum(pc.fill_null(pc.list_value_length(postings), 0).to_numpy(zero_copy_only=False), dtype=np.int32)
        return pa.ListArray.from_arrays(pa.array(np.append(np.int32(0), ends)), numbers.take(at), mask=postings.is_null())

    return run


def read_arrays(path: str) -> Iterator[tuple[pa.Array, pa.Array]]:
    """Keys and postings, block by block, as arrays."""
    for block in segment_blocks(path):
        keys, col, codec = opened_block(block)
        yield keys, col if codec == "names" else decode_lists(col, codec)
