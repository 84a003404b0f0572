"""Posting codecs and offset codecs: how the file ids of a key, and the places of blocks, are kept."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def varints(values: list[int]) -> bytes:
    out = bytearray()
    for v in values:
        while v > 127:
            out.append(v & 127 | 128)
            v >>= 7
        out.append(v)
    return bytes(out)


def unvarints(data: bytes) -> list[int]:
    out, v, shift = [], 0, 0
    for b in data:
        v |= (b & 127) << shift
        shift += 7
        if b < 128:
            out.append(v)
            v = shift = 0
    return out


def list_parts(files: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets, from 0, of a list array; a null list is empty."""
    off = files.offsets.to_numpy().astype(np.int64)
    return files.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]].astype(np.int64), off - off[0]


def binary_of(data: np.ndarray, off: np.ndarray, valid: pa.Array) -> pa.Array:
    out = pa.Array.from_buffers(pa.large_binary(), len(off) - 1, [None, pa.py_buffer(off.astype(np.int64)), pa.py_buffer(data)])
    return pc.if_else(valid, out, pa.scalar(None, pa.large_binary())).cast(pa.binary())


def encode_lists(files: pa.ListArray, codec: str) -> pa.Array:
    """The postings of a block at once; ids and delta on whole buffers."""
    enc = POSTINGS[codec][0]
    if codec not in ("ids", "delta"):
        return pa.array([None if p is None else enc(p) for p in files.to_pylist()], pa.binary())
    ids, off = list_parts(files)
    if codec == "ids":
        return binary_of(ids.astype(np.int32).view(np.uint8), off * 4, files.is_valid())
    gap = ids.copy()
    gap[1:] -= ids[:-1]
    first = off[:-1][np.diff(off) > 0]
    gap[first] = ids[first]
    width = 1 + sum((gap >> (7 * k) > 0).astype(np.int64) for k in range(1, 5))
    at = np.concatenate([[0], np.cumsum(width)])
    data = np.zeros(at[-1], np.uint8)
    for k in range(5):
        has = width > k
        data[at[:-1][has] + k] = (gap[has] >> (7 * k)) & 127 | np.where(width[has] > k + 1, 128, 0)
    return binary_of(data, at[off], files.is_valid())


def decode_lists(col: pa.Array, codec: str) -> pa.ListArray:
    """Postings of a block as lists of ids."""
    dec = POSTINGS[codec][1]
    if codec != "delta" or not len(col):
        return pa.array([None if p is None else dec(p) for p in col.to_pylist()], pa.list_(pa.int32()))
    col = col.cast(pa.large_binary())
    off = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = np.frombuffer(col.buffers()[2] or b"", np.uint8)[off[0] : off[-1]].astype(np.int64)
    off = off - off[0]
    last = data < 128
    ends = np.concatenate([[0], np.cumsum(last)])  # values before each byte
    starts = np.concatenate([[0], np.flatnonzero(last) + 1])[:-1]
    place = np.arange(len(data)) - starts[ends[:-1]] if len(data) else data
    gap = np.add.reduceat((data & 127) << (7 * place), starts) if len(data) else data
    lists = ends[off]
    total = np.concatenate([[0], np.cumsum(gap)])
    ids = total[1:] - np.repeat(total[lists[:-1]], np.diff(lists))
    out = pa.ListArray.from_arrays(pa.array(lists, pa.int32()), pa.array(ids, pa.int32()))
    return pc.if_else(col.is_valid(), out, pa.scalar(None, out.type))


def gaps(ids: list[int]) -> bytes:
    return varints([b - a for a, b in zip([0, *ids[:-1]], ids, strict=True)])


def ungaps(data: bytes) -> list[int]:
    return np.cumsum(unvarints(data)).tolist()


def bitmap(ids: list[int]) -> bytes:
    bits = np.zeros(max(ids, default=0) + 1, np.uint8)
    bits[ids] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def unbitmap(data: bytes) -> list[int]:
    return np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little")).tolist()


#: name -> (encode sorted ids, decode)
POSTINGS = {"ids": (lambda x: np.array(x, np.int32).tobytes(), lambda b: np.frombuffer(b, np.int32).tolist()), "delta": (gaps, ungaps), "bitmap": (bitmap, unbitmap)}
