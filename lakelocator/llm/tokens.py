"""Words of Arrow text columns as 64-bit hashes, computed on whole buffers with numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

M1, M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
GOLDEN = np.uint64(0x9E3779B97F4A7C15)
STEP = 0x5851F42D4C957F2D  # odd, so it has an inverse modulo 2**64
SLICE = 2 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    with np.errstate(over="ignore"):
        x = x + GOLDEN
        x = (x ^ (x >> np.uint64(30))) * M1
        x = (x ^ (x >> np.uint64(27))) * M2
        return x ^ (x >> np.uint64(31))


def space_table() -> np.ndarray:
    t = np.zeros(256, bool)
    t[[0x20, *range(0x09, 0x0E)]] = True
    return t


def symbol_table() -> np.ndarray:
    """All ASCII but letters and digits: what parts the words of loosely compared text."""
    t = np.zeros(256, bool)
    t[:128] = [not chr(i).isalnum() for i in range(128)]
    return t


class WordHasher:
    """Hashes words; letters A-Z count as a-z. One object keeps its power tables between calls."""

    def __init__(self, parts: np.ndarray | None = None):
        self.parts = space_table() if parts is None else parts
        self.inside = (~self.parts).tobytes()
        self.byte = mix(np.arange(1, 257, dtype=np.uint64))
        self.byte[65:91] = self.byte[97:123]
        self.up = self.down = np.ones(0, np.uint64)
        self.room = np.empty((2, 0), np.uint64)  # kept: new memory takes as long to get as the sums to make

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            n = -(-n // 65536) * 65536  # slices differ a little
            self.room = np.empty((2, n + 1), np.uint64)
            for name, base in (("up", STEP), ("down", pow(STEP, -1, 1 << 64))):
                x = np.full(n, base, np.uint64)
                x[0] = 1
                setattr(self, name, np.multiply.accumulate(x))

    def _piece(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = len(data)
        if not n:
            return np.zeros(0, np.uint64), np.zeros(len(off), np.int64)
        self._powers(n)
        word = np.frombuffer(data.tobytes().translate(self.inside), bool)
        begin, end = word.copy(), word.copy()
        begin[1:] &= ~word[:-1]
        end[:-1] &= ~word[1:]
        edge = off[(off > 0) & (off < n)]
        begin[edge] = word[edge]
        end[edge - 1] = word[edge - 1]
        s, e = np.flatnonzero(begin), np.flatnonzero(end) + 1
        value, total = self.room[0, :n], self.room[1, : n + 1]
        np.take(self.byte, data, out=value, mode="clip")  # bytes are never out of bounds
        value *= self.up[:n]
        total[0] = 0
        np.cumsum(value, out=total[1:])
        h = (total[e] - total[s]) * self.down[s]
        return mix(h + (e - s).astype(np.uint64) * M2), np.searchsorted(s, off)

    def __call__(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of all words, and for each text boundary in off the number of words before it."""
        if len(data) <= 2 * SLICE or len(off) > 2:
            return self._piece(data, off)
        found, at = [], 0
        while at < len(data):  # one very long text: in pieces that end at a break
            to = min(at + SLICE, len(data))
            while to < len(data) and not (gap := np.flatnonzero(self.parts[data[at:to]])).size:
                to = min(to + SLICE, len(data))
            if to < len(data):
                to = at + int(gap[-1]) + 1
            found.append(self._piece(data[at:to], np.array([0, to - at]))[0])
            at = to
        h = np.concatenate(found)
        return h, np.array([0, len(h)])


def text_buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets of a string column; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
    if col.null_count:
        col = col.fill_null("")
    if not len(col):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    kind = np.int64 if pa.types.is_large_string(col.type) else np.int32
    off = np.frombuffer(col.buffers()[1], kind)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    data = col.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


def text_slices(off: np.ndarray, limit: int = SLICE) -> Iterator[tuple[int, int]]:
    """Runs of texts of about limit bytes; a longer text is a run of its own."""
    i, n = 0, len(off) - 1
    while i < n:
        j = min(max(i + 1, int(np.searchsorted(off, off[i] + limit, "right")) - 1), n)
        yield i, j
        i = j


def hashed_words(col: pa.Array, hasher: WordHasher, limit: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, end text, word hashes, word offsets of the texts) for slices of a column."""
    data, off = text_buffers(col)
    for i, j in text_slices(off, limit):
        yield i, j, *hasher(data[off[i] : off[j]], off[i : j + 1] - off[i])


def shingles(h: np.ndarray, at: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct k-word shingles of each text, sorted within it, and their offsets. A text of fewer words has one, its
    whole sequence; one without words has none."""
    with np.errstate(over="ignore"):
        n = np.diff(at)
        total = np.zeros(len(h), np.uint64)
        for i in range(min(k, len(h))):
            total[: len(h) - i] += mix(h[i:] + np.uint64(i + 1) * M1) if i else h * M2
        value = mix(total)
        size = np.where(n >= k, n - k + 1, (n > 0).astype(n.dtype))
        ok = np.arange(len(h)) < np.repeat(at[:-1] + size, n)
        for t in np.flatnonzero((n > 0) & (n < k)):
            x = h[at[t] : at[t + 1]]
            value[at[t]] = mix(np.sum(mix(x + np.arange(1, len(x) + 1, dtype=np.uint64) * GOLDEN), keepdims=True) + np.uint64(len(x)))[0]
    s = value[ok]
    to = np.concatenate([[0], np.cumsum(size)])
    for i, j in zip(to[:-1].tolist(), to[1:].tolist(), strict=True):
        s[i:j].sort()
    if not len(s):
        return s, to
    fresh = np.ones(len(s), bool)
    fresh[1:] = s[1:] != s[:-1]
    fresh[to[:-1][to[:-1] < len(s)]] = True
    return s[fresh], np.concatenate([[0], np.cumsum(fresh)])[to]
