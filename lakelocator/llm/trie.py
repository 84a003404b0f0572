"""An n-gram trie of three levels in Elias-Fano sequences: words, their successors, successors after two words."""

from __future__ import annotations

import json

import numpy as np

from ..sources.storage import RangeReader, write_object

#: Log probabilities are kept as multiples of GRAIN, down to LEAST; the code NONE stands for a probability of zero.
GRAIN, LEAST, NONE = 1 / 4096, -15.99, 0xFFFF


RESTORED = np.append(10.0 ** (np.arange(NONE, dtype=np.uint16) * -GRAIN), 0.0)
#: The lowest and the highest bit of each byte of a word; for each byte and k the place of its one that k ones stand before.
EACH, TOPS = np.uint64(0x0101010101010101), np.uint64(0x8080808080808080)
NTH_ONE = np.array([(*(i for i in range(8) if b >> i & 1), *[7] * 8)[k] for b in range(256) for k in range(8)], np.uint64)


def quantised(p: np.ndarray) -> np.ndarray:
    """Codes of probabilities."""
    with np.errstate(divide="ignore"):
        logs = np.log10(p)
    return np.where(p > 0, np.round(np.clip(logs, LEAST, 0) / -GRAIN), NONE).astype(np.uint16)


def restored(codes: np.ndarray) -> np.ndarray:
    """Probabilities of codes."""
    return RESTORED[codes]


class EliasFano:
    """A sorted sequence of integers below 2**64: the low bits packed, the high ones in unary with counts of their ones."""

    def __init__(self, low: np.ndarray, high: np.ndarray, ones: np.ndarray, n: int, bits: int):
        self.low, self.high, self.ones, self.n, self.bits = low, high, ones, n, bits
        self._ends = self._highs = None

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        v, n = np.asarray(values, np.uint64), len(values)
        top = int(v[-1]) if n else 0
        bits = max(0, (top // max(n, 1)).bit_length() - 1)
        low = np.zeros(n * bits // 64 + 2, np.uint64)
        if bits and n:
            part = v & np.uint64((1 << bits) - 1)
            at = np.arange(n, dtype=np.uint64) * np.uint64(bits)
            word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            first = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
            low[word[first]] = np.bitwise_or.reduceat(part << shift, first)
            over = shift + np.uint64(bits) > 64
            low[word[over] + 1] |= part[over] >> (np.uint64(64) - shift[over])  # one value a word at most
        at = ((v >> np.uint64(bits)) + np.arange(n, dtype=np.uint64)).astype(np.int64)
        unary = np.zeros(((int(at[-1]) if n else 0) // 64 + 1) * 64, np.uint8)
        unary[at] = 1
        high = np.packbits(unary, bitorder="little").view("<u8").astype(np.uint64, copy=False)
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(high), dtype=np.int64)])
        return cls(low, high, ones, n, bits)

    def _low(self, i: np.ndarray) -> np.ndarray:
        if not self.bits:
            return np.zeros(len(i), np.uint64)
        at = i.astype(np.uint64) * np.uint64(self.bits)
        word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
        up = np.where(shift > 0, self.low[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return ((self.low[word] >> shift) | up) & np.uint64((1 << self.bits) - 1)

    @staticmethod
    def _place(x: np.ndarray, left: np.ndarray) -> np.ndarray:
        """In each word the place of the one that so many ones stand before."""
        u = np.uint64
        sums = x - ((x >> u(1)) & u(0x5555555555555555))
        sums = (sums & u(0x3333333333333333)) + ((sums >> u(2)) & u(0x3333333333333333))
        sums = ((sums + (sums >> u(4))) & u(0x0F0F0F0F0F0F0F0F)) * EACH  # byte i: the ones of bytes 0 to i
        byte = np.minimum(np.bitwise_count(((left * EACH | TOPS) - sums) & TOPS), np.uint8(7)).astype(np.uint64) << u(3)
        before = ((sums << u(8)) >> byte) & u(255)
        return byte + NTH_ONE[(((x >> byte) & u(255)) << u(3) | (left - before) & u(7)).astype(np.int64)]

    def _unary(self) -> np.ndarray:
        return np.unpackbits(self.high.astype("<u8", copy=False).view(np.uint8), bitorder="little").view(bool)

    def _many(self, asked: int) -> bool:
        """Whether it is quicker to go through the unary part once than to select for each question."""
        return asked * 8 >= len(self.high) * 64

    def get(self, i: np.ndarray) -> np.ndarray:
        """The values at the given places: select on the unary part, then the low bits. The selects of many questions are
        answered from one pass, which is kept."""
        i = np.asarray(i, np.int64)
        if self._highs is None and self._many(len(i)):
            self._highs = np.flatnonzero(self._unary())
            self._highs -= np.arange(len(self._highs))
        if self._highs is not None:
            return (self._highs[i].astype(np.uint64) << np.uint64(self.bits)) | self._low(i)
        word = np.searchsorted(self.ones, i, "right") - 1
        at = self._place(self.high[word], (i - self.ones[word]).astype(np.uint64))
        high = word.astype(np.uint64) * np.uint64(64) + at - i.astype(np.uint64)
        return (high << np.uint64(self.bits)) | self._low(i)

    def _bucket(self, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bounds of the places whose values have the given high part: select of the zero that ends the part before, and the
        next zero. The selects of many questions are answered from one pass, which is kept."""
        if self._ends is None and self._many(len(high)):
            ends = np.flatnonzero(~self._unary())
            ends -= np.arange(len(ends))
            self._ends = np.concatenate([[0], ends, [self.n]])
        if self._ends is not None:
            at = np.minimum(high, np.uint64(len(self._ends) - 1)).astype(np.int64)
            return self._ends[at], self._ends[np.minimum(at + 1, len(self._ends) - 1)]
        zeros = np.arange(len(self.ones)) * 64 - self.ones
        run, over = np.full(len(high), self.n, np.int64), np.full(len(high), self.n, np.int64)
        inside = np.flatnonzero(high <= zeros[-1])
        nth, bit = high[inside].astype(np.int64) - 1, np.full(len(inside), -1, np.int64)
        ask = np.flatnonzero(nth >= 0)
        word = np.searchsorted(zeros, nth[ask], "right") - 1
        bit[ask] = word * 64 + self._place(~self.high[word], (nth[ask] - zeros[word]).astype(np.uint64)).astype(np.int64)
        run[inside] = np.minimum(bit - nth, self.n)
        bit += 1
        word, last = bit >> 6, len(self.high) - 1
        x = np.where(word <= last, ~self.high[np.minimum(word, last)] >> (bit & 63).astype(np.uint64), np.uint64(1))
        base = bit
        while (full := np.flatnonzero((x == 0) & (word < last))).size:
            word[full] += 1
            base[full] = word[full] * 64
            x[full] = ~self.high[word[full]]
        one = x & (~x + np.uint64(1))
        zero = base + np.bitwise_count(one - np.uint64(1)).astype(np.int64)
        over[inside] = np.where((x == 0) | (word > last), self.n, np.minimum(zero - nth - 1, self.n))
        return run, over

    def find(self, x: np.ndarray, first: np.ndarray | int = 0, end: np.ndarray | int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The first place in [first, end) with a value of x or more, end if there is none, and whether x itself stands
        there. A select gives the run of values with the high part of x; what of it lies within the bounds is bisected by
        the low bits."""
        x = np.asarray(x, np.uint64)
        low = np.broadcast_to(np.asarray(first, np.int64), x.shape).copy()
        end = np.broadcast_to(np.asarray(self.n if end is None else end, np.int64), x.shape)
        if not self.n:
            return low, np.zeros(x.shape, bool)
        high, part = x >> np.uint64(self.bits), x & np.uint64((1 << self.bits) - 1)
        run, over = self._bucket(high)
        low, top = np.clip(run, low, end), np.clip(over, low, end)
        open_ = np.flatnonzero(low < top)
        left, right, of = low[open_], top[open_], part[open_]
        while len(open_):
            mid = (left + right) >> 1
            less = self._low(mid) < of
            left, right = np.where(less, mid + 1, left), np.where(less, right, mid)
            more = left < right
            low[open_[~more]] = left[~more]
            open_, left, right, of = open_[more], left[more], right[more], of[more]
        ok = low < top
        ok[ok] = self._low(low[ok]) == part[ok]
        return low, ok

    def next_geq(self, x: np.ndarray, first: np.ndarray | int = 0, end: np.ndarray | int | None = None) -> np.ndarray:
        return self.find(x, first, end)[0]


class Trie:
    """Level 1: words by hash. Level 2: each word's successors, in runs, as word * size + successor. Level 3: each word's
    predecessors, in runs too, and for each of these the successors after both. A successor of two words is known by its
    rank among the successors of the second alone, so it takes few bits; ranks are kept with an offset a predecessor, which
    makes the level monotone. Codes: `two` and `three` are the shares of the successors, `left` and `left3` what the
    contexts leave to the next lower order; `count` are the counts of the words themselves."""

    LEVELS = ("words", "names", "runs", "successors", "histories_of", "histories", "runs3", "offsets", "ranks")
    ARRAYS = {"two": np.uint16, "three": np.uint16, "left": np.uint16, "left3": np.uint16, "count": np.int64}

    def __init__(self, levels: dict[str, EliasFano], arrays: dict[str, np.ndarray]):
        self.levels, self.arrays = levels, arrays

    @classmethod
    def build(cls, words: np.ndarray, names: np.ndarray, pairs: np.ndarray, rows: np.ndarray, **arrays: np.ndarray) -> Trie:
        """words, names: sorted hashes of level 1 and of all others. pairs: sorted rows (word, successor) of places in these;
        rows: sorted (word, predecessor, successor), whose pairs of word and successor are all in pairs."""
        size = max(len(names), 1)
        pair = pairs[:, 0] * size + pairs[:, 1]
        runs = np.searchsorted(pairs[:, 0], np.arange(len(words) + 1))
        history, first = np.unique(rows[:, 0] * size + rows[:, 1], return_index=True)
        of, starts = history // size, np.append(first, len(rows))
        offsets = np.concatenate([[0], np.cumsum(runs[of + 1] - runs[of])])
        rank = np.searchsorted(pair, rows[:, 0] * size + rows[:, 2]) - runs[rows[:, 0]]
        at = np.repeat(offsets[:-1], np.diff(starts))
        levels = {"words": words, "names": names, "runs": runs, "successors": pair, "histories_of": np.searchsorted(of, np.arange(len(words) + 1)), "histories": history, "runs3": starts, "offsets": offsets, "ranks": at + rank}
        return cls({k: EliasFano.of(v) for k, v in levels.items()}, arrays)

    def save(self, path: str) -> None:
        """One object: a line of JSON with the places of all arrays, then the arrays."""
        parts = [(f"{k}.{a}", getattr(self.levels[k], a)) for k in self.LEVELS for a in ("low", "high", "ones")] + [(k, self.arrays[k].astype(t)) for k, t in self.ARRAYS.items()]
        places, at, body = {}, 0, []
        for name, x in parts:
            places[name] = [at, len(x), x.dtype.str]
            body += [x.tobytes(), bytes(-x.nbytes % 8)]
            at += x.nbytes + -x.nbytes % 8
        head = json.dumps({"places": places, "levels": {k: [self.levels[k].n, self.levels[k].bits] for k in self.LEVELS}}).encode()
        head += b" " * (-len(head) % 8)
        write_object(path, b"".join([len(head).to_bytes(8, "little"), head, *body]))

    @classmethod
    def open(cls, path: str) -> Trie:
        """The trie over a memory map of the object, or over its bytes where the store is no file system."""
        local = path.removeprefix("file://") if path.startswith("file:///") else path.removeprefix("file:")
        whole = np.memmap(local, np.uint8, "r") if local.startswith("/") else np.frombuffer(RangeReader().read("block", path), np.uint8)
        n = int.from_bytes(whole[:8].tobytes(), "little")
        head = json.loads(whole[8 : 8 + n].tobytes())
        x = {k: whole[8 + n + at : 8 + n + at + size * np.dtype(kind).itemsize].view(kind) for k, (at, size, kind) in head["places"].items()}
        x = {k: np.asarray(v) for k, v in x.items()}  # still on the map
        levels = {k: EliasFano(x[f"{k}.low"], x[f"{k}.high"], x[f"{k}.ones"], *head["levels"][k]) for k in cls.LEVELS}
        return cls(levels, {k: x[k] for k in cls.ARRAYS})

    def run(self, level: str, i: np.ndarray, ok: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bounds of the runs of the given places; empty where the place is not ok."""
        i = np.where(ok, i, 0)
        if not ok.any():
            return np.zeros(len(i), np.int64), np.zeros(len(i), np.int64)
        first, end = self.levels[level].get(i).astype(np.int64), self.levels[level].get(i + 1).astype(np.int64)
        return first, np.where(ok, end, first)

    def query(self, words: np.ndarray, names: np.ndarray, two: np.ndarray, histories: np.ndarray, three: np.ndarray) -> dict[str, np.ndarray]:
        """words, names: hashes; two: rows (word, successor) and histories: rows (word, predecessor) of places in these;
        three: rows (place in histories, place in two). Codes: what is unknown has share NONE and leaves everything (0)."""
        at_w, has_w = self.levels["words"].find(words)
        at_n, has_n = self.levels["names"].find(names)
        size = np.uint64(max(self.levels["names"].n, 1))

        def within(level: str, run: str, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            of, other = np.ascontiguousarray(rows.T)
            ok = has_w[of] & has_n[other]
            first, end = (x[of] for x in self.run(run, at_w, has_w))
            end = np.where(ok, end, first)
            asked = at_w[of].astype(np.uint64) * size + at_n[other].astype(np.uint64)  # nothing is found between equal bounds
            at, found = self.levels[level].find(asked, first, end)
            return at, found, first

        def code(name: str, at: np.ndarray, ok: np.ndarray, other: int) -> np.ndarray:
            out = np.full(len(at), other, self.ARRAYS[name])
            out[ok] = self.arrays[name][at[ok]]
            return out

        at2, ok2, first2 = within("successors", "runs", two)
        at_h, ok_h, _ = within("histories", "histories_of", histories)
        h, t = np.ascontiguousarray(three.T)
        ok = ok_h[h] & ok2[t]
        first, end = self.run("runs3", at_h[h], ok)
        offset = self.levels["offsets"].get(np.where(ok, at_h[h], 0)) if ok.any() else np.zeros(len(h), np.uint64)
        at3, ok3 = self.levels["ranks"].find(offset + np.where(ok, at2[t] - first2[t], 0).astype(np.uint64), first, end)
        return {"count": code("count", at_w, has_w, 0), "left": code("left", at_w, has_w, 0), "two": code("two", at2, ok2, NONE), "left3": code("left3", at_h, ok_h, 0), "three": code("three", at3, ok3, NONE)}
