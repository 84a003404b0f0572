"""Benchmark decontamination by greedy string tiling.

Documents and benchmark items meet on shared seeds: windows of min_words words. A pair that could reach the threshold is
tiled: running Karp-Rabin hashes find the matches of a search length in what is unmarked on both sides, the longest are
marked first, and the search length falls until it is min_words. The share of an item's words that tiles cover decides,
so passages in another order are caught too. The benchmark is the stated query set: it goes out in blocks of bounded
size, each against all documents.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import named
from .tokens import WordHasher, hashed_words, symbol_table

MIN_WORDS, COVERAGE = 5, 0.5
#: Benchmark text that is sent out at once, in bytes.
BLOCK_BYTES = 16 << 20
BASE = 0x5DEECE66D1CE4E5B  # odd
FOUND = "doc_id long, item_id long, n_tiles int, longest_tile int, matched_words int, item_words int, coverage double, contaminated boolean"


def powers(base: int, n: int) -> np.ndarray:
    x = np.full(n, base, np.uint64)
    x[:1] = 1
    return np.multiply.accumulate(x)


def window_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Karp-Rabin hashes of all windows of n words: prefix sums of the words times powers, shifted back to power 0."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(h * powers(BASE, len(h)), out=total[1:])
    return (total[n:] - total[:-n]) * powers(pow(BASE, -1, 1 << 64), len(h) - n + 1)


def tiles(doc: np.ndarray, item: np.ndarray, min_words: int) -> list[tuple[int, int, int]]:
    """Greedy string tiling of two hash sequences: disjoint (doc start, item start, length), longest first."""
    free_d, free_i, out, s = np.ones(len(doc), bool), np.ones(len(item), bool), [], min_words
    while s * 2 <= min(len(item), len(doc)):
        s *= 2
    while True:
        whole = lambda free: np.convolve(free, np.ones(s, np.int64), "valid") == s if len(free) >= s else np.zeros(0, bool)
        hd, hi = window_hashes(doc, s), window_hashes(item, s)
        at_d, at_i = np.flatnonzero(whole(free_d)), np.flatnonzero(whole(free_i))
        order = at_i[np.argsort(hi[at_i], kind="stable")]
        low, high = np.searchsorted(hi[order], hd[at_d], "left"), np.searchsorted(hi[order], hd[at_d], "right")
        n = high - low
        d = np.repeat(at_d, n)
        i = order[np.repeat(low - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())] if n.sum() else d
        if len(d):
            by = np.lexsort((d, d - i))
            d, i = d[by], i[by]
            cut = np.flatnonzero((np.diff(d) != 1) | (np.diff(d - i) != 0)) + 1
            first, end = np.concatenate([[0], cut]), np.concatenate([cut, [len(d)]])
            heap = [(-(e - f + s - 1), int(d[f]), int(i[f])) for f, e in zip(first.tolist(), end.tolist(), strict=True)]
            heapq.heapify(heap)
            while heap:
                n, x, y = heapq.heappop(heap)
                ok = free_d[x : x - n] & free_i[y : y - n]
                if ok.all():
                    free_d[x : x - n] = free_i[y : y - n] = False
                    out.append((x, y, -n))
                    continue
                edge = np.flatnonzero(np.diff(np.concatenate([[0], ok.astype(np.int8), [0]])))
                for a, b in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):  # what is left of it
                    if b - a >= s:
                        heapq.heappush(heap, (a - b, x + a, y + a))
        if s == min_words:
            return out
        s = max(min_words, s // 2)


class Leaks:
    """A block of benchmark items, ready to be looked for. Items of fewer than min_words words match as a whole only."""

    def __init__(self, items: list[tuple[int, str]], min_words: int = MIN_WORDS, coverage: float = COVERAGE):
        self.min_words, self.coverage, self.ids, self.items = min_words, coverage, [], []
        hasher = WordHasher(symbol_table())
        for i, j, h, at in hashed_words(pc.utf8_lower(pa.array([t for _, t in items], pa.string())), hasher):
            self.ids += [items[x][0] for x in range(i, j)]
            self.items += [h[at[x] : at[x + 1]] for x in range(j - i)]
        self.seeds = {}
        for n in {min(len(x), min_words) for x in self.items if len(x)}:
            own = [(k, window_hashes(x, n)) for k, x in enumerate(self.items) if min(len(x), min_words) == n]
            h = np.concatenate([w for _, w in own])
            item = np.concatenate([np.full(len(w), k) for k, w in own])
            pos = np.concatenate([np.arange(len(w)) for _, w in own])
            order = np.argsort(h, kind="stable")
            maybe = np.zeros(1 << 20, bool)
            maybe[(h >> np.uint64(44)).astype(np.int64)] = True
            self.seeds[n] = h[order], item[order], pos[order], maybe

    def of(self, words: np.ndarray, at: np.ndarray) -> Iterator[tuple[int, int, list]]:
        """(text, item, tiles) of the pairs whose tiles cover enough of the item."""
        for n, (h, item, pos, maybe) in self.seeds.items():
            w = window_hashes(words, n)
            hit = np.flatnonzero(maybe[(w >> np.uint64(44)).astype(np.int64)])
            low, high = np.searchsorted(h, w[hit], "left"), np.searchsorted(h, w[hit], "right")
            hit, low, high = hit[high > low], low[high > low], high[high > low]
            text = np.searchsorted(at, hit, "right") - 1
            inside = hit + n <= at[text + 1]
            hit, low, high, text = hit[inside], low[inside], high[inside], text[inside]
            for t in np.unique(text).tolist():
                mine = np.unique(low[text == t])  # each seed once: what counts is the item's side
                ends = {a: b for a, b in zip(low[text == t].tolist(), high[text == t].tolist(), strict=True)}
                reach: dict[int, list[int]] = {}
                for a in mine.tolist():
                    for x in range(a, ends[a]):
                        reach.setdefault(int(item[x]), []).append(int(pos[x]))
                for k, p in reach.items():
                    size = len(self.items[k])
                    over = np.zeros(size, bool)
                    for q in p:
                        over[q : q + n] = True
                    if over.sum() >= self.coverage * size:  # tiles cover no more than the seeds do
                        got = tiles(words[at[t] : at[t + 1]], self.items[k], n)
                        if sum(x[2] for x in got) >= self.coverage * size:
                            yield t, k, got

    def scan(self, texts: pa.Array, hasher: WordHasher) -> Iterator[tuple[int, int, list]]:
        for i, _, h, at in hashed_words(pc.utf8_lower(texts.fill_null("")), hasher):
            for t, k, got in self.of(h, at):
                yield i + t, k, got


def blocks_of(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[int, str]]]:
    """Items in blocks of bounded size, one block at the driver at a time."""
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null and item_id is not null")
    block, size = [], 0
    for r in rows.toLocalIterator():
        if block and size + len(r.text) * 2 > block_bytes:
            yield block
            block, size = [], 0
        block.append((r.item_id, r.text))
        size += len(r.text) * 2
    if block:
        yield block


def find_leaks(docs: DataFrame, benchmark: DataFrame, min_words: int = MIN_WORDS, coverage: float = COVERAGE) -> DataFrame:
    """A row for each pair of a document (doc_id, text) and an item (item_id, text) whose tiles cover enough of the item.

    Case and punctuation don't count. Null or empty texts and items match nothing; items of less than min_words words only
    as a whole. An item without an id is left out, as a pair could not name it (drop_leaks counts it). A document without an
    id gives pairs with a null id. Repeated rows give repeated pairs. An empty benchmark or table gives no rows; further
    columns aren't read. The documents are scanned once for each block of the benchmark.
    """
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = docs.sparkSession.createDataFrame([], FOUND)
    for block in blocks_of(benchmark):
        sent = docs.sparkSession.sparkContext.broadcast(Leaks(block, min_words, coverage))

        def run(batches: Iterable[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            leaks, hasher = sent.value, WordHasher(symbol_table())
            for b in batches:
                ids = b.column("doc_id").to_pylist()
                rows = [(ids[t], leaks.ids[k], len(got), max(x[2] for x in got), sum(x[2] for x in got), len(leaks.items[k])) for t, k, got in leaks.scan(b.column("text"), hasher)]
                cols = [list(c) for c in zip(*rows, strict=True)] if rows else [[]] * 6
                yield pa.record_batch([pa.array(c, pa.int64() if i < 2 else pa.int32()) for i, c in enumerate(cols)] + [pa.array([r[4] / r[5] for r in rows], pa.float64()), pa.array([True] * len(rows), pa.bool_())], names=["doc_id", "item_id", "n_tiles", "longest_tile", "matched_words", "item_words", "coverage", "contaminated"])

        out = out.unionByName(own.mapInArrow(run, FOUND))
    return out


def drop_leaks(docs: DataFrame, benchmark: DataFrame, min_words: int = MIN_WORDS, coverage: float = COVERAGE) -> DataFrame:
    """docs without the rows that hold enough of an item, in one scan and without a shuffle. All columns stay, whatever they
    are called; null and empty texts stay; repeated rows go or stay together; an empty benchmark drops nothing. Items without
    an id count too."""
    rows = docs.select(F.struct(*named(docs)).alias("doc"), F.col("text").cast("string").alias("text"))
    for block in blocks_of(benchmark.select(F.coalesce(F.col("item_id").cast("long"), F.lit(-1)).alias("item_id"), "text")):
        sent = docs.sparkSession.sparkContext.broadcast(Leaks(block, min_words, coverage))

        def run(batches: Iterable[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            leaks, hasher = sent.value, WordHasher(symbol_table())
            for b in batches:
                keep = np.ones(b.num_rows, bool)
                keep[[t for t, _, _ in leaks.scan(b.column("text"), hasher)]] = False
                yield b.filter(pa.array(keep))

        rows = rows.mapInArrow(run, rows.schema)
    return rows.select("doc.*")
