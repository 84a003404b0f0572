"""Language-model scores of all texts from a trigram model of the corpus, kept in Elias-Fano tries dealt by context.

The tokens of a text are its words and an end; a token's context is the two words before it, that of the first token the
start alone. Interpolated Witten-Bell smoothing: with c the training count of an n-gram, C that of its context and D the
number of the context's distinct successors, p = (c + D q) / (C + D), where q is the probability of the next lower order;
a word by itself has (c + 0.5) / (N + 0.5 (V + 1)). The probabilities of all words and of an unknown one sum to one.

Three steps, each on its own tables. Packing turns texts into distinct trigrams with counts, flush by flush, by shard of
the middle word, so that a word, its successors and those of every pair that ends in it share a shard. A shard's task merges
its counts, saves its trie in the shared folder, maps it and answers the flushes' trigrams by successor search. Only codes
come back; a last step adds up the texts of a flush. The steps run in rounds, each for some of
the shards: what is on disk at a time is that of one round.

A word that makes up more than a part of a shard is dealt by the pair of its predecessor and itself, such a pair by the
trigram; their norms, which no one shard knows, are added up at the end. That moves work, and results by rounding only.
"""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import RangeReader, write_object
from .common import discard, give_back, remove, shared_folder, staged, whole_groups
from .tokens import WordHasher, hashed_words, mix
from .trie import LEAST, Trie, quantised, restored

END, START, ABSENT = mix(np.array([1, 2, 3], np.uint64))
#: Tokens of a flush; parts of a shard's fair share from which a word or a pair is dealt apart; rounds.
FLUSH, SHARE, ROUNDS = 1_200_000, 4, 4
#: Bytes of text that are hashed at a time: what that takes stays in the processor's cache.
NEAR = 256 << 10
PACKED = "shard int, part int, flush int, payload binary"
#: Kinds: A the codes of a payload, S a saved trie, T, W and P counts.
ANSWERED = f"{PACKED}, kind string, key long, x long, y long, path string"
SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays byte plane by byte plane, compressed."""
    planes = []
    for x in arrays:
        word = np.ascontiguousarray(x).view(f"<u{x.itemsize}")
        planes.append((x.dtype.str, len(x), b"".join((word >> word.dtype.type(8 * k)).astype(np.uint8).tobytes() for k in range(x.itemsize))))
    return zstandard.ZstdCompressor(level=1).compress(pickle.dumps(planes, protocol=5))


def unpack(data: bytes) -> list[np.ndarray]:
    out = []
    for kind, n, raw in pickle.loads(zstandard.ZstdDecompressor().decompress(data)):
        x = np.empty((n, np.dtype(kind).itemsize), np.uint8)
        for k, plane in enumerate(np.frombuffer(raw, np.uint8).reshape(-1, n) if n else ()):
            x[:, k] = plane
        out.append(x.view(kind).reshape(n))
    return out


def short(x: np.ndarray) -> np.ndarray:
    """The 48 upper bits of hashes: enough for the words around a middle word, whose own hash is whole. Among the words of a
    shard, some 300,000, two agree once in 6000 shards, and that matters only if the same words stand beside both."""
    return x >> np.uint64(16)


def pair_of(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hashes of pairs of a word's short hash and a word."""
    return mix(mix(a ^ ABSENT) + b)


def ordered(*cols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stable order of rows of integers, none negative, and which of the ordered differ from the one before. Where a row and
    its place fit in a word, words are sorted: that is far quicker than sorting places."""
    n, bits = len(cols[0]), [int(c.max(initial=0)).bit_length() for c in cols]
    own = max(n - 1, 0).bit_length()
    new = np.zeros(n, bool)
    new[:1] = True
    if sum(bits) <= 64:
        key = np.zeros(n, np.uint64)
        for c, b in zip(cols, bits, strict=True):
            key = (key << np.uint64(b)) | c.astype(np.uint64)
        if sum(bits) + own <= 64:
            key = (key << np.uint64(own)) | np.arange(n, dtype=np.uint64)
            key.sort()
            order = (key & np.uint64((1 << own) - 1)).astype(np.int64)
            key >>= np.uint64(own)
        else:
            order = np.argsort(key, kind="stable")
            key = key[order]
        new[1:] = key[1:] != key[:-1]
    else:
        order = np.lexsort(cols[::-1])
        for c in cols:
            new[1:] |= c[order][1:] != c[order][:-1]
    return order, new


def uniques(*cols: np.ndarray) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Distinct rows in order, the place of a first of each, and of each row its place among the distinct."""
    order, new = ordered(*cols)
    inv = np.empty(len(order), np.int64)
    inv[order] = np.cumsum(new) - 1
    first = order[new]
    return [c[first] for c in cols], first, inv


def distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.append(True, x[1:] != x[:-1])] if len(x) else x


def used(x: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct of integers below size, in order, and of each its place among them."""
    some = np.zeros(size, bool)
    some[x] = True
    return np.flatnonzero(some), (np.cumsum(some) - 1)[x]


def member(x: np.ndarray, of: np.ndarray) -> np.ndarray:
    """Whether each is one of a sorted array."""
    return of[np.minimum(np.searchsorted(of, x), len(of) - 1)] == x if len(of) else np.zeros(len(x), bool)


class Hot:
    """Sorted hashes of the words and pairs dealt apart. START is always one of the words."""

    def __init__(self, words: np.ndarray, pairs: np.ndarray, shards: int, rounds: int):
        self.words, self.pairs, self.shards, self.rounds = np.unique(np.append(words, START)), np.unique(pairs), shards, rounds

    def shard(self, mixed: np.ndarray, a: np.ndarray, b: np.ndarray, c: np.ndarray, names: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Shards of trigrams, by places in names, whose hashes are mixed; word: whether the middle word is a hot one. a is
        that of ABSENT for the bigrams that hot words have beside them."""
        key = mixed[b]
        at = np.flatnonzero(word)
        x, y, z = names[a[at]], names[b[at]], names[c[at]]
        pair = pair_of(short(x), y)
        whole = (x == ABSENT) | member(pair, self.pairs)
        key[at] = np.where(whole, mix(pair + z), pair)
        return ((key >> np.uint64(33)) % np.uint64(self.shards)).astype(np.int32)

    def round_of(self, shard: np.ndarray) -> np.ndarray:
        return shard * self.rounds // self.shards


def flushes(batches: Iterable[pa.RecordBatch], tokens: int = FLUSH) -> Iterator[tuple]:
    """(ids, held out, word hashes, lengths) of about so many tokens of whole texts at a time."""
    hasher, held, size = WordHasher(), [], 0
    for b in batches:
        ids, out = b.column("doc_id"), b.column("held_out").to_numpy(zero_copy_only=False).astype(bool)
        for i, j, h, at in hashed_words(b.column("text"), hasher, NEAR):
            held.append((ids.slice(i, j - i), out[i:j], h, np.diff(at)))
            size += len(h) + j - i
            if size >= tokens:
                yield joined(held)
                held, size = [], 0
    if held:
        yield joined(held)


def joined(held: list) -> tuple:
    ids, out, h, n = zip(*held, strict=True)
    return pa.concat_arrays(ids), np.concatenate(out), np.concatenate(h), np.concatenate(n)


def triples(h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, ...]:
    """(names, predecessor, context, token, text) of all tokens, words as places in names, the sorted hashes of the texts'
    words, of START, END and ABSENT; the first token of a text has predecessor ABSENT."""
    texts = len(n)
    doc = np.repeat(np.arange(texts, dtype=np.int32), n + 1)
    codes, found = pd.factorize(np.concatenate([h, [START, END, ABSENT]]))
    codes = codes.astype(np.int32)
    order = np.argsort(found)
    names, places = found[order], np.empty(len(order), np.int32)
    places[order] = np.arange(len(order), dtype=np.int32)
    rank = places[codes]
    del codes, found
    start, end, absent = rank[-3:]
    c = np.full(len(h) + texts, end)
    first = np.concatenate([[0], np.cumsum(n + 1)])[:-1]
    c[np.arange(len(h)) + np.repeat(np.arange(texts), n)] = rank[:-3]
    b = np.empty_like(c)
    b[1:] = c[:-1]
    b[first] = start
    a = np.empty_like(c)
    a[1:] = b[:-1]
    a[first] = absent
    return names, a, b, c, doc


def census(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Words and pairs that are more than one in 4096 of a flush's contexts, and the flush's size."""
    for _, _, h, n in flushes(batches):
        names, a, b, _, _ = triples(h, n)
        rows, count = [("all", 0, len(b))], np.bincount(b, minlength=len(names))
        often = count * 4096 >= len(b)
        rows += [("word", int(k), int(v)) for k, v in zip(names[often].view(np.int64), count[often], strict=True)]
        at = np.flatnonzero(often[b] & (names[a] != ABSENT))  # a pair is as frequent as its word at most
        (x, y), _, inv = uniques(a[at], b[at])
        count = np.bincount(inv, minlength=len(x))
        often = count * 4096 >= len(b)
        rows += [("pair", int(k), int(v)) for k, v in zip(pair_of(short(names[x]), names[y])[often].view(np.int64), count[often], strict=True)]
        yield pa.record_batch([pa.array([r[0] for r in rows]), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64())], names=["kind", "key", "n"])


def packing(hot: Hot, turn: int, folder: str, tokens: int = FLUSH):
    """Texts to one round's distinct trigrams, packed by shard. What the last step needs of a flush, and nobody else, goes to
    an object in the folder: the same name and content whenever the task runs."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        for flush, (ids, out, h, n) in enumerate(flushes(batches, tokens)):
            names, a, b, c, doc = triples(h, n)
            absent, mixed, is_hot = int(np.searchsorted(names, ABSENT)), mix(names), member(names, hot.words)
            hot_word = is_hot[b]
            # bigrams of hot words are entries of their own; trigrams of hot words point to theirs
            at = np.flatnonzero(hot_word)
            _, first, link = uniques(b[at], c[at])
            two = at[first]
            train, head = ~out[doc], a == absent
            shard = hot.shard(mixed, a, b, c, names, hot_word)
            own = np.flatnonzero((hot.round_of(shard) == turn) & ~head)
            pointer = np.zeros(len(b), np.uint32)
            pointer[at] = link
            shard2 = hot.shard(mixed, np.full(len(two), absent), b[two], c[two], names, np.ones(len(two), bool))
            mine = np.flatnonzero(hot.round_of(shard2) == turn)
            count2 = np.bincount(link, train[at], len(two)).astype(np.uint32)
            # distinct trigrams of the round, in order of middle word, successor, predecessor
            _, first, inv = uniques(b[own], c[own], a[own])
            count = np.bincount(inv, train[own], len(first)).astype(np.uint32)
            three = own[first]
            A = np.concatenate([a[three], np.full(len(mine), absent, np.int32)])
            B = np.concatenate([b[three], b[two[mine]]])
            C = np.concatenate([c[three], c[two[mine]]])
            N = np.concatenate([count, count2[mine]])
            P = np.concatenate([pointer[three], mine.astype(np.uint32)])
            S = np.concatenate([shard[three], shard2[mine]])
            order, _ = ordered(S)
            place = np.empty(len(order), np.int64)
            place[order] = np.arange(len(order))
            cut = np.searchsorted(S[order], np.arange(hot.shards + 1))
            rows, kept, rank = [], [], np.empty(len(names), np.int32)
            for s in np.flatnonzero(np.diff(cut)).tolist():
                e = order[cut[s] : cut[s + 1]]
                wb = distinct(B[e])
                rank[wb] = np.arange(len(wb), dtype=np.int32)
                ib, both = rank[B[e]], np.concatenate([A[e], C[e]])
                wn = distinct(both)
                rank[wn] = np.arange(len(wn), dtype=np.int32)
                both = rank[both]
                small = lambda x, m: x.astype(np.uint16 if m <= 65536 else np.uint32)
                rows.append((s, pack(names[wb], short(names[wn]), small(ib, len(wb)), small(both[: len(e)], len(wn)), small(both[len(e) :], len(wn)), N[e])))
                kept.append(wb)
            texts, _ = ordered(place[inv])
            runs = np.bincount(place[inv], minlength=len(order))
            # kinds of entries: 0 plain, 1 of a hot word, 2 of a hot pair, 3 a hot word's bigram
            kind = np.where(A[order] == absent, 3, is_hot[B[order]]).astype(np.uint8)
            maybe = np.flatnonzero(kind == 1)
            pairs = pair_of(short(names[A[order[maybe]]]), names[B[order[maybe]]])
            kind[maybe[member(pairs, hot.pairs)]] = 2
            body = [C[order], P[order], kind, np.searchsorted(hot.pairs, pairs[member(pairs, hot.pairs)]), np.concatenate([np.zeros(0, np.int32), *kept]), small_ints(doc[own][texts]), small_ints(runs)]
            if turn == 0:
                known = np.flatnonzero(is_hot)
                body += [ids.fill_null(0).to_numpy(), ids.is_null().to_numpy(zero_copy_only=False), out, small_ints(n + 1), pointer[head], c[head], small_ints(np.searchsorted(hot.words, names[b[two]])), known, np.searchsorted(hot.words, names[known]), np.array([len(names), np.searchsorted(names, END)])]
            write_object(f"{folder}/{part}-{flush}-{turn}", pack(*body))
            del a, b, c, doc, train, head, shard, own, pointer, hot_word, at, link, inv, place, texts, order, body, A, B, C, N, P, S
            give_back()
            yield pa.record_batch([pa.array([r[0] for r in rows], pa.int32()), pa.array([part] * len(rows), pa.int32()), pa.array([flush] * len(rows), pa.int32()), pa.array([r[1] for r in rows], pa.binary())], names=["shard", "part", "flush", "payload"])

    return run


def small_ints(x: np.ndarray) -> np.ndarray:
    return x.astype(np.min_scalar_type(int(x.max(initial=0))))


def merged(blobs: list[list[np.ndarray]]) -> tuple[np.ndarray, ...]:
    """Payloads of a shard as (middle words, other words, and of all entries the places and counts)."""
    words, names = (distinct(np.concatenate([x[k] for x in blobs])) for k in (0, 1))
    at = lambda k, of, table: np.concatenate([np.searchsorted(table, x[of])[x[k]] for x in blobs])
    return words, names, at(2, 0, words), at(3, 1, names), at(4, 1, names), np.concatenate([x[5] for x in blobs]).astype(np.int64)


def building(hot: Hot, folder: str):
    """A shard's merged trigrams to a saved trie. Rows: S the trie, T the counted tokens and words, W and P the norms of hot
    words and pairs."""

    def one(words: np.ndarray, names: np.ndarray, b: np.ndarray, a: np.ndarray, c: np.ndarray, n: np.ndarray) -> Iterator[tuple]:
        some = n > 0
        (b, c, a), _, inv = uniques(b[some], c[some], a[some])
        n = np.bincount(inv, n[some], len(b)).astype(np.int64)
        own, b = used(b, len(words))
        words = words[own]
        own, both = used(np.concatenate([a, c]), len(names))
        names, a, c = names[own], both[: len(a)], both[len(a) :]
        absent = names[a] == short(ABSENT) if len(a) else np.zeros(0, bool)
        is_hot, pairs = member(words, hot.words), pair_of(names[a], words[b])
        counted = ~is_hot[b] | absent
        (b2, c2), _, of2 = uniques(b, c)
        n2 = np.bincount(of2, np.where(counted, n, 0), len(b2)).astype(np.int64)
        total, kinds = np.bincount(b2, n2, len(words)).astype(np.int64), np.bincount(b2[n2 > 0], minlength=len(words))
        norm = np.where(is_hot, 10.0**-LEAST, np.maximum(total + kinds, 1))
        b3, c3, a3, n3, pairs = b[~absent], c[~absent], a[~absent], n[~absent], pairs[~absent]
        order, _ = ordered(b3, a3, c3)
        b3, c3, a3, n3, pairs = (x[order] for x in (b3, c3, a3, n3, pairs))
        (hb, ha), first, of3 = uniques(b3, a3)
        total3, kinds3 = np.bincount(of3, n3, len(hb)).astype(np.int64), np.bincount(of3, minlength=len(hb))
        apart = is_hot[hb] & member(pairs[first], hot.pairs)
        norm3 = np.where(apart, 10.0**-LEAST, np.maximum(total3 + kinds3, 1))
        path = f"{folder}/trie-{uuid.uuid4().hex}"  # attempts never share a name
        codes = {"two": quantised(n2 / norm[b2]), "three": quantised(n3 / norm3[of3]), "left": np.where(is_hot, 0, quantised(kinds / norm)), "left3": np.where(apart, 0, quantised(kinds3 / norm3))}
        Trie.build(words, names, np.stack([b2, c2], 1), np.stack([b3, a3, c3], 1), count=total, **codes).save(path)
        yield "S", 0, 0, 0, path
        yield "T", 0, int(total[~is_hot].sum()), int((total[~is_hot] > 0).sum()), ""
        for k in np.flatnonzero(is_hot & (total > 0)):
            yield "W", int(np.searchsorted(hot.words, words[k])), int(total[k]), int(kinds[k]), ""
        for k in np.flatnonzero(apart):
            yield "P", int(np.searchsorted(hot.pairs, pairs[first[k]])), int(total3[k]), int(kinds3[k]), ""

    return one


def shards_of(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int, list, list]]:
    for t in whole_groups(batches, ["shard"]):
        shard, where = t.column("shard").to_numpy(), list(zip(t.column("part").to_pylist(), t.column("flush").to_pylist(), strict=True))
        for s in np.unique(shard).tolist():
            own = np.flatnonzero(shard == s).tolist()
            yield s, [unpack(t.column("payload")[k].as_py()) for k in own], [where[k] for k in own]


def answering(hot: Hot, folder: str):
    """Packed trigrams, sorted by shard, to what building gives and to codes from the saved trie, payload by payload."""
    build, fields = building(hot, folder), [("shard", pa.int32()), ("part", pa.int32()), ("flush", pa.int32()), ("payload", pa.binary()), ("kind", pa.string()), ("key", pa.int64()), ("x", pa.int64()), ("y", pa.int64()), ("path", pa.string())]
    made = lambda rows: pa.record_batch([pa.array(x, t) for x, (_, t) in zip(zip(*rows, strict=True), fields, strict=True)], names=[f for f, _ in fields])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for shard, blobs, where in shards_of(batches):
            words, names, b, a, c, counts = merged(blobs)
            rows = list(build(words, names, b, a, c, counts))
            del counts
            give_back()
            trie = Trie.open(next(r[4] for r in rows if r[0] == "S"))
            yield made([(shard, None, None, None, *r) for r in rows])
            (b2, c2), _, at2 = uniques(b, c)
            (b3, a3), _, at3 = uniques(b, a)
            (h, t), _, back = uniques(at3, at2)
            got = trie.query(words, names, np.stack([b2, c2], 1), np.stack([b3, a3], 1), np.stack([h, t], 1))
            three, left3, two, left = restored(got["three"])[back], restored(got["left3"])[at3], restored(got["two"])[at2], restored(got["left"])[b]
            word = member(words, hot.words)[b]
            absent = names[a] == short(ABSENT)
            pair = word & member(pair_of(names[a], words[b]), hot.pairs)
            # what hot words leave out is added by the last step; theirs are counts over 10**-LEAST
            first = np.where(absent, two, np.where(word, three, three + left3 * two))
            second = np.where(absent | pair, 0.0, np.where(word, left3, left3 * left))
            first, second, rows, at = quantised(first), quantised(second), [], 0
            for x in blobs:
                n = len(x[2])
                rows.append(pack(small_ints(got["count"][np.searchsorted(words, x[0])]), first[at : at + n], second[at : at + n]))
                at += n
            del blobs, b, a, c, b2, c2, at2, b3, a3, at3, h, t, back, got, three, left3, two, left, word, absent, pair, first, second, trie
            give_back()
            for i in range(0, len(rows), 64):
                yield made([(shard, *w, x, "A", None, None, None, None) for w, x in zip(where[i : i + 64], rows[i : i + 64], strict=True)])

    return run


def summing(hot: Hot, norms: dict[str, np.ndarray], tokens: int, vocabulary: int, ends: int, folder: str):
    """Codes, sorted by flush and shard, and what was kept of the flush to the scores of its texts. norms: totals and
    numbers of successors of hot words and pairs."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches, ["part", "flush"]):
            part, flush, shard = (t.column(k).to_numpy() for k in ("part", "flush", "shard"))
            for p, f in sorted(set(zip(part.tolist(), flush.tolist(), strict=True))):
                own = np.flatnonzero((part == p) & (flush == f))
                own = own[np.argsort(shard[own])]  # rounds follow one another, too
                yield one(p, f, [unpack(t.column("payload")[int(k)].as_py()) for k in own])

    def one(part: int, flush: int, got: list[list[np.ndarray]]) -> pa.RecordBatch:
        kept = [unpack(RangeReader().read("block", f"{folder}/{part}-{flush}-{r}")) for r in range(hot.rounds)]
        name, pointer, kind, pair, ranks, texts, runs = (np.concatenate([k[i] for k in kept]) for i in range(7))
        ids, null, held, n, head, head_name, hot_of, known, known_hot, (size, end) = kept[0][7:]
        count, first, second = (np.concatenate([x[i] for x in got]) for i in range(3))
        counts = np.zeros(size, np.int64)
        counts[ranks] = count
        counts[known] = norms["words"][0][known_hot]
        counts[end] = ends
        q1 = (counts + 0.5) / (tokens + 0.5 * (vocabulary + 1))
        first, second = restored(first), restored(second)

        def apart(share: np.ndarray, which: str, k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            c, d = norms[which][0][k], norms[which][1][k]
            norm = np.maximum(c + d, 1)
            return share * 10.0**-LEAST / norm, np.where(c > 0, d / norm, 1.0)

        two = kind == 3
        q2 = np.zeros(len(hot_of))
        share, left = apart(first[two], "words", hot_of[pointer[two]])
        q2[pointer[two]] = share + left * q1[name[two]]
        first[kind == 2], second[kind == 2] = apart(first[kind == 2], "pairs", pair)
        below = q1[name]
        own = (kind == 1) | (kind == 2)
        below[own] = q2[pointer[own]]
        p = first + second * below
        p[two] = 1.0
        add = lambda values, heads: np.bincount(texts, np.repeat(values, runs), len(n)) + heads
        score = add(np.log10(p), np.log10(q2[head]))
        base = add(np.log10(q1[name]), np.log10(q1[head_name]))
        seen = add((counts[name] > 0).astype(float), counts[head_name] > 0)
        return pa.record_batch([pa.array(ids, pa.int64(), mask=null), pa.array(held), pa.array(n.astype(np.int64)), pa.array(np.round(seen).astype(np.int64)), pa.array(np.full(len(n), tokens), pa.int64()), pa.array(base), pa.array(score)], names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return run


def hot_contexts(own: DataFrame, shards: int, rounds: int) -> Hot:
    """Words and pairs of more than a part of a shard's fair share, by counts over all texts; 4 * shards of each at most."""
    # written, as it is read twice: else all texts are gone through twice
    counts = staged(own.mapInArrow(census, "kind string, key long, n long").groupBy("kind", "key").agg(F.sum("n").alias("n")))
    total = counts.where("kind = 'all'").select(F.col("n").alias("total"))
    often = counts.where("kind <> 'all'").join(F.broadcast(total)).where(F.col("n") * SHARE * shards >= F.col("total")).select("kind", "key").collect()
    discard(counts)
    of = lambda kind: np.array([r.key for r in often if r.kind == kind], np.int64).view(np.uint64)
    return Hot(of("word"), of("pair"), shards, rounds)


def score_corpus(docs: DataFrame, shards: int | None = None, rounds: int = ROUNDS, flush: int = FLUSH) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) for each row of docs (doc_id, text,
    held_out); rows with held_out are scored only, all others also make the model.

    Null and empty texts are their end alone. Repeated rows count and are scored each. An empty table gives no rows. A null
    held_out counts as false. Further columns are not read. shards: three for each 16 MB of an input partition by default, so a
    shard's counts take the same memory at every size of the corpus. docs is scanned once a round and once before.
    """
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.col("held_out"), F.lit(False)).alias("held_out"))
    spark = docs.sparkSession
    most = spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes()
    shards = shards or max(8, own.rdd.getNumPartitions() * max(3, 3 * most // (16 << 20)))
    rounds = min(rounds, shards)
    hot, folder = hot_contexts(own, shards, rounds), shared_folder(spark)
    answered, rows = [], []
    for turn in range(rounds):
        packed = staged(own.mapInArrow(packing(hot, turn, folder, flush), PACKED))
        own_shards = [s for s in range(shards) if s * rounds // shards == turn]
        dealt = packed.repartitionById(len(own_shards), F.col("shard") - own_shards[0]).sortWithinPartitions("shard", "part", "flush")  # a shard a task
        answered.append(staged(dealt.mapInArrow(answering(hot, folder), ANSWERED)))
        model = answered[-1].where("kind <> 'A'")
        rows += model.where("kind <> 'S'").groupBy("kind", "key").agg(F.sum("x").alias("x"), F.sum("y").alias("y")).collect()
        remove(spark, *[r.path for r in model.where("kind = 'S'").select("path").collect()])
        discard(packed)
    norms = {"words": np.zeros((2, len(hot.words)), np.int64), "pairs": np.zeros((2, len(hot.pairs)), np.int64)}
    tokens = vocabulary = 0
    for r in rows:
        if r.kind == "T":
            tokens, vocabulary = tokens + r.x, vocabulary + r.y
        else:
            norms["words" if r.kind == "W" else "pairs"][:, r.key] += (r.x, r.y)
    start = int(np.searchsorted(hot.words, START))
    ends = int(norms["words"][0][start])  # every text ends once
    own_words = np.delete(norms["words"][0], start)
    tokens, vocabulary = int(tokens + own_words.sum() + ends), int(vocabulary + (own_words > 0).sum() + (ends > 0))
    all_ = answered[0]
    for x in answered[1:]:
        all_ = all_.unionByName(x)
    out = staged(all_.where("kind = 'A'").select("shard", "part", "flush", "payload").repartition("part", "flush").sortWithinPartitions("part", "flush", "shard").mapInArrow(summing(hot, norms, tokens, vocabulary, ends, folder), SCORED))
    discard(*answered)
    remove(spark, folder)
    return out
