"""Quality classification by attention-based multiple-instance learning: a document is a bag of passages."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, staged
from .tokens import SLICE, WordHasher, mix, text_buffers, text_slices

PASSAGE = 64  # words
#: The sample that is learned from: whole labelled documents in order of a hash, this many at most, up to so many passages
#: of all together.
TRAIN_DOCS, TRAIN_PASSAGES = 3000, 200_000
#: Byte kinds: space, line end, lower, upper, digit, not ASCII, common marks, symbols, others.
KINDS = 9
WIDTH = KINDS * KINDS + 3


def kind_table() -> np.ndarray:
    t = np.full(256, 8, np.uint8)
    t[:33], t[10], t[97:123], t[65:91], t[48:58], t[128:] = 0, 1, 2, 3, 4, 5
    t[[ord(c) for c in ".,;:'\"-?"]] = 6
    t[[ord(c) for c in "#*$%&|<>"]] = 7
    return t


def encoded(col: pa.Array, hasher: WordHasher, kinds: np.ndarray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, end text, passage vectors, passage offsets of the texts): shares of neighbouring byte kinds, mean
    word length, share of distinct words, log of the words. A text without words is one passage of zeros."""
    data, off = text_buffers(col)
    for i, j in text_slices(off, SLICE // 2):
        piece, o = data[off[i] : off[j]], off[i : j + 1] - off[i]
        h, at = hasher(piece, o)
        n = np.diff(at)
        count = np.maximum(-(-n // PASSAGE), 1)
        to = np.concatenate([[0], np.cumsum(count)])
        text = np.repeat(np.arange(j - i), n)
        passage = to[text] + (np.arange(len(h)) - at[text]) // PASSAGE
        x = np.zeros((to[-1], WIDTH), np.float32)
        if len(h):
            kind = kinds[piece]
            begin = ~hasher.parts[piece]
            begin[1:] &= hasher.parts[piece[:-1]]
            begin[o[:-1][n > 0]] |= ~hasher.parts[piece[o[:-1][n > 0]]]
            edge = o[1:-1][o[1:-1] < len(piece)]
            begin[edge] = ~hasher.parts[piece[edge]]
            # of each byte: its text, and the passage of the last word that begins up to it, or the text's first one
            own = np.repeat(np.arange(j - i), np.diff(o))
            word = np.cumsum(begin) - 1
            of = np.where(word < at[own], to[own], passage[np.maximum(word, 0)])
            within = (own[1:] == own[:-1]) & (n[own[1:]] > 0)
            pair = (of[1:] * (KINDS * KINDS) + kind[:-1].astype(np.int64) * KINDS + kind[1:])[within]
            x[:, : KINDS * KINDS] = np.bincount(pair, minlength=to[-1] * KINDS * KINDS).reshape(-1, KINDS * KINDS)
            total = x[:, : KINDS * KINDS].sum(1)
            x[:, : KINDS * KINDS] /= np.maximum(total, 1)[:, None]
            words = np.bincount(passage, minlength=to[-1])
            fresh = np.unique(mix(h ^ mix(passage.astype(np.uint64))), return_index=True)[1]
            x[:, -3] = total / np.maximum(words, 1) / 10
            x[:, -2] = np.bincount(passage[fresh], minlength=to[-1]) / np.maximum(words, 1)
            x[:, -1] = np.log1p(words) / 5
        yield i, j, x, to


class GatedAttention:
    """score = sigmoid(c . sum_p a_p h_p + b), h = tanh(W x), a = softmax(w . (tanh(V h) * sigmoid(U h)))."""

    def __init__(self, seed: int = 3, hidden: int = 24, gate: int = 12):
        r = np.random.default_rng(seed)
        self.mean, self.scale = np.zeros(WIDTH), np.ones(WIDTH)
        self.p = {"W": r.normal(0, WIDTH**-0.5, (WIDTH, hidden)), "d": np.zeros(hidden), "V": r.normal(0, hidden**-0.5, (hidden, gate)), "U": r.normal(0, hidden**-0.5, (hidden, gate)), "w": r.normal(0, 0.1, gate), "c": r.normal(0, 0.1, hidden), "b": np.zeros(1)}

    def forward(self, x: np.ndarray, to: np.ndarray) -> tuple:
        p, start, n = self.p, to[:-1], np.diff(to)
        h = np.tanh(((x - self.mean) / self.scale) @ p["W"] + p["d"])
        v, u = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-np.clip(h @ p["U"], -30, 30)))
        e = (v * u) @ p["w"]
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, start), n))
        a = e / np.repeat(np.add.reduceat(e, start), n)
        z = np.add.reduceat(h * a[:, None], start)
        return h, v, u, a, z, 1 / (1 + np.exp(-np.clip(z @ p["c"] + p["b"], -30, 30)))

    def gradient(self, x: np.ndarray, to: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        """Of the mean cross-entropy of bags with labels y."""
        p, n = self.p, np.diff(to)
        xs = (x - self.mean) / self.scale
        h, v, u, a, z, s = self.forward(x, to)
        g = (s - y) / len(y)
        dz = np.repeat(g[:, None] * p["c"], n, axis=0)
        da = (dz * h).sum(1)
        de = a * (da - np.repeat(np.add.reduceat(a * da, to[:-1]), n))
        dv, du = de[:, None] * p["w"] * u * (1 - v * v), de[:, None] * p["w"] * v * u * (1 - u)
        dh = (dz * a[:, None] + dv @ p["V"].T + du @ p["U"].T) * (1 - h * h)
        return {"c": z.T @ g, "b": np.array([g.sum()]), "w": (v * u).T @ de, "V": h.T @ dv, "U": h.T @ du, "W": xs.T @ dh, "d": dh.sum(0)}

    def fit(self, x: np.ndarray, to: np.ndarray, y: np.ndarray, steps: int = 300, rate: float = 0.02, decay: float = 1e-4) -> GatedAttention:
        self.mean, self.scale = x.mean(0), x.std(0) + 0.02
        p, m1, m2 = self.p, {}, {}
        for t in range(1, steps + 1):
            grad = self.gradient(x, to, y)
            for k, d in grad.items():
                d = d + decay * p[k]
                m1[k], m2[k] = 0.9 * m1.get(k, 0) + 0.1 * d, 0.999 * m2.get(k, 0) + 0.001 * d * d
                p[k] = p[k] - rate * (m1[k] / (1 - 0.9**t)) / (np.sqrt(m2[k] / (1 - 0.999**t)) + 1e-8)
        return self

    def score(self, x: np.ndarray, to: np.ndarray) -> np.ndarray:
        return self.forward(x, to)[-1]


def train(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS, passages: int = TRAIN_PASSAGES) -> GatedAttention | float:
    """A model of labels (doc_id, quality 0 or 1) from whole labelled documents of least hash, train_docs at most, up to so
    many passages together, the document that reaches that number left out; where only one label or none is known, the
    share of label 1 (0.5 without labels). Several labels of a document: their mean decides. Of rows that share a doc_id the
    least text is learned from; rows and labels without an id are left out."""
    known = labels.where("quality is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.avg("quality") >= 0.5).cast("int").alias("y"))
    few = [tuple(r) for r in known.orderBy(F.xxhash64(F.lit(9), "doc_id"), "doc_id").limit(train_docs).collect()]
    if not few:
        return 0.5
    chosen = F.broadcast(docs.sparkSession.createDataFrame([(d, y, i) for i, (d, y) in enumerate(few)], "doc_id long, y int, place int"))  # train_docs rows at most
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(chosen, "doc_id")
    rows = rows.groupBy("doc_id", "y", "place").agg(F.min("text").alias("text"))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, kinds = WordHasher(), kind_table()
        for b in batches:
            for i, j, x, to in encoded(b.column("text"), hasher, kinds):
                bags = [x[f:e].astype(np.float32).tobytes() for f, e in zip(to[:-1].tolist(), to[1:].tolist(), strict=True)]
                yield pa.record_batch({"place": b.column("place").slice(i, j - i), "y": b.column("y").slice(i, j - i), "n": pa.array(np.diff(to), pa.int64()), "x": pa.array(bags, pa.binary())})

    bags = staged(rows.mapInArrow(run, "place int, y int, n long, x binary"))
    own, total = [], 0
    for r in sorted(bags.select("place", "n").collect()):
        total += r.n
        if total > passages and own:
            break
        own.append(r.place)
    got = sorted((r.place, r.y, bytes(r.x)) for r in bags.where(F.col("place").isin(own) if own else F.lit(False)).collect())
    discard(bags)
    y = np.array([r[1] for r in got], float)
    if len(set(y.tolist())) < 2:
        return float(y.mean()) if len(y) else 0.5
    bags = [np.frombuffer(r[2], np.float32).reshape(-1, WIDTH) for r in got]
    to = np.concatenate([[0], np.cumsum([len(x) for x in bags])])
    return GatedAttention().fit(np.concatenate(bags).astype(float), to, y)


def score(docs: DataFrame, model: GatedAttention | float) -> DataFrame:
    """(doc_id, score) for each row of docs (doc_id, text), from all passages of its whole text.

    Null and empty texts are one empty passage. Repeated rows get equal scores, rows without an id are scored. An empty table
    gives no rows. Further columns are not read.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, kinds, use = WordHasher(), kind_table(), sent.value
        for b in batches:
            for i, j, x, to in encoded(b.column("text"), hasher, kinds):
                s = np.full(j - i, use) if isinstance(use, float) else use.score(x, to)
                yield pa.record_batch({"doc_id": b.column("doc_id").slice(i, j - i), "score": s.astype(float)})

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")
