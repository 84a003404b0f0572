"""Near-duplicate components by a chosen-path similarity join over minwise signatures.

Every document becomes the set of its distinct word shingles. Equal sets fold into one representative. Each of several
independent trees then branches: a node picks, from its own path alone, one signature position or now and then two, and
sends each member on under the value found there; members of similar sets keep meeting. Nodes of few members are
compared exhaustively by their sketches. In a large node all members are compared with one of them, the pivot, row by row.
Those that agree with it are one cluster already; if the others fit in a task, they are compared with all members, in parts
of bounded size, and the node is done. Only nodes with more others branch on. The loosely linked clusters are candidates only: each is confirmed on full sets. Clusters beyond a task's bound are cut in blocks that
share a pivot; then every member outside a cluster's largest confirmed component is compared with all the others, so that
no pair of different components stays unseen.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, discard, group_bounds, local_forest, staged, whole_groups
from .tokens import GOLDEN, M1, M2, WordHasher, hashed_words, mix, shingles

POSITIONS = 64
#: A node of more members than NODE is large. Of such a node, so many members as PART and as many others at most meet in a
#: task. A block of more members or shingles than those of BLOCK is cut.
NODE, PART, BLOCK, BLOCK_SHINGLES = 1024, 4096, 512, 400_000
FIRST_DEPTH, LAST_DEPTH = 2, 8


def trees_for(similarity: float, recall: float, depth: int = LAST_DEPTH) -> int:
    """Trees needed so that a pair at the given similarity meets, at that depth, in one of them with that probability. All
    trees read the same signatures, so that the chance is that over the number of positions in which the pair agrees."""
    if not recall < 1:
        raise ValueError(f"recall {recall}: no number of trees is certain")
    more = 1 / similarity - 1
    agree = [math.comb(POSITIONS, n) * similarity**n * (1 - similarity) ** (POSITIONS - n) for n in range(POSITIONS + 1)]
    lost = np.zeros(POSITIONS + 1)
    share = np.arange(POSITIONS + 1) / POSITIONS
    for _ in range(depth):  # chance that all of a pair's shared paths have ended
        one = 1 - share + share * lost
        lost = one * (1 - more + more * one)
    trees = 1
    while agree @ lost**trees > 1 - recall:
        trees += 1
    return trees


def signing(k: int):
    """Batches of (doc_id, text) to a row each: set size, two hashes of the set, minwise signature."""
    flip, turn = mix(np.arange(1, POSITIONS + 1, dtype=np.uint64)), mix(np.arange(1001, 1001 + POSITIONS, dtype=np.uint64)) | np.uint64(1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for b in batches:
            ids = b.column("doc_id")
            for i, j, h, at in hashed_words(b.column("text"), hasher):
                s, to = shingles(h, at, k)
                n = np.diff(to)
                full = n > 0
                start = to[:-1][full]
                sig = np.zeros((j - i, POSITIONS), np.uint32)
                k1, k2 = np.zeros(j - i, np.uint64), np.zeros(j - i, np.uint64)
                if len(start):
                    for p in range(POSITIONS):
                        sig[full, p] = np.minimum.reduceat((s ^ flip[p]) * turn[p], start) >> np.uint64(32)
                    k1[full], k2[full] = np.add.reduceat(s, start), np.add.reduceat(mix(s), start)
                yield pa.record_batch({"doc_id": ids.slice(i, j - i), "n_shingles": n.astype(np.int64), "k1": k1.view(np.int64), "k2": k2.view(np.int64), "sig": pa.array([x.tobytes() for x in sig], pa.binary())})

    return run


SIGNED = "doc_id long, n_shingles long, k1 long, k2 long, sig binary"


def children(path: np.ndarray, sig: np.ndarray, more: float) -> tuple[np.ndarray, np.ndarray]:
    """Next paths of members at nodes, and the rows they come from. Which positions a node looks at follows from its
    path alone: one always, a second with the chance that keeps the expected number of shared paths level. No pair of
    path and row comes out twice."""
    first = (mix(path ^ M1) % np.uint64(POSITIONS)).astype(np.int64)
    second = (mix(path ^ M2) % np.uint64(POSITIONS)).astype(np.int64)
    twice = np.flatnonzero((mix(path ^ GOLDEN) < np.uint64(int(more * 2.0**64))) & (first != second))
    row = np.concatenate([np.arange(len(path)), twice])
    at = np.concatenate([first, second[twice]])
    return mix(mix(path[row] + at.astype(np.uint64)) ^ sig[row, at].astype(np.uint64)), row


def rooted(trees: int, more: float):
    """Signatures to (path, rep) at the first depth of all trees."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rep = b.column("rep").to_numpy()
            sig = np.frombuffer(b"".join(b.column("sig").to_pylist()), np.uint32).reshape(-1, POSITIONS)
            for t in range(trees):
                row = np.arange(len(rep))
                path = np.full(len(rep), mix(np.array([t + 1], np.uint64))[0])
                for _ in range(FIRST_DEPTH):
                    path, came = children(path, sig[row], more)
                    row = row[came]
                yield pa.record_batch({"path": path.view(np.int64), "rep": rep[row]})

    return run


def branched(more: float):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rep = b.column("rep").to_numpy()
            if len(rep):
                sig = np.frombuffer(b"".join(b.column("sig").to_pylist()), np.uint32).reshape(-1, POSITIONS)
                path, row = children(b.column("path").to_numpy().view(np.uint64), sig, more)
                yield pa.record_batch({"path": path.view(np.int64), "rep": rep[row]})

    return run


def meeting(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (path, rep) without the nodes of one member."""
    for t in whole_groups(batches, ["path"]):
        path = t.column("path").to_numpy()
        same = np.concatenate([[False], path[1:] == path[:-1], [False]])
        yield from t.filter(pa.array(same[1:] | same[:-1])).combine_chunks().to_batches()


def sketches_of(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, POSITIONS)


def by_pivot(least: float):
    """Members of large nodes with the node's pivot and both sketches: whether the sketches agree."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                near = (sketches_of(b.column("sketch")) == sketches_of(b.column("other"))).sum(1) >= least * POSITIONS
                yield pa.record_batch([b.column("path"), b.column("rep"), b.column("pivot"), b.column("n"), pa.array(near)], names=["path", "rep", "pivot", "n", "near"])

    return run


def grown(rep: np.ndarray, sk: np.ndarray, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Links of the components in which sketches agree. One component grows after another; only those outside are compared."""
    free = np.arange(len(rep))
    while len(free) > 1:
        todo, free = [free[0]], free[1:]
        root = todo[0]
        while todo and len(free):
            near = (sk[free] == sk[todo.pop()]).sum(1) >= least * POSITIONS
            if near.any():
                got, free = free[near], free[~near]
                todo += got.tolist()
                yield np.full(len(got), rep[root]), rep[got]


def outsider_links(least: float):
    """Sorted parts of nodes (path, part, role, rep, sketch): others (role 0, the same in all parts) and members that agree
    with the pivot (role 1). Links of the others with one another, and of each with one member at most: those are one
    cluster."""

    def links_of(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches, ["path", "part"]):
            rep, part, role, sk = t.column("rep").to_numpy(), t.column("part").to_numpy(), t.column("role").to_numpy(), sketches_of(t.column("sketch"))
            at, links = group_bounds([t.column("path").to_numpy(), part]), [(rep[:0], rep[:0])]
            for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                m = i + int((role[i:j] == 0).sum())
                if part[i] == 0:
                    links += grown(rep[i:m], sk[i:m], least)
                for x in range(i, m):
                    near = np.flatnonzero((sk[m:j] == sk[x]).sum(1) >= least * POSITIONS)[:1]
                    links.append((np.full(len(near), rep[x]), rep[m + near]))
            a, b = (np.concatenate(x) for x in zip(*links, strict=True))
            yield pa.record_batch({"a": a, "b": b})

    return lambda batches: local_forest(links_of(batches))


def leaf_links(least: float):
    """Sorted leaves (path, rep, sketch) to links of their components, where a link means that the sketches agree in
    that share of the positions at least. A group of near copies meets in many leaves; the links that go out are a forest of
    all that a task has found."""

    def links_of(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(batches, ["path"]):
            path, rep, sk = t.column("path").to_numpy(), t.column("rep").to_numpy(), sketches_of(t.column("sketch"))
            at = group_bounds([path])
            size = np.diff(at)
            two = at[:-1][size == 2]
            ok = two[(sk[two] == sk[two + 1]).sum(1) >= least * POSITIONS]
            links = [(rep[ok], rep[ok + 1])]
            for i, j in zip(at[:-1][size > 2].tolist(), at[1:][size > 2].tolist(), strict=True):
                links += grown(rep[i:j], sk[i:j], least)
            a, b = (np.concatenate(x) for x in zip(*links, strict=True))
            yield pa.record_batch({"a": a, "b": b})

    return lambda batches: local_forest(links_of(batches))


def confirmed(k: int, num: int, den: int):
    """Sorted blocks (cluster, block, role, rep, comp, text) to links between texts whose full sets are similar enough.
    Role 0 members are linked with one another; if there are queries (role 1), these with members of other components."""

    def links(rep, comp, role, s, to):
        n = np.diff(to)
        _, inv = np.unique(s, return_inverse=True)
        seen = np.zeros(inv.max() + 1 if len(inv) else 1, bool)

        def near(x, others):
            seen[inv[to[x] : to[x + 1]]] = True
            parts = [seen[inv[to[o] : to[o + 1]]].sum() for o in others] if len(others) < 64 else np.add.reduceat(seen[inv], to[:-1])[others]
            seen[inv[to[x] : to[x + 1]]] = False
            both = np.array(parts)
            return den * both >= num * (n[x] + n[others] - both)

        fits = lambda x, others: others[(den * np.minimum(n[others], n[x]) >= num * np.maximum(n[others], n[x]))]
        if role.any():
            members = np.flatnonzero(role == 0)
            for x in np.flatnonzero(role == 1):
                others = fits(x, members[comp[members] != comp[x]])
                if len(others):
                    for o in others[near(x, others)]:
                        yield rep[x], rep[o]
            return
        free = np.arange(len(rep))
        while len(free) > 1:
            todo, free = [free[0]], free[1:]
            while todo and len(free):
                x = todo.pop()
                others = fits(x, free)
                if len(others):
                    got = others[near(x, others)]
                    free = free[~np.isin(free, got)]
                    todo += got.tolist()
                    for o in got:
                        yield rep[x], rep[o]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for t in whole_groups(batches, ["cluster", "block"]):
            rep, comp, role = (t.column(c).to_numpy() for c in ("rep", "comp", "role"))
            at = group_bounds([t.column("cluster").to_numpy(), t.column("block").to_numpy()])
            texts = t.column("text").combine_chunks()
            texts = texts.chunk(0) if isinstance(texts, pa.ChunkedArray) else texts
            a, b = [], []
            sets = (x for i, j, h, w in hashed_words(texts, hasher) for s, to in [shingles(h, w, k)] for x in np.split(s, to[1:-1]))
            for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                own = [next(sets) for _ in range(j - i)]
                to = np.concatenate([[0], np.cumsum([len(x) for x in own])])
                for x, y in links(rep[i:j], comp[i:j], role[i:j], np.concatenate(own), to):
                    a.append(x)
                    b.append(y)
            yield pa.record_batch({"a": np.array(a, np.int64), "b": np.array(b, np.int64)})

    return run


def candidate_clusters(reps: DataFrame, similarity: float, recall: float) -> DataFrame:
    """(v, root): loosely linked clusters of representatives (rep, n_shingles, sig) that share leaves of the trees."""
    more, least = 1 / similarity - 1, similarity - 4.5 * math.sqrt(similarity * (1 - similarity) / POSITIONS)
    sigs, sketches, found = reps.select("rep", "sig"), reps.select("rep", "sketch"), []
    node, link = "path long, rep long", "a long, b long"
    rows = staged(sigs.mapInArrow(rooted(trees_for(similarity, recall), more), node))
    for depth in range(FIRST_DEPTH, LAST_DEPTH + 1):
        pivot = F.min_by("rep", F.xxhash64("path", "rep")).alias("pivot")
        large = rows.groupBy("path").agg(F.count("*").alias("n"), pivot).where(F.col("n") > NODE)
        large = staged(large.join(sketches.select(F.col("rep").alias("pivot"), F.col("sketch").alias("other")), "pivot"))
        leaves = rows.join(large.select("path"), "path", "left_anti").repartition("path").sortWithinPartitions("path", "rep").mapInArrow(meeting, node)
        found.append(staged(leaves.join(sketches, "rep").repartition("path").sortWithinPartitions("path", "rep").mapInArrow(leaf_links(least), link)))
        if large.isEmpty():
            break
        judged = staged(rows.join(large, "path").join(sketches, "rep").mapInArrow(by_pivot(least), "path long, rep long, pivot long, n long, near boolean"))
        far = judged.where("not near")
        others = staged(far.groupBy("path").agg(F.count("*").alias("others")))
        found.append(judged.where("near and rep <> pivot").select(F.col("pivot").alias("a"), F.col("rep").alias("b")))
        few, many = others.where(F.col("others") <= PART).select("path"), others.where(F.col("others") > PART).select("path")
        parts = F.ceil(F.col("n") / PART)
        asked = far.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1))).withColumn("role", F.lit(0))
        known = judged.where("near").withColumn("part", F.pmod(F.xxhash64("rep"), parts)).withColumn("role", F.lit(1))
        both = asked.unionByName(known).join(few, "path", "left_semi").select("path", "part", "role", "rep").join(sketches, "rep")
        found.append(staged(both.repartition("path", "part").sortWithinPartitions("path", "part", "role", "rep").mapInArrow(outsider_links(least), link)))
        discard(rows)
        if many.isEmpty():
            break
        if depth == LAST_DEPTH:
            found.append(far.join(many, "path", "left_semi").select(F.col("pivot").alias("a"), F.col("rep").alias("b")))
            break
        rows = staged(judged.join(many, "path", "left_semi").select("path", "rep").join(sigs, "rep").mapInArrow(branched(more), node))
    return components(reduce(DataFrame.unionByName, found))


def near_duplicates(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, recall: float = 0.9999) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of docs (doc_id, text): documents are linked if their sets
    of k-word shingles have den * |intersection| >= num * |union|.

    Null, empty and wordless texts: n_shingles 0, alone. Rows that share a doc_id are one node. A null doc_id has no
    component and is kept. Of repeated rows all have the same verdict. Further columns are not read.
    """
    signed = staged(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(signing(k), SIGNED))
    key = ["k1", "k2", "n_shingles"]
    real = signed.where("n_shingles > 0 and doc_id is not null")
    sketch = F.expr("unhex(regexp_replace(hex(sig), '(..)......', '$1'))")
    reps = staged(real.groupBy(*key).agg(F.min("doc_id").alias("rep"), F.first("sig").alias("sig")).withColumn("sketch", sketch))
    loose = staged(candidate_clusters(reps, num / den, recall))
    edges = staged(confirm(docs, reps, loose, k, num, den))
    discard(loose)
    # the equal sets of a representative, and the confirmed links between representatives
    comp = staged(components(edges))
    same = reps.select(*key, "rep").join(comp.select(F.col("v").alias("rep"), "root"), "rep", "left").select(*key, F.coalesce("root", "rep").alias("component"))
    joined = signed.join(same, key, "left").select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component")).alias("component"))
    out = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return joined.select("doc_id", "n_shingles", out.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def confirm(docs: DataFrame, reps: DataFrame, loose: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """Links (a, b) within the loose clusters (v, root), on full sets."""
    members = loose.select(F.col("v").alias("rep"), F.col("root").alias("cluster")).join(reps.select("rep", "n_shingles"), "rep")
    sizes = members.groupBy("cluster").agg(F.count("*").alias("m"), F.sum("n_shingles").alias("s"))
    cut = F.greatest(F.ceil(F.col("m") / BLOCK), F.ceil(F.col("s") / BLOCK_SHINGLES))
    placed = staged(members.join(sizes.select("cluster", cut.alias("blocks")), "cluster"))
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), F.col("text").cast("string").alias("text")).where("rep is not null")
    schema, own = "a long, b long", F.pmod(F.xxhash64("rep"), F.col("blocks"))
    cols = ["cluster", "block", "role", "rep", "comp", "text"]

    def compare(rows: DataFrame) -> DataFrame:
        return rows.select(cols).repartition("cluster", "block").sortWithinPartitions("cluster", "block", "role", "rep").mapInArrow(confirmed(k, num, den), schema)

    # the pivot (the cluster's least member) is in all blocks; each other member in one
    pivot = F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)
    first = placed.withColumn("block", F.explode(F.when(F.col("rep") == F.col("cluster"), pivot).otherwise(F.array(own)))).select("cluster", "block", "rep")
    edges = staged(compare(first.join(texts, "rep").withColumns({"role": F.lit(0), "comp": F.col("rep")})))
    wide = placed.where("blocks > 1")
    if wide.isEmpty():
        return edges
    comp = staged(components(edges))
    parts = staged(wide.join(comp.select(F.col("v").alias("rep"), "root"), "rep", "left").select("cluster", "blocks", "rep", "n_shingles", F.coalesce("root", "rep").alias("comp")))
    largest = parts.groupBy("cluster", "comp").agg(F.count("*").alias("m")).groupBy("cluster").agg(F.max(F.struct("m", "comp")).alias("x")).select("cluster", F.col("x.comp").alias("main"))
    rest = parts.join(largest, "cluster").where("comp <> main")
    if rest.isEmpty():
        return edges
    chunks = rest.groupBy("cluster").agg(F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n_shingles") / BLOCK_SHINGLES)).alias("chunks"))
    rest = rest.drop("main").join(chunks, "cluster")
    block = lambda c, x: F.col("blocks") * c + x  # noqa: E731  one for each pair of a block and a chunk of queries
    ask = rest.withColumn("block", F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda b: block(F.pmod(F.xxhash64("rep"), F.col("chunks")), b))))
    all_ = parts.join(chunks, "cluster").withColumn("block", F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1), lambda c: block(c, own))))
    rows = ask.withColumn("role", F.lit(1)).select("cluster", "block", "role", "rep", "comp").unionByName(all_.withColumn("role", F.lit(0)).select("cluster", "block", "role", "rep", "comp"))
    return edges.unionByName(compare(rows.join(texts, "rep")))
