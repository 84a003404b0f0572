"""Mixing of sources to target weights with exact block quotas, dealt by a multivariate-hypergeometric splitting tree.

A keyed hash puts the documents of a source in random order and cuts the order in blocks. A source's target fixes how
often its whole order is drawn and up to which hash a last, partial draw goes. The tree halves the output shards again and
again and splits the vector of the sources' block quotas between the halves, so that each shard gets its exact number of
blocks and the sources stay mixed. The blocks a shard draws of a source are a run of one random permutation: disjoint.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, discard, free_name, named, row_numbers, staged

#: Blocks of a source are 2**BLOCK_BITS at most, and fewer where there are so many sources that the plan, a row for each
#: block, would have more than PLAN_ROWS rows.
BLOCK_BITS, PLAN_ROWS = 10, 1 << 20
#: Plan rows up to which the plan is small enough to broadcast, about 60 MB; beyond it, it is joined.
BROADCAST_ROWS = 1 << 20
REPEATS = 3
#: Salts that rows are dealt by where many are alike.
SALTS = 256


def targets(sizes: list[int], weights: list[int], repeats: int = REPEATS) -> list[float]:
    """Shares of the total by weight; none above repeats times its size, the excess shared again by weight."""
    out, free, left = [0.0] * len(sizes), list(range(len(sizes))), float(sum(sizes))
    while free:
        unit = left / sum(weights[i] for i in free)
        over = [i for i in free if weights[i] * unit > repeats * sizes[i]]
        for i in over or free:
            out[i] = float(repeats * sizes[i]) if over else weights[i] * unit
        if not over:
            break
        left -= sum(out[i] for i in over)
        free = [i for i in free if i not in set(over)]
    return out


def split_quotas(quotas: list[int], shards: int, seed: int) -> np.ndarray:
    """Rows of block counts by source for each shard; each shard's sum is the same but for one."""
    out = np.zeros((shards, len(quotas)), np.int64)

    def split(first: int, end: int, q: np.ndarray) -> None:
        if end - first == 1:
            out[first] = q
            return
        mid, total = (first + end) // 2, int(q.sum())
        n = total * (mid - first) // (end - first)
        left = np.random.default_rng([seed, first, end]).multivariate_hypergeometric(q, n, method="marginals") if total else q
        split(first, mid, left)
        split(mid, end, q - left)

    if len(quotas):
        split(0, shards, np.array(quotas, np.int64))
    return out


def ordered(docs: DataFrame, seed: int) -> DataFrame:
    """Rows of docs as _doc with source key _s, size _w and place _o in their source's random order. The place hangs on
    source, id and text; of rows that agree in all three, each has a place of its own."""
    text, source = F.col("text").cast("string"), F.col("source").cast("string")
    size = F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")
    key = F.when(source.isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), source))
    salt = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(SALTS))
    rows = docs.select(F.struct(*named(docs)).alias("_doc"), key.alias("_s"), size.alias("_w"), F.xxhash64(F.lit(seed), key, F.col("doc_id"), text).alias("_h"), salt.alias("_salt"))
    repeated = staged(rows.groupBy("_h").count().where("count > 1").select("_h"))
    place = lambda df: df.withColumn("_o", F.call_function("shiftrightunsigned", F.xxhash64("_h", "_n"), F.lit(1))).select("_doc", "_s", "_w", "_o")
    if repeated.isEmpty():
        return place(rows.withColumn("_n", F.lit(0).cast("long")))
    once = rows.join(repeated, "_h", "left_anti").withColumn("_n", F.lit(0).cast("long"))
    alike = row_numbers(rows.join(repeated, "_h", "left_semi"), "_h", "_salt", "_n")
    return place(once.unionByName(alike))


def dealt(docs: DataFrame, shards: int, seed: int, weights: tuple[int, ...]) -> DataFrame:
    """Rows of docs as _doc with their place _o in the order and _mix, a struct: size, source_size, target, copies and
    shards, the output shard of each copy."""
    spark, all_ = docs.sparkSession, ordered(docs, seed)
    rows = staged(all_.select("_s", "_o", "_w"))
    sizes = {r[0]: (r[1], r[2]) for r in rows.groupBy("_s").agg(F.sum("_w"), F.count("*")).collect()}
    names = sorted(sizes, key=lambda s: (s == "n", s))
    size = [sizes[s][0] for s in names]
    bits = max(0, min(BLOCK_BITS, (PLAN_ROWS // max(len(names), 1)).bit_length() - 1))
    n_blocks, shift = 1 << bits, 63 - bits
    block = F.call_function("shiftrightunsigned", F.col("_o"), F.lit(shift)).cast("int")
    aims = targets(size, [weights[i % len(weights)] for i in range(len(names))])
    whole = [min(int(t // n), REPEATS) if n else 0 for n, t in zip(size, aims, strict=True)]
    rest = [t - k * n for n, t, k in zip(size, aims, whole, strict=True)]
    small = lambda df, n: F.broadcast(df) if n <= BROADCAST_ROWS else df
    # a source's last, partial draw: its order up to a place, by block sums and then within the block where it ends
    want = small(spark.createDataFrame([(s, float(r)) for s, r in zip(names, rest, strict=True)], "_s string, rest double"), len(names))
    blocks = staged(rows.groupBy("_s", block.alias("_b")).agg(F.sum("_w").alias("w")))
    w = Window.partitionBy("_s").orderBy("_b")
    ends = blocks.withColumn("before", F.sum("w").over(w) - F.col("w")).join(want, "_s").where("before <= rest and rest < before + w")
    ends = small(ends.select("_s", "_b", "before", "rest"), len(names))
    near = rows.withColumn("_b", block).join(ends, ["_s", "_b"]).withColumn("to", F.col("before") + F.sum("_w").over(Window.partitionBy("_s", "_b").orderBy("_o")))
    fits = F.col("to") <= F.col("rest")
    cuts = {r[0]: r[1:] for r in near.groupBy("_s").agg(F.max(F.when(fits, F.col("_o"))), F.max(F.when(fits, F.col("to"))), F.min("_b"), F.min("before")).collect()}
    last, missing = [], []
    for s, r in zip(names, rest, strict=True):
        at, taken, b, before = cuts.get(s, (None, None, 0, 0.0))
        last.append((b << shift) - 1 if at is None else at)
        missing.append(r - (before if at is None else taken) if s in cuts else 0.0)
    # what the cut at a document's edge leaves open goes to the one later document that fits best, if that is nearer
    open_ = small(spark.createDataFrame([(s, at, m) for s, at, m in zip(names, last, missing, strict=True)], "_s string, last long, missing double"), len(names))
    gap = F.abs(F.col("missing") - F.col("_w"))
    later = rows.join(open_, "_s").where((F.col("_o") > F.col("last")) & (F.col("missing") > 0) & (gap < F.col("missing")))
    extra = {r[0]: r[1] for r in later.groupBy("_s").agg(F.min_by("_o", F.struct(gap.alias("gap"), "_o"))).collect()}
    discard(blocks, rows)
    partial = [(last[i] >> shift) + 1 if last[i] >= 0 else 0 for i in range(len(names))]
    more = [extra[s] >> shift if s in extra and extra[s] >> shift >= partial[i] else -1 for i, s in enumerate(names)]
    quotas = split_quotas([whole[i] * n_blocks + partial[i] + (more[i] >= 0) for i in range(len(names))], shards, seed)
    plan = []
    for i, s in enumerate(names):
        to = np.random.default_rng([seed, i]).permutation(np.repeat(np.arange(shards), quotas[:, i]))
        tail = to[whole[i] * n_blocks :]
        for b in range(n_blocks):
            mine = [int(to[e * n_blocks + b]) for e in range(whole[i])]
            if b < partial[i] or b == more[i]:
                mine.append(int(tail[min(b, partial[i])]))
            plan.append((s, b, size[i], aims[i], whole[i], last[i], extra.get(s, -1), mine))
    plan = spark.createDataFrame(plan, "_s string, _b int, _size long, _target double, _whole int, _last long, _extra long, _to array<int>")
    drawn = all_.withColumn("_b", block).join(small(plan, len(names) * n_blocks), ["_s", "_b"])
    copies = F.col("_whole") + ((F.col("_o") <= F.col("_last")) | (F.col("_o") == F.col("_extra"))).cast("int")
    mixed = F.struct(F.col("_w").alias("size"), F.col("_size").alias("source_size"), F.col("_target").alias("target"), copies.alias("copies"), F.slice("_to", 1, copies).alias("shards"))
    return drawn.select("_doc", "_o", mixed.alias("_mix"))


def mix_sources(docs: DataFrame, shards: int = 16, seed: int = 17, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Each row of docs (doc_id, text, source) with its columns and, last, mix, a struct: size, source_size, target, copies
    and shards, the output shard of each copy.

    Size: words, 0 for null and empty texts. Sources in code point order, null last as a source of its own, weigh by turns. A
    document is drawn at most REPEATS times. The same input gives the same result. Rows without an id and rows that repeat
    one are rows of their own; of rows that are alike any may be the one that is drawn. Empty documents go with the order. An
    empty table gives no rows. If docs has a column called mix, that stays, and ours has underscores behind its name. The
    driver gets a row for each source.
    """
    out = dealt(docs, shards, seed, weights)
    return out.select("_doc.*", F.col("_mix").alias(free_name(docs, "mix")))


def draw(docs: DataFrame, shards: int = 16, seed: int = 17, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """The mix itself: the columns of docs, a row for each copy that is drawn, shard after shard, shuffled in each. Odd rows
    are as in mix_sources()."""
    copies = dealt(docs, shards, seed, weights).select("_doc", "_o", F.posexplode("_mix.shards").alias("_epoch", "_shard"))
    copies = copies.withColumn("_order", F.xxhash64(F.lit(seed + 1), "_o", "_epoch"))
    cut = F.pmod(F.col("_order"), F.lit(64))
    return copies.repartition("_shard", cut).sortWithinPartitions("_shard", "_order").select("_doc.*")
