"""Sharding by longest-processing-time scheduling over size classes of groups of equal texts."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, slots, staged

#: Group sizes below 2**EXACT_BITS are classes of their own; larger ones share a class with those that agree in so many
#: leading bits. There are fewer than 2**EXACT_BITS * 4 classes, whatever the data: that bounds what the driver gets.
EXACT_BITS = 16


def size_class(size):
    shift = F.greatest(F.floor(F.log2(size.cast("double"))) - (EXACT_BITS - 1), F.lit(0)).cast("int")
    low = F.call_function("shiftright", size, shift)
    return F.call_function("shiftleft", low, shift)


def lpt_runs(classes: list[tuple[int, int, int]], shards: int) -> list[tuple[int, list[int], list[int]]]:
    """classes: (class, number of groups, their total size). For each class the shards its groups go to, as runs of ranks:
    (class, ends of the runs, shards). Largest first, each group to the least loaded shard of a heap. Groups of a class
    count as equal, so whole rounds over the shards are dealt at once and the heap deals what remains."""
    heap, out = [(0.0, s) for s in range(shards)], []
    heapq.heapify(heap)
    for c, count, total in sorted(classes, key=lambda x: (-x[2] / x[1], x[0])):
        item, left, got = max(total / count, 1e-9), count, [0] * shards
        if left > 2 * shards:
            dealt = lambda level: sum(max(0, int((level - load) // item)) for load, _ in heap)
            low, high = heap[0][0], heap[0][0] + item * (count + 1)
            for _ in range(80):  # the highest level to which no more than count groups fill the shards
                mid = (low + high) / 2
                low, high = (mid, high) if dealt(mid) <= count else (low, mid)
            filled = []
            for load, s in heap:
                n = max(0, int((low - load) // item))
                got[s], left = n, left - n
                filled.append((load + n * item, s))
            heap = filled
            heapq.heapify(heap)
        for _ in range(left):
            load, s = heapq.heappop(heap)
            got[s] += 1
            heapq.heappush(heap, (load + item, s))
        ends, to, at = [], [], 0
        for s, n in enumerate(got):
            if n:
                at += n
                ends.append(at)
                to.append(s)
        out.append((c, ends, to))
    return out


def assign_shards(docs: DataFrame, shards: int = 40) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for each row of docs (doc_id, text).

    Size: UTF-8 bytes and 16. Equal texts are one group and share a shard; null counts as empty. The law is `bytes`: sizes of
    shards are near equal unless one group alone exceeds a fair share. Slots count from 0 in each shard without gaps.
    An empty table gives no rows. Rows that repeat a doc_id are rows of their own; further columns are not read.
    """
    text = F.col("text").cast("string")
    rows = staged(docs.select("doc_id", (F.coalesce(F.octet_length(text), F.lit(0)) + 16).cast("long").alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"), F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256).alias("text_key")))
    groups = staged(rows.groupBy("text_key").agg(F.sum("size").alias("group_size")).withColumn("class", size_class(F.col("group_size"))))
    classes = [tuple(r) for r in groups.groupBy("class").agg(F.count("*"), F.sum("group_size")).collect()]
    plan = docs.sparkSession.createDataFrame(lpt_runs(classes, shards), "class long, ends array<long>, shards array<int>")
    ranked = slots(groups, ["class"], ["text_key"], "rank")
    placed = ranked.join(plan, "class").select("text_key", F.expr("shards[size(filter(ends, e -> e <= rank))]").alias("shard"))
    placed = staged(placed)
    out = staged(rows.join(placed, "text_key").select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard"))
    discard(rows, groups, placed)
    return slots(out, ["shard"], ["doc_id", "text_crc32", "size"], "slot").select("doc_id", "size", "text_crc32", "law", "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
