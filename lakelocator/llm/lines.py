"""Line deduplication by distinct-site spread: lines that stand on many sites are boilerplate and go everywhere."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, staged

MIN_SITES, LG_K = 10, 12
#: Estimates within this share of the threshold are counted exactly: six standard errors of a sketch with 2**LG_K slots.
BAND = 6 * 0.83 / 2 ** (LG_K / 2)
SEED = 42  # of Spark's xxhash64


def spread_lines(docs: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """(doc_id, n_lines, n_removed, text) for each row of docs (doc_id, text, source): lines found on min_sites distinct
    sources or more are removed from all texts.

    A line is compared without spaces at its ends; lines of spaces only stay and count nowhere. A null source is no site.
    Null text: no lines, null; a text may become empty. Rows are told apart by their texts, never by their ids, so null and
    repeated ids do no harm; equal texts lose the same lines. An empty table gives no rows. Further columns are not read.
    Sketches of the sites merge by line; a line can only qualify if it occurs often enough on more than one
    site, which plain counts tell before any sketch is made.
    """
    text = F.col("text").cast("string")
    line = F.explode(F.array_distinct(F.transform(F.split(text, "\n"), lambda x: F.trim(x))))
    own = [F.xxhash64(F.lit(11), text).alias("t"), F.xxhash64(F.lit(12), text).alias("t2")]
    occ = docs.select(*own, F.col("source").cast("string").alias("site"), line.alias("line")).where("line <> ''")
    occ = staged(occ.select("t", "t2", "site", F.xxhash64("line").alias("h"), F.xxhash64(F.lit(7), "line").alias("h2")))
    key = ["h", "h2"]
    often = staged(occ.groupBy(key).agg(F.count("site").alias("n"), F.min("site").alias("lo"), F.max("site").alias("hi")).where((F.col("n") >= min_sites) & (F.lit(min_sites <= 1) | (F.col("lo") != F.col("hi")))).select(key))
    spread = staged(occ.where("site is not null").join(often, key).groupBy(key).agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", F.lit(LG_K))).alias("sites")))
    sure = spread.where(F.col("sites") > min_sites * (1 + BAND) + 1).select(key)
    near = spread.where(F.abs(F.col("sites") - min_sites) <= min_sites * BAND + 1).select(key)
    exact = occ.join(near, key).groupBy(key).agg(F.countDistinct("site").alias("n")).where(F.col("n") >= min_sites).select(key)
    gone = staged(sure.unionByName(exact))
    lost = occ.join(gone, key).groupBy("t", "t2").agg(F.collect_set("h").alias("lost"))
    lost = staged(lost)
    discard(often, spread, occ)

    def rebuild(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, m, out = [], [], []
            for t, x in zip(b.column("text").to_pylist(), b.column("lost").to_pylist(), strict=True):
                parts = t.split("\n") if t is not None else []
                real = [p.strip(" ") for p in parts]
                n.append(sum(p != "" for p in real))
                if x:
                    bad = set(x)
                    ok = [p == "" or signed(xxhash.xxh64_intdigest(p.encode(), SEED)) not in bad for p in real]
                    m.append(len(ok) - sum(ok))
                    out.append("\n".join(p for p, k in zip(parts, ok, strict=True) if k))
                else:
                    m.append(0)
                    out.append(t)
            yield pa.record_batch({"doc_id": b.column("doc_id"), "n_lines": pa.array(n, pa.int64()), "n_removed": pa.array(m, pa.int64()), "text": pa.array(out, pa.string())})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), *own)
    # a merge join at every size: how much boilerplate a corpus has is not bounded
    return rows.join(lost.hint("merge"), ["t", "t2"], "left").select("doc_id", "text", "lost").mapInArrow(rebuild, "doc_id long, n_lines long, n_removed long, text string")


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x
