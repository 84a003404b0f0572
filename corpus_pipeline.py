"""The corpus pipeline: language ID, near-duplicates, benchmark decontamination, mixing, sharding."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import functions as F

from lakelocator.llm import decontaminate, langid, mixing, neardup, sharding
from lakelocator.llm.common import discard, named, staged


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the compression classifier does not reject, lang as they had it. Documents without a letter
    go (null and empty texts too), and so do those whose two best languages are all but level. Where no row has a language
    nothing can be learned, hence nothing told: all documents stay. Equal rows stay or go together; all columns stay."""
    learned = langid.learn(docs)
    if not learned:
        return docs
    found = langid.identify(docs, learned)
    return found.where(~F.col(found.columns[-1]).rejected).select(named(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component stays: that of the least doc_id, one row of it. Documents without an id
    can't be told apart by it and all stay; null and empty texts are like nothing else. All columns stay."""
    verdict = neardup.near_duplicates(docs.select("doc_id", "text"))
    kept = verdict.where("kept").select("doc_id").distinct()
    known = docs.where("doc_id is not null")
    first = known.join(kept, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return first.unionByName(docs.where("doc_id is null")).select(named(docs))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text doesn't hold half of a benchmark item's words in tiles. Null and empty texts stay, and so does
    everything where the benchmark is empty. Equal rows stay or go together; all columns stay."""
    return decontaminate.drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix draws, as often as it draws them. Documents without an id, and rows that repeat one, are
    drawn each by itself; a null source is a source; documents without words go with their source's order. All columns
    stay; an empty table gives an empty mix."""
    return mixing.draw(docs)


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The shard and slot of each document of the mix, a row for each of its copies. Equal texts share a shard; a null text
    counts as empty; ids may be null or repeat. Columns other than doc_id and text are not read."""
    return sharding.assign_shards(docs, 40)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixture", mixture), ("shards", shards)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, one after another. What a stage wrote goes when the next one has written; what the last one reads goes
    with the session."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        before, docs = docs, stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = staged(docs)
            discard(before)
    return docs


#: Hashing, sketches and compression are beyond SQL: tests/llm holds the stages against brute force.
ORACLE_SQL = None
