"""URL filtering by a temporal list join: what was listed when a page was fetched decides, with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def validity(entries: DataFrame) -> DataFrame:
    """Dated list entries (pattern, action, since) as intervals (pattern, action, since, until), until excluded and null
    for the last. A later entry of a pattern ends the one before; of entries of the same date the last in order of their
    actions holds. Entries with a null pattern, action or date count for nothing."""
    known = entries.where("pattern is not null and action is not null and since is not null")
    one = known.groupBy(F.lower("pattern").alias("pattern"), "since").agg(F.max("action").alias("action"))
    return one.withColumn("until", F.lead("since").over(Window.partitionBy("pattern").orderBy("since")))


def host_of(url):
    host = F.regexp_extract(F.lower(url), r"^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)
    return F.nullif(F.regexp_replace(host, r"\.+$", ""), F.lit(""))


def judge(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """(page_id, url, host, fetched, pattern, action, kept) for each capture (page_id, url, fetched).

    A pattern names a host and all below it. Of the entries active at the time of fetching the longest pattern decides:
    action `block` rejects, any other keeps. Without a match, host or date the page is kept and pattern and action are
    null. Captures go to the join once for each domain level; no interval list is broadcast unless Spark measures it as
    small, and a host with many captures is split by the adaptive join. Repeated captures get equal verdicts.
    """
    pages = captures.select("page_id", F.col("url").cast("string").alias("url"), "fetched").withColumn("host", host_of(F.col("url")))
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    asked = pages.where("host is not null and fetched is not null").select("host", "fetched").distinct()
    asked = asked.withColumn("pattern", F.explode(suffixes))
    hit = asked.join(validity(entries), "pattern").where("since <= fetched and (until is null or fetched < until)")
    best = hit.groupBy("host", "fetched").agg(F.max_by(F.struct("pattern", "action"), F.length("pattern")).alias("x"))
    best = best.select("host", "fetched", F.col("x.pattern").alias("pattern"), F.col("x.action").alias("action"))
    out = pages.join(best, ["host", "fetched"], "left")
    return out.select("page_id", "url", "host", "fetched", "pattern", "action", (F.coalesce(F.col("action"), F.lit("")) != "block").alias("kept"))
