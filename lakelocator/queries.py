"""Queries of the driver, by name, and the DuckDB SQL they are held against."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import baselines, costs, operators, streaming, workloads
from .functions import pick, register_block_table, register_locate
from .index import build, store
from .index.keys import key_column
from .index.lookup import Locator, MetadataCache, absent_ranges, locate_each, locate_frame
from .index.refresh import drop_files, label_delta, refresh_index
from .index.segments import BuildOptions
from .sources.indexed import indexed
from .sources.lake import LAKES, label_of, open_files, open_lake, partition_layout, with_file_identity, write_lake

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
EXACT = BuildOptions(n_segments=4, block_values=100, split="exact")
PARQUET = BuildOptions(container="parquet", block_values=50, n_segments=3)

LABEL = {
    "orders": "concat('year=', year(o_orderdate), '/month=', month(o_orderdate), '/part=', o_orderkey % 2)",
    "lineitem": "concat('year=', year(l_shipdate), '/month=', month(l_shipdate), '/part=', l_partkey % 2)",
    "events": "concat('day=', strftime(ts, '%Y-%m-%d'), '/part=', event_id % 4)",
    "documents": "concat('language=', lang, '/part=', doc_id % 8)",
    "pages": "concat('part=', page_id % 16)",
    "customer": "concat('part=', c_custkey % 16)",
    "part": "concat('part=', p_partkey % 8)",
    "supplier": "concat('part=', s_suppkey % 8)",
    "conversations": "concat('part=', conv_id % 8)",
    "embeddings": "concat('part=', vec_id % 8)",
    "benchmark": "concat('part=', item_id % 8)",
    "labels": "concat('part=', doc_id % 8)",
}


def add(name: str, fn: Query, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLE_SQL[name] = sql


def postings_sql(table: str, key: str, where: str = "true") -> str:
    return f"select {key} as \"key\", count(distinct {LABEL[table]}) n_files, string_agg(distinct {LABEL[table]}, ',' order by {LABEL[table]}) labels from {table} where {where} and {key} is not null group by 1"


def picks_sql(table: str, key: str, n: int = 10) -> str:
    return f"(select distinct {key} v from {table} order by md5(concat({key}, '42')), {key} limit {n})"


# (query, table, column, Spark expression, SQL expression)
BUILT = [
    ("orders_orderkey", "orders", "o_orderkey", None, "o_orderkey"),
    ("orders_custkey", "orders", "o_custkey", None, "o_custkey"),
    ("lineitem_orderkey", "lineitem", "l_orderkey", None, "l_orderkey"),
    ("lineitem_strkey", "lineitem", "strkey", "concat('ORD-', lpad(l_orderkey, 10, '0'))", "concat('ORD-', lpad(cast(l_orderkey as varchar), 10, '0'))"),
    ("events_user", "events", "user_id", None, "user_id"),
    ("events_type", "events", "event_type", None, "event_type"),
    ("events_json_k", "events", "json_k", "cast(get_json_object(props, '$.k') as long)", "cast(json_extract(props, '$.k') as bigint)"),
    ("events_ts", "events", "ts", None, "epoch_us(ts)"),
    ("orders_date", "orders", "o_orderdate", None, "epoch_us(o_orderdate)"),
    ("customer_name", "customer", "c_name", None, "c_name"),
    ("customer_segment", "customer", "c_mktsegment", None, "c_mktsegment"),
    ("pages_url", "pages", "url", None, "url"),
    ("documents_source", "documents", "source", None, "source"),
    ("documents_hash", "documents", "text_hash", "sha2(text, 256)", "sha256(text)"),
    ("part_brand_orc", "part", "p_brand", None, "p_brand"),
    ("supplier_name", "supplier", "s_name", None, "s_name"),
    ("conversations_id", "conversations", "conv_id", None, "conv_id"),
    ("embeddings_id", "embeddings", "vec_id", None, "vec_id"),
    ("labels_id", "labels", "doc_id", None, "doc_id"),
    ("benchmark_id", "benchmark", "item_id", None, "item_id"),
]
for _n, _t, _c, _e, _s in BUILT:
    add(f"postings_{_n}", lambda s, d, t=_t, c=_c, e=_e: workloads.decoded(s, workloads.index(s, d, f"{t}_lake", c, e)), postings_sql(_t, _s))

VARIANTS = {
    "parquet_container": BuildOptions(container="parquet"),
    "exact_split": EXACT,
    "bitmap": BuildOptions(posting_codec="bitmap"),
    "ids": BuildOptions(posting_codec="ids", offset_codec="plain"),
    "lz4": BuildOptions(compression="lz4"),
    "small_blocks": BuildOptions(block_values=7, n_segments=3),
    "block_bytes": BuildOptions(block_bytes=4096, block_values=1 << 30),
    "bloom_split": BuildOptions(bloom_fpp=0.01),
    "bloom_inline": BuildOptions(bloom_fpp=0.01, bloom_layout="inline"),
}
for _n, _o in VARIANTS.items():
    add(f"variant_{_n}", lambda s, d, o=_o: workloads.decoded(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=o)), postings_sql("orders", "o_custkey"))
add("variant_unique", lambda s, d: workloads.decoded(s, workloads.index(s, d, "orders_lake", "o_orderkey", opts=BuildOptions(assume_unique=True))), postings_sql("orders", "o_orderkey"))

# --- directory and blocks by rank
RANKED = "with k as (select distinct o_custkey k from orders), r as (select k, row_number() over (order by k) - 1 r, count(*) over () n from k), p as (select *, cast(ceil(n / 4.0) as bigint) per from r)"
add(
    "directory_orders_exact",
    lambda s, d: s.createDataFrame([(i, int(r.min_key), int(r.max_key), r.n_values, r.n_blocks) for i, r in enumerate(workloads.index(s, d, "orders_lake", "o_custkey", opts=EXACT).rows)], "segment long, lo long, hi long, n_values long, n_blocks long"),
    f"{RANKED} select r // per as segment, min(k) lo, max(k) hi, count(*) n_values, cast(ceil(count(*) / 100.0) as bigint) n_blocks from p group by 1",
)


def blocks_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey", opts=EXACT)
    from .sources.storage import RangeReader

    at, rows = Locator(h.root, h.column), []
    for i in range(len(h.rows)):
        t = at.table(h, i, RangeReader())
        rows += [(i, b, t.mins[b], t.maxs[b], t.counts[b]) for b in range(len(t.mins))]
    return spark.createDataFrame(rows, "segment long, block long, lo long, hi long, n_values long")


add("blocks_orders_exact", blocks_exact, f"{RANKED} select r // per as segment, (r % per) // 100 as block, min(k) lo, max(k) hi, count(*) n_values from p group by 1, 2")

# --- lookups
LOCATED = "select distinct {k} as \"key\", {label} as label from {t} where {k} in (select v from {p})"
for _n, _t, _c in (("orders_custkey", "orders", "o_custkey"), ("orders_orderkey", "orders", "o_orderkey"), ("lineitem_orderkey", "lineitem", "l_orderkey"), ("pages_url", "pages", "url"), ("events_user", "events", "user_id")):
    add(f"locate_present_{_n}", lambda s, d, t=_t, c=_c: workloads.located(s, h := workloads.index(s, d, f"{t}_lake", c), pick(workloads.lake(s, d, f"{t}_lake"), c)), LOCATED.format(k=_c, label=LABEL[_t], t=_t, p=picks_sql(_t, _c)))
CUST = LOCATED.format(k="o_custkey", label=LABEL["orders"], t="orders", p=picks_sql("orders", "o_custkey"))
for _n, _how in (("cached", lambda: {"cache": MetadataCache(True, True)}), ("root_cached", lambda: {"cache": MetadataCache(True, False)}), ("no_directory", lambda: {"use_directory": False}), ("no_blocks", lambda: {"use_blocks": False})):
    add(f"locate_{_n}", lambda s, d, how=_how: workloads.located(s, workloads.index(s, d, "orders_lake", "o_custkey"), pick(workloads.lake(s, d, "orders_lake"), "o_custkey"), **how()), CUST)
for _n in ("bitmap", "bloom_split", "bloom_inline", "small_blocks", "block_bytes"):
    add(f"locate_{_n}", lambda s, d, o=VARIANTS[_n]: workloads.located(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=o), pick(workloads.lake(s, d, "orders_lake"), "o_custkey")), CUST)
add("locate_names", lambda s, d: workloads.located(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=BuildOptions(posting_codec="names")), pick(workloads.lake(s, d, "orders_lake"), "o_custkey")), CUST)


def rows_of(spark: SparkSession, found: dict) -> DataFrame:
    return spark.createDataFrame([(k, workloads.labels_of(f)) for k, fs in found.items() for f in fs], "key long, label string")


add("locate_many", lambda s, d: rows_of(s, Locator((h := workloads.index(s, d, "orders_lake", "o_custkey")).root, h.column).locate_many(pick(workloads.lake(s, d, "orders_lake"), "o_custkey", 50) + [-1, 10**9])), LOCATED.format(k="o_custkey", label=LABEL["orders"], t="orders", p=picks_sql("orders", "o_custkey", 50)))


def locate_joined(spark: SparkSession, sf_dir: str, where: str = "o_custkey % 50 = 7") -> DataFrame:
    h = workloads.index(spark, sf_dir, "lineitem_lake", "l_orderkey")
    keys = spark.read.parquet(f"{sf_dir}/orders.parquet").where(where).select(F.col("o_orderkey").alias("key"))
    return locate_frame(spark, h, keys).select("key", F.size("files").cast("long").alias("n_files"))


add("join_keys_to_postings", locate_joined, f"select l_orderkey as \"key\", count(distinct {LABEL['lineitem']}) n_files from lineitem where l_orderkey in (select o_orderkey from orders where o_custkey % 50 = 7) group by 1")
add("join_keys_to_postings_all", lambda s, d: locate_joined(s, d, "true"), f"select l_orderkey as \"key\", count(distinct {LABEL['lineitem']}) n_files from lineitem where l_orderkey in (select o_orderkey from orders) group by 1")


def range_labels(spark: SparkSession, sf_dir: str, name: str, column: str, low, high) -> DataFrame:
    h = workloads.index(spark, sf_dir, name, column)
    return spark.createDataFrame([(workloads.labels_of(f),) for f in Locator(h.root, column).locate_range(low, high)], "label string")


add("locate_range", lambda s, d: range_labels(s, d, "orders_lake", "o_orderkey", 100, 180), f"select distinct {LABEL['orders']} as label from orders where o_orderkey between 100 and 180")
add("locate_prefix", lambda s, d: range_labels(s, d, "customer_lake", "c_name", "Customer#00000001", "Customer#00000001\U0010ffff"), f"select distinct {LABEL['customer']} as label from customer where c_name like 'Customer#00000001%'")


def absent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Absent keys at both ends: found, and reads without and with caches."""
    h = workloads.index(spark, sf_dir, "lineitem_lake", "l_orderkey", opts=EXACT)
    rows = []
    for kind, key in (("below", -1), ("above", 10**12)):
        for how, cache in (("none", None), ("root", MetadataCache(True, False)), ("all", MetadataCache(True, True))):
            at = Locator(h.root, h.column, cache)
            at.locate(key)
            got = at.locate(key)
            rows.append((kind, how, got.found, got.trace.total))
    return spark.createDataFrame(rows, "kind string, cache string, found boolean, reads long")


add("locate_absent_root", absent, "select kind, cache, v in (select l_orderkey from lineitem) as found, cast(case when v between lo and hi then 3 when cache = 'none' then 1 else 0 end as bigint) reads from (select min(l_orderkey) lo, max(l_orderkey) hi from lineitem), (values ('below', -1), ('above', 1000000000000)) k(kind, v), (select unnest(['none', 'root', 'all']) cache)")


def reads_by_outcome(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reads of one lookup for each outcome, cache and filter that the index allows."""
    rows = []
    for filt, opts in (("plain", EXACT), ("bloom", replace(EXACT, bloom_fpp=0.001, bloom_layout="inline"))):
        h = workloads.index(spark, sf_dir, "lineitem_lake", "l_orderkey", opts=opts)
        for kind, key in {"present": int(h.rows[0].min_key), **workloads.absent_keys(h)}.items():
            for how, cache in (("none", None), ("root", MetadataCache(True, False)), ("all", MetadataCache(True, True))):
                at = Locator(h.root, h.column, cache)
                at.locate(key)
                got = at.locate(key)
                rows.append((filt, kind, how, got.level, got.trace.total))
    return spark.createDataFrame(rows, "filter string, kind string, cache string, level string, reads int")


add("reads_by_outcome", reads_by_outcome)


def udtf_locate(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey")
    register_locate(spark, h.root, h.column)
    key = pick(workloads.lake(spark, sf_dir, "orders_lake"), "o_custkey", 1)[0]
    return spark.sql(f"select * from locate({key}L)").select(label_of(F.col("file")).alias("label")).select(F.expr("rtrim('/', label)").alias("label"))


add("udtf_locate", udtf_locate, f"select distinct {LABEL['orders']} as label from orders where o_custkey in (select v from {picks_sql('orders', 'o_custkey', 1)})")



def udtf_block_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The block tables of all segments, each read where its row of the directory is."""
    h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey", opts=EXACT)
    register_block_table(spark, h)
    spark.range(len(h.rows)).createOrReplaceTempView("segment_numbers")
    return spark.sql("select s.id as segment, b.block, b.lo, b.hi, b.n_values from segment_numbers s, lateral block_table(s.id) b")


add("udtf_block_table", udtf_block_table, ORACLE_SQL["blocks_orders_exact"])

# --- point queries
ORD = "o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderpriority"


def point(name: str, lake: str, columns: list[str], run, cols: str, sql: str) -> None:
    add(name, lambda s, d: run(workloads.planner(s, d, lake, columns)).selectExpr(*cols.split(", ")), sql)


point("point_event_by_id", "events_lake", ["event_id"], lambda p: p.point_query("event_id", 207), "event_id, user_id, event_type, value", "select event_id, user_id, event_type, value from events where event_id = 207")
point("point_user_events", "events_lake", ["user_id"], lambda p: p.point_query("user_id", 3), "event_id, user_id, event_type, value", "select event_id, user_id, event_type, value from events where user_id = 3")
point("point_event_type", "events_lake", ["event_type"], lambda p: p.point_query("event_type", "click"), "event_id, user_id, event_type, value", "select event_id, user_id, event_type, value from events where event_type = 'click'")
point("point_lineitem_rows", "lineitem_lake", ["l_orderkey"], lambda p: p.point_query("l_orderkey", 5), "l_orderkey, l_linenumber, l_partkey, l_quantity", "select l_orderkey, l_linenumber, l_partkey, l_quantity from lineitem where l_orderkey = 5")
point("point_absent", "orders_lake", ["o_orderkey"], lambda p: p.point_query("o_orderkey", -5), ORD, f"select {ORD} from orders where o_orderkey = -5")
point("filter_in", "lineitem_lake", ["l_orderkey"], lambda p: p.point_in("l_orderkey", [1, 2, 3, -1]), "l_orderkey, l_linenumber, l_partkey", "select l_orderkey, l_linenumber, l_partkey from lineitem where l_orderkey in (1, 2, 3)")
point("filter_between", "orders_lake", ["o_orderkey"], lambda p: p.point_range("o_orderkey", 10, 40), ORD, f"select {ORD} from orders where o_orderkey between 10 and 40")
point("filter_and_two_indexes", "orders_lake", ["o_custkey", "o_orderstatus"], lambda p: p.point_all({"o_custkey": 7, "o_orderstatus": "O"}), ORD, f"select {ORD} from orders where o_custkey = 7 and o_orderstatus = 'O'")
point("filter_or_two_indexes", "orders_lake", ["o_custkey", "o_orderkey"], lambda p: p.point_any({"o_custkey": 7, "o_orderkey": 11}), ORD, f"select {ORD} from orders where o_custkey = 7 or o_orderkey = 11")
point("filter_residual", "events_lake", ["user_id"], lambda p: p.point_query("user_id", 3).where("value > 50"), "event_id, value", "select event_id, value from events where user_id = 3 and value > 50")
point("filter_is_null", "events_lake", ["user_id"], lambda p: p.point_query("user_id", None), "event_id", "select event_id from events where user_id is null")
point("filter_folded", "events_lake", ["event_id"], lambda p: p.run("select event_id, user_id from {lake} where event_id = 200 + 7")[0], "event_id, user_id", "select event_id, user_id from events where event_id = 207")
point("filter_coerced", "events_lake", ["event_id"], lambda p: p.run("select event_id, user_id from {lake} where event_id in ('5', 6) or event_id = '9'")[0], "event_id, user_id", "select event_id, user_id from events where event_id in (5, 6, 9)")
point("filter_contradiction", "events_lake", ["event_id"], lambda p: p.run("select event_id from {lake} where event_id = 1 and event_id = 2")[0], "event_id", "select event_id from events where false")
point("filter_like_contains", "events_lake", ["event_type"], lambda p: p.run("select event_id from {lake} where event_type like '%li%'")[0], "event_id", "select event_id from events where event_type like '%li%'")
point("filter_not_equal", "events_lake", ["event_type"], lambda p: p.run("select event_id from {lake} where event_type <> 'click'")[0], "event_id", "select event_id from events where event_type <> 'click'")
point("point_aggregate_sql", "lineitem_lake", ["l_orderkey"], lambda p: p.run("select l_returnflag, count(*) n, round(sum(l_quantity), 2) q from {lake} where l_orderkey = 7 group by 1")[0], "l_returnflag, n, q", "select l_returnflag, count(*) n, round(sum(l_quantity), 2) q from lineitem where l_orderkey = 7 group by 1")


def customer_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = [r[0] for r in workloads.planner(spark, sf_dir, "orders_lake", ["o_custkey"]).point_query("o_custkey", 7).select("o_orderkey").collect()]
    return workloads.planner(spark, sf_dir, "lineitem_lake", ["l_orderkey"]).point_in("l_orderkey", orders).select("l_orderkey", "l_linenumber", "l_quantity")


add("point_customer_chain", customer_chain, "select l_orderkey, l_linenumber, l_quantity from lineitem join orders on l_orderkey = o_orderkey where o_custkey = 7")


def doc_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "documents_lake", "text_hash", "sha2(text, 256)")
    many = build.posting_frame(spark, h).where("size(files) > 1").select("key")
    return workloads.lake(spark, sf_dir, "documents_lake").withColumn("key", F.sha2("text", 256)).join(many, "key").groupBy("key").agg(F.min("doc_id").alias("first"), F.count("*").alias("n"))


add("point_doc_duplicates", doc_duplicates, f"select sha256(text) as \"key\", min(doc_id) as first, count(*) n from documents group by 1 having count(distinct {LABEL['documents']}) > 1")

# --- baselines: rows of the ten picked keys
TEN = f"select {ORD} from orders where o_custkey in (select v from {picks_sql('orders', 'o_custkey')})"
for _m in ("index", "kv", "scan", "catalog"):
    add({"index": "latency_index", "kv": "kv_baseline", "scan": "scan_baseline", "catalog": "catalog_baseline"}[_m], lambda s, d, m=_m: workloads.point_latency(s, d, "orders_lake", "o_custkey", m)[0].selectExpr(*ORD.split(", ")), TEN)


def flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey")
    got = baselines.flat_locate(build.posting_frame(spark, h), pick(workloads.lake(spark, sf_dir, "orders_lake"), "o_custkey"))
    label = F.expr("rtrim('/', regexp_extract(path, '((?:[^/=]+=[^/]*/)+)[^/]*$', 1))")
    return got.select("key", F.explode("files").alias("file_id")).join(workloads.registry(spark, h), "file_id").select("key", label.alias("label"))


add("flat_baseline", flat, CUST)
add("stats_baseline", lambda s, d: baselines.stats_scan(s, workloads.lake_root(s, d, "orders_lake"), "o_custkey", 7).selectExpr(*ORD.split(", ")), f"select {ORD} from orders where o_custkey = 7")
add("partition_baseline", lambda s, d: baselines.partition_scan(workloads.lake(s, d, "orders_lake"), {"year": 1998, "month": 10}, "o_orderstatus", "F").selectExpr(*ORD.split(", ")), f"select {ORD} from orders where year(o_orderdate) = 1998 and month(o_orderdate) = 10 and o_orderstatus = 'F'")

# --- refresh
_waves = iter(range(1 << 30))


def waved(spark: SparkSession, sf_dir: str, name: str, column: str, cuts: list[str], strategy: str = "bisect", opts: BuildOptions = BuildOptions(), replay: bool = False, codec: str | None = None) -> store.IndexHandle:
    """An index of a first wave of rows, then a refresh for each further wave."""
    spec = LAKES[name]
    base = f"{workloads.home(spark, sf_dir)}/wave-{next(_waves)}-{name}"
    df = spark.read.parquet(f"{sf_dir}/{spec.table}.parquet")
    write_lake(df.where(cuts[0]), spec, base)
    h = build.build_index(spark, base, column, f"{base}-index", opts)
    for c in cuts[1:]:
        write_lake(df.where(c), spec, base)
        h, _ = refresh_index(spark, h, open_lake(spark, base, h.schema), strategy)
        if replay:
            h, again = refresh_index(spark, h, open_lake(spark, base, h.schema), strategy)
            assert again.delta_pairs == 0
    return h


WAVES = ["o_orderdate < timestamp_ntz'1999-01-01'", "year(o_orderdate) = 1999", "o_orderdate >= timestamp_ntz'2000-01-01'"]
for _n, _k in (("refresh_orders_wave", {}), ("refresh_bnlj", {"strategy": "bnlj"}), ("refresh_asof", {"strategy": "asof"}), ("refresh_replay", {"replay": True}), ("refresh_names", {"opts": BuildOptions(posting_codec="bitmap", n_segments=3)})):
    add(_n, lambda s, d, k=_k: workloads.decoded(s, waved(s, d, "orders_lake", "o_custkey", WAVES, **k)), postings_sql("orders", "o_custkey"))
add("refresh_cut", lambda s, d: workloads.decoded(s, waved(s, d, "orders_lake", "o_custkey", WAVES[:2])), postings_sql("orders", "o_custkey", "year(o_orderdate) < 2000"))
add("refresh_gap_keys", lambda s, d: workloads.decoded(s, waved(s, d, "orders_lake", "o_orderkey", ["o_orderkey % 3 = 1 and o_orderkey between 100 and 900", "not (o_orderkey % 3 = 1 and o_orderkey between 100 and 900)"])), postings_sql("orders", "o_orderkey"))


def streamed(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = waved(spark, sf_dir, "events_lake", "user_id", ["ts < timestamp_ntz'2024-01-21'"])
    write_lake(spark.read.parquet(f"{sf_dir}/events.parquet").where("ts >= timestamp_ntz'2024-01-21'"), LAKES["events_lake"], h.lake)
    for _ in range(2):  # the second drain finds nothing new
        h = streaming.follow_lake(spark, h.root, h.column, f"{h.lake}-checkpoint", 60)
    return workloads.decoded(spark, h)


add("refresh_events_stream", streamed, postings_sql("events", "user_id"))


def dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = waved(spark, sf_dir, "orders_lake", "o_custkey", ["true"])
    files = [p for p in store.read_registry(h.root, h.column, None).values() if "/year=1996/" in p]
    return workloads.decoded(spark, drop_files(spark, h, files))


add("drop_files_orders", dropped, postings_sql("orders", "o_custkey", "year(o_orderdate) <> 1996"))
LABELLED = f"{RANKED}, s as (select r // per as seg, min(k) lo from p group by 1), b as (select seg, lo, lead(lo) over (order by seg) hi from s) select o_orderkey as \"key\", seg as segment from orders join b on (o_orderkey >= lo or seg = 0) and (o_orderkey < hi or hi is null)"
for _s in ("bnlj", "bisect", "asof"):

    def labelled(spark: SparkSession, sf_dir: str, how: str = _s) -> DataFrame:
        h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey", opts=EXACT)
        delta = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("key"))
        ids = F.create_map(*[x for i, r in enumerate(h.rows) for x in (F.lit(r.segment), F.lit(i).cast("long"))])
        return label_delta(delta, h, how).select("key", ids[F.col("segment")].alias("segment"))

    add(f"label_{_s}", labelled, LABELLED)

# --- costs
add("cost_speedup", lambda s, d: costs.predicted_speedup(build.posting_frame(s, h := workloads.index(s, d, "orders_lake", "o_custkey")), h.n_files), f"select o_custkey as \"key\", count(distinct {LABEL['orders']}) hits, round((select count(distinct {LABEL['orders']}) from orders) / (count(distinct {LABEL['orders']}) + 3.0), 6) predicted from orders group by 1")
add("cost_model", lambda s, d: s.createDataFrame([(h.n_files, costs.scan_cost(h.n_files), costs.index_cost(1), round(costs.speedup(h.n_files, 1), 6)) for h in [workloads.index(s, d, "orders_lake", "o_orderkey")]], "n_files long, no_index double, with_index double, speedup double"), f"select n n_files, cast(n as double) no_index, 4.0::double with_index, round(n / 4.0, 6) speedup from (select count(distinct {LABEL['orders']}) n from orders)")
add("cost_tiny_lake", lambda s, d: s.createDataFrame([(costs.speedup(workloads.index(s, d, "nation_lake", "n_nationkey").n_files, 1),)], "speedup double"), "select 1 / (count(distinct 1) + 3.0)::double speedup from nation")
add("money_table", lambda s, d: costs.money_table(s.read.parquet(f"{d}/documents.parquet"), "source", "text"), "select source, store, n_bytes, per_tb_year, n_bytes / 1e12::double * per_tb_year per_year from (select source, coalesce(sum(strlen(text)), 0)::bigint n_bytes from documents group by 1), (values ('vm_kv', 16164.0::double), ('managed_kv', 2925.0::double), ('object_store', 276.0::double)) t(store, per_tb_year)")
add("build_compare", lambda s, d: workloads.build_compare(s, d, "lineitem_lake", "l_orderkey"))
add("locate_latency", lambda s, d: s.createDataFrame([(m, workloads.locate_latency(s, d, "orders_lake", "o_custkey", m)) for m in ("kv", "none", "root", "all")], "mode string, seconds double"))
add("query_latency", lambda s, d: s.createDataFrame([(c, m, workloads.point_latency(s, d, "orders_lake", c, m)[1]) for c in ("o_orderkey", "o_custkey") for m in ("index", "kv", "scan", "catalog")], "column string, mode string, seconds double"))


def overhead(spark: SparkSession, sf_dir: str) -> DataFrame:
    total, rows, size = costs.lake_bytes(workloads.lake(spark, sf_dir, "orders_lake")), [], 0
    for k, c in enumerate(("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority", "o_totalprice"), 1):
        size += costs.size_report(workloads.index(spark, sf_dir, "orders_lake", c))["segment_bytes"]
        rows.append((k, c, size, size / total))
    return spark.createDataFrame(rows, "columns int, last string, bytes long, overhead double")


add("storage_overhead", overhead)

# --- operators around


def order_label():
    return F.expr("concat('year=', year(o_orderdate), '/month=', month(o_orderdate), '/part=', o_orderkey % 2)")


t = lambda s, d, n: s.read.parquet(f"{d}/{n}.parquet")
PER = f"(select o_custkey, count(distinct {LABEL['orders']}) n_files, count(*) n_rows from orders group by 1)"
add("partition_layout", lambda s, d: partition_layout(workloads.lake(s, d, "orders_lake")).select(F.expr("rtrim('/', label)").alias("label"), "n_rows", "n_files"), f"select {LABEL['orders']} as label, count(*) n_rows, 1::bigint n_files from orders group by 1")
add("partition_aggregate", lambda s, d: workloads.lake(s, d, "orders_lake").where("year = 1998 and month = 3").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi")), "select count(*) n, min(o_totalprice) lo, max(o_totalprice) hi from orders where year(o_orderdate) = 1998 and month(o_orderdate) = 3")
add("fanout_stats", lambda s, d: operators.fanout(t(s, d, "orders"), "o_custkey", order_label()), f"select min(n_rows) n_rows_min, round(avg(n_rows), 6) n_rows_avg, max(n_rows) n_rows_max, min(n_files) n_files_min, round(avg(n_files), 6) n_files_avg, max(n_files) n_files_max, count(*) n_keys from {PER}")
add("agg_having", lambda s, d: operators.wide_postings(t(s, d, "orders"), "o_custkey", order_label(), 12), f"select o_custkey, n_files, n_rows from {PER} where n_files >= 12")
add("topk_wide", lambda s, d: operators.widest(t(s, d, "orders"), "o_custkey", order_label(), 25), f"select o_custkey, n_files, n_rows from {PER} order by n_files desc, o_custkey limit 25")
add("window_rank_fanout", lambda s, d: operators.rank_keys(t(s, d, "orders"), "o_custkey", order_label()), f"select o_custkey, n_files, n_rows, rank() over w as rank, dense_rank() over w as dense, round(percent_rank() over w, 6) percent from {PER} window w as (order by n_files desc)")


def dims() -> list:
    return [F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.col("o_orderstatus").alias("s")]


for _h in ("rollup", "cube"):
    add(f"agg_{_h}", lambda s, d, h=_h: operators.report(t(s, d, "orders"), dims(), h), f"select year(o_orderdate) y, month(o_orderdate) m, o_orderstatus s, grouping_id(year(o_orderdate), month(o_orderdate), o_orderstatus) gid, count(*) n from orders group by {_h} (year(o_orderdate), month(o_orderdate), o_orderstatus)")
add("agg_grouping_sets", lambda s, d: (t(s, d, "orders").createOrReplaceTempView("gs_orders"), s.sql("select o_orderstatus, o_orderpriority, count(*) n from gs_orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())"))[1], "select o_orderstatus, o_orderpriority, count(*) n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
add("agg_pivot", lambda s, d: operators.pivoted(t(s, d, "orders"), "o_orderpriority", "o_orderstatus", ["F", "O", "P"]), "select o_orderpriority, count(*) filter (o_orderstatus = 'F') \"F\", count(*) filter (o_orderstatus = 'O') \"O\", count(*) filter (o_orderstatus = 'P') \"P\" from orders group by 1")
add("agg_filter_clause", lambda s, d: t(s, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.count("*").alias("n")), "select event_type, count(*) filter (value > 50) high, count(*) n from events group by 1")
add("agg_distinct", lambda s, d: t(s, d, "orders").agg(F.count_distinct("o_custkey").alias("n")), "select count(distinct o_custkey) n from orders")
add("agg_approx_distinct", lambda s, d: t(s, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("n"), F.approx_count_distinct("o_custkey", 0.01).alias("e")).select("o_orderstatus", F.when(F.abs(F.col("e") - F.col("n")) <= 0.1 * F.col("n"), F.col("n")).otherwise(-F.col("e")).alias("n")), "select o_orderstatus, count(distinct o_custkey) n from orders group by 1")
add("agg_percentile_bounds", lambda s, d: t(s, d, "orders").agg(*[F.expr(f"percentile(o_orderkey, {q})").alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.75)]), "select quantile_cont(o_orderkey, 0.25) p25, quantile_cont(o_orderkey, 0.5) p50, quantile_cont(o_orderkey, 0.75) p75 from orders")
add("join_broadcast_equi", lambda s, d: t(s, d, "customer").join(F.broadcast(t(s, d, "nation")), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "select n_name, count(*) n from customer join nation on c_nationkey = n_nationkey group by 1")
for _h in ("merge", "shuffle_hash"):
    add(f"join_{_h}", lambda s, d, h=_h: t(s, d, "orders").hint(h).join(t(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")), "select o_orderstatus, count(*) n from orders join lineitem on o_orderkey = l_orderkey group by 1")
add("join_left", lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("n")), "select o_orderkey, count(l_orderkey) n from orders left join lineitem on o_orderkey = l_orderkey group by 1")
add("join_full", lambda s, d: t(s, d, "customer").where("c_custkey % 2 = 0").select("c_custkey").join(t(s, d, "orders").where("o_custkey % 3 = 0").select("o_custkey").distinct(), F.expr("c_custkey = o_custkey"), "full"), "select c_custkey, o_custkey from (select c_custkey from customer where c_custkey % 2 = 0) full join (select distinct o_custkey from orders where o_custkey % 3 = 0) on c_custkey = o_custkey")
add("join_full_all", lambda s, d: t(s, d, "events").select("event_id").join(t(s, d, "lineitem").select("l_orderkey").distinct(), F.expr("event_id = l_orderkey"), "full"), "select event_id, l_orderkey from events full join (select distinct l_orderkey from lineitem) on event_id = l_orderkey")
add("join_semi", lambda s, d: t(s, d, "customer").join(t(s, d, "orders"), F.expr("c_custkey = o_custkey"), "left_semi").select("c_custkey", "c_name"), "select c_custkey, c_name from customer where c_custkey in (select o_custkey from orders)")
add("join_anti", lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey"), "left_anti").select("o_orderkey"), "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)")
add("join_theta", lambda s, d: operators.theta_join(t(s, d, "nation"), F.broadcast(t(s, d, "region")), F.expr("n_regionkey <= r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")), "select r_name, count(*) n from nation join region on n_regionkey <= r_regionkey group by 1")
add("join_theta_sizes", lambda s, d: operators.theta_join(t(s, d, "supplier"), t(s, d, "part").groupBy("p_size").agg(F.count("*").alias("parts")), F.expr("s_acctbal >= 200 * cast(p_size as double)")).groupBy("p_size").agg(F.count("*").alias("suppliers"), F.sum("parts").alias("pairs")), "select p_size, count(*) suppliers, sum(parts)::bigint pairs from supplier join (select p_size, count(*) parts from part group by 1) on s_acctbal >= 200 * p_size::double group by 1")
EV = "select event_id, user_id, ts, value from events"
add("join_asof", lambda s, d: operators.asof_last(t(s, d, "events").where("event_type = 'click'").select("event_id", "user_id", "ts"), t(s, d, "events").where("event_type = 'view'").select("user_id", "ts", "value"), "user_id", "ts", "value").select("event_id", "value"), "select c.event_id, v.value from (select * from events where event_type = 'click') c asof left join (select * from events where event_type = 'view') v on c.user_id = v.user_id and c.ts >= v.ts")
add("join_interval", lambda s, d: operators.within(t(s, d, "events").where("event_type = 'click'").select("event_id", "user_id", "ts"), t(s, d, "events").where("event_type = 'view'").select(F.col("event_id").alias("other_id"), "user_id", "ts"), "user_id", "ts", 3600).select("event_id", "other_id"), "select a.event_id, b.event_id other_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'view' and abs(floor(epoch(a.ts)) - floor(epoch(b.ts))) <= 3600")
add("window_lag_gap", lambda s, d: operators.session_gaps(t(s, d, "events"), "user_id", "ts").select("event_id", "gap"), "select event_id, epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts)) gap from events")
add("window_range_frame", lambda s, d: operators.moving(t(s, d, "events"), "user_id", "ts", "value", 86400).select("event_id", "moving"), "select event_id, round(sum(value) over (partition by user_id order by cast(floor(epoch(ts)) as bigint) range between 86400 preceding and current row), 4) moving from events")
add("window_first_last", lambda s, d: t(s, d, "events").groupBy("user_id").agg(F.min_by("event_id", "ts").alias("first"), F.max_by("event_id", "ts").alias("last")), "select user_id, arg_min(event_id, ts) as first, arg_max(event_id, ts) as last from events group by 1")
add("window_block_number", lambda s, d: operators.assign_blocks(t(s, d, "orders").select(F.col("o_custkey").alias("key")).distinct(), 100, 4), f"{RANKED} select k as \"key\", r // per as segment, (r % per) // 100 as block from p")
add("set_union", lambda s, d: t(s, d, "orders").select("o_custkey").union(t(s, d, "customer").select("c_custkey")).distinct(), "select o_custkey from orders union select c_custkey from customer")
add("set_intersect", lambda s, d: t(s, d, "orders").select("o_custkey").intersect(t(s, d, "customer").select("c_custkey")), "select o_custkey from orders intersect select c_custkey from customer")
add("set_except", lambda s, d: t(s, d, "customer").select("c_custkey").subtract(t(s, d, "orders").select("o_custkey")), "select c_custkey from customer except select o_custkey from orders")
add("limit_offset", lambda s, d: t(s, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(40).limit(20), "select o_orderkey from orders order by 1 limit 20 offset 40")
add("scan_csv", lambda s, d: workloads.lake(s, d, "region_lake").selectExpr("cast(r_regionkey as int) r_regionkey", "r_name"), "select r_regionkey, r_name from region")
add("scan_orc", lambda s, d: workloads.lake(s, d, "part_lake").select("p_partkey", "p_name", "p_size"), "select p_partkey, p_name, p_size from part")


def stream_windows(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = spark.readStream.schema(t(spark, sf_dir, "events").schema).parquet(workloads.lake_root(spark, sf_dir, "events_lake")).withColumn("ts", F.col("ts").cast("timestamp"))
        df = streaming.freshness(source, "ts", "6 hours") if kind == "tumbling" else streaming.freshness(source, "ts", "6 hours", "3 hours")
        return streaming.drained(df, f"fresh_{kind}").select(F.unix_seconds("start").alias("start"), "n")

    return run


add("stream_tumbling", stream_windows("tumbling"), "select cast(floor(epoch(ts) / 21600) * 21600 as bigint) as start, count(*) n from events group by 1")
add("stream_sliding", stream_windows("sliding"), "select cast(floor(epoch(ts) / 10800) * 10800 - k * 10800 as bigint) as start, count(*) n from events, (select unnest([0, 1]) k) group by 1")


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The files of the events lake as a stream; times are instants, as watermarks ask for."""
    source = spark.readStream.schema(t(spark, sf_dir, "events").schema).parquet(workloads.lake_root(spark, sf_dir, "events_lake"))
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = streaming.drained(streaming.sessions(event_stream(spark, sf_dir), "user_id", "ts", "6 hours"), "session_rows")
    return found.select("user_id", F.unix_micros("start").alias("start"), "n")


def stream_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every file is delivered twice; each event comes out once."""
    twice = event_stream(spark, sf_dir).unionByName(event_stream(spark, sf_dir))
    return streaming.drained(streaming.dedupe(twice, "ts", ["event_id"], "1 day"), "deduped_rows", "append").select("event_id", "user_id")


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    watched = t(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("user_id"))
    return streaming.drained(streaming.alert(event_stream(spark, sf_dir), watched, "user_id"), "alert_rows", "append").select("event_id", "user_id")


def stream_stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    seen = streaming.drained(streaming.last_seen(event_stream(spark, sf_dir), "user_id", "ts"), "seen_rows", "append")
    return seen.groupBy("user_id").agg(F.max("last_us").alias("last_us"), F.max("n").alias("n"))


add("stream_session", stream_session, "with d as (select user_id, ts, case when ts - lag(ts) over w < interval 6 hour then 0 else 1 end s from events window w as (partition by user_id order by ts)), g as (select user_id, ts, sum(s) over (partition by user_id order by ts range unbounded preceding) g from d) select user_id, epoch_us(min(ts)) as start, count(*) n from g group by user_id, g")
add("stream_dedupe", stream_dedupe, "select event_id, user_id from events")
add("stream_static_join", stream_static_join, "select event_id, user_id from events where user_id in (select c_custkey from customer where c_mktsegment = 'BUILDING')")
add("stream_stateful", stream_stateful, "select user_id, epoch_us(max(ts)) last_us, count(*) n from events group by 1")


# --- SQL through the planner: pruning only where it is sound


def planned(name: str, lake_name: str, columns: list[str], text: str, cols: str, strategy: str | None = None) -> None:
    """Runs text over the lake by the planner; the same text over the table is the SQL it is held against."""
    table = LAKES[lake_name].table
    add(name, lambda s, d: workloads.planner(s, d, lake_name, columns).run(text)[0].selectExpr(*cols.split(", ")), text.replace("{lake}", table))
    PLANNED[name] = (lake_name, columns, text, strategy)


PLANNED: dict[str, tuple] = {}
planned("plan_window", "orders_lake", ["o_custkey"], "select * from (select o_orderkey, o_custkey, row_number() over (order by o_orderkey) rn from {lake}) q where o_custkey = 7", "o_orderkey, o_custkey, rn", "scan")
planned("plan_window_by_key", "orders_lake", ["o_custkey"], "select * from (select o_orderkey, o_custkey, row_number() over (partition by o_custkey order by o_orderkey) rn from {lake}) q where o_custkey = 7", "o_orderkey, o_custkey, rn")
planned("plan_limit", "orders_lake", ["o_custkey"], "select * from (select o_orderkey, o_custkey from {lake} order by o_orderkey limit 200) q where o_custkey = 7", "o_orderkey, o_custkey", "scan")
planned("plan_having", "orders_lake", ["o_custkey"], "select * from (select o_orderstatus, count(*) as o_custkey from {lake} group by 1) q where o_custkey > 5", "o_orderstatus, o_custkey", "scan")
planned("plan_renamed", "orders_lake", ["o_custkey", "o_orderkey"], "select o_orderkey, o_custkey from (select o_custkey as o_orderkey, o_orderkey as o_custkey from {lake}) q where o_custkey = 11", "o_orderkey, o_custkey", "paths")
planned("plan_self_join", "orders_lake", ["o_orderkey"], "select a.o_orderkey, b.o_orderkey as other from {lake} a join {lake} b on a.o_custkey = b.o_custkey where a.o_orderkey = 11", "o_orderkey, other", "scan")
planned("plan_union", "orders_lake", ["o_orderkey", "o_custkey"], "select o_orderkey from {lake} where o_orderkey = 11 union all select o_orderkey from {lake} where o_custkey = 7", "o_orderkey", "paths")
planned("plan_scalar_subquery", "orders_lake", ["o_custkey"], "select o_orderkey from {lake} where o_custkey = 7 and o_totalprice > (select avg(o_totalprice) from {lake})", "o_orderkey", "scan")
planned("plan_explode", "orders_lake", ["o_orderkey"], "select o_orderkey, count(*) n from {lake} where o_orderkey in (11, 13) group by 1", "o_orderkey, n", "paths")
planned("filter_in_many", "orders_lake", ["o_orderkey"], f"select o_orderkey, o_custkey from {{lake}} where o_orderkey in ({', '.join(map(str, range(3, 60, 2)))})", "o_orderkey, o_custkey", "paths")
planned("filter_between_sql", "orders_lake", ["o_orderkey"], "select o_orderkey, o_custkey from {lake} where o_orderkey between 10 and 40 and o_orderkey < 35", "o_orderkey, o_custkey", "paths")
planned("filter_greater_sql", "orders_lake", ["o_orderkey"], "select o_orderkey, o_custkey from {lake} where 1490 < o_orderkey", "o_orderkey, o_custkey")
planned("filter_prefix_sql", "customer_lake", ["c_name"], "select c_custkey, c_name from {lake} where c_name like 'Customer#00000001%'", "c_custkey, c_name")
planned("filter_null_safe", "events_lake", ["user_id"], "select event_id, user_id from {lake} where user_id is not distinct from 3", "event_id, user_id")
planned("filter_prefix", "customer_lake", ["c_name"], "select c_custkey from {lake} where c_name like 'Customer#0000001%' and c_mktsegment = 'BUILDING'", "c_custkey")
planned("point_page_by_url", "pages_lake", ["url"], "select page_id, url from {lake} where url = 'no such page' or url in (select min(url) from {lake})", "page_id, url", "scan")
planned("point_sql_folded", "events_lake", ["event_id"], "select event_id, event_type from {lake} where event_id = 100 * 2 + 7 and 1 = 1", "event_id, event_type", "paths")
planned("project_star_equality", "orders_lake", ["o_orderkey"], "select o_orderkey, o_custkey, o_orderstatus, o_totalprice from {lake} where o_orderkey = 13", "o_orderkey, o_custkey, o_orderstatus, o_totalprice", "paths")


def and_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hit sets that meet and unite: files that hold both values, not rows that do."""
    p = workloads.planner(spark, sf_dir, "orders_lake", ["o_custkey", "o_orderkey"])
    a, b = p.hits("o_custkey", 7), p.hits("o_custkey", 11)
    rows = [("and", workloads.labels_of(f)) for f in a & b] + [("or", workloads.labels_of(f)) for f in a | b]
    return spark.createDataFrame(rows, "predicate string, label string")


HITS = f"select distinct {LABEL['orders']} as label from orders where o_custkey = "
add("locate_and_or", and_or, f"select 'and' as predicate, label from ({HITS}7 intersect {HITS}11) union all select 'or', label from ({HITS}7 union {HITS}11)")

# --- containers, sizes, refresh
add("locate_parquet_container", lambda s, d: workloads.located(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=PARQUET), pick(workloads.lake(s, d, "orders_lake"), "o_custkey")), CUST)
add("locate_parquet_strings", lambda s, d: workloads.located(s, workloads.index(s, d, "pages_lake", "url", opts=PARQUET), pick(workloads.lake(s, d, "pages_lake"), "url")), LOCATED.format(k="url", label=LABEL["pages"], t="pages", p=picks_sql("pages", "url")))
add("locate_delta", lambda s, d: workloads.located(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=BuildOptions(posting_codec="delta", offset_codec="delta")), pick(workloads.lake(s, d, "orders_lake"), "o_custkey")), CUST)
add("locate_bloom", lambda s, d: workloads.located(s, workloads.index(s, d, "lineitem_lake", "l_orderkey", opts=BuildOptions(bloom_fpp=0.01)), pick(workloads.lake(s, d, "lineitem_lake"), "l_orderkey") + [-3, 10**9]), LOCATED.format(k="l_orderkey", label=LABEL["lineitem"], t="lineitem", p=picks_sql("lineitem", "l_orderkey")))
add("refresh_parquet_container", lambda s, d: workloads.decoded(s, waved(s, d, "orders_lake", "o_custkey", WAVES, opts=PARQUET)), postings_sql("orders", "o_custkey"))
add("refresh_names_codec", lambda s, d: named_postings(s, waved(s, d, "orders_lake", "o_custkey", WAVES, opts=BuildOptions(posting_codec="names"))), postings_sql("orders", "o_custkey"))
add("variant_target_bytes", lambda s, d: workloads.decoded(s, workloads.index(s, d, "orders_lake", "o_custkey", opts=BuildOptions(target_segment_bytes=16 << 10))), postings_sql("orders", "o_custkey"))
add("variant_max_posting", lambda s, d: wide_keys(s, workloads.index(s, d, "events_lake", "user_id", opts=BuildOptions(max_posting=12))), f"select user_id as \"key\", count(distinct {LABEL['events']}) > 12 as \"every\" from events group by 1")


def wide_keys(spark: SparkSession, h: store.IndexHandle) -> DataFrame:
    return build.posting_frame(spark, h).select("key", F.col("files").isNull().alias("every"))


def named_postings(spark: SparkSession, h: store.IndexHandle) -> DataFrame:
    """(key, n_files, labels) of postings that hold names."""
    label = F.expr("rtrim('/', regexp_extract(path, '((?:[^/=]+=[^/]*/)+)[^/]*$', 1))")
    rows = build.posting_frame(spark, h).select("key", F.explode("files").alias("path")).select("key", label.alias("label"))
    return rows.groupBy("key").agg(F.count("*").alias("n_files"), F.array_join(F.sort_array(F.collect_set("label")), ",").alias("labels"))


def dropped_as(opts: BuildOptions) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        h = waved(spark, sf_dir, "orders_lake", "o_custkey", ["true"], opts=opts)
        files = [p for p in store.read_registry(h.root, h.column, None).values() if "/year=1996/" in p]
        return workloads.decoded(spark, drop_files(spark, h, files))

    return run


add("drop_files_parquet", dropped_as(PARQUET), postings_sql("orders", "o_custkey", "year(o_orderdate) <> 1996"))


def locality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What one further bulk touches: segments that own one of its keys, of all."""
    spec, base = LAKES["orders_lake"], f"{workloads.home(spark, sf_dir)}/wave-{next(_waves)}-local"
    df = spark.read.parquet(f"{sf_dir}/orders.parquet")
    write_lake(df.where("o_custkey >= 30"), spec, base)
    h = build.build_index(spark, base, "o_custkey", f"{base}-index", EXACT)
    write_lake(df.where("o_custkey < 30"), spec, base)
    new, r = refresh_index(spark, h, open_lake(spark, base, h.schema))
    return spark.createDataFrame([(r.delta_pairs, r.touched, r.n_segments, r.locality())], "delta_pairs long, touched long, n_segments long, locality double")


LOCAL = RANKED.replace("from orders)", "from orders where o_custkey >= 30)")
add("refresh_locality", locality, f"{LOCAL}, s as (select r // per as seg, min(k) lo from p group by 1), b as (select seg, lo, lead(lo) over (order by seg) hi from s), d as (select distinct o_custkey k from orders where o_custkey < 30), t as (select count(distinct seg) n from d join b on (k >= lo or seg = 0) and (k < hi or hi is null)) select (select count(*) from d) delta_pairs, t.n touched, (select count(*) from s) n_segments, t.n / (select count(*) from s)::double locality from t")


def refresh_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Build and refresh, in seconds and bytes written for each byte of new postings."""
    spec, base = LAKES["orders_lake"], f"{workloads.home(spark, sf_dir)}/wave-{next(_waves)}-cost"
    df = spark.read.parquet(f"{sf_dir}/orders.parquet")
    write_lake(df.where(WAVES[0]), spec, base)
    h = build.build_index(spark, base, "o_custkey", f"{base}-index")
    rows = []
    for i, w in enumerate(WAVES[1:], 1):
        write_lake(df.where(w), spec, base)
        h, r = refresh_index(spark, h, open_lake(spark, base, h.schema))
        rows.append((i, r.delta_pairs, r.touched, r.n_segments, r.rewritten_bytes, r.seconds))
    return spark.createDataFrame(rows, "wave int, delta_pairs long, touched int, n_segments int, rewritten_bytes long, seconds double")


add("refresh_report", refresh_cost)

# --- absent keys, by where they would be
ABSENT = """with k as (select distinct l_orderkey k from lineitem), r as (select k, row_number() over (order by k) - 1 r, count(*) over () n from k),
p as (select *, cast(ceil(n / 4.0) as bigint) per from r), x as (select k, lead(k) over (order by k) nxt, r // per seg, lead(r // per) over (order by k) nseg, (r % per) // 100 blk, lead((r % per) // 100) over (order by k) nblk from p),
gap as (select unnest(range(k + 1, nxt)) as "key", case when seg <> nseg then 'segment_gap' when blk <> nblk then 'block_gap' else 'block' end as level from x where nxt > k + 1)
select "key", level, false as found, cast(case level when 'segment_gap' then 1 when 'block_gap' then 2 else 3 end as bigint) reads from gap where """


def absent_of(levels: tuple[str, ...]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """All keys between the least and the greatest that the index doesn't have, looked up one by one by the executors,
        with reads as without a cache."""
        h = workloads.index(spark, sf_dir, "lineitem_lake", "l_orderkey", opts=EXACT)
        return locate_each(spark, h, absent_ranges(spark, h)).where(F.col("level").isin(*levels))

    return run


add("locate_absent_gap", absent_of(("segment_gap", "block_gap")), ABSENT + "level <> 'block'")
add("locate_absent_block", absent_of(("block",)), ABSENT + "level = 'block'")


def blocks_m3(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "nation_lake", "n_nationkey", opts=BuildOptions(n_segments=1, block_values=3, split="exact"))
    from .sources.storage import RangeReader

    t = Locator(h.root, h.column).table(h, 0, RangeReader())
    return spark.createDataFrame([(b, t.mins[b], t.maxs[b], t.counts[b]) for b in range(len(t.mins))], "block long, lo long, hi long, n_values long")


add("blocks_table_like_m3", blocks_m3, "with r as (select n_nationkey k, row_number() over (order by n_nationkey) - 1 r from nation) select r // 3 as block, min(k) lo, max(k) hi, count(*) n_values from r group by 1")

# --- the index's own tables as relations


def exact_segments(spark: SparkSession, sf_dir: str) -> tuple[store.IndexHandle, DataFrame]:
    """The exact index on o_custkey and (segment, place) of its segments."""
    h = workloads.index(spark, sf_dir, "orders_lake", "o_custkey", opts=EXACT)
    return h, spark.createDataFrame([(r.segment, i) for i, r in enumerate(h.rows)], "segment string, place long")


def segment_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    h, places = exact_segments(spark, sf_dir)
    return build.posting_frame(spark, h).join(F.broadcast(places), "segment")


def directory_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The directory object as Spark's JSON reader has it: a line for the index and one for each segment."""
    h, _ = exact_segments(spark, sf_dir)
    lines = spark.read.schema("segment string, min_key string, max_key string, n_values long").json(f"{h.folder}/directory-{h.generation:06d}.jsonl").where("segment is not null")
    return lines.select(F.col("min_key").cast("long").alias("lo"), F.col("max_key").cast("long").alias("hi"), "n_values")


BOUNDS = f"{RANKED} select r // per as segment, min(k) lo, max(k) hi, count(*) n_values from p group by 1"
add("scan_json_directory", directory_lines, f"select lo, hi, n_values from ({BOUNDS})")
add("sink_directory", directory_lines, f"select lo, hi, n_values from ({BOUNDS})")
add("scan_segments", lambda s, d: segment_rows(s, d).select("key", F.size("files").cast("long").alias("n_files")), f"select o_custkey as \"key\", count(distinct {LABEL['orders']}) n_files from orders group by 1")
add("agg_segment_bounds", lambda s, d: segment_rows(s, d).groupBy(F.col("place").alias("segment")).agg(F.min("key").alias("lo"), F.max("key").alias("hi"), F.count("*").alias("n_values")), BOUNDS)
add("window_lead_bounds", lambda s, d: segment_rows(s, d).groupBy(F.col("place").alias("segment")).agg(F.min("key").alias("lo")).withColumn("hi", F.lead("lo").over(Window.orderBy("segment"))), f"select segment, lo, lead(lo) over (order by segment) hi from ({BOUNDS})")
add("window_running_offset", lambda s, d: QUERIES["blocks_orders_exact"](s, d).withColumn("first", F.sum("n_values").over(Window.partitionBy("segment").orderBy("block").rowsBetween(Window.unboundedPreceding, -1))).select("segment", "block", F.coalesce("first", F.lit(0)).alias("first")), f"{RANKED} select r // per as segment, (r % per) // 100 as block, min(r % per) as first from p group by 1, 2")
add("window_ntile_segments", lambda s, d: t(s, d, "orders").select(F.col("o_custkey").alias("key")).distinct().withColumn("segment", F.ntile(4).over(Window.orderBy("key"))), "select k as \"key\", ntile(4) over (order by k) segment from (select distinct o_custkey k from orders)")


def sorted_within(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order within segments: a row's place is that in its Spark partition, as the writer gets it."""
    keys = t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key")).distinct().withColumn("files", F.array(F.lit(1)))
    parts = build.order_postings(keys, replace(EXACT, n_segments=4))

    def places(batches):
        import pyarrow as pa

        seen: dict[int, int] = {}
        for b in batches:
            rows = []
            for p in b.column("part").to_pylist():
                rows.append(seen.get(p, 0))
                seen[p] = rows[-1] + 1
            yield pa.record_batch([b.column("part").cast(pa.int64()), b.column("key"), pa.array(rows, pa.int64())], names=["segment", "key", "place"])

    return parts.mapInArrow(places, "segment long, key long, place long")


add("sort_within", sorted_within, f"{RANKED} select r // per as segment, k as \"key\", r % per as place from p")
add("sort_global", lambda s, d: segment_rows(s, d).select(F.col("place").alias("segment"), "key"), f"{RANKED} select r // per as segment, k as \"key\" from p")
add("agg_collect_files", lambda s, d: workloads.decoded(s, workloads.index(s, d, "lineitem_lake", "l_partkey")), postings_sql("lineitem", "l_partkey"))
add("agg_file_counts", lambda s, d: operators.label_counts(t(s, d, "orders"), "o_custkey", order_label()), f"select o_custkey, n_files, n_rows from {PER}")
add("agg_fanout", lambda s, d: operators.fanout(t(s, d, "events"), "user_id", F.expr("concat(date_format(ts, 'yyyy-MM-dd'), '/', event_id % 4)")), f"select min(n_rows) n_rows_min, round(avg(n_rows), 6) n_rows_avg, max(n_rows) n_rows_max, min(n_files) n_files_min, round(avg(n_files), 6) n_files_avg, max(n_files) n_files_max, count(*) n_keys from (select user_id, count(distinct {LABEL['events']}) n_files, count(*) n_rows from events group by 1)")
add("agg_partition_stats", lambda s, d: workloads.lake(s, d, "orders_lake").groupBy("year", "month").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi")), "select cast(year(o_orderdate) as integer) as year, cast(month(o_orderdate) as integer) as month, count(*) n, min(o_totalprice) lo, max(o_totalprice) hi from orders group by 1, 2")


def sort_fallback(spark: SparkSession, sf_dir: str) -> DataFrame:
    """collect_set when the hash table gives up after one key: the sorted way gives the same."""
    name = "spark.sql.objectHashAggregate.sortBased.fallbackThreshold"
    before, home = spark.conf.get(name, None), f"{workloads.home(spark, sf_dir)}/fallback-{next(_waves)}"
    spark.conf.set(name, "1")
    try:
        operators.folded(t(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey").write.parquet(home)
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)
    return spark.read.parquet(home)


add("agg_sort_fallback", sort_fallback, "select l_orderkey, count(distinct l_partkey) n, sum(distinct l_partkey) total from lineitem group by 1")

# --- scans, sources, sinks, projections
add("scan_parquet", lambda s, d: workloads.lake(s, d, "supplier_lake").select("s_suppkey", "s_name"), "select s_suppkey, s_name from supplier")
add("scan_partitioned", lambda s, d: workloads.lake(s, d, "orders_lake").where("year = 1997 and month = 2").select("o_orderkey"), "select o_orderkey from orders where year(o_orderdate) = 1997 and month(o_orderdate) = 2")
add("scan_hits", lambda s, d: hit_rows(s, d), "select o_orderkey from orders where concat('year=', year(o_orderdate), '/month=', month(o_orderdate), '/part=', o_orderkey % 2) in (select concat('year=', year(o_orderdate), '/month=', month(o_orderdate), '/part=', o_orderkey % 2) from orders where o_orderkey = 11)")
add("scan_file_meta", lambda s, d: with_file_identity(workloads.lake(s, d, "customer_lake")).groupBy(F.expr("rtrim('/', regexp_extract(file_path, '((?:[^/=]+=[^/]*/)+)[^/]*$', 1))").alias("label")).agg(F.count("*").alias("n"), (F.min("file_size") > 0).alias("sized")), f"select {LABEL['customer']} as label, count(*) n, count(*) > 0 as sized from customer group by 1")
add("scan_catalog", lambda s, d: (baselines.register_lake(s, "cat_customers", workloads.lake_root(s, d, "customer_lake")), s.table("cat_customers").select("c_custkey", "c_name"))[1], "select c_custkey, c_name from customer")
add("scan_indexed_source", lambda s, d: indexed(s, workloads.index(s, d, "events_lake", "event_id").root, "event_id").where("event_id in (7, 207, 333)").select("event_id", "user_id", "event_type", "value"), "select event_id, user_id, event_type, value from events where event_id in (7, 207, 333)")
add("scan_indexed_whole", lambda s, d: indexed(s, workloads.index(s, d, "events_lake", "event_id").root, "event_id").groupBy("event_type").agg(F.count("*").alias("n")), "select event_type, count(*) n from events group by 1")
add("sink_lake", lambda s, d: partition_layout(workloads.lake(s, d, "lineitem_lake")).select(F.expr("rtrim('/', label)").alias("label"), "n_rows", "n_files"), f"select {LABEL['lineitem']} as label, count(*) n_rows, 1::bigint n_files from lineitem group by 1")
add("sink_parquet_segments", lambda s, d: build.posting_frame(s, workloads.index(s, d, "orders_lake", "o_orderkey", opts=PARQUET)).select("key", F.size("files").cast("long").alias("n_files")), f"select o_orderkey as \"key\", count(distinct {LABEL['orders']}) n_files from orders group by 1")
add("sink_binary_segments", lambda s, d: build.posting_frame(s, workloads.index(s, d, "customer_lake", "c_name", opts=BuildOptions(posting_codec="ids"))).select("key", F.size("files").cast("long").alias("n_files")), f"select c_name as \"key\", count(distinct {LABEL['customer']}) n_files from customer group by 1")
add("sink_bucketed", lambda s, d: bucketed(s, d), "select o_custkey as \"key\", count(distinct concat('year=', year(o_orderdate), '/month=', month(o_orderdate), '/part=', o_orderkey % 2)) n_files from orders group by 1")


def hit_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = workloads.index(spark, sf_dir, "orders_lake", "o_orderkey")
    return open_files(spark, h.schema, h.lake, Locator(h.root, h.column).locate(11).files).select("o_orderkey")


def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    h, table = workloads.index(spark, sf_dir, "orders_lake", "o_custkey"), workloads.kv_table(spark, sf_dir, "sink", "o_custkey")
    baselines.kv_build(build.posting_frame(spark, h).select("key", "files"), table)
    return spark.table(table).select("key", F.size("files").cast("long").alias("n_files"))


add("project_columns", lambda s, d: workloads.lake(s, d, "orders_lake").select("o_orderkey", "o_totalprice"), "select o_orderkey, o_totalprice from orders")
add("project_computed", lambda s, d: workloads.lake(s, d, "lineitem_lake").selectExpr("l_orderkey", "l_linenumber", "cast(round(l_extendedprice * 100) * (100 - round(l_discount * 100)) as long) as net"), "select l_orderkey, l_linenumber, cast(round(l_extendedprice * 100) * (100 - round(l_discount * 100)) as bigint) as net from lineitem")
add("project_nested", lambda s, d: workloads.lake(s, d, "embeddings_lake").select("vec_id", F.col("embedding").getItem(0).cast("double").alias("first"), F.size("embedding").cast("long").alias("width")), "select vec_id, embedding[1]::double as first, len(embedding) as width from embeddings")

# --- sets over postings
add("set_union_merge", lambda s, d: workloads.decoded(s, waved(s, d, "events_lake", "user_id", ["event_id % 2 = 0", "event_id % 2 = 1"])), postings_sql("events", "user_id"))
add("set_intersect_hits", lambda s, d: and_or(s, d).where("predicate = 'and'").select("label"), f"{HITS}7 intersect {HITS}11")
add("set_except_all", lambda s, d: t(s, d, "orders").select("o_custkey").exceptAll(t(s, d, "customer").select("c_custkey")), "select o_custkey from orders except all select c_custkey from customer")


def except_rebuild(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings after refreshes without those of a build from nothing, and the other way round; and how many there are."""
    a, b = (workloads.decoded(spark, x) for x in (waved(spark, sf_dir, "orders_lake", "o_custkey", WAVES), workloads.index(spark, sf_dir, "orders_lake", "o_custkey")))
    return spark.createDataFrame([(a.count(), a.subtract(b).count() + b.subtract(a).count())], "keys long, differ long")


add("set_except_rebuild", except_rebuild, "select count(distinct o_custkey) keys, count(*) filter (o_custkey is null) differ from orders")


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last days arrive first, then, through the stream, those of the days before: the index has all."""
    h = waved(spark, sf_dir, "events_lake", "user_id", ["ts >= timestamp_ntz'2024-01-11'"])
    write_lake(spark.read.parquet(f"{sf_dir}/events.parquet").where("ts < timestamp_ntz'2024-01-11'"), LAKES["events_lake"], h.lake)
    return workloads.decoded(spark, streaming.follow_lake(spark, h.root, h.column, f"{h.lake}-late", 25))


add("stream_late", late, postings_sql("events", "user_id"))
add("stream_refresh", streamed, postings_sql("events", "user_id"))
add("stream_watermark_dedup", stream_dedupe, "select event_id, user_id from events")

# --- functions
add("udf_encode_key", lambda s, d: t(s, d, "orders").select("o_orderkey", key_column(F.col("o_orderdate"), t(s, d, "orders").schema["o_orderdate"].dataType).alias("day_key"), key_column(F.col("o_totalprice"), t(s, d, "orders").schema["o_totalprice"].dataType).alias("price_key")), "select o_orderkey, epoch_us(o_orderdate) day_key, o_totalprice price_key from orders")
add("udf_segment_of", lambda s, d: QUERIES["label_bisect"](s, d), LABELLED)


def posting_codecs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings through each codec and back, as arrays: sums of ids tell whether all came back."""
    h = workloads.index(spark, sf_dir, "lineitem_lake", "l_orderkey")

    def run(batches):
        import pyarrow as pa

        from .index.codecs import POSTINGS, decode_lists, encode_lists

        for b in batches:
            files = b.column("files")
            want = files.to_pylist()
            back = [decode_lists(encode_lists(files, c), c).to_pylist() for c in POSTINGS]
            yield pa.record_batch([b.column("key"), pa.array([len(x) for x in want], pa.int64()), pa.array([all(y == x for y in ys) for x, *ys in zip(want, *back, strict=True)])], names=["key", "n_files", "same"])

    return build.posting_frame(spark, h).select("key", "files").mapInArrow(run, "key long, n_files long, same boolean")


add("udf_posting_codec", posting_codecs, f"select l_orderkey as \"key\", count(distinct {LABEL['lineitem']}) n_files, count(*) > 0 as same from lineitem group by 1")


def bloom_of_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A filter for each segment by a grouped aggregate, asked for all keys of its segment and for as many that are absent.
    A filter is made and asked in stretches of its lanes, so a group is bounded and a key doesn't carry a filter."""
    from .index import bloom
    from .index.keys import hashes

    h, places = exact_segments(spark, sf_dir)
    lanes, stretch = [bloom.lanes_for(r.n_values, 0.01) for r in h.rows], 2048

    def dealt(frames):
        for f in frames:
            for sign in (1, -1):  # the keys, then as many that no segment has
                hashed = hashes((f["key"] if sign == 1 else -f["key"] - 1).tolist(), "long")
                lane = bloom.lane_of(hashed, np.array(lanes, np.uint64)[f["place"]])
                yield pd.DataFrame({"place": f["place"], "part": lane // stretch, "lane": lane % stretch, "hash": hashed.view(np.int64), "own": sign == 1})

    def filters(frame: pd.DataFrame) -> pd.DataFrame:
        place, part = int(frame["place"].iloc[0]), int(frame["part"].iloc[0])
        n = min(stretch, lanes[place] - part * stretch)
        return pd.DataFrame({"place": [place], "part": [part], "f": [bloom.put(frame["hash"].to_numpy().view(np.uint64), frame["lane"].to_numpy(), n)]})

    def ask(keys: pd.DataFrame, filt: pd.DataFrame) -> pd.DataFrame:
        own = keys["own"].to_numpy()
        hit = bloom.held(keys["hash"].to_numpy().view(np.uint64), keys["lane"].to_numpy(), filt["f"].iloc[0]) if len(filt) else np.zeros(len(keys), bool)
        return pd.DataFrame({"place": keys["place"].iloc[:1], "n": [own.sum()], "hits": [(hit & own).sum()], "wrong": [(hit & ~own).sum()]})

    asked = build.posting_frame(spark, h).join(F.broadcast(places), "segment").select("place", "key").mapInPandas(dealt, "place long, part long, lane long, hash long, own boolean")
    made = asked.where("own").groupBy("place", "part").applyInPandas(filters, "place long, part long, f binary")
    answers = asked.groupBy("place", "part").cogroup(made.groupBy("place", "part")).applyInPandas(ask, "place long, n long, hits long, wrong long")
    return answers.groupBy(F.col("place").alias("segment")).agg(F.sum("n").alias("n_values"), F.sum("hits").alias("hits"), (F.sum("wrong") <= 0.05 * F.sum("n") + 3).alias("few_wrong"))


add("udaf_bloom", bloom_of_segments, f"{RANKED} select r // per as segment, count(*) n_values, count(*) hits, count(*) > 0 as few_wrong from p group by 1")


def posting_bitmaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings as bitmaps by Spark's own aggregate: one for each bucket of 32,768 files."""
    h = workloads.index(spark, sf_dir, "events_lake", "user_id")
    pairs = build.posting_frame(spark, h).select("key", F.explode("files").alias("id")).withColumn("id", F.col("id").cast("long"))
    maps = pairs.groupBy("key", F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("m"))
    return maps.groupBy("key").agg(F.sum(F.bitmap_count("m")).alias("n_files"))


add("udaf_posting_bitmap", posting_bitmaps, f"select user_id as \"key\", count(distinct {LABEL['events']}) n_files from events group by 1")


def bitmap_and_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hit sets of two users that meet and unite as bitmaps."""
    h = workloads.index(spark, sf_dir, "events_lake", "user_id")
    pairs = build.posting_frame(spark, h).where("key in (3, 5)").select("key", F.explode("files").alias("id")).withColumn("id", F.col("id").cast("long"))
    maps = pairs.groupBy("key", F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("m"))
    both = maps.groupBy("bucket").agg(F.count("*").alias("k"), F.bitmap_count(F.bitmap_or_agg("m")).alias("either"), F.bitmap_count(F.bitmap_and_agg("m")).alias("both"))
    return both.agg(F.sum("either").alias("either"), F.sum(F.when(F.col("k") == 2, F.col("both")).otherwise(0)).alias("both"))


USER = f"select distinct {LABEL['events']} from events where user_id = "
add("bitmap_hit_sets", bitmap_and_or, f"select (select count(*) from ({USER}3 union {USER}5)) either, (select count(*) from ({USER}3 intersect {USER}5)) \"both\"")

# --- costs by Eq. 1 to 3, and as measured
add("cost_scan", lambda s, d: s.createDataFrame([(n, costs.scan_cost(workloads.index(s, d, f"{n}_lake", c).n_files)) for n, c in (("orders", "o_custkey"), ("lineitem", "l_orderkey"), ("customer", "c_name"))], "lake string, cost double"), " union all ".join(f"select '{n}' as lake, count(distinct {LABEL[n]})::double as cost from {n}" for n in ("orders", "lineitem", "customer")))
add("cost_index", lambda s, d: build.posting_frame(s, workloads.index(s, d, "orders_lake", "o_custkey")).select("key", (F.size("files") + 3).cast("double").alias("cost")), f"select o_custkey as \"key\", count(distinct {LABEL['orders']}) + 3.0::double as cost from orders group by 1")


def measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reads of ten point queries as counted: index reads of an uncached lookup, and files that the query's scan has."""
    p = workloads.planner(spark, sf_dir, "orders_lake", ["o_orderkey"])
    h, rows = p.handles["o_orderkey"], []
    for v in pick(p.lake, "o_orderkey"):
        reads = Locator(h.root, h.column).locate(v).trace.total
        opened = len(p.point_query("o_orderkey", v).inputFiles())
        rows.append((v, reads, opened, round(h.n_files / (reads + opened), 6)))
    return spark.createDataFrame(rows, "key long, index_reads long, files_opened long, speedup double")


add("w_speedup", measured, f"select o_orderkey as \"key\", 3::bigint index_reads, 1::bigint files_opened, round((select count(distinct {LABEL['orders']}) from orders) / 4.0, 6) speedup from orders where o_orderkey in (select v from {picks_sql('orders', 'o_orderkey')})")
add("adverse_segment", lambda s, d: workloads.planner(s, d, "customer_lake", ["c_mktsegment"]).point_query("c_mktsegment", "BUILDING").select("c_custkey"), "select c_custkey from customer where c_mktsegment = 'BUILDING'")
add("adverse_speedup", lambda s, d: costs.predicted_speedup(build.posting_frame(s, h := workloads.index(s, d, "customer_lake", "c_mktsegment")), h.n_files), f"select c_mktsegment as \"key\", count(distinct {LABEL['customer']}) hits, round((select count(distinct {LABEL['customer']}) from customer) / (count(distinct {LABEL['customer']}) + 3.0), 6) predicted from customer group by 1")
add("latency_string_key", lambda s, d: workloads.point_latency(s, d, "lineitem_str_lake", "strkey", "index")[0].select("l_orderkey", "l_linenumber", "strkey"), f"select l_orderkey, l_linenumber, strkey from (select *, concat('ORD-', lpad(cast(l_orderkey as varchar), 10, '0')) strkey from lineitem) where strkey in (select v from (select distinct strkey v from (select concat('ORD-', lpad(cast(l_orderkey as varchar), 10, '0')) strkey from lineitem) order by md5(concat(strkey, '42')), strkey limit 10))")
add("query_latency_fine", lambda s, d: s.createDataFrame([(c, m, workloads.point_latency(s, d, lake_name, c, m)[1]) for lake_name, c in (("orders_fine_lake", "o_orderkey"), ("lineitem_str_lake", "strkey")) for m in ("index", "kv", "scan", "catalog")], "column string, mode string, seconds double"))
add("build_points", lambda s, d: workloads.point_writes(s, d, "lineitem_lake", "l_orderkey"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Build the index, look keys up, read their files: rows of the ten picked customers."""
    return QUERIES["latency_index"](spark, sf_dir)
