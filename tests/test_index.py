"""Worked examples, invariants, exactness, read counts, refresh and hazards of the index."""

import datetime as dt

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from lakelocator import baselines, costs, queries, workloads
from lakelocator.functions import pick
from lakelocator.index import bloom, build, codecs, segments, store
from lakelocator.index.lookup import Locator, MetadataCache, absent_ranges, locate_each, locate_frame
from lakelocator.index.refresh import refresh_index
from lakelocator.index.segments import BuildOptions, SegmentWriter
from lakelocator.sources.lake import open_lake
from lakelocator.sources.storage import RangeReader

#: Fixed values of the worked example: keys, and the numbers of their files.
EXAMPLE = {207: [51, 33], 350: [2], 418: [170, 34], 513: [2], 680: [443, 1, 33], 799: [883]}


@pytest.fixture
def example(tmp_path):
    """The worked example: six keys, three values a block; and a further segment of 590 to 897 would not fit, so 900-999."""
    from pyspark.sql import types as T

    opts = BuildOptions(block_values=3, posting_codec="names")
    names = {i: f"file{i:03d}" for x in EXAMPLE.values() for i in x}
    h = store.IndexHandle(str(tmp_path), "event_id", 1, [], "lake", "parquet", T.StructType(), "event_id", 10, opts)
    w = SegmentWriter("event_id", "long", 1, opts, h.folder, names)
    for k, v in EXAMPLE.items():
        w.add(k, sorted(v))
    h.rows.append(w.finish())
    return store.publish(h)


def test_worked_example(example):
    table = Locator(example.root, "event_id").table(example, 0, RangeReader())
    assert list(zip(table.mins, table.maxs, strict=True)) == [(207, 418), (513, 799)] and table.offsets[0] == 0 and table.offsets[1] == table.lengths[0]
    for key, n, level, reads in ((350, 1, "block", 3), (680, 3, "block", 3), (600, 0, "block", 3), (450, 0, "block_gap", 2), (100, 0, "segment_gap", 1), (900, 0, "segment_gap", 1)):
        got = Locator(example.root, "event_id").locate(key)
        assert (len(got.files), got.level, got.trace.total, got.found) == (n, level, reads, n > 0)
    assert Locator(example.root, "event_id").locate(680).files == ["file001", "file033", "file443"]


def test_new_keys_find_an_owner(example):
    from dataclasses import replace

    rows = [replace(example.rows[0], min_key=a, max_key=b, segment=s) for a, b, s in (("207", "560", "first"), ("590", "897", "second"))]
    h = replace(example, rows=rows)
    assert [h.rows[h.owner(k)].segment for k in (450, 645, 575, 100, 1000)] == ["first", "second", "first", "first", "second"]
    assert h.find_segment(575) is None and h.segments_for(561, 589) == range(1, 1) and h.segments_for(None, None) == range(0, 2)


@pytest.mark.parametrize("name", codecs.POSTINGS)
def test_posting_codecs_round_trip(name):
    enc, dec = codecs.POSTINGS[name]
    for ids in ([1], [1, 2, 3], [5, 1000, 70000], list(range(1, 300, 7))):
        assert dec(enc(ids)) == ids


def test_bloom_has_no_false_negative_and_few_positives():
    r = np.random.default_rng(1)
    inside, outside = np.arange(5000), np.arange(10**6, 10**6 + 5000)
    from lakelocator.index.keys import hashes

    data = bloom.build(hashes(inside.tolist(), "long"), 0.01)
    assert all(bloom.might_contain(hashes([int(k)], "long"), data) for k in r.choice(inside, 500))
    assert np.mean([bloom.might_contain(hashes([int(k)], "long"), data) for k in r.choice(outside, 2000)]) < 0.02


def test_every_key_has_its_hit_set(spark, sf):
    for name, column, label in (("orders_lake", "o_custkey", "orders"), ("customer_lake", "c_name", "customer")):
        h = workloads.index(spark, sf, name, column)
        assert store.verify_index(h) == []
        truth = {}
        con = duckdb.connect()
        con.sql(f"create view {label} as select * from '{sf}/{label}.parquet'")
        for k, x in con.sql(f"select distinct {column}, {queries.LABEL[label]} from {label}").fetchall():
            truth.setdefault(k, set()).add(x)
        at = Locator(h.root, column, MetadataCache(True, True))
        for k, want in truth.items():
            got = {workloads.labels_of(f) for f in at.locate(k).files}
            assert costs.hit_set_quality(got, want) == (1, 1)
        assert sum(r.n_values for r in h.rows) == len(truth)


def test_a_broken_index_is_noticed(spark, sf):
    h = workloads.index(spark, sf, "orders_lake", "o_custkey")
    from dataclasses import replace

    assert store.verify_index(replace(h, rows=h.rows[::-1])) and store.verify_index(replace(h, rows=[replace(h.rows[0], n_values=1)]))
    block = bytearray(segments.encode_block([1, 2], [[1], [2]], "long", BuildOptions()))
    block[len(block) // 2] ^= 1
    with pytest.raises(ValueError):
        segments.decode_block(bytes(block))


def test_reads_by_outcome(spark, sf):
    """Reads of the derived table: present, absent outside, between and in blocks, by cache and filter."""
    want = {"present": (3, 2, 1), "below": (1, 0, 0), "above": (1, 0, 0), "segment_gap": (1, 0, 0), "block_gap": (2, 1, 0), "in_block": (3, 2, 1)}
    opts = BuildOptions(n_segments=3, block_values=20, split="exact")
    for o in (opts, BuildOptions(n_segments=3, block_values=20, split="exact", bloom_fpp=1e-4, bloom_layout="inline")):
        h = workloads.index(spark, sf, "lineitem_lake", "l_orderkey", opts=o)
        for kind, key in {"present": int(h.rows[0].min_key), **workloads.absent_keys(h)}.items():
            for i, cache in enumerate((None, MetadataCache(True, False), MetadataCache(True, True))):
                at = Locator(h.root, h.column, cache)
                at.locate(key)
                got = at.locate(key)
                spared = o.bloom_fpp and kind == "in_block"
                assert got.trace.total == want[kind][i] - bool(spared), (kind, i)
                assert got.level == "bloom" if spared else got.found == (kind == "present")


def test_ablations_read_more(spark, sf):
    h = workloads.index(spark, sf, "orders_lake", "o_custkey", opts=BuildOptions(n_segments=4, block_values=10))
    key = int(h.rows[-1].max_key)
    plain = Locator(h.root, h.column).locate(key)
    blind, blocks = baselines.without_directory(h.root, h.column).locate(key), baselines.without_blocks(h.root, h.column).locate(key)
    assert plain.files == blind.files == blocks.files and blind.trace.table_reads == len(h.rows) and blocks.trace.block_reads >= plain.trace.block_reads


def test_ubiquitous_keys_fall_back_to_a_scan(spark, sf):
    opts = BuildOptions(max_posting=20)
    h = workloads.index(spark, sf, "events_lake", "event_type", opts=opts)
    assert Locator(h.root, "event_type").locate("click").level == "all"
    p = workloads.planner(spark, sf, "events_lake", ["event_type"], opts)
    assert p.run("select * from {lake} where event_type = 'click'")[1].strategy == "scan"


def test_a_point_query_opens_its_hit_files_only(spark, sf):
    p = workloads.planner(spark, sf, "orders_lake", ["o_orderkey"])
    df, plan = p.run("select * from {lake} where o_orderkey = 11")
    assert plan.strategy == "paths" and len(plan.files) == 1 and len(df.inputFiles()) == 1 and df.count() == 1
    assert p.run("select * from {lake} where o_orderkey = -1")[1].files == [] and p.point_query("o_orderkey", -1).count() == 0


def test_odd_keys_and_paths(spark, tmp_path):
    """Nulls, empty and wide strings, numbers at the ends, NaN and zeros, times, paths with blanks and percent signs."""
    root = f"{tmp_path}/sp ace%20b/lake"
    rows = [(None, "", 0.0, None), (2**63 - 1, "é\U0001f600", -0.0, dt.datetime(2024, 1, 1, 0, 0, 0, 1)), (-(2**63), "10", float("nan"), dt.datetime(1960, 5, 5)), (2**53 + 1, "9", 1.5, dt.datetime(2024, 1, 1)), (2**53 + 1, "9", 1.5, dt.datetime(2024, 1, 1))]
    df = spark.createDataFrame(rows, "k long, s string, d double, t timestamp_ntz")
    df.repartition(3).write.parquet(root)
    for column in ("k", "s", "d", "t"):
        h = build.build_index(spark, root, column, f"{tmp_path}/index", BuildOptions(n_segments=2, block_values=2))
        from lakelocator.plans.planner import Planner

        p = Planner(spark, open_lake(spark, root), {column: h.root})
        for v in {r[column] for r in df.collect() if r[column] is not None}:
            want = df.where(F.col(column) == F.lit(v)).count()
            assert p.point_query(column, v).count() == want > 0, (column, v)
        assert p.point_query(column, None).count() == df.where(F.col(column).isNull()).count()
    with pytest.raises(TypeError):
        build.build_index(spark, spark_lake(spark, tmp_path), "m", f"{tmp_path}/index")


def spark_lake(spark, tmp_path):
    spark.sql("select map('a', 1) m").write.parquet(f"{tmp_path}/maps")
    return f"{tmp_path}/maps"


def test_refresh_touches_only_what_it_must(spark, tmp_path):
    root = f"{tmp_path}/lake"
    spark.range(0, 4000).selectExpr("id * 2 k").repartitionByRange(4, "k").write.parquet(root)
    h = build.build_index(spark, root, "k", f"{tmp_path}/index", BuildOptions(n_segments=8, block_values=50))
    spark.range(0, 5).selectExpr("id * 2 + 1 k").coalesce(1).write.mode("append").parquet(root)
    new, report = refresh_index(spark, h, open_lake(spark, root))
    assert report.touched == 1 and len({r.segment for r in new.rows} & {r.segment for r in h.rows}) == 7
    assert Locator(h.root, "k", generation=1).locate(1).found is False and Locator(h.root, "k").locate(1).found
    assert refresh_index(spark, new, open_lake(spark, root))[1].delta_pairs == 0
    spark.range(10**6, 10**6 + 3000).selectExpr("id k").coalesce(1).write.mode("append").parquet(root)
    grown, report = refresh_index(spark, new, open_lake(spark, root))
    assert report.split >= 2 and store.verify_index(grown) == []
    assert store.gc_generations(grown) and Locator(h.root, "k").locate(10**6 + 5).found
    with pytest.raises(FileExistsError):
        store.publish(grown)


def test_an_empty_lake_is_built_by_its_first_refresh(spark, tmp_path):
    root = f"{tmp_path}/lake"
    spark.range(0).selectExpr("id k").write.parquet(root)
    h = build.build_index(spark, root, "k", f"{tmp_path}/index")
    assert h.rows == [] and not Locator(h.root, "k").locate(1).found
    spark.range(10).selectExpr("id k").write.mode("append").parquet(root)
    h, _ = refresh_index(spark, h, open_lake(spark, root))
    assert len(Locator(h.root, "k").locate(3).files) == 1


def test_cost_model():
    assert costs.scan_cost(1242) == 1242 and costs.index_cost(1) == 4 and costs.speedup(1242, 1) == 310.5 and costs.speedup(1242, 6) == 138
    assert costs.speedup(1, 1) == 0.25 and costs.money(1e12, "object_store") == 276 and costs.bloom_fpr(["bloom", "block", "bloom", "block_gap"]) == 1 / 3


def test_pick_is_stable(spark, sf):
    assert pick(spark.read.parquet(f"{sf}/orders.parquet"), "o_orderkey", 3) == pick(spark.read.parquet(f"{sf}/orders.parquet").repartition(5), "o_orderkey", 3)


@pytest.mark.parametrize("name", [n for n, x in queries.PLANNED.items() if x[3]])
def test_only_sound_filters_prune(spark, sf, name):
    """A filter above a window, a limit, an aggregate, a join or beside another scan of the lake must not drop files."""
    lake_name, columns, text, strategy = queries.PLANNED[name]
    df, plan = workloads.planner(spark, sf, lake_name, columns).run(text)
    assert plan.strategy == strategy
    con = duckdb.connect()
    table = lake_name.removesuffix("_lake")
    con.sql(f"create view {table} as select * from '{sf}/{table}.parquet'")
    want = con.sql(queries.ORACLE_SQL[name])
    got = df.select(want.columns)
    assert sorted(map(str, want.fetchall())) == sorted(str(tuple(r)) for r in got.collect())


def test_decimals_by_sql_and_files_the_index_does_not_know(spark, tmp_path):
    from lakelocator.plans.planner import Planner

    root = f"{tmp_path}/lake"
    rows = spark.range(60).selectExpr("cast(id / 4 as decimal(10,2)) d", "id")
    rows.repartitionByRange(6, "id").write.parquet(root)
    h = build.build_index(spark, root, "d", f"{tmp_path}/index")
    p = Planner(spark, open_lake(spark, root), {"d": h.root})
    for text, want in (("d = 1.25", [5]), ("d in (1.25, 3, 99)", [5, 12]), ("d between 1.1 and 1.6", [5, 6]), ("1.25 > d", [0, 1, 2, 3, 4])):
        df, plan = p.run(f"select id from {{lake}} where {text}")
        assert sorted(r.id for r in df.collect()) == want and plan.strategy == ("paths" if len(want) < 3 else plan.strategy)
    spark.sql("select cast(1.25 as decimal(10,2)) d, 1000L id").write.mode("append").parquet(root)
    late = Planner(spark, open_lake(spark, root), {"d": h.root})
    assert sorted(r.id for r in late.point_query("d", dt_decimal("1.25")).collect()) == [5, 1000]
    assert sorted(r.id for r in late.run("select id from {lake} where d = 1.25")[0].collect()) == [5, 1000]


def dt_decimal(text):
    from decimal import Decimal

    return Decimal(text)


def test_a_key_that_is_not_unique_fails_a_unique_build(spark, tmp_path):
    root = f"{tmp_path}/lake"
    spark.range(100).selectExpr("id % 50 as k").repartition(2).write.parquet(root)
    with pytest.raises(Exception, match="comes twice"):
        build.build_index(spark, root, "k", f"{tmp_path}/index", BuildOptions(assume_unique=True))
    with pytest.raises(ValueError, match="snappy"):
        segments.encode_block([1], [[1]], "long", BuildOptions(compression="snappy"))


def test_parquet_segments_are_looked_up_in_three_reads(spark, sf):
    opts = BuildOptions(container="parquet", n_segments=2, block_values=30)
    h = workloads.index(spark, sf, "orders_lake", "o_custkey", opts=opts)
    assert sum(r.n_blocks for r in h.rows) > len(h.rows) and store.verify_index(h) == []
    plain = workloads.index(spark, sf, "orders_lake", "o_custkey")
    for key in pick(spark.read.parquet(f"{sf}/orders.parquet"), "o_custkey", 8) + [-1, 10**7]:
        a, b = Locator(h.root, h.column).locate(key), Locator(plain.root, plain.column).locate(key)
        assert a.files == b.files and a.trace.total == (3 if a.found else 1)
    assert Locator(h.root, h.column).locate_range(3, 9) == Locator(plain.root, plain.column).locate_range(3, 9)


def test_segments_follow_the_size_of_the_postings(spark, sf):
    one, many = (workloads.index(spark, sf, "lineitem_lake", "l_orderkey", opts=BuildOptions(target_segment_bytes=n)) for n in (1 << 30, 8 << 10))
    assert len(one.rows) == 1 and len(many.rows) > 4 and sum(r.n_values for r in many.rows) == one.rows[0].n_values


@pytest.mark.parametrize("codec", ["ids", "delta", "bitmap"])
def test_blocks_of_arrays_are_those_of_lists(codec):
    import pyarrow as pa

    r = np.random.default_rng(2)
    lists = [None if i % 11 == 5 else sorted(set(r.integers(1, [40, 300, 70000, 2**28][i % 4], i % 7 + 1).tolist())) if codec != "bitmap" or i % 4 < 3 else [3] for i in range(200)]
    files = pa.array(lists, pa.list_(pa.int32())).slice(3)
    col = codecs.encode_lists(files, codec)
    enc, dec = codecs.POSTINGS[codec]
    assert col.to_pylist() == [None if x is None else enc(x) for x in lists[3:]]
    assert codecs.decode_lists(col, codec).to_pylist() == lists[3:] and codecs.decode_lists(col.slice(7), codec).to_pylist() == lists[10:]


def test_replacing_leaves_the_new_generation_alone(spark, tmp_path):
    root = f"{tmp_path}/lake"
    spark.range(100).selectExpr("id k").coalesce(1).write.parquet(root)
    h = build.build_index(spark, root, "k", f"{tmp_path}/index")
    spark.range(100, 120).selectExpr("id k").coalesce(1).write.mode("append").parquet(root)
    refresh_index(spark, h, open_lake(spark, root), publish="replace")
    assert store.generations(h.root, "k") == [2] and Locator(h.root, "k").locate(110).found and Locator(h.root, "k").locate(5).found


def test_the_indexed_source_opens_hit_files_only(spark, sf):
    from lakelocator.sources.indexed import IndexedReader, indexed

    h = workloads.index(spark, sf, "events_lake", "event_id")
    assert indexed(spark, h.root, "event_id").where("event_id = 207").count() == 1 and indexed(spark, h.root, "event_id").count() == 1000
    from pyspark.sql.datasource import EqualTo

    reader = IndexedReader(h.schema, {"root": h.root, "column": "event_id"})
    assert len(reader.partitions()) == h.n_files and list(reader.pushFilters([EqualTo(("event_id",), 207)])) and len(reader.partitions()) == 1


PLANS = ["postings_orders_custkey", "latency_index", "refresh_orders_wave", "label_bisect", "filter_coerced", "join_asof", "refresh_events_stream"]


@pytest.mark.parametrize("name", PLANS)
def test_queries_agree_with_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("orders", "events", "customer"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(queries.ORACLE_SQL[name])
    got = queries.QUERIES[name](spark, sf)
    cols = sorted(got.columns)
    assert sorted(str(tuple(r[want.columns.index(c)] for c in cols)) for r in want.fetchall()) == sorted(str(tuple(r[c] for c in cols)) for r in got.collect())


@pytest.mark.parametrize("name,least", [("join_keys_to_postings_all", 1400), ("join_full_all", 1400)])
def test_joins_run_over_whole_tables(spark, sf, name, least):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    assert "%" not in queries.ORACLE_SQL[name].replace("l_partkey % 2", "")
    want = con.sql(queries.ORACLE_SQL[name])
    got = queries.QUERIES[name](spark, sf)
    rows = [tuple(r) for r in got.select(want.columns).collect()]
    assert len(rows) >= least and sorted(map(str, rows)) == sorted(map(str, want.fetchall()))


def test_the_build_shuffles_ids_not_paths(spark, sf):
    root = workloads.lake_root(spark, sf, "orders_lake")
    df = open_lake(spark, root)
    files = build.lake_files(df)
    plan = build.collect_postings(df, F.col("o_custkey"), build.registry_frame(spark, dict(enumerate(files.values(), 1))), len(files))._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<o_custkey:bigint>" in plan and plan.count("Exchange hashpartitioning") == 1 and "Cartesian" not in plan


@pytest.mark.parametrize("codec", ["delta", "names"])
def test_postings_are_not_taken_for_as_small_as_their_names(spark, sf, codec):
    """The postings of 1,500 keys are 40 kB and more; what a join may broadcast here is 4 kB."""
    h = workloads.index(spark, sf, "orders_lake", "o_orderkey", opts=BuildOptions(posting_codec=codec))
    name = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(name)
    spark.conf.set(name, "4000")
    try:
        got = locate_frame(spark, h, spark.range(-3000, 3000).withColumnRenamed("id", "key"))
        assert len(got.collect()) == 1500 and "BroadcastHashJoin" not in got._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set(name, before)


def test_a_refresh_of_names_joins_no_postings(spark, tmp_path, monkeypatch):
    """Old postings turn into ids as they are read; those that are ALL stay so."""
    root = f"{tmp_path}/lake"
    spark.range(40).selectExpr("id % 10 k", "id % 5 part").write.partitionBy("part").parquet(root)
    h = build.build_index(spark, root, "k", f"{tmp_path}/index", BuildOptions(n_segments=2, block_values=3, posting_codec="names"))
    spark.range(90).selectExpr("id % 15 k", "7 part").coalesce(1).write.mode("append").partitionBy("part").parquet(root)
    on, join = [], type(spark.range(0)).join
    monkeypatch.setattr(type(spark.range(0)), "join", lambda a, b, *how: on.append(how[0]) or join(a, b, *how))
    new, _ = refresh_index(spark, h, open_lake(spark, root))
    assert on == ["file_path", "segment"]
    known = store.read_registry(h.root, "k", None)
    got = {r.key: {p for p in r.files} for r in build.posting_frame(spark, new).collect()}
    want = {k: {p for p in known.values() if "part=7" in p or (k < 10 and f"part={k % 5}/" in p)} for k in range(15)}
    assert got == want and len(known) > 5


def test_names_turn_into_ids(spark):
    number = segments.numbering({"a": 3, "b": 1})
    rows = pa.array([["x"], ["a", "b"], None, [], ["b"]])
    assert number(rows[1:]).to_pylist() == [[3, 1], None, [], [1]]
    with pytest.raises(ValueError, match="x is not in the registry"):
        number(rows)


def test_absent_keys_are_looked_up_by_the_executors(spark, tmp_path, monkeypatch):
    """Rows don't come to the driver; reads are those of lookups without a cache."""
    root = f"{tmp_path}/lake"
    spark.range(60).selectExpr("id * 3 + if(id < 30, 0, 9999) k").coalesce(1).write.parquet(root)
    h = build.build_index(spark, root, "k", f"{tmp_path}/index", BuildOptions(n_segments=2, block_values=7, split="exact"))
    want = sorted(set(range(0, 59 * 3 + 9999)) - {i * 3 + (0 if i < 30 else 9999) for i in range(60)})
    monkeypatch.setattr(type(spark.range(0)), "collect", None)
    runs = absent_ranges(spark, h, 1000)
    frame = locate_each(spark, h, runs)
    monkeypatch.undo()
    got = {r.key: r for r in frame.collect()}
    assert sorted(got) == want and frame.count() == len(want) and runs.where("last - first >= 1000").count() == 0
    at = Locator(h.root, "k")
    for k in [*want[:60], *want[-60:], 5000]:
        one = at.locate(k)
        assert tuple(got[k]) == (k, one.level, one.found, one.trace.total)


def test_absent_queries_agree_with_their_sql(spark, sf):
    con = duckdb.connect()
    con.sql(f"create view lineitem as select * from '{sf}/lineitem.parquet'")
    for name in ("locate_absent_gap", "locate_absent_block"):
        want = con.sql(queries.ORACLE_SQL[name])
        assert sorted(map(tuple, queries.QUERIES[name](spark, sf).select(want.columns).collect())) == sorted(want.fetchall())


def test_filters_in_stretches_are_the_whole_filter():
    from lakelocator.index.keys import hashes

    own, lanes = hashes(list(range(0, 9000, 3)), "long"), bloom.lanes_for(3000, 0.01)
    at = bloom.lane_of(own, np.full(len(own), lanes, np.uint64))
    parts = [bloom.put(own[at // 50 == p], at[at // 50 == p] % 50, min(50, lanes - p * 50)) for p in range(-(-lanes // 50))]
    assert b"".join(parts) == bloom.build(own, 0.01)
    asked = hashes(list(range(9000)), "long")
    got = bloom.held(asked, bloom.lane_of(asked, lanes), b"".join(parts))
    assert got.tolist() == [bloom.might_contain(asked[i : i + 1], b"".join(parts)) for i in range(9000)] and got[::3].all() and got.sum() < 3300


def test_bloom_query_moves_no_filter_with_each_key(spark, sf):
    got = queries.QUERIES["udaf_bloom"](spark, sf)
    con = duckdb.connect()
    con.sql(f"create view orders as select * from '{sf}/orders.parquet'")
    assert sorted(map(tuple, got.collect())) == sorted(con.sql(queries.ORACLE_SQL["udaf_bloom"]).fetchall())
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "CoGroup" in plan and "ArrowEvalPython" not in plan


def test_drained_rows_go_to_files(spark, tmp_path):
    from lakelocator import streaming

    spark.range(90).selectExpr("id", "id % 3 k").repartition(3).write.parquet(f"{tmp_path}/in")
    source = lambda: spark.readStream.schema("id long, k long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    rows = streaming.drained(source(), "drained_rows", "append")
    counts = streaming.drained(source().groupBy("k").count(), "drained_counts")
    assert rows.inputFiles() and counts.inputFiles() and not spark.catalog.tableExists("drained_rows")
    assert sorted(r.id for r in rows.collect()) == list(range(90)) and sorted(map(tuple, counts.collect())) == [(0, 30), (1, 30), (2, 30)]
    (tmp_path / "none").mkdir()
    none = streaming.drained(spark.readStream.schema("id long").parquet(f"{tmp_path}/none"), "drained_none", "append")
    assert none.collect() == [] and none.columns == ["id"]


@pytest.mark.parametrize("name", ["stream_dedupe", "stream_watermark_dedup", "stream_session", "stream_stateful", "stream_sliding"])
def test_streams_agree_with_their_sql(spark, sf, name):
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{sf}/events.parquet'")
    want = con.sql(queries.ORACLE_SQL[name])
    got = queries.QUERIES[name](spark, sf)
    assert got.inputFiles() and sorted(map(tuple, got.select(want.columns).collect())) == sorted(want.fetchall())


def test_money_is_that_of_a_table(spark, sf, tmp_path):
    spark.createDataFrame([("a", "é!"), ("a", None), ("b", None), (None, "xyz")], "source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {(r.source, r.store): (r.n_bytes, r.per_year) for r in queries.QUERIES["money_table"](spark, str(tmp_path)).collect()}
    assert len(got) == 9 and got["a", "object_store"] == (3, costs.money(3, "object_store")) and got["b", "vm_kv"] == (0, 0.0) and got[None, "managed_kv"][0] == 3
    con = duckdb.connect()
    con.sql(f"create view documents as select * from '{sf}/documents.parquet'")
    frame = queries.QUERIES["money_table"](spark, sf)
    want = con.sql(queries.ORACLE_SQL["money_table"])
    assert frame.inputFiles() and sorted(map(tuple, frame.select(want.columns).collect())) == sorted(want.fetchall())


def test_theta_join_is_over_suppliers_and_part_sizes(spark, sf, tmp_path):
    spark.createDataFrame([(1, 400.0), (2, 399.99), (3, None), (4, -1.0), (4, 1e9)], "s_suppkey long, s_acctbal double").write.parquet(f"{tmp_path}/supplier.parquet")
    spark.createDataFrame([(1, 2), (2, 2), (3, None), (4, 0), (5, 2**31 - 1), (5, 1)], "p_partkey long, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    odd = queries.QUERIES["join_theta_sizes"](spark, str(tmp_path)).select("p_size", "suppliers", "pairs").collect()
    assert sorted(map(tuple, odd)) == [(0, 3, 3), (1, 3, 3), (2, 2, 4)]
    con = duckdb.connect()
    for t in ("supplier", "part"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(queries.ORACLE_SQL["join_theta_sizes"])
    pairs = con.sql("select p_size, count(distinct s_suppkey), count(*) from supplier join part on s_acctbal >= 200 * p_size group by 1").fetchall()
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        for limit in (threshold, "-1"):  # broadcast, or pairs of partitions
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", limit)
            got = queries.QUERIES["join_theta_sizes"](spark, sf)
            assert sorted(map(tuple, got.select(want.columns).collect())) == sorted(want.fetchall()) == sorted(pairs)
            assert {f.rsplit("/", 1)[1] for f in got.inputFiles()} == {"supplier.parquet", "part.parquet"}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
