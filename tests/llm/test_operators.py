"""The operators against brute force, exact round trips and held-out labels, and their defined results on odd rows."""

import heapq
import math
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from lakelocator.llm import common, decontaminate, langid, lines, lm, mil, mixing, neardup, queries, rules, sharding, tokens, trie, urls

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return text.translate(str.maketrans(common.UPPER, common.LOWER))


def docs_of(spark, sf):
    return [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang", "source").collect()]


def sets_of(text, k):
    w = WORD.findall(lower(text or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} or ({tuple(w)} if w else set())


def brute_components(rows, k, num, den):
    sets = [(d, sets_of(t, k)) for d, t in rows if d is not None]
    root = {d: d for d, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    by = defaultdict(set)
    for i, (_, s) in enumerate(sets):
        for x in s:
            by[x].add(i)
    for i, (d, s) in enumerate(sets):
        for j, n in Counter(j for x in s for j in by[x] if j > i).items():
            if den * n >= num * (len(s) + len(sets[j][1]) - n):
                a, b = sorted((find(d), find(sets[j][0])))
                root[b] = a
    return {d: (len(s), find(d)) for d, s in sets}


# --- words -------------------------------------------------------------------------------------------------------


def test_word_hashes_part_texts_as_the_pattern_does():
    import pyarrow as pa

    texts = ["Ab  cd\tEF", "", None, " x", "x ", "éa\x0bß", "ab cd ef", "\x00\x1f a"]
    got = []
    for i, j, h, at in tokens.hashed_words(pa.array(texts), tokens.WordHasher(), limit=9):
        got += [h[at[t] : at[t + 1]].tolist() for t in range(j - i)]
    assert [len(x) for x in got] == [len(WORD.findall(t or "")) for t in texts]
    assert got[0] == got[6] and got[3] == got[4] and len({x for g in got for x in g}) == len({w for t in texts for w in WORD.findall(lower(t or ""))})


def test_very_long_text_is_hashed_in_pieces(monkeypatch):
    monkeypatch.setattr(tokens, "SLICE", 64)
    text = " ".join(f"w{i}" for i in range(500))
    data = np.frombuffer(text.encode(), np.uint8)
    whole, _ = tokens.WordHasher()._piece(data, np.array([0, len(data)]))
    cut, at = tokens.WordHasher()(data, np.array([0, len(data)]))
    assert (whole == cut).all() and at.tolist() == [0, 500]


def test_components(spark):
    r = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in r.integers(0, 400, (260, 2))] + [(i, i + 1) for i in range(1000, 1100)] + [(5000, i) for i in range(5001, 5100)]
    got = dict(map(tuple, common.components(spark.createDataFrame(edges, "a long, b long")).collect()))
    ids = sorted({x for e in edges if e[0] != e[1] for x in e})
    at = {x: i for i, x in enumerate(ids)}
    want = common.smallest_labels(len(ids), np.array([at[a] for a, b in edges if a != b]), np.array([at[b] for a, b in edges if a != b]))
    assert got == {x: ids[want[i]] for x, i in at.items()}
    assert common.components(spark.createDataFrame([], "a long, b long")).count() == 0


# --- 1 sharding --------------------------------------------------------------------------------------------------


def plain_lpt(sizes, shards):
    heap = [(0, s) for s in range(shards)]
    for x in sorted(sizes, reverse=True):
        load, s = heapq.heappop(heap)
        heapq.heappush(heap, (load + x, s))
    return sorted(load for load, _ in heap)


@pytest.mark.parametrize("seed", range(4))
def test_runs_deal_as_the_plain_heap_does(seed):
    r = np.random.default_rng(seed)
    sizes = r.integers(1, [3, 50, 4000, 9][seed], 3000).tolist()
    classes = [(s, n, s * n) for s, n in Counter(sizes).items()]
    loads = [0] * 7
    for c, ends, to in sharding.lpt_runs(classes, 7):
        for n, s in zip(np.diff([0, *ends]), to, strict=True):
            loads[s] += int(n) * c
    assert sorted(loads) == plain_lpt(sizes, 7)


def test_shards(spark, sf, odd):
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), odd):
        rows = sharding.assign_shards(df, 5).collect()
        src = Counter((r.doc_id, len((r.text or "").encode()) + 16, zlib.crc32((r.text or "").encode())) for r in df.select("doc_id", "text").collect())
        assert Counter((r.doc_id, r["size"], r.text_crc32) for r in rows) == src
        by = defaultdict(list)
        for r in rows:
            by[r.shard].append(r.slot)
        assert all(sorted(v) == list(range(len(v))) for v in by.values())
        text = {}
        assert all(text.setdefault((r.text_crc32, r["size"]), r.shard) == r.shard for r in rows)
        group = Counter()
        for r in rows:
            group[(r.text_crc32, r["size"])] += r["size"]
        loads = Counter()
        for r in rows:
            loads[r.shard] += r["size"]
        assert sorted(loads.values()) == [x for x in plain_lpt(group.values(), 5) if x]
    assert sharding.assign_shards(odd.limit(0), 5).count() == 0


# --- 2 decontamination -------------------------------------------------------------------------------------------


def plain_tiles(a, b, k):
    fa, fb, out = [True] * len(a), [True] * len(b), []
    while True:
        best = 0
        for i in range(len(a)):
            for j in range(len(b)):
                n = 0
                while i + n < len(a) and j + n < len(b) and a[i + n] == b[j + n] and fa[i + n] and fb[j + n]:
                    n += 1
                best = max(best, n)
        if best < k:
            return out
        for i in range(len(a)):
            for j in range(len(b)):
                if i + best <= len(a) and j + best <= len(b) and all(a[i + n] == b[j + n] and fa[i + n] and fb[j + n] for n in range(best)):
                    fa[i : i + best], fb[j : j + best] = [False] * best, [False] * best
                    out.append(best)


@pytest.mark.parametrize("seed", range(30))
def test_tiles_are_those_of_the_plain_algorithm(seed):
    r = np.random.default_rng(seed)
    a, b = (r.integers(1, [3, 6, 12][seed % 3], n).astype(np.uint64) for n in r.integers(0, 40, 2))
    got = decontaminate.tiles(tokens.mix(a), tokens.mix(b), 3)
    for x, y, n in got:
        assert (a[x : x + n] == b[y : y + n]).all()
    assert all(len({p for x in got for p in range(x[s], x[s] + x[2])}) == sum(x[2] for x in got) for s in (0, 1))
    want = plain_tiles(a.tolist(), b.tolist(), 3)
    assert sorted(n for *_, n in got)[-1:] == sorted(want)[-1:]
    assert abs(sum(n for *_, n in got) - sum(want)) <= 6  # equal up to the order of ties


def test_leaks(spark, odd):
    item = "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon"
    w = item.split()
    pad = " ".join(f"pad{i}" for i in range(300))
    rows = [(1, f"{pad} {item} {pad}"), (2, f"{' '.join(w[10:])} {pad} {' '.join(w[:10])}".upper()), (3, f"{pad} {' '.join(w[:6])} {pad}"), (4, " ".join(w[::-1])), (5, None), (6, ""), (7, "short item, yes"), (8, "no short item")]
    bench = spark.createDataFrame([(10, item), (11, None), (12, ""), (13, "Short item")], "item_id long, text string")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.item_id): r for r in decontaminate.find_leaks(docs, bench).collect()}
    assert set(got) == {(1, 10), (2, 10), (7, 13), (8, 13)} and got[2, 10].n_tiles == 2 and got[1, 10].coverage == 1
    assert {r.doc_id for r in decontaminate.drop_leaks(docs, bench).collect()} == {3, 4, 5, 6}
    assert decontaminate.drop_leaks(odd, bench).count() == odd.count() and decontaminate.find_leaks(odd, bench.limit(0)).count() == 0
    assert decontaminate.drop_leaks(odd, bench).columns == odd.columns
    assert [len(b) for b in decontaminate.blocks_of(bench, 30)] == [1, 2]


def test_leaks_on_the_tables_against_plain_tiling(spark, sf):
    """Every pair of a document and an item that share a window of five words is tiled by the plain algorithm."""
    docs, bench = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    plain_words = lambda t: re.findall(r"[^\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f]+", (t or "").lower())
    items = {r.item_id: plain_words(r.text) for r in bench.collect()}
    seeds = defaultdict(set)
    for k, w in items.items():
        for i in range(len(w) - 4):
            seeds[tuple(w[i : i + 5])].add(k)
    want = set()
    for d, text, _, _ in docs_of(spark, sf):
        w = plain_words(text)
        for k in {k for i in range(len(w) - 4) for k in seeds.get(tuple(w[i : i + 5]), ())}:
            near = {i + j for i in range(len(w) - 4) if k in seeds.get(tuple(w[i : i + 5]), ()) for j in range(5)}
            part = [x if i in near else None for i, x in enumerate(w)]  # tiles lie within shared windows
            small, last = [], None
            for x in part:
                if x is not None or last is not None:
                    small.append(object() if x is None else x)
                last = x
            if sum(plain_tiles(small, items[k], 5)) >= 0.5 * len(items[k]):
                want.add((d, k))
    got = {(r.doc_id, r.item_id) for r in decontaminate.find_leaks(docs, bench).collect()}
    assert got == want and want


# --- 3 near-duplicates -------------------------------------------------------------------------------------------


def test_near_duplicates(spark, sf, odd, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for df, k, num in ((docs, 3, 85), (docs, 5, 80), (odd.where("doc_id is not null"), 3, 85)):
        want = brute_components([tuple(r) for r in df.select("doc_id", "text").collect()], k, num, 100)
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df, k, num, 100).collect()}
        assert got == want
    assert neardup.near_duplicates(odd).count() == odd.count() and neardup.near_duplicates(odd.limit(0)).count() == 0


@pytest.mark.parametrize("part", [2, 9, 4096])
def test_large_groups_of_near_copies(spark, monkeypatch, part):
    """Nodes that branch to the last level, in parts or in one, and blocks of a cluster: the same components as by brute force."""
    for name, n in (("NODE", 4), ("PART", part), ("BLOCK", 5), ("LAST_DEPTH", 3)):
        monkeypatch.setattr(neardup, name, n)
    r = np.random.default_rng(5)
    rows = []
    for g in range(3):
        base = [f"g{g}w{i}" for i in range(60)]
        for _ in range(40):
            w = list(base)
            for p in r.integers(0, 60, int(r.integers(0, 4))):
                w[p] = f"n{r.integers(1000)}"
            rows.append((len(rows), " ".join(w)))
    want = brute_components(rows, 3, 85, 100)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85, 100).collect()}
    assert got == want


def test_more_trees_for_more_recall():
    assert neardup.trees_for(0.8, 0.999) < neardup.trees_for(0.8, 0.99999) and neardup.trees_for(0.9, 0.999) <= neardup.trees_for(0.7, 0.999)


@pytest.mark.parametrize("similarity", [0.8, 0.85])
def test_pairs_at_the_threshold_meet_at_the_last_level(similarity):
    """Signatures of pairs that have nothing in common with any other pair, walked down to the last level of all trees."""
    r, pairs = np.random.default_rng(7), 30_000
    a, b = (r.integers(0, 1 << 32, (pairs, neardup.POSITIONS), dtype=np.uint32) for _ in range(2))
    b = np.where(r.random(a.shape) < similarity, a, b)
    met = np.zeros(pairs, bool)
    for t in range(neardup.trees_for(similarity, 0.9999)):
        ends = []
        for sig in (a, b):
            row = np.flatnonzero(~met)
            path = np.full(len(row), tokens.mix(np.array([t + 1], np.uint64))[0])
            for _ in range(neardup.LAST_DEPTH):
                path, came = neardup.children(path, sig[row], 1 / similarity - 1)
                row = row[came]
            ends.append((path, row))
        met[ends[0][1][np.isin(ends[0][0], ends[1][0])]] = True
    assert (~met).sum() <= 10  # 3 are expected


# --- 4 mixing ----------------------------------------------------------------------------------------------------


def test_targets_and_quotas():
    assert mixing.targets([100, 100, 100], [1, 2, 3]) == [50, 100, 150]
    t = mixing.targets([1000, 10, 10], [1, 2, 3])
    assert t[1:] == [30, 30] and math.isclose(sum(t), 1020)
    assert mixing.targets([], []) == [] and mixing.targets([0, 0], [1, 2]) == [0, 0]
    q = mixing.split_quotas([1000, 37, 0, 411], 16, 3)
    assert q.sum(0).tolist() == [1000, 37, 0, 411] and np.ptp(q.sum(1)) <= 1 and (q[:, 0] > 0).all()


def test_mix(spark, sf, odd):
    alike = spark.range(2000).selectExpr("cast(null as long) as doc_id", "if(id % 2 = 0, 'a b c d e', concat('a b c ', id)) as text", "if(id < 1000, 'x', 'y') as source")
    for df, name in ((spark.read.parquet(f"{sf}/documents.parquet"), "mix"), (odd, "mix_"), (alike, "mix")):
        mixed = mixing.mix_sources(df)
        rows = mixed.select("doc_id", "text", "source", f"{name}.*").collect()
        assert mixed.columns == [*df.columns, name] and len(rows) == df.count()
        size, taken, aim, largest = Counter(), Counter(), {}, Counter()
        for r in rows:
            n = len(WORD.findall(r.text or ""))
            assert r["size"] == n and 0 <= r.copies <= 3 and len(r.shards) == r.copies
            size[r.source] += n
            taken[r.source] += n * r.copies
            aim[r.source] = r.target
            largest[r.source] = max(largest[r.source], n)
        assert all(r.source_size == size[r.source] for r in rows)
        names = sorted(size, key=lambda s: (s is None, s or ""))
        want = mixing.targets([size[s] for s in names], [1 + i % 3 for i in range(len(names))])
        assert [aim[s] for s in names] == pytest.approx(want)
        sizes = {s: sorted(r["size"] for r in rows if r.source == s) for s in names}
        # as near as the source's documents allow: within one of median size where there are some
        assert all(abs(taken[s] - aim[s]) <= (sizes[s][len(sizes[s]) // 2] if len(sizes[s]) > 40 else largest[s] / 2) + 1 for s in names)
        assert sorted(map(str, rows)) == sorted(map(str, mixing.mix_sources(df).select("doc_id", "text", "source", f"{name}.*").collect()))
        to = Counter(x for r in rows for x in r.shards)
        assert set(to) <= set(range(16)) and (len(rows) < 1000 or max(to.values()) < 2 * min(to.values()))
        assert mixing.draw(df).count() == sum(r.copies for r in rows) and mixing.draw(df).columns == df.columns
    assert mixing.mix_sources(odd.limit(0)).count() == 0


# --- 5 language ID -----------------------------------------------------------------------------------------------


def test_language(spark, odd):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    known = langid.learn(docs.where(queries.fold() != 0))
    assert set(known) == {"en", "fr", "de", "es"}
    blank = docs.withColumn("doc_id", F.lit(None).cast("long"))
    assert set(langid.learn(blank)) == set(langid.learn(docs.withColumn("doc_id", F.lit(7)))) == set(known)
    assert set(langid.learn(docs, langs=2)) == {"en", "de"} or len(langid.learn(docs, langs=2)) == 2
    rows = langid.identify(docs.where(queries.fold() == 0), known).collect()
    assert np.mean([r.lang == r.lang_id.lang for r in rows]) > 0.97
    assert np.mean([r.lang_id.rejected for r in rows]) < 0.01
    got = langid.identify(odd, known)
    by = {r.doc_id: r.lang_id_ for r in got.collect()}
    assert got.columns == [*odd.columns, "lang_id_"]
    assert [by[i].lang for i in (1, 2, 3, 9)] == ["und"] * 4 and by[1].score == 0 and by[1].rejected and all(0 <= x.score <= 1 for x in by.values())
    assert langid.learn(odd.limit(0)) == {} and {r.lang_id_.lang for r in langid.identify(odd, {}).collect()} == {"und"}


def test_language_against_plain_compression(spark, sf):
    """Every text is compared block by block, with one plain compressor a language, as the definition has it."""
    import zstandard

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    learned = langid.learn(docs.where(queries.fold() != 0))
    want = {}
    for d, text, _, _ in docs_of(spark, sf):
        cost = {}
        for lang, (share, words) in learned.items():
            own = zstandard.ZstdCompressionDict(words, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            raw = (text or "").lower().encode()
            cost[lang] = -math.log2(share) / 8 + sum(len(zstandard.ZstdCompressor(level=langid.LEVEL, dict_data=own, write_content_size=False, write_dict_id=False).compress(raw[i : i + langid.BLOCK])) for i in range(0, len(raw), langid.BLOCK))
        two = sorted((c, k) for k, c in cost.items())[:2]
        want[d] = ("und", True) if not langid.LETTER.search(text or "") else (two[0][1], (two[1][0] - two[0][0]) / two[1][0] < langid.MARGIN)
    got = {r.doc_id: (r.lang_id.lang, r.lang_id.rejected) for r in langid.identify(docs, learned).collect()}
    assert got == want


@pytest.fixture(scope="module")
def spoken(spark):
    """What is learned from sf0.1 and, by language, its held-out and its learned texts, each once."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("lang is not null and length(text) > 0")
    rows = docs.select("lang", "text").dropDuplicates(["text"]).orderBy("text").collect()
    return langid.learn(docs.where(queries.fold() != 0)), {k: [r.text for r in rows if r.lang == k] for k in ("en", "fr", "de", "es")}


def spoken_text(texts, size, at=0):
    """That many characters at least of texts joined, from the given one on, around again if they run out."""
    out, n = [], 0
    while n < size:
        out.append(texts[at % len(texts)])
        n, at = n + len(out[-1]) + 1, at + 1
    return "\n".join(out)


@pytest.mark.parametrize("head,n,rest,m", [("de", 100_000, "en", 500_000), ("en", 500_000, "de", 2_600_000)])
def test_a_long_text_is_judged_by_all_of_it(spoken, head, n, rest, m):
    learned, texts = spoken
    lang, _, margin = langid.Compressors(learned).predict(spoken_text(texts[head], n) + "\n" + spoken_text(texts[rest], m))
    assert lang == rest and margin >= langid.MARGIN


def test_a_clean_text_is_kept_at_any_length(spoken):
    learned, texts = spoken
    use = langid.Compressors(learned)
    for size in (100_000, 12_000_000):
        lang, _, margin = use.predict(spoken_text(texts["en"], size))
        assert lang == "en" and margin > 10 * langid.MARGIN


# --- 6 lines -----------------------------------------------------------------------------------------------------


def oracle(name, spark, frames):
    con = duckdb.connect()
    for k, df in frames.items():
        con.register(k, df.toPandas() if not isinstance(df, str) else duckdb.read_parquet(df).df())
    r = con.sql(queries.ORACLE_SQL[name])
    return r.columns, r.fetchall()


def test_lines(spark, odd):
    rows = [(i, f"head {i}\n  spread line \ntail {i}\n\nnear", "s%d" % (i % 12), None) for i in range(24)]
    rows += [(100 + i, "near\nspread line\nspread line", "s1", None) for i in range(3)] + [(200, None, "s2", None), (201, "spread line", None, None), (202, "", "s3", None)]
    rows = [(d, t.replace("near", "near9") if t and d % 12 > 8 else t, s, x) for d, t, s, x in rows]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lost string")
    got = {r.doc_id: (r.n_lines, r.n_removed, r.text) for r in lines.spread_lines(df).collect()}
    assert got[0] == (4, 1, "head 0\ntail 0\n\nnear") and got[100] == (3, 2, "near") and got[201] == (1, 1, "") and got[200] == (0, 0, None) and got[202] == (0, 0, "")
    exact = {r.doc_id: (r.n_lines, r.n_removed) for r in lines.spread_lines(df, 9).collect()}
    assert exact[0] == (4, 2) and exact[9] == (4, 1)  # `near` is on nine sites
    blank = lines.spread_lines(df.withColumn("doc_id", F.when(F.col("doc_id") > 3, F.col("doc_id") % 2)))
    assert Counter((r.n_lines, r.n_removed, r.text) for r in blank.collect()) == Counter(got.values())
    assert lines.spread_lines(odd).count() == odd.count() and lines.spread_lines(odd.limit(0)).count() == 0


# --- 7 rules -----------------------------------------------------------------------------------------------------


def brute_rules(text):
    text = text or ""
    w = WORD.findall(text)
    wins = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    cover = {i + k for i in range(len(w) - 2) if wins[tuple(w[i : i + 3])] > 1 for k in range(3)}
    ls = [x for x in text.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), sum(c in rules.SYMBOLS for c in text), len(ls) - len(set(ls)), len(cover)


def test_rules(spark, sf, odd):
    for df in (spark.read.parquet(f"{sf}/documents.parquet"), odd, spark.createDataFrame([(1, "a a a a b c a a a"), (2, "x y z q x y z"), (3, "a b a b a b\na b\n\n a b\na b")], "doc_id long, text string")):
        got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in rules.quality(df).collect())
        assert got == Counter((r.doc_id, *brute_rules(r.text)) for r in df.select("doc_id", "text").collect())
    assert rules.quality(odd.limit(0)).count() == 0


def test_the_order_of_the_cascade_moves_no_verdict(spark, sf):
    df = rules.with_counts(spark.read.parquet(f"{sf}/documents.parquet").where("text is not null"))
    own = rules.default_rules()
    a, b = (df.select("doc_id", rules.cascade(own, o)).collect() for o in (list(own), list(own)[::-1]))
    assert sorted(a) == sorted(b) and sorted(rules.cascade_order(df, own)) == sorted(own)


# --- 8 URLs ------------------------------------------------------------------------------------------------------


def test_urls(spark):
    list_ = [("a.com", "block", "2024-01-10"), ("a.com", "allow", "2024-02-01"), ("x.a.com", "block", "2024-01-20"), ("b.org", "block", None), (None, "block", "2024-01-01"), ("c.net", "allow", "2024-01-05"), ("c.net", "block", "2024-01-05")]
    entries = spark.createDataFrame(list_, "pattern string, action string, since string").withColumn("since", F.col("since").cast("date"))
    pages = [(1, "http://a.com/", "2024-01-09"), (2, "http://A.com:80/p", "2024-01-10"), (3, "https://u@y.a.com?q", "2024-01-31"), (4, "http://a.com", "2024-02-01"), (5, "http://x.a.com/", "2024-02-02"), (6, "http://b.org", "2024-02-02"), (7, None, "2024-02-02"), (8, "http://aa.com", "2024-01-15"), (9, "http://a.com", None), (10, "http://c.net./", "2024-01-05"), (2, "http://A.com:80/p", "2024-01-10")]
    caps = spark.createDataFrame(pages, "page_id long, url string, fetched string").withColumn("fetched", F.col("fetched").cast("date")).withColumn("pattern", F.lit(1))
    got = sorted((r.page_id, r.kept) for r in urls.judge(caps, entries).collect())
    assert got == [(1, True), (2, False), (2, False), (3, False), (4, True), (5, False), (6, True), (7, True), (8, True), (9, True), (10, False)]
    assert urls.judge(caps.limit(0), entries).count() == 0 and urls.judge(caps, entries.limit(0)).where("kept").count() == len(pages)


# --- 9 quality ---------------------------------------------------------------------------------------------------


def test_attention_model(spark, odd):
    sf = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = mil.train(docs, labels.where(queries.fold() != 0))
    got = {r.doc_id: r.score for r in mil.score(docs, model).collect()}
    held = [(r.doc_id, r.quality) for r in labels.where(queries.fold() == 0).collect()]
    good, bad = [got[d] for d, q in held if q], [got[d] for d, q in held if not q]
    assert np.mean([[a > b for b in bad] for a in good]) > 0.8 and np.mean([x >= 0.3 for x in good]) > 0.97
    assert all(0 <= r.score <= 1 for r in mil.score(odd, model).collect()) and mil.score(odd, model).count() == odd.count()
    assert mil.train(docs, labels.limit(0)) == 0.5 and mil.train(docs, labels.where("quality = 1")) == 1.0 and mil.score(odd.limit(0), 0.5).count() == 0


def test_gradient_of_the_gated_attention():
    r = np.random.default_rng(0)
    x, to, y = r.normal(size=(7, mil.WIDTH)), np.array([0, 3, 7]), np.array([0.0, 1.0])
    m = mil.GatedAttention()
    loss = lambda: -np.mean(np.log(np.where(y > 0, m.score(x, to), 1 - m.score(x, to))))
    for name, grad in m.gradient(x, to, y).items():
        for _ in range(5):
            at = tuple(r.integers(0, n) for n in m.p[name].shape)
            kept, ends = m.p[name][at], []
            for step in (1e-5, -1e-5):
                m.p[name][at] = kept + step
                ends.append(loss())
            m.p[name][at] = kept
            assert grad[at] == pytest.approx((ends[0] - ends[1]) / 2e-5, abs=1e-6), name
    before = loss()
    m.fit(x, to, y, steps=50)
    assert loss() < before / 5


def plain_score(model, text):
    """One document, by loops over its words, bytes and passages."""
    data, kinds, vectors = (text or "").encode(), mil.kind_table(), []
    spans = [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", data)]
    for p in range(0, max(len(spans), 1), mil.PASSAGE):
        own = spans[p : p + mil.PASSAGE]
        x = np.zeros(mil.WIDTH)
        if own:
            first = 0 if p == 0 else own[0][0]
            end = spans[p + mil.PASSAGE][0] if p + mil.PASSAGE < len(spans) else len(data)
            # a pair of neighbours belongs to the passage of its second byte
            for i in range(max(first, 1), end):
                x[int(kinds[data[i - 1]]) * mil.KINDS + int(kinds[data[i]])] += 1
            total = x.sum()
            x[: mil.KINDS**2] /= max(total, 1)
            x[-3:] = total / len(own) / 10, len({data[a:b].decode("utf8", "replace").translate(str.maketrans(common.UPPER, common.LOWER)) for a, b in own}) / len(own), math.log1p(len(own)) / 5
        vectors.append(x.astype(np.float32))
    h = np.tanh((np.array(vectors) - model.mean) / model.scale @ model.p["W"] + model.p["d"])
    e = np.array([(np.tanh(q @ model.p["V"]) / (1 + np.exp(-(q @ model.p["U"])))) @ model.p["w"] for q in h])
    a = np.exp(e - e.max())
    return 1 / (1 + np.exp(-((a / a.sum()) @ h @ model.p["c"] + model.p["b"][0])))


def test_scores_against_the_plain_model(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = mil.train(docs, labels)
    repeated = docs.unionByName(docs).unionByName(docs.withColumn("doc_id", F.lit(None).cast("long")))
    assert all(np.allclose(mil.train(repeated, labels).p[k], model.p[k]) for k in model.p)
    got = {r.doc_id: r.score for r in mil.score(docs, model).collect()}
    for d, text, _, _ in docs_of(spark, sf):
        assert got[d] == pytest.approx(plain_score(model, text), abs=1e-4)
    assert isinstance(mil.train(docs, labels, passages=1), float)


# --- 10 language model -------------------------------------------------------------------------------------------


@pytest.mark.parametrize("seed", range(5))
def test_elias_fano_round_trip(seed):
    r = np.random.default_rng(seed)
    v = np.sort(r.integers(0, [5, 300, 2**20, 2**40, 2**63][seed], [1, 900, 5000, 777, 3000][seed]).astype(np.uint64) * np.uint64(1 + (seed == 4)))
    e = trie.EliasFano.of(v)
    assert (e.get(np.arange(len(v))) == v).all()
    x = np.concatenate([v[:20], v[-3:] + np.uint64(1), r.integers(0, 2**62, 50).astype(np.uint64), [np.uint64(0), np.uint64(2**64 - 1)]])
    want = np.searchsorted(v, x)
    assert (e.next_geq(x) == want).all() and [int(e.next_geq(x[i : i + 1])[0]) for i in range(len(x))] == want.tolist()
    first, end = np.sort(r.integers(0, len(v) + 1, (2, len(x))), axis=0)
    at, ok = e.find(x, first, end)
    assert (at == np.clip(want, first, end)).all() and (ok == [(v[i:j] == y).any() for y, i, j in zip(x, first, end, strict=True)]).all()
    assert trie.EliasFano.of(np.zeros(0, np.uint64)).next_geq(np.array([3], np.uint64)).tolist() == [0]


@pytest.mark.parametrize("many", [False, True])
def test_few_and_many_questions_have_the_same_answers(monkeypatch, many):
    monkeypatch.setattr(trie.EliasFano, "_many", lambda self, asked: many)
    r = np.random.default_rng(7)
    for top, n in ((9, 400), (700, 400), (2**50, 400), (2**62, 1), (2**20, 64)):
        v = np.sort(r.integers(0, top, n).astype(np.uint64))
        e, x = trie.EliasFano.of(v), np.append(r.integers(0, top + 1, 300).astype(np.uint64), v)
        assert (e.get(np.arange(n)) == v).all() and (e.next_geq(x) == np.searchsorted(v, x)).all() and e.find(x)[1].tolist() == np.isin(x, v).tolist()
        assert (e._ends is not None) == (e._highs is not None) == many


def test_frequent_contexts_are_counted_once(spark, sf, monkeypatch):
    """What counts them is read twice, for the total and for the rest."""
    seen, staged = [], lm.staged
    monkeypatch.setattr(lm, "staged", lambda df: seen.append(df.columns) or staged(df))
    docs = spark.read.parquet(f"{sf}/documents.parquet").selectExpr("doc_id", "text", "false held_out")
    assert len(lm.hot_contexts(docs, 8, 2).words) > 1 and seen == [["kind", "key", "n"]]


def test_hashes_outlive_the_next_call():
    """Sums are kept in memory that the next text takes over; its words' hashes are not."""
    h = tokens.WordHasher()
    texts = [b"one two three", b"x" * 70000 + b" y", b"four"]
    got = [h(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[0] for t in texts]
    assert all((g == tokens.WordHasher()(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[0]).all() for g, t in zip(got, texts, strict=True))


def test_trie_finds_its_rows_and_no_others(tmp_path):
    """Saved, mapped and asked for all triples of 12 words, of which it has some; successors are ranks within their context."""
    r = np.random.default_rng(3)
    hashes = np.sort(tokens.mix(np.arange(12, dtype=np.uint64)))
    rows = sorted({tuple(map(int, x)) for x in r.integers(0, 10, (300, 3))})  # word, predecessor, successor
    pairs = sorted({(b, c) for b, _, c in rows} | {(3, 9), (8, 0)})
    of = lambda x, n: np.array(x, np.int64).reshape(-1, n)
    two, three = r.random(len(pairs)), r.random(len(rows))
    histories = sorted({(b, a) for b, a, _ in rows})
    left, left3, count = r.random(10), r.random(len(histories)), np.arange(10)
    t = trie.Trie.build(hashes[:10], hashes[:10], of(pairs, 2), of(rows, 3), two=trie.quantised(two), three=trie.quantised(three), left=trie.quantised(left), left3=trie.quantised(left3), count=count)
    assert max(c for _, c in pairs) >= 9 and t.levels["offsets"].get(np.array([1]))[0] == sum(b == histories[0][0] for b, _ in pairs)
    t.save(str(tmp_path / "t"))
    t = trie.Trie.open(str(tmp_path / "t"))
    base = t.arrays["two"]
    while base.base is not None and not isinstance(base, np.memmap):
        base = base.base
    assert isinstance(base, np.memmap)
    grid = [(x, y) for x in range(12) for y in range(12)]
    asked = [(h, k) for h in range(144) for k in range(144) if grid[h][0] == grid[k][0]]
    got = t.query(hashes, hashes, of(grid, 2), of(grid, 2), of(asked, 2))
    near = lambda code, want: want is None and code == trie.NONE or want is not None and abs(np.log10(trie.restored(np.array([code]))[0] / want)) <= trie.GRAIN
    p2, p3, l3 = dict(zip(pairs, two, strict=True)), dict(zip(rows, three, strict=True)), dict(zip(histories, left3, strict=True))
    assert all(near(got["two"][i], p2.get(x)) for i, x in enumerate(grid))
    assert all(near(got["three"][i], p3.get((grid[h][0], grid[h][1], grid[k][1]))) for i, (h, k) in enumerate(asked))
    assert all(near(got["left3"][i], l3.get(x, 1.0)) for i, x in enumerate(grid))
    assert got["count"].tolist() == [*range(10), 0, 0] and near(got["left"][4], left[4]) and got["left"][11] == 0


class PlainModel:
    """Interpolated Witten-Bell of order three, by dictionaries."""

    def __init__(self, texts):
        self.grams, self.n = [Counter(), Counter(), Counter()], 0
        for w in texts:
            x = ["<s>", *w, None]
            for i in range(1, len(x)):
                for k in range(min(3, i + 1)):
                    self.grams[k][tuple(x[i - k : i + 1])] += 1
        self.n = sum(self.grams[0].values())
        self.context, self.kinds = Counter(), Counter()
        for k in (1, 2):
            for g, c in self.grams[k].items():
                self.context[g[:-1]] += c
                self.kinds[g[:-1]] += 1

    def p(self, history, word):
        if not history:
            return (self.grams[0][word,] + 0.5) / (self.n + 0.5 * (len(self.grams[0]) + 1))
        c, d = self.context[history], self.kinds[history]
        below = self.p(history[1:], word)
        return (self.grams[len(history)][*history, word] + d * below) / (c + d) if c else below

    def score(self, w):
        x = ["<s>", *w, None]
        return sum(math.log10(self.p(tuple(x[max(0, i - 2) : i]), x[i])) for i in range(1, len(x)))


def brute_lm(rows):
    texts = [(d, held, WORD.findall(lower(t or ""))) for d, t, held in rows]
    m = PlainModel([w for _, held, w in texts if not held])
    for d, held, w in texts:
        yield d, held, len(w) + 1, sum(m.grams[0][x,] > 0 for x in [*w, None]), m.n, sum(math.log10(m.p((), x)) for x in [*w, None]), m.score(w)


def test_the_plain_probabilities_sum_to_one():
    m = PlainModel(["a b c a b d".split(), "b c".split(), []])
    for history in ((), ("a",), ("a", "b"), ("c", "a"), ("<s>",), ("d", "x")):
        assert sum(m.p(history, w[0]) for w in m.grams[0]) + m.p(history, "unknown") == pytest.approx(1)


@pytest.mark.parametrize("share,flush", [(4, 2_000_000), (400, 300)])
def test_corpus_scores(spark, sf, odd, monkeypatch, share, flush):
    """Against the plain model, with few and with many contexts dealt apart, in one flush and in many."""
    monkeypatch.setattr(lm, "SHARE", share)
    for df in (spark.read.parquet(f"{sf}/documents.parquet").repartition(3), odd):
        df = df.withColumn("held_out", queries.fold() == 1)
        want = sorted(brute_lm([tuple(r) for r in df.select("doc_id", "text", "held_out").collect()]), key=str)
        for shards, rounds in ((3, 2), (8, 1)):
            got = sorted(map(tuple, lm.score_corpus(df, shards, rounds, flush).collect()), key=str)
            assert [g[:5] for g in got] == [w[:5] for w in want]
            for g, w in zip(got, want, strict=True):
                assert g[5] == pytest.approx(w[5], abs=1e-6) and abs(g[6] - w[6]) <= 2 * trie.GRAIN * w[2]
    assert lm.score_corpus(odd.limit(0).withColumn("held_out", F.lit(False))).count() == 0


# --- queries and pipeline ----------------------------------------------------------------------------------------


def test_queries_agree_with_their_sql(spark, sf):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.ORACLE_SQL.items():
        want = con.sql(sql)
        got = queries.QUERIES[name](spark, sf)
        cols = sorted(got.columns)
        assert cols == sorted(want.columns)
        rows = [tuple(str(r[want.columns.index(c)]) for c in cols) for r in want.fetchall()]
        assert sorted(rows) == sorted(tuple(str(r[c]) for c in cols) for r in got.collect()), name


def test_pipeline(spark, sf, odd):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        for df in (docs, odd, odd.limit(0)):
            out = stage(spark, df, sf)
            assert name == "shards" or out.columns == df.columns
            out.count()
    deduped = {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, sf).select("doc_id").collect()}
    assert deduped == {c for _, c in brute_components([tuple(r) for r in docs.select("doc_id", "text").collect()], 5, 80, 100).values()}
    assert corpus_pipeline.run(spark, sf).count() > 100


def test_quick_orders_and_selects_are_the_plain_ones():
    from lakelocator.llm.trie import EliasFano

    r = np.random.default_rng(3)
    for n, top in ((0, 9), (1, 9), (5000, 40), (5000, 2**30)):
        cols = [r.integers(0, top, n) for _ in range(3)]
        order, new = lm.ordered(*cols)
        assert order.tolist() == np.lexsort(cols[::-1]).tolist() and new.sum() == len(set(zip(*(c.tolist() for c in cols), strict=True)))
        assert lm.distinct(cols[0]).tolist() == sorted(set(cols[0].tolist()))
        if top == 40:
            some, at = lm.used(cols[0], 50)
            assert (some[at] == cols[0]).all() and some.tolist() == sorted(set(cols[0].tolist()))
    x = r.integers(0, 2**64, 2000, np.uint64) | np.uint64(1 << 63)
    for left in (0, 1, 7, 19):
        ones = [[i for i in range(64) if int(v) >> i & 1] for v in x]
        ok = np.array([len(o) > left for o in ones])
        assert EliasFano._place(x[ok], np.full(ok.sum(), left, np.uint64)).tolist() == [o[left] for o in ones if len(o) > left]
