"""The queries of this subpackage over the given tables, and the SQL that they are held against where there is some."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, langid, lines, lm, mil, mixing, neardup, rules, sharding, urls


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(of: int = 5):
    """Remainder of the CRC-32 of a document's id as text."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % of, F.lit(-1))


def op1_lpt_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Law `bytes`: groups of equal texts, by longest processing time, into 40 shards."""
    return sharding.assign_shards(table(spark, sf_dir, "documents"), 40)


def op2_string_tiling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of documents and benchmark items whose tiles cover half of the item."""
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_chosen_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of 3-word shingle sets at a similarity of 0.85."""
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), k=3, num=85, den=100)


def op4_splitting_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a document's copies are is what the tree has dealt to output shards: one for each shard named in `shards`."""
    mixed = mixing.mix_sources(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    dealt = F.size("mix.shards")
    return mixed.select("doc_id", "mix.size", "mix.source_size", "mix.target", (F.col("mix.size") * dealt).alias("taken"), F.array_join("mix.shards", ",").alias("shards"))


def op5_compression_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learned from the other folds' texts and languages; predicted from the text alone."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    found = langid.identify(docs.select("doc_id", "text"), langid.learn(docs.where(fold() != 0)))
    return found.select("doc_id", (fold() == 0).alias("held_out"), F.col("lang_id.lang").alias("lang_pred"), F.col("lang_id.score").alias("score"), F.col("lang_id.rejected").alias("rejected"))


def op6_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines on ten sources or more go everywhere."""
    return lines.spread_lines(table(spark, sf_dir, "documents"))


def op7_rule_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and the cascade's verdict."""
    return rules.quality(table(spark, sf_dir, "documents"))


def captures(pages: DataFrame) -> DataFrame:
    """Pages with a time of fetching made from their ids: the tables have none."""
    return pages.withColumn("fetched", F.date_add(F.lit("2024-01-01").cast("date"), (F.col("page_id") % 365).cast("int")))


def url_list(pages: DataFrame) -> DataFrame:
    """Dated list entries made from the hosts of pages: every third host is listed, blocked on a day of its own, allowed
    100 days later and, every second of them, blocked again 200 days later; a domain of two labels may be listed too."""
    host = F.expr("explode(array(host, array_join(slice(split(host, '[.]'), -2, 2), '.')))")
    hosts = pages.withColumn("host", urls.host_of(F.col("url"))).where("size(split(host, '[.]')) >= 2").select(host.alias("pattern")).distinct()
    m = F.conv(F.substring(F.md5(F.col("pattern").cast("binary")), 1, 6), 16, 10).cast("int")
    day = lambda plus: F.date_add(F.lit("2024-01-01").cast("date"), (m % 150).cast("int") + plus)
    steps = F.array(F.struct(F.lit("block").alias("action"), day(0).alias("since")), F.struct(F.lit("allow").alias("action"), day(100).alias("since")), F.when(m % 2 == 0, F.struct(F.lit("block").alias("action"), day(200).alias("since"))))
    return hosts.where(m % 3 == 0).select("pattern", F.explode(steps).alias("e")).where("e is not null").select("pattern", "e.action", "e.since")


def op8_temporal_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each page against the list entries active when it was fetched."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return urls.judge(captures(pages), url_list(pages))


def op9_attention_bags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learned from the other folds' labels; scored from the text alone."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = mil.train(docs, table(spark, sf_dir, "labels").where(fold() != 0))
    return mil.score(docs, model).select("doc_id", (fold() == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op10_elias_fano(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learned from all folds but one; all are scored."""
    return lm.score_corpus(table(spark, sf_dir, "documents").select("doc_id", "text", (fold() == 1).alias("held_out")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_lpt_shards, op2_string_tiling, op3_chosen_path, op4_splitting_tree, op5_compression_langid, op6_line_spread, op7_rule_cascade, op8_temporal_list, op9_attention_bags, op10_elias_fano, pipeline)}

ORACLE_SQL = {
    "op6_line_spread": r"""
with split as (select doc_id, source, text, unnest(string_split(text, chr(10))) line, generate_subscripts(string_split(text, chr(10)), 1) pos from documents where text is not null),
gone as (select trim(line, ' ') line from split where trim(line, ' ') <> '' group by 1 having count(distinct source) >= 10),
marked as (select doc_id, pos, s.line, trim(s.line, ' ') <> '' as solid, g.line is not null as lost from split s left join gone g on trim(s.line, ' ') = g.line)
select doc_id, count(*) filter (solid) n_lines, count(*) filter (lost) n_removed,
  coalesce(string_agg(line, chr(10) order by pos) filter (not lost), '') "text" from marked group by doc_id
union all select doc_id, 0, 0, null from documents where text is null""",
    "op7_rule_cascade": r"""
with w as (select doc_id, coalesce(text, '') t, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') ws,
  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) ls from documents),
wins as (select doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] g from (select doc_id, ws, unnest(range(1, len(ws) - 1)) i from w)),
dup as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, g) n from wins) where n > 1),
cov as (select doc_id, count(distinct i + k) n from dup, (select unnest([0, 1, 2]) k) group by 1),
base as (select w.doc_id, t, ls, cast(len(ws) as bigint) n_words, cast(length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) as bigint) word_chars,
  cast(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) as bigint) n_symbols, cast(len(ls) - len(list_distinct(ls)) as bigint) n_dup_lines, coalesce(n, 0) n_repeat_words
  from w left join cov using (doc_id)),
judged as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words base_failed from base)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  not (base_failed or word_chars < 2 * n_words or word_chars > 15 * n_words or 10 * n_symbols > n_words
    or 100 * length(regexp_replace(t, '[^A-Z]', '', 'g')) > 40 * length(t) or 100 * length(regexp_replace(t, '[^0-9]', '', 'g')) > 30 * length(t)
    or 5 * length(regexp_replace(t, '[^!]', '', 'g')) > n_words or 100 * n_dup_lines > 50 * len(ls)) kept
from judged""",
    "op8_temporal_list": r"""
with page as (select page_id, url, nullif(regexp_replace(regexp_extract(lower(url), '^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)', 1), '\.+$', ''), '') host,
  date '2024-01-01' + cast(page_id % 365 as integer) fetched from pages),
names as (select distinct unnest([host, array_to_string(string_split(host, '.')[-2:], '.')]) pattern from page where len(string_split(host, '.')) >= 2),
listed as (select pattern, cast('0x' || substr(md5(pattern), 1, 6) as bigint) m from names),
entry as (select pattern, 'block' as action, date '2024-01-01' + cast(m % 150 as integer) since from listed where m % 3 = 0
  union all select pattern, 'allow', date '2024-01-01' + cast(m % 150 + 100 as integer) from listed where m % 3 = 0
  union all select pattern, 'block', date '2024-01-01' + cast(m % 150 + 200 as integer) from listed where m % 3 = 0 and m % 2 = 0),
span as (select *, lead(since) over (partition by pattern order by since) until from entry),
hit as (select page_id, e.pattern, action, row_number() over (partition by page_id order by length(e.pattern) desc) r
  from page join span e on (host = e.pattern or ends_with(host, '.' || e.pattern)) and since <= fetched and (until is null or fetched < until))
select page_id, url, host, fetched, pattern, action, coalesce(action, '') <> 'block' kept from page left join (select * from hit where r = 1) using (page_id)""",
}
