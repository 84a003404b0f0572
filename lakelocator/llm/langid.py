"""Language identification by compression: a text belongs to the language whose dictionary encodes it in fewest bytes."""

from __future__ import annotations

import math
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import free_name, named

#: The sample that is learned from: of the LANGS most frequent languages so many whole documents of the least hash that
#: their texts reach DICT_BYTES, DICT_DOCS at most; documents of up to TEXT_BYTES first, so that one alone doesn't fill it.
LANGS, DICT_DOCS, DICT_BYTES, TEXT_BYTES = 256, 400, 128 << 10, 2 << 10
LEVEL = 9
#: Bytes that are encoded at once, each time with the dictionary alone as history: few against the dictionary, so that it
#: counts everywhere in a text and the margin does not shrink with the length.
BLOCK = 16 << 10
#: Rejected: the second best encoding is less than this share longer.
MARGIN = 0.002
LETTER = re.compile(r"[^\W\d_]")


def learn(docs: DataFrame, dict_docs: int = DICT_DOCS, dict_bytes: int = DICT_BYTES, text_bytes: int = TEXT_BYTES, langs: int = LANGS) -> dict[str, tuple[float, bytes]]:
    """Share of the rows and raw-content dictionary of each language, from rows (doc_id, text, lang) with a language and some
    text. Which rows of a language are taken hangs on a hash of id and text, so rows without an id and rows that share one
    are as good as any; of equal rows one is taken. A row's chance to be ranked at all is set by its language's count, so
    that only a few times dict_docs rows are ranked, whatever the input. No rows, or none with a language, give {}."""
    text = F.col("text").cast("string")
    rows = docs.select(F.col("lang").cast("string").alias("lang"), text.alias("text"), F.xxhash64(F.lit(5), F.col("doc_id").cast("string"), text).alias("h")).where("lang is not null and length(text) > 0")
    counts = rows.groupBy("lang").agg(F.count("*").alias("n"), F.approx_count_distinct("h").alias("kinds")).orderBy(F.desc("n"), "lang").limit(langs).collect()
    if not counts:
        return {}
    sizes = docs.sparkSession.createDataFrame([(r.lang, r.kinds) for r in counts], "lang string, n long")
    rows = rows.join(F.broadcast(sizes), "lang").where(F.pmod(F.col("h"), F.lit(1 << 30)) <= F.lit(float(4 * dict_docs << 30)) / F.greatest("n", F.lit(1)))
    one = rows.groupBy("lang", "h").agg(F.min("text").alias("text"))
    lowered, own = F.lower("text"), Window.partitionBy("lang").orderBy("long", "h")
    top = one.select("lang", "h", lowered.alias("text"), F.octet_length(lowered).alias("size"), (F.octet_length(lowered) > text_bytes).alias("long"))
    top = top.withColumn("r", F.row_number().over(own)).where(F.col("r") <= dict_docs)
    top = top.withColumn("before", F.sum("size").over(own) - F.col("size")).where(F.col("before") < dict_bytes)
    out: dict[str, list[bytes]] = {}
    for r in top.orderBy("lang", F.desc("r")).collect():
        out.setdefault(r.lang, []).append(r.text.encode())
    n = {r.lang: r.n for r in counts}
    return {k: (n[k] / sum(n.values()), b"\n".join(v)) for k, v in sorted(out.items())}


class Compressors:
    """Encoders of all languages. The bytes of a text include those that name its language, by its share."""

    def __init__(self, learned: dict[str, tuple[float, bytes]]):
        self.langs = [(k, -math.log2(share) / 8) for k, (share, _) in learned.items()]
        self.encoders = [self.encoder(d) for _, d in learned.values()]

    @staticmethod
    def encoder(dictionary: bytes) -> zstandard.ZstdCompressor:
        raw = zstandard.ZstdCompressionDict(dictionary, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        raw.precompute_compress(level=LEVEL)
        return zstandard.ZstdCompressor(level=LEVEL, dict_data=raw, write_checksum=False, write_content_size=False, write_dict_id=False)

    def predict(self, text: str | None) -> tuple[str, float, float]:
        """(language, score, margin); `und` for null and for text without a letter."""
        if text is None or not self.langs or not LETTER.search(text):
            return "und", 0.0, 0.0
        raw = text.lower().encode()
        blocks = [raw[i : i + BLOCK] for i in range(0, len(raw), BLOCK)]
        sizes = sorted((sum(len(c.compress(b)) for b in blocks) + name, k) for (k, name), c in zip(self.langs, self.encoders, strict=True))
        best, lang = sizes[0]
        margin = (sizes[1][0] - best) / sizes[1][0] if len(sizes) > 1 else 1.0
        return lang, min(1.0, 0.5 + 5 * margin), margin


def identify(docs: DataFrame, learned: dict[str, tuple[float, bytes]], margin: float = MARGIN) -> DataFrame:
    """docs with, as last column, lang_id, a struct of lang, score and rejected: `und`, or a margin below the given one.

    Of ties the first language in code point order wins (and is rejected). Null, empty and letterless texts are `und`
    with score 0. Every text is encoded to its end, in blocks whose sizes add up. Repeated rows
    get equal verdicts; an empty table gives no rows; if nothing was learned, all is `und`. All columns of docs stay; if one is
    called lang_id, ours has underscores behind its name.
    """
    sent, name = docs.sparkSession.sparkContext.broadcast(learned), free_name(docs, "lang_id")
    kind = pa.struct([("lang", pa.string()), ("score", pa.float64()), ("rejected", pa.bool_())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = Compressors(sent.value)
        for b in batches:
            got = [use.predict(x.as_py()) for x in b.column("text")]
            found = pa.array([{"lang": k, "score": s, "rejected": k == "und" or m < margin} for k, s, m in got], kind)
            yield pa.RecordBatch.from_arrays([b.column("doc"), found], ["doc", "found"])

    rows = docs.select(F.struct(*named(docs)).alias("doc"), F.col("text").cast("string").alias("text"))
    found = T.StructType().add("lang", "string").add("score", "double").add("rejected", "boolean")
    return rows.mapInArrow(run, T.StructType([rows.schema["doc"], T.StructField("found", found)])).select("doc.*", F.col("found").alias(name))
