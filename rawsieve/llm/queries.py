"""The opN queries: each applies its operator to the whole table, with production parameters."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chaining, language, minhash, mixing, packing, quality, runlength, sharding, telephony, token_counts
from .common import forget, materialise, scratch, table

#: Stored media take 2.5 times the documents (sf0.1); so many parts of them lie on disk one after another.
MEDIA_SLICES = 4


def tokenizer_path(name: str) -> str:
    from rawsieve import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 3 == 1
    profiles = language.train(docs.where(~held))
    p = language.predict(docs, profiles)
    return p.select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op2_telephony(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Samples and 16 kHz 16-bit PCM are stored, read back and removed when they are decoded, a slice of the documents at a time."""
    docs, found = table(spark, sf_dir, "documents"), []
    for i in range(MEDIA_SLICES):
        part = docs.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(MEDIA_SLICES)) == i)
        media = materialise(telephony.resampled(telephony.store_media(part), 16000, 16), "media", compression="zstd")
        found.append(materialise(telephony.decode_media(media), "digests", compression="zstd"))
        forget(media)
    return reduce(DataFrame.unionByName, found)


def op3_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-word shingles, as the query's contract fixes them."""
    return minhash.link(table(spark, sf_dir, "documents"), k=2, percent=80).drop("text_digest")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    n = token_counts.cached_counts(docs, tokenizer_path("byte_bpe_50k.json"), scratch(spark, "token-cache"))
    return n.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 1024).alias("over_limit"))


def op5_chaining(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chaining.shared_passages(table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return quality.judge(docs).select(
        "doc_id", "_q.n_words", "_q.word_chars", "_q.n_symbols", "_q.n_dup_lines", "_q.n_repeat_words", "_q.base_failed",
        F.col("_kept").alias("kept"))


def op7_runlength(spark: SparkSession, sf_dir: str) -> DataFrame:
    return runlength.remove_repeats(table(spark, sf_dir, "documents"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    body = F.coalesce("text", F.lit(""))
    rows = table(spark, sf_dir, "documents").select(
        "doc_id", (F.octet_length(body) + 8).cast("long").alias("size"), F.crc32(body.cast("binary")).alias("text_crc32"))
    out = sharding.assign(rows, "doc_id", [1.0] * 24, [1.0] * 25, order=["text_crc32"])
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = mixing.mix(table(spark, sf_dir, "documents"))
    return d.select("doc_id", F.col("_size").alias("size"), "source_size", "target", (F.col("_copies") * F.col("_size")).alias("taken"))


QUERIES = {f.__name__: f for f in (op1_language_id, op2_telephony, op3_minhash, op4_token_counts, op5_chaining, op6_quality, op7_runlength, op8_packing, op9_sharding, op10_mixing)}
_MIXED = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size, md5(coalesce(doc_id::VARCHAR, chr(0))) AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY 1),
w AS (SELECT *, [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3) + 1]::DOUBLE AS w, 2.0 * source_size AS cap FROM s),
l AS (SELECT *, (1.5 * sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
           / sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS t,
           row_number() OVER (ORDER BY cap / w, source NULLS LAST) AS k FROM w),
f AS (SELECT k AS fk, t AS ft FROM l WHERE cap > t * w ORDER BY k LIMIT 1),
g AS (SELECT source, source_size, CASE WHEN fk IS NULL OR k < fk THEN cap ELSE ft * w END AS target,
      ('0x' || substr(md5('17:' || coalesce(source, chr(0))), 1, 12))::UBIGINT::DOUBLE / 281474976710656.0 AS u FROM l LEFT JOIN f ON true),
b AS (SELECT *, CASE WHEN size < 8 THEN size ELSE 8 * (length(bin(size)) - 4) + (size >> (length(bin(size)) - 4)::BIGINT) END AS band,
      floor(('0x' || substr(h, 1, 8))::UBIGINT::DOUBLE / 4294967296.0 * 256) AS slice FROM d),
p AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY band, slice, size, h, doc_id) - 1 AS place FROM b),
e AS (SELECT p.*, source_size, target, u, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS each_ FROM p JOIN g ON p.source IS NOT DISTINCT FROM g.source),
o AS (SELECT unnest(range(32)) AS k),
c AS (SELECT source, k, target, (k + u) / 32.0 AS v, sum(least(2, floor(each_ * (place + 1) + (k + u) / 32.0) - floor(each_ * place + (k + u) / 32.0)) * size) AS words FROM e, o GROUP BY ALL),
n AS (SELECT source, v, row_number() OVER (PARTITION BY source ORDER BY abs(words - target), k) AS r FROM c)
SELECT doc_id, size, source_size, target, least(2, floor(each_ * (place + 1) + v) - floor(each_ * place + v))::BIGINT * size AS taken
FROM e JOIN n ON e.source IS NOT DISTINCT FROM n.source AND r = 1
"""
_LEAST = ", ".join(f"('{m}', {str(low).lower()}, {least})" for m, (low, _, least) in quality.MEASURES.items())
_JUDGED = rf"""
WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM d)),
h AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g) WHERE n > 1),
r AS (SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS j FROM h) GROUP BY 1),
l AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM d),
c AS (SELECT doc_id, lang, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols,
      len(l)::BIGINT AS n_lines, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(n, 0)::BIGINT AS n_repeat_words FROM d JOIN l USING (doc_id) LEFT JOIN r USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM c),
m AS (SELECT doc_id, lang, source, base_failed, unnest([
      {{'m': 'symbol_rate', 'v': coalesce(1000 * n_symbols // nullif(word_chars, 0), 0)}}, {{'m': 'dup_line_rate', 'v': coalesce(1000 * n_dup_lines // nullif(n_lines, 0), 0)}},
      {{'m': 'repeat_rate', 'v': coalesce(1000 * n_repeat_words // nullif(n_words, 0), 0)}}, {{'m': 'word_length', 'v': coalesce(100 * word_chars // nullif(n_words, 0), 0)}}], recursive := true) FROM b),
k AS (SELECT *, CASE WHEN v < 32 THEN v ELSE 32 * (length(bin(v)) - 6) + (v >> (length(bin(v)) - 6)::BIGINT) END AS bucket FROM m),
q AS (SELECT grouping(lang) AS gl, grouping(source) AS gs, lang, source, m, bucket, count(*) AS n FROM k WHERE NOT base_failed GROUP BY GROUPING SETS ((lang, source, m, bucket), (lang, m, bucket), (m, bucket))),
u AS (SELECT *, sum(n) OVER (PARTITION BY gl, gs, lang, source, m ORDER BY bucket) AS run, sum(n) OVER (PARTITION BY gl, gs, lang, source, m) AS total FROM q),
e AS (SELECT gl, gs, lang, source, m, max(total) AS total, min(bucket) FILTER (run >= 0.25 * total) AS b1, min(bucket) FILTER (run >= 0.75 * total) AS b3 FROM u GROUP BY 1, 2, 3, 4, 5),
f AS (SELECT gl, gs, lang, source, m, total, CASE WHEN b1 < 64 THEN b1 ELSE (b1 - 32 * (b1 // 32 - 1)) << (b1 // 32 - 1) END AS q1, CASE WHEN b3 < 64 THEN b3 ELSE (b3 - 32 * (b3 // 32 - 1)) << (b3 // 32 - 1) END AS q3 FROM e),
o AS (SELECT a.lang, a.source, a.m, CASE WHEN a.total >= {quality.LEAST_ROWS} THEN a.q1 WHEN b.total >= {quality.LEAST_ROWS} THEN b.q1 ELSE c.q1 END AS q1,
      CASE WHEN a.total >= {quality.LEAST_ROWS} THEN a.q3 WHEN b.total >= {quality.LEAST_ROWS} THEN b.q3 ELSE c.q3 END AS q3
      FROM f a JOIN f b ON a.lang IS NOT DISTINCT FROM b.lang AND a.m = b.m AND b.gl = 0 AND b.gs = 1 JOIN f c ON a.m = c.m AND c.gl = 1 WHERE a.gl = 0 AND a.gs = 0),
y AS (SELECT k.doc_id, bool_and(o.m IS NULL OR (k.v <= q3 + {quality.SPREAD} * greatest(q3 - q1, least_) AND (NOT low OR k.v >= q1 - {quality.SPREAD} * greatest(q3 - q1, least_)))) AS ok
      FROM k LEFT JOIN o ON k.lang IS NOT DISTINCT FROM o.lang AND k.source IS NOT DISTINCT FROM o.source AND k.m = o.m JOIN (VALUES {_LEAST}) x(m, low, least_) ON k.m = x.m GROUP BY 1)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND ok AS kept FROM b JOIN y USING (doc_id)
"""
_LINKED = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) WHEN len(w) = 1 THEN w ELSE []::VARCHAR[] END) AS g FROM d),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT x, y FROM p JOIN n a ON p.x = a.doc_id JOIN n b ON p.y = b.doc_id WHERE 100 * c >= 80 * (a.n + b.n - c)),
b AS (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
r AS (SELECT x, y FROM b UNION SELECT r.x, b.y FROM r JOIN b ON r.y = b.x),
m AS (SELECT x, min(y) AS y FROM r GROUP BY 1)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(y, d.doc_id)) AS component_id, d.doc_id = least(d.doc_id, coalesce(y, d.doc_id)) AS kept
FROM d LEFT JOIN n ON d.doc_id = n.doc_id LEFT JOIN m ON d.doc_id = m.x
"""
_CRC = "list_reduce([x, 0, 0, 0, 0, 0, 0, 0, 0], lambda c, i: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END)"
_SHARDED = rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, md5(coalesce(doc_id::VARCHAR, chr(0))) AS h FROM documents),
k AS (SELECT list_transform(range(256), lambda x: {_CRC}) AS k),
b AS (SELECT doc_id, h, strlen(t)::BIGINT AS n, t, list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(t)), '..'), lambda x: ('0x' || x)::BIGINT)) AS b FROM d),
c AS (SELECT doc_id, h, n + 8 AS size, xor(list_reduce(b, lambda c, x: xor(c >> 8, k[(xor(c, x) & 255) + 1])), 4294967295)::BIGINT AS text_crc32 FROM b, k),
o AS (SELECT DISTINCT h, s, -ln((('0x' || substr(md5(h || ':' || s), 1, 15))::UBIGINT::DOUBLE + 0.5) / 1152921504606846976.0) AS cost FROM c, (SELECT unnest(range(25)) AS s)),
p AS (SELECT h, arg_min(s, cost) FILTER (s < 24) AS shard, arg_min(s, cost) AS grown FROM o GROUP BY 1)
SELECT doc_id, size, text_crc32, 'key' AS law, shard::INT AS shard, row_number() OVER (PARTITION BY shard ORDER BY h, doc_id NULLS FIRST, text_crc32) - 1 AS slot, grown::INT AS grown_shard
FROM c JOIN p USING (h)
"""
ORACLES: dict[str, str] = {"op9_sharding": _SHARDED, "op3_minhash": _LINKED, "op6_quality": _JUDGED, "op10_mixing": _MIXED}
