"""Queries of this subpackage: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

import os
from collections.abc import Callable

from umine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, embeddings, near_dup, repeats, secrets, sharding, tokens, toxicity, urls
from .common import small_batches

TOKENIZER = "word_bpe_49k.json"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_minhash_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), 85)


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = repeats.remove_repeated_bytes(table(spark, sf_dir, "documents"), 50)
    return out.select("doc_id", F.col("n_units").alias("n_bytes"), "n_removed", "n_spans", "kept_sha256")


def op3_pq_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_vectors(table(spark, sf_dir, "embeddings"), 0.93)


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", secrets.secret_spans("text").alias("found"))
    count = lambda kind: F.size(F.filter("found", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = secrets.KINDS[:3]
    return docs.select("doc_id", *map(count, base), F.sha2(secrets.digest(F.col("found"), base).cast("binary"), 256).alias("base_sha256"), secrets.digest(F.col("found")).alias("spans"))


def op5_lpt_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard_documents(table(spark, sf_dir, "documents"), 16)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op6_bpe_automaton(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    tokenizer = tokens.Tokenizer(spark, path or os.fspath(_tokenizer_assets.path(TOKENIZER)))
    return table(spark, sf_dir, "documents").select("doc_id", tokenizer.digests("text").alias("d")).select("doc_id", "d.*")


def dated_entries(pages: DataFrame) -> DataFrame:
    """A list for the given pages, which come without one: by the digits of a pattern's MD5, some hosts, two-label domains and
    host/segment patterns are listed at a day of 2024, and half of them delisted up to 199 days later."""
    own = pages.select(urls.host_of("url").alias("host"), F.lower(urls.segment_of("url")).alias("segment")).where("host is not null").distinct()
    pattern = F.explode(F.array("host", F.regexp_extract("host", r"([^.]+\.[^.]+)$", 1), F.concat("host", F.lit("/"), "segment")))
    own = own.select(pattern.alias("pattern")).where("pattern is not null and pattern <> ''").distinct()
    digits = lambda i: F.conv(F.substring(F.md5("pattern"), i, 6), 16, 10).cast("int")
    own = own.select("pattern", digits(1).alias("a"), digits(7).alias("b"), digits(13).alias("c")).where("a % 4 = 0")
    day = lambda n: F.date_add(F.lit("2024-01-01").cast("date"), n)
    on = own.select("pattern", F.lit(True).alias("listed"), day((F.col("b") % 300).cast("int")).alias("at"))
    off = own.where("c % 2 = 0").select("pattern", F.lit(False).alias("listed"), day((F.col("b") % 300 + F.col("c") % 200).cast("int")).alias("at"))
    return on.unionByName(off)


def op7_temporal_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    fetched = F.date_add(F.lit("2024-01-01").cast("date"), F.pmod(F.col("page_id") * 7919, F.lit(366)).cast("int"))
    out = urls.filter_captures(pages.select("page_id", "url", fetched.alias("fetched")), dated_entries(pages))
    return out.withColumns({c: F.date_format(c, "yyyy-MM-dd") for c in ("fetched", "listed_since")})


OP7_SQL = r"""
WITH own AS (
  SELECT page_id, strftime(DATE '2024-01-01' + CAST((page_id * 7919) % 366 AS INTEGER), '%Y-%m-%d') AS fetched,
         nullif(rtrim(lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:@]+)', 1)), '.'), '') AS host,
         nullif(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.\-]*://[^/?#]*/([^/?#]+)', 1), '') AS segment
  FROM pages),
patterns AS (
  SELECT DISTINCT unnest([host, regexp_extract(host, '([^.]+\.[^.]+)$', 1), host || '/' || lower(segment)]) AS pattern FROM own WHERE host IS NOT NULL),
coded AS (
  SELECT pattern, ('0x' || substr(md5(pattern), 1, 6))::INT AS a, ('0x' || substr(md5(pattern), 7, 6))::INT AS b, ('0x' || substr(md5(pattern), 13, 6))::INT AS c
  FROM patterns WHERE pattern IS NOT NULL AND pattern <> ''),
valid AS (
  SELECT pattern, strftime(DATE '2024-01-01' + b % 300, '%Y-%m-%d') AS since,
         CASE WHEN c % 2 = 0 THEN strftime(DATE '2024-01-01' + (b % 300 + c % 200), '%Y-%m-%d') END AS until
  FROM coded WHERE a % 4 = 0),
hits AS (
  SELECT o.page_id, v.pattern, v.since FROM own o JOIN valid v
  ON (o.host = v.pattern OR (o.host LIKE '%.' || v.pattern AND contains(v.pattern, '.')) OR o.host || '/' || lower(o.segment) = v.pattern)
  AND v.since <= o.fetched AND (v.until IS NULL OR o.fetched < v.until)),
best AS (
  SELECT page_id, count(*) AS n_active, max({'l': length(pattern), 'p': pattern, 's': since}) AS b FROM hits GROUP BY page_id)
SELECT o.page_id, o.host, o.fetched, coalesce(n_active, 0) AS n_active, b.p AS rule, b.s AS listed_since, b.p IS NOT NULL AS blocked
FROM own o LEFT JOIN best USING (page_id)
"""


def op8_toxicity_svm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.train_on(docs, table(spark, sf_dir, "labels"))
    return docs.select("doc_id", toxicity.held_out("doc_id").alias("held_out"), toxicity.toxicity(model, "text", spark).alias("score")).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def op9_template_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


OP3_SQL = """
WITH RECURSIVE good AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND list_count(embedding) = len(embedding)
    AND len(list_filter(embedding, lambda x: NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.label = b.label AND a.vec_id <> b.vec_id
  WHERE list_cosine_similarity(a.v, b.v) >= 0.93),
reach AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
low AS (SELECT a, min(b) AS m FROM reach GROUP BY a),
deg AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, coalesce(n, 0) AS n_links, least(vec_id, coalesce(m, vec_id)) AS component_id, vec_id = least(vec_id, coalesce(m, vec_id)) AS kept
FROM embeddings LEFT JOIN low ON low.a = vec_id LEFT JOIN deg ON deg.a = vec_id
"""


def op10_block_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = repeats.remove_repeated_words(table(spark, sf_dir, "documents"), 20)
    return out.select("doc_id", F.col("n_units").alias("n_words"), "n_removed", "kept_sha256", "n_spans")


#: Words of a text, as the contracts define them.
_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"

OP1_SQL = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS w FROM documents),
shingles AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS s FROM w, LATERAL (SELECT unnest(range(1, greatest(1, CAST(len(w) AS BIGINT) - 4) + 1)) AS i) WHERE len(w) > 0),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
one AS (SELECT a, b FROM common JOIN sizes x ON a = x.doc_id JOIN sizes y ON b = y.doc_id WHERE 100 * common.n >= 85 * (x.n + y.n - common.n)),
links AS (SELECT a, b FROM one UNION ALL SELECT b, a FROM one),
reach AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
low AS (SELECT a, min(b) AS m FROM reach GROUP BY a)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) AS component_id, d.doc_id = least(d.doc_id, coalesce(m, d.doc_id)) AS kept
FROM documents d LEFT JOIN sizes USING (doc_id) LEFT JOIN low ON low.a = d.doc_id
"""

OP2_SQL = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n FROM documents),
win AS (SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS s FROM d, LATERAL (SELECT unnest(range(0, n - 49)) AS i) WHERE n >= 50),
least_id AS (SELECT s, min(doc_id) AS m FROM win GROUP BY s HAVING min(doc_id) < max(doc_id)),
hit AS (SELECT doc_id, i FROM win JOIN least_id USING (s) WHERE doc_id > m),
fresh AS (SELECT *, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 THEN 0 ELSE 1 END AS new FROM hit),
runs AS (SELECT doc_id, min(i) AS lo, max(i) + 50 AS hi FROM (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS g FROM fresh) GROUP BY doc_id, g),
gaps AS (SELECT doc_id, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS lo, lo AS hi FROM runs
         UNION ALL SELECT doc_id, coalesce(max(runs.hi), 0), max(n) FROM d LEFT JOIN runs USING (doc_id) GROUP BY doc_id),
kept AS (SELECT doc_id, string_agg(substr(h, 2 * lo + 1, 2 * (hi - lo)), '' ORDER BY lo, hi) AS k FROM gaps JOIN d USING (doc_id) GROUP BY doc_id),
gone AS (SELECT doc_id, CAST(sum(hi - lo) AS BIGINT) AS n_removed, count(*) AS n_spans FROM runs GROUP BY doc_id)
SELECT d.doc_id, n AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(k)) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id) LEFT JOIN gone USING (doc_id)
"""

OP10_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i : i + 19], ' ') AS s FROM d, LATERAL (SELECT unnest(range(1, CAST(len(w) AS BIGINT) - 18)) AS i) WHERE len(w) >= 20),
again AS (SELECT doc_id, i FROM (SELECT *, row_number() OVER (PARTITION BY s ORDER BY doc_id, i) AS k FROM win) WHERE k > 1),
gone AS (SELECT DISTINCT doc_id, i + k AS p FROM again, range(0, 20) r(k)),
words AS (SELECT doc_id, unnest(range(1, CAST(len(w) AS BIGINT) + 1)) AS p, unnest(w) AS word FROM d),
marked AS (SELECT words.*, gone.p IS NOT NULL AS g, coalesce(lag(gone.p IS NOT NULL) OVER (PARTITION BY words.doc_id ORDER BY words.p), false) AS before FROM words LEFT JOIN gone USING (doc_id, p)),
kept AS (SELECT doc_id, count(*) FILTER (g) AS n_removed, count(*) FILTER (g AND NOT before) AS n_spans, string_agg(word, ' ' ORDER BY p) FILTER (NOT g) AS k FROM marked GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(k, '')) AS kept_sha256, coalesce(n_spans, 0) AS n_spans
FROM d LEFT JOIN kept USING (doc_id)
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_minhash_forest, op2_suffix_dedup, op3_pq_embeddings, op4_secret_scan, op5_lpt_sharding, op6_bpe_automaton, op7_temporal_urls, op8_toxicity_svm, op9_template_leaks, op10_block_dedup)}


def oracle_sql() -> dict[str, str]:
    return {"op1_minhash_forest": OP1_SQL, "op2_suffix_dedup": OP2_SQL, "op3_pq_embeddings": OP3_SQL, "op7_temporal_urls": OP7_SQL, "op10_block_dedup": OP10_SQL}
