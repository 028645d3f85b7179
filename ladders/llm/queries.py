"""The operators' queries over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from ladders import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, html_extract, langid, line_dedup, near_dedup, order_minhash, packing, quality, sharding, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_minhash.edit_report(_table(spark, sf_dir, "documents"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.drop_repeated_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op3_lpt_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shards(_table(spark, sf_dir, "documents"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_compression_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(_table(spark, sf_dir, "documents"))


def op5_word_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return langid.predict(docs, langid.fit(docs))


def op6_tree_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.main_text(_table(spark, sf_dir, "pages"))


def op7_sum_of_squares(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op8_warc_index_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op9_minmax_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"), width=3, percent=85, permutations=72, rows=6)


def op10_overlap_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_order_minhash, op2_line_dedup, op3_lpt_sharding, op4_compression_bands, op5_word_backoff, op6_tree_scoring, op7_sum_of_squares, op8_warc_index_first, op9_minmax_near_dedup, op10_overlap_bpe, pipeline]
    return {f.__name__: f for f in found}


_LINE_DEDUP = """
WITH raw AS (SELECT doc_id, string_split(text, chr(10)) AS parts, text FROM documents WHERE text IS NOT NULL),
lines AS (
  SELECT doc_id, CAST(i - 1 AS INT) AS pos, trim(translate(parts[i], chr(9) || chr(13) || chr(11) || chr(12), '    ')) AS line
  FROM raw, unnest(range(1, len(parts) + 1)) AS t(i)),
weighed AS (SELECT doc_id, pos, line, len(regexp_extract_all(line, '[^ ]+')) AS words FROM lines WHERE line <> ''),
spans AS (SELECT *, CAST(sum(words) OVER (PARTITION BY doc_id ORDER BY pos) AS BIGINT) AS upto FROM weighed),
framed AS (
  SELECT doc_id, list(struct_pack(p := pos, l := line, n := words)) OVER (PARTITION BY doc_id ORDER BY upto - words RANGE BETWEEN CURRENT ROW AND 49 FOLLOWING) AS w FROM spans
  UNION ALL
  SELECT doc_id, list(struct_pack(p := pos, l := line, n := words)) OVER (PARTITION BY doc_id ORDER BY upto RANGE BETWEEN 49 PRECEDING AND CURRENT ROW) AS w FROM spans),
wide AS (
  SELECT doc_id, w[1].p AS a, w[-1].p AS b, array_to_string(list_transform(w, lambda x: x.l), chr(10)) AS body
  FROM framed WHERE list_sum(list_transform(w, lambda x: x.n)) >= 50),
origin AS (SELECT body, min(struct_pack(d := doc_id, p := a)) AS o FROM wide GROUP BY body),
later AS (SELECT DISTINCT doc_id, unnest(range(a, b + 1)) AS pos FROM wide JOIN origin USING (body) WHERE struct_pack(d := doc_id, p := a) > o),
gone AS (SELECT doc_id, list(pos) AS cut FROM later GROUP BY doc_id)
SELECT d.doc_id,
  CASE WHEN cut IS NULL THEN text ELSE array_to_string(list_filter(list_transform(range(1, len(string_split(text, chr(10))) + 1), lambda i: CASE WHEN list_contains(cut, i - 1) THEN NULL ELSE string_split(text, chr(10))[i] END), lambda x: x IS NOT NULL), chr(10)) END AS text,
  CAST(coalesce(len(string_split(text, chr(10))), 0) AS INT) AS n_lines, CAST(coalesce(len(cut), 0) AS INT) AS n_removed_lines
FROM documents d LEFT JOIN gone USING (doc_id)
"""

_WARC = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
k AS (SELECT page_id, CAST(octet_length(encode(h)) AS BIGINT) AS n, sha1(h) AS s FROM p),
f AS (SELECT s, max(page_id) AS first FROM k WHERE n >= 1000 GROUP BY s)
SELECT page_id, n AS payload_bytes, k.s AS payload_digest,
  CASE WHEN first IS NULL OR first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN first <> page_id THEN first END AS refers_to
FROM k LEFT JOIN f ON k.s = f.s AND k.n >= 1000
"""

_NEAR = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < 3 THEN array_to_string(w, ' ') ELSE w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] END AS g
  FROM w, unnest(range(1, greatest(len(w) - 1, 2))) AS t(i) WHERE len(w) > 0),
sized AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
same AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b USING (g) WHERE a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (
  SELECT a, b FROM same JOIN sized x ON x.doc_id = a JOIN sized y ON y.doc_id = b WHERE 100 * k >= 85 * (x.n + y.n - k)),
both_ways AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM reach r JOIN both_ways l ON r.b = l.a),
ends AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id, d.doc_id = component_id AS kept
FROM documents d JOIN ends USING (doc_id) LEFT JOIN sized USING (doc_id)
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_line_dedup": _LINE_DEDUP, "op8_warc_index_first": _WARC, "op9_minmax_near_dedup": _NEAR}
