"""The registered queries of the training-data operators, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklens.llm import classlm, license, metricjoin, mixing, packing, quality, tokenstore, triejoin, urlfilter, warc
from ranklens.llm.common import read_table, shared_path


def op1_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classlm.class_scores(read_table(spark, sf_dir, "documents"))


def op2_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return triejoin.shingle_components(read_table(spark, sf_dir, "documents"), 3, 90, 100)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(read_table(spark, sf_dir, "documents")).select("doc_id", "source", "size", "source_size", "target", "copies", "taken")


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = urlfilter.judge(read_table(spark, sf_dir, "pages").select("page_id", "url"), urlfilter.rule_table(spark, urlfilter.RULES))
    return judged.select("page_id", "host", "path", "rule", "verdict")


def op6_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "store")
    tokenstore.write_store(read_table(spark, sf_dir, "documents"), path)
    tokenstore.check_manifest(spark, path)
    return tokenstore.read_sums(spark, path)


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_path(spark, "warc")
    index = warc.archive(read_table(spark, sf_dir, "pages"), folder)
    return warc.read_records(index, f"{folder}/members").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license.scan(read_table(spark, sf_dir, "documents"))


def op9_best_two_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read_table(spark, sf_dir, "documents"))


def op10_metric_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metricjoin.link(read_table(spark, sf_dir, "embeddings"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    made = [op1_class_lm, op2_ngram_jaccard, op3_quality_rules, op4_source_mix, op5_url_filter, op6_token_store, op7_warc, op8_license_scan, op9_best_two_fit, op10_metric_join, pipeline]
    return {f.__name__: f for f in made}


WORD = r"[^\x20\x09-\x0D]+"

URL_SQL = r"""
WITH rules(verdict, rhost, rpath) AS (VALUES ('allow','com','/'), ('block','example.com','/en/'), ('allow','www.example.com','/en/'), ('block','net','/es/'), ('block','net','/fr/')),
parts AS (
  SELECT page_id, url, coalesce(lower(CASE WHEN contains(url, '://') THEN regexp_extract(url, '^.*?://([^/?#]*)', 1, 's') ELSE '' END), '') AS host,
         coalesce(CASE WHEN contains(url, '://') THEN regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's') ELSE '' END, '') AS path FROM pages),
won AS (
  SELECT p.page_id, max_by(r.rhost || r.rpath, length(r.rhost || r.rpath)) AS rule, max_by(r.verdict, length(r.rhost || r.rpath)) AS verdict
  FROM parts p JOIN rules r ON (p.host = r.rhost OR p.host LIKE '%.' || r.rhost) AND starts_with(p.path, r.rpath) GROUP BY 1)
SELECT p.page_id, p.host, p.path, w.rule, coalesce(w.verdict, 'allow') AS verdict FROM parts p LEFT JOIN won w USING (page_id)
"""

WARC_SQL = r"""
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b, sha1(encode(coalesce(html, ''))) AS hex FROM pages),
bits AS (SELECT DISTINCT hex, array_to_string([lpad(bin(('0x' || c)::INT), 4, '0') FOR c IN string_split(hex, '')], '') AS s FROM p),
b32 AS (SELECT hex, array_to_string([substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_sum([(substr(s, 5 * i + 1 + j, 1)::INT) * (16 >> j) FOR j IN range(5)])::INT, 1) FOR i IN range(32)], '') AS digest FROM bits),
heads AS (SELECT hex, max(page_id) AS head FROM p GROUP BY 1)
SELECT p.page_id, octet_length(p.b)::BIGINT AS payload_bytes, digest AS payload_digest,
       CASE WHEN p.page_id = head THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN p.page_id <> head THEN head END AS refers_to
FROM p JOIN b32 USING (hex) JOIN heads USING (hex)
"""

JACCARD_SQL = r"""
WITH RECURSIVE words AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS MATERIALIZED (
  SELECT DISTINCT doc_id, s FROM (
    SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
      ELSE [w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] FOR i IN range(1, len(w) - 1)] END) AS s FROM words)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 90 * (x.n + y.n - i)),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles,
  (SELECT min(y.doc_id) FROM documents y JOIN words wy USING (doc_id) WHERE wy.w = wd.w AND len(wd.w) > 0) AS class_id, min(r.b) AS component_id
FROM documents d JOIN words wd USING (doc_id) LEFT JOIN n USING (doc_id) JOIN reach r ON r.a = d.doc_id GROUP BY ALL
"""

METRIC_SQL = r"""
WITH RECURSIVE v AS MATERIALIZED (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND list_bool_and([coalesce(isfinite(x), false) FOR x IN embedding]) AND list_bool_or([x <> 0 FOR x IN embedding])),
links AS MATERIALIZED (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.98),
reach AS (SELECT vec_id AS a, vec_id AS b FROM embeddings UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
least AS (SELECT a, min(b) AS root FROM reach GROUP BY 1), n AS (SELECT a, count(*) AS n FROM links GROUP BY 1)
SELECT vec_id, coalesce(n.n, 0) AS n_links, root AS component_id, vec_id = root AS kept FROM embeddings JOIN least ON least.a = vec_id LEFT JOIN n ON n.a = vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_ngram_jaccard": JACCARD_SQL, "op5_url_filter": URL_SQL, "op7_warc": WARC_SQL, "op10_metric_join": METRIC_SQL}
