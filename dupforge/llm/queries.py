"""One query per training-data operator, over its whole table with production parameters."""

from __future__ import annotations

from dupforge import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupforge.llm import bpe, decontam, hamming, htmlcut, licenses, neardup, pii, quality, urlfilter, warc

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_warc_normalise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages through monolithic archives, the normaliser and its index, read back record by record."""
    return warc.archive_round_trip(spark, table(spark, sf_dir, "pages"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence templates at a Dice coefficient of 0.9 or more."""
    return licenses.scan(spark, table(spark, sf_dir, "documents"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fixed rules first, then rules mined from the URLs that these block, for URLs that they don't list."""
    return urlfilter.judge(table(spark, sf_dir, "pages"))


def op4_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four-word shingles, links at a Jaccard similarity of 0.8 or more."""
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), neardup.NearDupSpec(shingle=4))


def op5_pairwise_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bradley-Terry scores; 0.3 stands for the rejection quantile."""
    return quality.score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_pii_sanitise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data by patterns, and terms that give it away."""
    return pii.find_personal_data(table(spark, sf_dir, "documents"))


def op7_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids of every text and the bytes that they decode to."""
    return bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op8_suffix_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark windows of 13 words in every document."""
    return decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("longest_match", "spans", "items")


def op9_hamming_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nearest sign codes of every vector whose id is divisible by 100."""
    codes = table(spark, sf_dir, "embeddings").select("vec_id", hamming.sign_code("embedding").alias("code"))
    return hamming.top_k(codes, codes.where("vec_id % 100 = 0"))


def op10_html_min_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    pages = table(spark, sf_dir, "pages")
    return htmlcut.extract_pages(pages, htmlcut.fit_looks(pages))


_OP9_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: (x > 0)::INT) AS bits FROM embeddings),
d AS (
  SELECT q.vec_id AS query_id, v.vec_id AS vec_id,
         list_sum(list_transform(range(1, 65), lambda i: (q.bits[i] <> v.bits[i])::INT))::INT AS distance
  FROM v AS q JOIN v ON q.vec_id % 100 = 0 AND q.vec_id <> v.vec_id)
SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id))::INT AS rank, vec_id, distance
FROM d QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id) <= 10
"""

_OP1_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
s AS (SELECT page_id, strlen(html)::BIGINT AS payload_bytes, sha256(html) AS payload_digest FROM p),
r AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM s)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND page_id <> first THEN first END AS refers_to
FROM r
"""

_OP8_SQL = r"""
WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents),
b AS (SELECT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark),
k AS (SELECT item_id, w, least(13, len(w)) AS k FROM b WHERE len(w) > 0),
g AS (SELECT DISTINCT item_id, k, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' '))) AS gram FROM k),
s AS (SELECT DISTINCT k FROM g),
o AS (SELECT doc_id, k, unnest(range(1, len(w) - k + 2)) AS i, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' '))) AS gram FROM d, s WHERE len(w) >= k),
m AS (SELECT o.doc_id, o.i, g.item_id, o.k FROM o JOIN g ON o.gram = g.gram AND o.k = g.k),
h AS (SELECT doc_id, count(DISTINCT p)::BIGINT AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM m) GROUP BY doc_id),
t AS (SELECT doc_id, count(DISTINCT item_id)::BIGINT AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS names FROM m GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(d.w) AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)
"""

_OP4_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
        ELSE list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' '))) END AS s FROM w),
e AS (SELECT doc_id, len(s)::BIGINT AS n, unnest(s) AS g FROM s),
c AS (SELECT min(doc_id) AS rep, n, md5(array_to_string(list_sort(s), chr(10))) AS h FROM (SELECT doc_id, s, len(s) AS n FROM s WHERE len(s) > 0) GROUP BY n, h),
r AS (SELECT e.* FROM e JOIN c ON e.doc_id = c.rep),
p AS (SELECT a.doc_id AS a, b.doc_id AS b FROM r AS a JOIN r AS b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
      GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
l AS (SELECT a, b FROM p UNION ALL SELECT b, a FROM p),
reach(node, root) AS (SELECT rep, rep FROM c UNION SELECT l.b, reach.root FROM reach JOIN l ON l.a = reach.node WHERE l.b > reach.root),
root AS (SELECT node, min(root) AS root FROM reach GROUP BY node)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, coalesce(root.root, s.doc_id) AS component_id, coalesce(root.root, s.doc_id) = s.doc_id AS kept, coalesce(c.rep, s.doc_id) AS class_id
FROM s LEFT JOIN c ON len(s.s) = c.n AND md5(array_to_string(list_sort(s.s), chr(10))) = c.h LEFT JOIN root ON root.node = c.rep
"""


def queries() -> dict:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_warc_normalise": _OP1_SQL,
        "op2_license_scan": licenses.scan_sql(),
        "op4_minhash_near_dedup": _OP4_SQL,
        "op8_suffix_decontamination": _OP8_SQL,
        "op9_hamming_top_k": _OP9_SQL,
    }
