"""Queries of the subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from . import decontaminate, embedding_dups, html_text, language_id, near_dups, sampled_pieces, secrets, sharding, token_counts, url_filters
from pyspark.sql import functions as F

from .common import table


def op1_token_counts(spark, sf_dir):
    return token_counts.count_tokens(table(spark, sf_dir, "documents"))


def op3_url_filters(spark, sf_dir):
    return url_filters.judge_urls(table(spark, sf_dir, "pages")).drop("n_tried")


def op4_minhash_near_dups(spark, sf_dir):
    return near_dups.near_duplicates(table(spark, sf_dir, "documents"))


def op2_decontamination(spark, sf_dir):
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_html_extraction(spark, sf_dir):
    return html_text.extract(table(spark, sf_dir, "pages"))


def op6_language_id(spark, sf_dir):
    return language_id.identify(table(spark, sf_dir, "documents"))


def op7_secret_scans(spark, sf_dir):
    return secrets.masked(secrets.scan(table(spark, sf_dir, "documents")))


def op8_sharding(spark, sf_dir):
    return sharding.shard_documents(table(spark, sf_dir, "documents"))


def op9_nn_descent(spark, sf_dir):
    return embedding_dups.near_duplicate_vectors(table(spark, sf_dir, "embeddings"))


def op10_sentencepiece_sampling(spark, sf_dir):
    made = sampled_pieces.segment(table(spark, sf_dir, "documents"))
    one = lambda i, f: F.get("samples", F.lit(i))[f]
    return made.select(
        "doc_id", "n_pieces", "round_trip", F.size("samples").alias("n_samples"),
        *[one(i, f).alias(f"{f}_{i + 1}") for i in range(sampled_pieces.SAMPLES) for f in ("n_pieces", "log_prob", "inclusion", "ids")],
    )


QUERIES = {
    "op1_token_counts": op1_token_counts,
    "op3_url_filters": op3_url_filters,
    "op2_decontamination": op2_decontamination,
    "op4_minhash_near_dups": op4_minhash_near_dups,
    "op5_html_extraction": op5_html_extraction,
    "op6_language_id": op6_language_id,
    "op7_secret_scans": op7_secret_scans,
    "op8_sharding": op8_sharding,
    "op9_nn_descent": op9_nn_descent,
    "op10_sentencepiece_sampling": op10_sentencepiece_sampling,
}

ORACLE = {
    "op3_url_filters": r"""
WITH u AS (
  SELECT page_id, url,
         coalesce(translate(regexp_extract(url, '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
         coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path
  FROM pages
), f AS (
  SELECT *, '.' || host AS h FROM u
), r AS (
  SELECT *,
    CASE WHEN h LIKE '%.www.example.com' AND path LIKE '/en/%' THEN 'www.example.com/en/'
         WHEN h LIKE '%.example.com' AND path LIKE '/en/%' THEN 'example.com/en/'
         WHEN h LIKE '%.net' AND path LIKE '/es/%' THEN 'net/es/'
         WHEN h LIKE '%.net' AND path LIKE '/fr/%' THEN 'net/fr/'
         WHEN h LIKE '%.com' AND path LIKE '/%' THEN 'com/' END AS rule,
    CASE WHEN path LIKE '%/affiliate/%' THEN 'affiliate'
         WHEN regexp_matches(host, '^([^/]*[.-])?casino[.-]') THEN 'casino'
         WHEN regexp_matches(host, '^([^/]*\.)?cheap-pills\.') THEN 'cheap-pills'
         WHEN regexp_matches(host, '^([^/]*\.)?doubleclick\.') THEN 'doubleclick'
         WHEN regexp_matches(host, '^([^/]*\.)?spam-farm\.') THEN 'spam-farm' END AS pattern
  FROM f
)
SELECT page_id, host, path, rule,
       CASE WHEN rule IN ('www.example.com/en/', 'com/') THEN 'allow'
            WHEN rule IS NOT NULL THEN 'block'
            WHEN pattern IS NOT NULL THEN 'block' ELSE 'allow' END AS verdict,
       pattern
FROM r
""",
    "op4_minhash_near_dups": r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws
  FROM documents
), sh AS (
  SELECT DISTINCT doc_id, s FROM (
    SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
                               ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS s
    FROM w)
), n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(id, c) AS (SELECT doc_id, doc_id FROM documents UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.id WHERE r.c < e.b)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, m.c AS component_id, m.c = d.doc_id AS kept
FROM documents d JOIN (SELECT id, min(c) AS c FROM r GROUP BY 1) m ON m.id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
""",
    "op9_nn_descent": """
WITH RECURSIVE v AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), l AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.95
), r(id, c) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT l.b, r.c FROM r JOIN l ON l.a = r.id WHERE r.c < l.b),
n AS (SELECT a, count(*) AS n FROM l GROUP BY 1)
SELECT x.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, m.c AS component_id, m.c = x.vec_id AS kept
FROM embeddings x JOIN (SELECT id, min(c) AS c FROM r GROUP BY 1) m ON m.id = x.vec_id LEFT JOIN n ON n.a = x.vec_id
""",
}
