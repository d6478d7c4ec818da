"""Registered queries of the training-data operators, with their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import katz, license_scan, mixing, near_dedup, pii_skipchain, token_offsets, topk_segments, toxicity_gru, url_rules, winnowing


def _table(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_skipchain(spark, sf_dir):
    return pii_skipchain.pii_report(_table(spark, sf_dir, "documents"))


def op2_offsets(spark, sf_dir):
    return token_offsets.token_report(_table(spark, sf_dir, "documents"))


def op3_bigru(spark, sf_dir):
    return toxicity_gru.toxicity(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


URL_RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def op4_url_rules(spark, sf_dir):
    return url_rules.apply_url_rules(_table(spark, sf_dir, "pages"), URL_RULES)


OP4_SQL = r"""
WITH u AS (SELECT page_id, CASE WHEN position('://' IN coalesce(url, '')) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1, 's') AS path, row_number() OVER () AS n FROM u),
r(verdict, h, p) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
m AS (SELECT n, arg_max(h || r.p, length(h || r.p)) AS rule, arg_max(verdict, length(h || r.p)) AS verdict
      FROM p JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(p.path, r.p) GROUP BY n)
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM p LEFT JOIN m USING (n)
"""


def op5_multiindex(spark, sf_dir):
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"), k=4)


def op6_setsim(spark, sf_dir):
    return license_scan.scan_licenses(_table(spark, sf_dir, "documents"))


def op7_mix(spark, sf_dir):
    return mixing.mix_sources(_table(spark, sf_dir, "documents"))


def op8_winnowing(spark, sf_dir):
    return winnowing.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


OP8_SQL = r"""
WITH dw AS (SELECT row_number() OVER () AS n, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
iw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
ig AS (SELECT DISTINCT item_id, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT item_id, w, least(10, len(w)) AS k, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i FROM iw WHERE len(w) > 0)),
lens AS (SELECT DISTINCT k FROM ig),
dg AS (SELECT n, k, i, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT n, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM dw, lens WHERE len(w) >= k)),
m AS (SELECT n, item_id, i, ig.k AS k FROM dg JOIN ig ON dg.g = ig.g AND dg.k = ig.k),
hits AS (SELECT n, count(DISTINCT q) AS n_hit FROM (SELECT n, unnest(range(i, i + k)) AS q FROM m) GROUP BY n),
its AS (SELECT n, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS s FROM m GROUP BY n)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN hits USING (n) LEFT JOIN its USING (n)
"""


def op9_katz(spark, sf_dir):
    return katz.score_documents(_table(spark, sf_dir, "documents"))


def op10_segments(spark, sf_dir):
    return topk_segments.top_k(_table(spark, sf_dir, "embeddings"))


def queries():
    return {
        "op6_setsim": op6_setsim,
        "op9_katz": op9_katz,
        "op10_segments": op10_segments,
        "op1_skipchain": op1_skipchain,
        "op2_offsets": op2_offsets,
        "op3_bigru": op3_bigru,
        "op5_multiindex": op5_multiindex,
        "op4_url_rules": op4_url_rules,
        "op7_mix": op7_mix,
        "op8_winnowing": op8_winnowing,
    }


def oracle_sql():
    return {"op6_setsim": license_scan.oracle_sql(), "op10_segments": topk_segments.ORACLE_SQL, "op4_url_rules": OP4_SQL, "op7_mix": mixing.ORACLE_SQL, "op8_winnowing": OP8_SQL}
