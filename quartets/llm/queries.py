"""The queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import functions as F

from quartets.llm import decontam, knn, langid, licences, mixing, neardup, pseudonyms, repeats, sharding, urlfilter
from quartets.llm.common import small_batches, table

URL_RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]


def op1_extendible_shards(spark, sf_dir):
    return sharding.shard_report(table(spark, sf_dir, "documents"))


def op2_decontaminate(spark, sf_dir):
    small_batches(spark)
    return decontam.item_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("longest_match")


def op3_feistel_pseudonyms(spark, sf_dir):
    return pseudonyms.pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), "a key for tests").select("doc_id", "text", "pii_count")


def op4_run_length_repeats(spark, sf_dir):
    small_batches(spark)
    return repeats.repeat_report(table(spark, sf_dir, "documents"))


def op5_pivotal_mix(spark, sf_dir):
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op6_licence_rules(spark, sf_dir):
    out = licences.scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.array_join("licence_sentences", ",").alias("sentences"), F.array_join("licences", ",").alias("licences"), "licensed")


def op7_url_templates(spark, sf_dir):
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return urlfilter.filter_urls(pages, URL_RULES).select("page_id", "host", "path", "rule", "verdict", "template", "purity")


def op8_language(spark, sf_dir):
    small_batches(spark)
    return langid.language_report(table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))


def op9_probminhash(spark, sf_dir):
    small_batches(spark)
    return neardup.class_table(table(spark, sf_dir, "documents"))


def op10_voronoi_topk(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings").select("vec_id", knn.integral("embedding").alias("v"))
    return knn.top_k(rows, is_query=F.col("vec_id") % 100 == 0)


def queries() -> dict:
    return {f.__name__: f for f in (op1_extendible_shards, op2_decontaminate, op3_feistel_pseudonyms, op4_run_length_repeats, op5_pivotal_mix, op6_licence_rules, op7_url_templates, op8_language, op9_probminhash, op10_voronoi_topk)}


#: DuckDB: the words of a text, lower-cased in A-Z only.
_WORDS = "regexp_extract_all(translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP1_SQL = f"""
WITH d AS (SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS n_bytes, substr(md5(coalesce(doc_id::VARCHAR, '') || chr(31) || coalesce(text, '')), 1, 15) AS hex FROM documents),
h AS (SELECT doc_id, n_bytes, ('0x' || hex)::BIGINT AS hash FROM d),
lv AS (SELECT h.*, g.depth, (hash >> (60 - g.depth)) AS up FROM h, (SELECT unnest(range(0, 61))::INT AS depth) g),
s AS (SELECT *, sum(n_bytes) OVER (PARTITION BY depth, up)::BIGINT AS shard_bytes FROM lv),
best AS (SELECT * FROM s WHERE shard_bytes <= {sharding.LIMIT} QUALIFY row_number() OVER (PARTITION BY doc_id, hash ORDER BY depth) = 1)
SELECT doc_id, n_bytes, depth::INT AS depth, CASE WHEN depth > 0 THEN lpad(bin(up), depth, '0') ELSE '' END AS shard, 0::BIGINT AS part, shard_bytes, false AS oversize FROM best
"""

OP2_SQL = f"""
WITH w AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS.format("coalesce(text, '')")} AS ws FROM documents),
b AS (SELECT item_id, {_WORDS.format("coalesce(text, '')")} AS ws FROM benchmark),
win AS (SELECT item_id, least(len(ws), 10) AS m, list_slice(ws, i, i + least(len(ws), 10) - 1) AS g FROM (SELECT *, unnest(range(1, greatest(len(ws) - 9, 1) + 1)) AS i FROM b WHERE len(ws) > 0)),
keys AS (SELECT DISTINCT m, array_to_string(g, ' ') AS g, item_id FROM win),
sizes AS (SELECT DISTINCT m FROM keys),
dg AS (SELECT rid, i, m, array_to_string(list_slice(ws, i, i + m - 1), ' ') AS g FROM (SELECT rid, ws, m, unnest(range(1, len(ws) - m + 2)) AS i FROM w, sizes WHERE len(ws) >= m)),
hit AS (SELECT rid, i, dg.m, item_id FROM dg JOIN keys USING (m, g)),
n AS (SELECT rid, count(DISTINCT p)::BIGINT AS n_hit FROM (SELECT rid, unnest(range(i, i + m)) AS p FROM hit) GROUP BY rid),
it AS (SELECT rid, count(*)::BIGINT AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT rid, item_id::VARCHAR AS id FROM hit WHERE item_id IS NOT NULL) GROUP BY rid)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN n USING (rid) LEFT JOIN it USING (rid)
"""

OP10_SQL = """
WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(embedding) = len(list_filter(embedding, lambda x: x IS NOT NULL AND isfinite(x)))),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v)::BIGINT AS score FROM e q JOIN e c ON q.vec_id <> c.vec_id WHERE q.vec_id % 100 = 0)
SELECT query_id, rank::INT AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 10
"""


def oracle_sql() -> dict:
    return {"op1_extendible_shards": OP1_SQL, "op2_decontaminate": OP2_SQL, "op10_voronoi_topk": OP10_SQL}
