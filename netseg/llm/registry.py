"""The queries of this subpackage, with production parameters, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontaminate, embeddings, lines, minhash, mixing, quality, sharding, suffixes, toxicity

Query = Callable[[SparkSession, str], DataFrame]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.digest(lines.deduplicated(_table(spark, sf_dir, "documents")))


def preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digest(chat.preference_pairs(chat.adjacent_pairs(_table(spark, sf_dir, "conversations"))))


def embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_duplicates(_table(spark, sf_dir, "embeddings"))


def quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.scored(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.deduplicated(_table(spark, sf_dir, "documents"))


def minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(_table(spark, sf_dir, "documents"), minhash.NearDedup(shingle=2))


def source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = mixing.mixed(_table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text"))
    return drawn.select("doc_id", "lang", "source", "domain", "tokens", "epoch").fillna(mixing.NONE, ["lang", "source"])


def benchmark_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contamination(_table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "benchmark"))
    return decontaminate.digest(found)


def toxicity_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = toxicity.scored(_table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "labels"))
    return scored.select("doc_id", "held_out", "score", "predicted")


def shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.sharded(_table(spark, sf_dir, "documents"))


QUERIES: dict[str, Query] = {
    "op1_line_dedup": line_dedup,
    "op2_preference_format": preference_format,
    "op3_embedding_near_dedup": embedding_near_dedup,
    "op4_quality": quality_scores,
    "op5_substring_dedup": substring_dedup,
    "op6_minhash_near_dedup": minhash_near_dedup,
    "op7_source_mix": source_mix,
    "op8_benchmark_overlap": benchmark_overlap,
    "op9_toxicity": toxicity_scores,
    "op10_shards": shards,
}

OP8_ORACLE = r"""
WITH RECURSIVE i AS (SELECT item_id, regexp_extract_all(lower_ascii, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM (SELECT item_id, translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS lower_ascii FROM benchmark WHERE text IS NOT NULL)),
d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
v AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[p:p + least(len(w), 10) - 1], ' ') AS g FROM i, unnest(range(1, greatest(len(w) - 9, 1) + 1)) t(p) WHERE len(w) > 0),
s AS (SELECT DISTINCT n FROM v),
o AS (SELECT doc_id, p, n, array_to_string(w[p:p + n - 1], ' ') AS g FROM d, s, unnest(range(1, len(w) - n + 2)) t(p)),
m AS (SELECT o.doc_id, o.p, o.n, v.item_id FROM o JOIN v ON o.n = v.n AND o.g = v.g),
h AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(p, p + n)) AS q FROM m) GROUP BY doc_id),
k AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM (SELECT DISTINCT doc_id, item_id FROM m) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN k USING (doc_id)
"""

OP6_ORACLE = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda p: w[p] || ' ' || w[p + 1]) ELSE w END) AS g FROM d),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
x AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT u, v FROM x JOIN n a ON a.doc_id = u JOIN n b ON b.doc_id = v WHERE 100 * c >= 80 * (a.n + b.n - c)),
e AS (SELECT u, v FROM l UNION ALL SELECT v, u FROM l),
r(node, reach) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.node, e.v FROM r JOIN e ON r.reach = e.u),
c AS (SELECT node, min(reach) AS component_id FROM r GROUP BY node)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, component_id, d.doc_id = component_id AS kept FROM d JOIN c ON d.doc_id = node LEFT JOIN n ON n.doc_id = d.doc_id
"""

ORACLES: dict[str, str] = {
    "op1_line_dedup": lines.ORACLE,
    "op2_preference_format": chat.ORACLE,
    "op3_embedding_near_dedup": embeddings.ORACLE,
    "op6_minhash_near_dedup": OP6_ORACLE,
    "op7_source_mix": mixing.ORACLE,
    "op8_benchmark_overlap": OP8_ORACLE,
}
