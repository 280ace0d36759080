"""Contract queries of the corpus operators, and the SQL that states their results where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closurelake.llm import exact_dedup, licenses, lm, mixing, packing, simhash, tokenbin, tokens, topk, toxicity, warc
from closurelake.runtime import load_table


def op8_warc_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(load_table(spark, sf_dir, "pages"))


def op9_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(load_table(spark, sf_dir, "documents"))


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.copy_groups(load_table(spark, sf_dir, "documents"))


def op1_toxicity_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.learn(docs, load_table(spark, sf_dir, "labels")))


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.takes(load_table(spark, sf_dir, "documents"))


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load_table(spark, sf_dir, "documents"), table=tokens.LARGE)


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(load_table(spark, sf_dir, "documents"))


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_groups(load_table(spark, sf_dir, "documents"))


def op6_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(load_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op7_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenbin.round_trip(load_table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_toxicity_lexicon": op1_toxicity_lexicon,
        "op2_source_mixing": op2_source_mixing,
        "op3_best_fit_packing": op3_best_fit_packing,
        "op4_license_scan": op4_license_scan,
        "op5_simhash_near_dedup": op5_simhash_near_dedup,
        "op6_exact_top_k": op6_exact_top_k,
        "op7_token_planes": op7_token_planes,
        "op8_warc_index": op8_warc_index,
        "op9_maxent_lm": op9_maxent_lm,
        "op10_exact_dedup": op10_exact_dedup,
    }


_FOLDED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def oracle_sql() -> dict[str, str]:
    return {
        "op6_exact_top_k": """
            WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
                       WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
                 s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(range(len(q.e)), lambda i: q.e[i + 1] * c.e[i + 1])) AS BIGINT) AS score
                       FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
                 r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INT) AS rank, vec_id, score FROM s)
            SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5""",
        "op8_warc_index": """
            SELECT page_id, strlen(payload) AS payload_bytes,
                   array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
                       CAST(((CAST('0x' || substr(digest, CAST(i // 4 * 5 + 1 AS INT), 5) AS BIGINT) >> (15 - 5 * (i % 4))) & 31) + 1 AS INT), 1)), '') AS payload_digest,
                   CASE WHEN page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
                   CASE WHEN page_id <> first THEN first END AS refers_to
            FROM (SELECT page_id, payload, sha1(payload) AS digest, min(page_id) OVER (PARTITION BY payload) AS first
                  FROM (SELECT page_id, coalesce(html, '') AS payload FROM pages))""",
        "op10_exact_dedup": f"""
            SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
                   doc_id IS NOT DISTINCT FROM max(doc_id) OVER g AS kept, sha256(folded) AS text_sha256
            FROM (SELECT doc_id, {_FOLDED} AS folded FROM documents) WINDOW g AS (PARTITION BY folded)""",
    }
