"""Queries of the training-data operators: each applies its operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from rankmesh import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_feistel_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op1_feistel_pii import pseudonymise

    return pseudonymise(table(spark, sf_dir, "documents"), key="demonstration key, replaced in production")


def op2_importance_gumbel(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op2_importance_gumbel import resample

    return resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_sainte_lague(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op3_sainte_lague import mix

    return mix(table(spark, sf_dir, "documents"), weights=(1, 2, 3), epochs=3)


def op4_simhash_gph(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op4_simhash_gph import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3, radius=2)


def op5_cell_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op5_cell_dedup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "embeddings"), threshold=0.93)


def op6_ecoc_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op6_ecoc_langid import identify

    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")) % 3 == 1, F.lit(False))
    found = identify(docs, docs.where(~held_out))
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "ambiguous")


def op7_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op7_quote_threads import reply_threads

    return reply_threads(table(spark, sf_dir, "conversations"))


def op8_piece_agenda(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op8_piece_agenda import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op9_threshold_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op9_threshold_topk import top_k

    return top_k(table(spark, sf_dir, "embeddings"), k=5, every=50)


def op10_line_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmesh.llm.op10_line_templates import drop_recurring_lines

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return drop_recurring_lines(docs, count_col="dropped_lines")


ALL = (
    op1_feistel_pii, op2_importance_gumbel, op3_sainte_lague, op4_simhash_gph, op5_cell_dedup,
    op6_ecoc_langid, op7_quote_threads, op8_piece_agenda, op9_threshold_topk, op10_line_templates,
)


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in ALL}


_FINITE = "embedding IS NOT NULL AND len(embedding) > 0 AND NOT list_contains(list_transform(embedding, lambda c: c IS NULL OR NOT isfinite(c)), true)"

#: Every pair of a label, compared as it stands.
OP5_SQL = f"""
    WITH RECURSIVE rows_ AS (SELECT DISTINCT vec_id, label, CAST(embedding AS DOUBLE[]) AS v, {_FINITE} AND label IS NOT NULL AND len(list_filter(embedding, lambda c: c <> 0)) > 0 AS ok FROM embeddings),
    good AS MATERIALIZED (SELECT vec_id, label, v FROM rows_ WHERE ok),
    links AS MATERIALIZED (SELECT DISTINCT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.93),
    reach AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON l.a = r.b),
    first_ AS (SELECT a, min(b) AS b FROM reach GROUP BY a), degree AS (SELECT a, count(*) AS n FROM links GROUP BY a)
    SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, least(vec_id, coalesce(first_.b, vec_id)) AS component_id, vec_id <= coalesce(first_.b, vec_id) AS kept
    FROM rows_ LEFT JOIN first_ ON first_.a = vec_id LEFT JOIN degree ON degree.a = vec_id"""

#: Every query against all rows.
OP9_SQL = f"""
    WITH v AS MATERIALIZED (SELECT DISTINCT vec_id, list_transform(embedding, lambda c: floor(256 * CAST(c AS DOUBLE))) AS e FROM embeddings WHERE vec_id IS NOT NULL AND {_FINITE}),
    s AS (SELECT q.vec_id AS query_id, v.vec_id, CAST(list_inner_product(q.e, v.e) AS BIGINT) AS score FROM v q JOIN v ON q.vec_id <> v.vec_id AND len(q.e) = len(v.e) WHERE q.vec_id % 50 = 0)
    SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5"""


def oracle_sql() -> dict[str, str]:
    """The two that plain SQL can express; the others are tested against brute force, round trips or held-out accuracy."""
    return {"op5_cell_dedup": OP5_SQL, "op9_threshold_topk": OP9_SQL}
