"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again as the next one's input."""

from __future__ import annotations

from rankmesh import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from rankmesh.llm.common import stash, table
from rankmesh.llm.op2_importance_gumbel import keep_drawn
from rankmesh.llm.op3_sainte_lague import mixed_documents
from rankmesh.llm.op4_simhash_gph import drop_near_duplicates
from rankmesh.llm.op8_piece_agenda import encode_documents
from rankmesh.llm.op10_line_templates import drop_recurring_lines

TOKENIZER = _tokenizer_assets.path("piece_bpe_32k.model")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Importance resampling with the labels of the folder; rejected documents go."""
    return keep_drawn(docs, table(spark, sf_dir, "labels"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines whose template recurs in other documents go, but for their first document."""
    return drop_recurring_lines(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Five-word shingles, similarity of 0.8 or more; one document of each group stays."""
    return drop_near_duplicates(docs, shingle=5, similar=0.8)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Blocks of the sources by target weights; a document stands once per pass over it."""
    return mixed_documents(docs, weights=(1, 2, 3), epochs=3)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded text, and the ids."""
    return encode_documents(docs, TOKENIZER, with_ids=True, cache_entries=50_000)


STAGES = [("quality", quality), ("line_dedup", line_dedup), ("near_dedup", near_dedup), ("mixing", mixing), ("encoding", encoding)]

#: Hash and sampling stages have no SQL form; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages one after another; what a stage keeps is written to the shared folder and read by the next."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
