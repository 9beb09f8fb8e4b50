"""Readers and writers: schema-checked tables, edge lists in several formats, bucketed rank tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
RANK_SCHEMA = T.StructType([T.StructField("doc", T.LongType()), T.StructField("rank", T.DoubleType())])
EXPECTED = {
    "documents": {"doc_id": "bigint", "text": "string", "lang": "string", "source": "string", "n_chars": "bigint"},
    "pages": {"page_id": "bigint", "url": "string", "html": "string"},
    "embeddings": {"vec_id": "bigint", "embedding": "array<float>", "label": "int"},
    "labels": {"doc_id": "bigint", "quality": "int", "toxic": "int"},
}


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of ``folder``, with its columns checked where they are known."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    have = dict(df.dtypes)
    wrong = {c: (have.get(c), t) for c, t in EXPECTED.get(name, {}).items() if have.get(c) != t}
    if wrong:
        raise ValueError(f"{name}: unexpected columns {wrong}")
    return df


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """An edge list ``(src, dst)`` stored as parquet, orc, json, csv (with header) or text (two numbers a line)."""
    if fmt == "text":
        return spark.read.text(path).selectExpr("cast(split(trim(value), '\\\\s+')[0] as bigint) src", "cast(split(trim(value), '\\\\s+')[1] as bigint) dst")
    reader = spark.read.schema(EDGE_SCHEMA)
    return reader.csv(path, header=True) if fmt == "csv" else reader.format(fmt).load(path)


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    rows = edges.select("src", "dst")
    if fmt == "text":
        rows.selectExpr("concat_ws(' ', src, dst) value").write.mode("overwrite").text(path)
    elif fmt == "csv":
        rows.write.mode("overwrite").csv(path, header=True)
    else:
        rows.write.mode("overwrite").format(fmt).save(path)


def write_ranks(ranks: DataFrame, name: str, buckets: int = 64) -> None:
    """Save ranks as a table bucketed and sorted by document, so joins on ``doc`` need no shuffle."""
    ranks.write.mode("overwrite").bucketBy(buckets, "doc").sortBy("doc").format("parquet").saveAsTable(name)
