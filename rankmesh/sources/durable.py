"""Durable snapshots: iterative methods write their state once per pass and read it back.

The folder is the one the cluster names in ``spark.checkpoint.dir`` (shared by driver and executors); only where that is unset, as in
local tests, a folder of our own is used. A snapshot cuts the lineage, so a lost executor costs a re-read and never a replay of all passes.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("spark.checkpoint.dir must name a shared folder on a cluster")
    if not _OWN:
        _OWN.append(tempfile.mkdtemp(prefix="rankmesh-"))
    return _OWN[0]


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def snapshot(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once and read it back; ``discard`` deletes it again."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.snapshot_path = path
    return out


def discard(df: DataFrame | None) -> None:
    """Delete the folder of a snapshot that nothing reads any more."""
    if df is not None:
        delete_folders(df.sparkSession, [df.snapshot_path])


def delete_folders(spark: SparkSession, paths: list[str]) -> None:
    for p in paths:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def colocate(df: DataFrame, *keys: str) -> DataFrame:
    """Partition by ``keys`` once and keep the rows: every later join on the keys reads them in place."""
    width = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(width, *keys).persist()
