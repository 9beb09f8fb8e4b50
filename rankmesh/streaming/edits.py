"""The edit log as a stream: parsing, windows, sessions, re-sent and late edits, and batches of edits applied to ranks.

Each function takes a (streaming or batch) DataFrame of events, so the same plan serves both. ``run_to_table`` drains what is there and
returns what the sink holds.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.sources.durable import new_path

# Which edit each event type stands for.
OPS = {"signup": "insert", "view": "link", "click": "link", "error": "delete", "purchase": "join"}
PROPS = "k int"


def read_stream(spark: SparkSession, folder: str, name: str = "events") -> DataFrame:
    """A table of ``folder`` as a stream of files."""
    schema = spark.read.parquet(f"{folder}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(f"{folder}/{name}.parquet*")


def parse_edits(events: DataFrame) -> DataFrame:
    """``(edit_id, ts, op, doc, target)``; the target is the key of a link edit."""
    op = F.coalesce(*[F.when(F.col("event_type") == k, F.lit(v)) for k, v in OPS.items()], F.lit("other"))
    target = F.when(op == "link", F.from_json("props", PROPS)["k"].cast("long"))
    return events.select(F.col("event_id").alias("edit_id"), F.col("ts").cast("timestamp").alias("ts"), op.alias("op"), F.col("user_id").cast("long").alias("doc"), target.alias("target"))


def tumbling(edits: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return edits.withWatermark("ts", late).groupBy(F.window("ts", width), "op").agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "op", "n")


def sliding(edits: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return edits.withWatermark("ts", late).groupBy(F.window("ts", width, step), "op").agg(F.count("*").alias("n")).select(F.col("window.start").alias("window_start"), "op", "n")


def sessions(edits: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return edits.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "doc").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("session_start"), "doc", "n")


def deduplicated(edits: DataFrame, late: str = "1 day") -> DataFrame:
    """Edits once each, though their messages may be sent again within the watermark."""
    return edits.withWatermark("ts", late).dropDuplicatesWithinWatermark(["edit_id"])


def with_ranks(edits: DataFrame, ranks: DataFrame) -> DataFrame:
    """Stream-static join: each edit with the present rank of its document."""
    return edits.join(ranks, "doc", "left")


def delete_then_insert(edits: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Interval join of two streams: an insert that follows a delete of the same document within the interval."""
    d = edits.where("op = 'delete'").select(F.col("edit_id").alias("del"), F.col("doc").alias("d_doc"), F.col("ts").alias("d_ts")).withWatermark("d_ts", late)
    i = edits.where("op = 'insert'").select(F.col("edit_id").alias("ins"), F.col("doc").alias("i_doc"), F.col("ts").alias("i_ts")).withWatermark("i_ts", late)
    return d.join(i, F.expr(f"d_doc = i_doc and i_ts >= d_ts and i_ts <= d_ts + interval {within}")).select("del", "ins")


def run_to_table(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """Drain a stream and read the sink back. ``complete`` results replace the table with each batch, others are appended per batch id."""
    spark = stream.sparkSession
    root = new_path(spark, f"stream-{tag}")

    def keep(batch: DataFrame, batch_id: int) -> None:
        where = f"{root}/data" if mode == "complete" else f"{root}/data/batch={batch_id}"  # a replayed batch overwrites itself
        batch.write.mode("overwrite").parquet(where)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/data") if mode == "complete" else spark.read.schema(stream.schema).option("recursiveFileLookup", "true").parquet(f"{root}/data")


def apply_in_batches(stream: DataFrame, tag: str, apply: Callable[[DataFrame, int], None]) -> None:
    """Hand each micro-batch of edits to ``apply`` (insert and delete cascades on a rank snapshot), once per batch id."""
    root = new_path(stream.sparkSession, f"edits-{tag}")
    query = stream.writeStream.option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).foreachBatch(apply).start()
    query.awaitTermination()
