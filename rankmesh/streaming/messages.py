"""Message-driven ranking: no pass barrier, every message makes its receiver recompute.

Messages are rows in a folder that a streaming query reads and that its sink writes: the query feeds itself until nobody has anything to say.
The state of a receiver holds the last share shown by each of its in-links as an absolute value, so a message that is delivered twice
changes nothing. Links are kept as state of their source as well, sent once in the opening messages.
"""

from __future__ import annotations

import time

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.operators.sync import DAMPING
from rankmesh.sources.durable import new_path

MESSAGE = "kind int, doc long, other long, value double"  # kind 0: out-link doc -> other; 1: share ``value`` shown to doc by other


def _on_messages(eps: float, d: float, initial: float):
    def update(key, frames, state):
        doc = int(key[0])
        rank, links, srcs, shares = state.get if state.exists else (initial, [], [], [])
        known = dict(zip(srcs, shares, strict=True))
        links = list(links)
        for f in frames:
            for kind, other, value in zip(f["kind"], f["other"], f["value"], strict=True):
                if kind == 0:
                    if other >= 0:
                        links.append(int(other))
                else:
                    known[int(other)] = float(value)
        new = (1 - d) + d * sum(known.values())
        moved = abs(new - rank) / max(abs(new), 1e-12)
        state.update((new if moved > eps else rank, links, list(known), list(known.values())))
        out = {"kind": [2], "doc": [doc], "other": [-1], "value": [new]}
        if moved > eps:
            for t in links:
                out["kind"].append(1)
                out["doc"].append(t)
                out["other"].append(doc)
                out["value"].append(new / len(links))
        yield pd.DataFrame(out)

    return update


def stream_rank(spark: SparkSession, edges: DataFrame, nodes: DataFrame, eps: float = 1e-3, d: float = DAMPING, initial_rank: float = 1.0, max_seconds: int = 1800) -> DataFrame:
    """Ranks from a self-feeding streaming query: ``ranks(doc, rank)``, the last value each document computed.

    The opening messages tell each document its out-links and the common starting value of its in-links. A query that is not quiet after ``max_seconds`` is an error.
    """
    root = new_path(spark, "messages")
    inbox, results = f"{root}/inbox", f"{root}/ranks"
    links = edges.select(F.lit(0).alias("kind"), F.col("src").alias("doc"), F.col("dst").alias("other"), F.lit(0.0).alias("value"))
    lone = nodes.select(F.lit(0).alias("kind"), "doc", F.lit(-1).cast("long").alias("other"), F.lit(0.0).alias("value"))
    opening = edges.select(F.lit(1).alias("kind"), F.col("dst").alias("doc"), F.col("src").alias("other"), (F.lit(float(initial_rank)) / F.col("out_n")).alias("value"))
    links.unionAll(lone).unionAll(opening).write.parquet(inbox)
    source = spark.readStream.schema(MESSAGE).option("latestFirst", "false").parquet(inbox)
    replies = source.groupBy("doc").applyInPandasWithState(_on_messages(eps, d, initial_rank), MESSAGE, "rank double, links array<long>, srcs array<long>, shares array<double>", "append", "NoTimeout")

    sent = [0]  # batches that had something to say

    def deliver(batch: DataFrame, batch_id: int) -> None:
        batch.persist()
        batch.where("kind = 2").select("doc", F.col("value").alias("rank"), F.lit(batch_id).alias("batch")).write.mode("overwrite").parquet(f"{results}/batch={batch_id}")
        said = batch.where("kind = 1")
        if not said.isEmpty():
            said.write.mode("append").parquet(inbox)
            sent[0] += 1
        batch.unpersist()

    query = replies.writeStream.outputMode("append").option("checkpointLocation", f"{root}/checkpoint").foreachBatch(deliver).start()
    try:
        ends, said = time.monotonic() + max_seconds, True
        while said:  # the folder has settled once a drained query has said nothing new
            before = sent[0]
            query.processAllAvailable()
            said = sent[0] != before
            if said and time.monotonic() > ends:
                raise RuntimeError(f"messages did not settle within {max_seconds} seconds")
    finally:
        query.stop()
    seen = spark.read.schema("doc long, rank double, batch int").parquet(results)
    return seen.groupBy("doc").agg(F.max_by("rank", "batch").alias("rank"))
