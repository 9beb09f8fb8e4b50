"""What the training-data operators share: durable intermediate tables and connected components.

Intermediate results are written as Parquet below the shared folder (see ``rankmesh.sources.durable``), so that a lost executor never costs
more than a re-read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.sources.durable import snapshot as stash


def map_texts(rows: DataFrame, over, schema) -> DataFrame:
    """``rows.mapInArrow(over, schema)`` for rows that hold whole texts.

    Texts may be very long and workers live on between stages, so Arrow batches hold at most 1000 rows (10,000 by default), and a worker gives
    freed memory back when a task ends.
    """
    spark, key = rows.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > 1000 or int(spark.conf.get(key)) <= 0:
        spark.conf.set(key, "1000")

    def released(batches):
        try:
            yield from over(batches)
        finally:
            release_memory()

    return rows.mapInArrow(released, schema)


def release_memory() -> None:
    """Hand unused memory of this worker back to the system (where the C library can)."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def unit_noise(key: Column, seed: int) -> Column:
    """Uniform (0, 1) number that depends only on ``key`` and ``seed``."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit(seed), key), 11).cast("double")
    return (bits + F.lit(0.5)) / F.lit(float(1 << 53))


def hash_share(key: Column, wanted: Column | int, total: Column | int, seed: int = 9) -> Column:
    """True for about ``wanted`` of ``total`` rows, chosen by a hash of ``key``: one filter, no sort, nothing gathered."""
    at = F.pmod(F.xxhash64(F.lit(seed), key), F.lit(1 << 40)).cast("double") / F.lit(float(1 << 40))
    as_col = lambda x: F.lit(float(x)) if isinstance(x, int) else x.cast("double")
    return at * as_col(total) < as_col(wanted)


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of ``edges(a long, b long)``: returns ``(node, component)``, the smallest node reachable.

    Every round hooks each node to the smallest node of its neighbourhood, follows two hooks at once and
    renames the links, which at least halves paths and folds stars at once. The hooks of the rounds
    are composed backwards at the end, so that the (shrinking) hook tables and never the full node table take part.
    Only scalars reach the driver. Nodes without a link do not appear. Nulls and self-links are ignored.
    """
    hooks: list[DataFrame] = []
    live = edges.where("a is not null and b is not null and a <> b").select(
        F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")
    )
    live = stash(live.distinct(), "links")
    for _ in range(max_rounds):
        if live.isEmpty():
            break
        both = live.select("a", "b").unionAll(live.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hook = stash(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("up")), "hook")
        step = hook.select(F.col("node").alias("up"), F.col("up").alias("top"))
        hook = stash(hook.join(step, "up").select("node", F.col("top").alias("up")), "hook2")
        hooks.append(hook)
        left = hook.select(F.col("node").alias("a"), F.col("up").alias("x"))
        right = hook.select(F.col("node").alias("b"), F.col("up").alias("y"))
        moved = live.join(left, "a").join(right, "b").where("x <> y")
        live = stash(moved.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "links")
    else:
        raise RuntimeError("components did not settle")
    if not hooks:
        return live.select(F.col("a").alias("node"), F.col("b").alias("component"))
    out = hooks[-1].select("node", F.col("up").alias("component"))
    for hook in reversed(hooks[:-1]):
        later = out.select(F.col("node").alias("up"), F.col("component").alias("c"))
        out = hook.join(later, "up", "left").select("node", F.coalesce("c", "up").alias("component"))
    return stash(out, "components")
