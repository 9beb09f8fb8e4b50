"""Synchronous solvers: the reference fixed point, its scaled form, and the normalised dominant vector."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from rankmesh.operators import onetask
from rankmesh.sources.durable import colocate, discard, new_path, snapshot

DAMPING = 0.85
#: Peers of a packed graph; synchronous passes do not depend on them.
PEERS = 500


def step_links(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """``(src, dst, w)`` for ``rank_step``: links with the share they carry, and one row of weight zero from each document to itself.

    The zero rows bring documents without in-links into the sum, so a pass names the ranks once and needs no outer join.
    """
    links = edges.select("src", "dst", (F.lit(1.0) / F.col("out_n")).alias("w"))
    return links.unionAll(nodes.select(F.col("doc").alias("src"), F.col("doc").alias("dst"), F.lit(0.0).alias("w")))


def rank_step(ranks: DataFrame, links: DataFrame, d: float = DAMPING, base: float | None = None) -> DataFrame:
    """One simultaneous pass over ``step_links``: every document sums the shares of its in-links. One join, one aggregate, one exchange."""
    base = 1.0 - d if base is None else base
    shares = ranks.join(links, ranks.doc == links.src).select(F.col("dst").alias("doc"), (F.col("rank") * F.col("w")).alias("share"))
    return shares.groupBy("doc").agg((F.lit(base) + F.lit(d) * F.sum("share")).alias("rank"))


def sync_rank(
    edges: DataFrame, nodes: DataFrame, d: float = DAMPING, tol: float = 0.0, max_passes: int = 20, initial_rank: float = 1.0,
    form: str = "standard", cut_every: int = 5, task_links: int = 0, packed_links: int = 0,
) -> DataFrame:
    """Fixed point of ``rank = (1-d) + d * sum(rank_in / out_n)`` (``form="scaled"``: the constant is ``(1-d)/d``).

    Passes are chained lazily and snapshotted every ``cut_every``, one job each; the plan grows by one join and one exchange a pass, and a snapshot goes
    once the next one stands. With ``tol > 0`` the same job observes the largest change of its last pass, the loop ends below ``tol``, and ``max_passes`` without
    that is an error. Returns ``ranks(doc, rank)``. Graphs of at most ``task_links`` links go through all passes in one task (without ``tol``),
    and of at most ``packed_links`` in one that reads them packed (see ``onetask.packed``).
    """
    base = {"standard": 1.0 - d, "scaled": (1.0 - d) / d}[form]
    if tol <= 0 and onetask.fits(edges, nodes, task_links):
        return snapshot(onetask.sync_passes(edges, nodes, max_passes, d, base, initial_rank, every=False).select("doc", "rank"), "rank")
    if tol <= 0 and onetask.fits(edges, nodes, packed_links):
        return snapshot(onetask.packed_sync(onetask.packed(edges, nodes, PEERS), max_passes, d, base, initial_rank, every=False).select("doc", "rank"), "rank")
    links = colocate(step_links(edges, nodes), "src")
    ranks, held, quiet = nodes.select("doc", F.lit(float(initial_rank)).alias("rank")), None, tol <= 0 or not max_passes
    for k in range(1, max_passes + 1):
        before, ranks = ranks, rank_step(ranks, links, d, base)
        if k % cut_every and k < max_passes:
            continue
        seen = Observation()
        if tol > 0:
            # the last pass carries the values before it through its own aggregate, as the zero rows hold them
            ranks = _step_with_change(before, links, d, base).observe(seen, F.max("change").alias("change")).select("doc", "rank")
        ranks = snapshot(ranks, "rank")
        discard(held)
        held = ranks
        if tol > 0 and (seen.get["change"] or 0.0) < tol:
            quiet = True
            break
    links.unpersist()
    if not quiet:
        raise RuntimeError(f"ranks did not settle within {max_passes} passes")
    return ranks


def _step_with_change(ranks: DataFrame, links: DataFrame, d: float, base: float) -> DataFrame:
    """``rank_step`` that also returns how far each rank moved."""
    own = F.col("src") == F.col("dst")
    shares = ranks.join(links, ranks.doc == links.src).select(F.col("dst").alias("doc"), (F.col("rank") * F.col("w")).alias("share"), F.when(own, F.col("rank")).alias("old"))
    new = shares.groupBy("doc").agg((F.lit(base) + F.lit(d) * F.sum("share")).alias("rank"), F.max("old").alias("old"))
    return new.select("doc", "rank", F.abs(F.col("rank") - F.col("old")).alias("change"))


def rank_history(edges: DataFrame, nodes: DataFrame, passes: int, d: float = DAMPING, initial_rank: float = 1.0, task_links: int = 0, packed_links: int = 0, beside: DataFrame | None = None) -> DataFrame:
    """``(pass, doc, rank)`` for passes 0 .. ``passes``: one snapshot folder per pass, read as one partitioned table.

    Graphs of at most ``task_links`` links go through all passes in one task. On larger ones of at most ``packed_links`` nothing is written: a task makes the rows as they are
    read, and with ``beside(doc, rank)`` each row has that rank too, as ``exact`` (documents without one are left out), which spares a join of all passes.
    """
    spark = edges.sparkSession
    if onetask.fits(edges, nodes, task_links):
        return snapshot(onetask.sync_passes(edges, nodes, passes, d, 1.0 - d, initial_rank, every=True), "history")
    if onetask.fits(edges, nodes, packed_links):
        return onetask.packed_sync(onetask.packed(edges, nodes, PEERS), passes, d, 1.0 - d, initial_rank, True, beside)
    links = colocate(step_links(edges, nodes), "src")
    root = new_path(spark, "history")
    ranks = nodes.select("doc", F.lit(float(initial_rank)).alias("rank"))
    for k in range(passes + 1):
        ranks.write.parquet(f"{root}/pass={k}")
        ranks = rank_step(spark.read.schema(ranks.schema).parquet(f"{root}/pass={k}"), links, d)
    links.unpersist()
    return spark.read.parquet(root).select("pass", "doc", "rank")


def power_iteration(edges: DataFrame, nodes: DataFrame, d: float = DAMPING, passes: int = 20, cut_every: int = 4) -> DataFrame:
    """Dominant vector, normalised to sum 1: the lost mass of documents without out-links is given to all in equal parts.

    Without such documents it equals the reference fixed point divided by the number of documents.
    """
    n = nodes.count()
    links = colocate(step_links(edges, nodes), "src")
    ranks, held = nodes.select("doc", F.lit(1.0 / max(1, n)).alias("rank")), None
    for k in range(1, passes + 1):
        ranks = rank_step(ranks, links, d, (1.0 - d) / max(1, n))
        if k % cut_every == 0 or k == passes:
            seen = Observation()
            ranks = snapshot(ranks.observe(seen, F.sum("rank").alias("total")), "power")
            discard(held)
            held, total = ranks, seen.get["total"] or 1.0
            ranks = ranks.select("doc", (F.col("rank") / F.lit(total)).alias("rank"))
    links.unpersist()
    return ranks


def rank_mass(ranks: DataFrame, edges: DataFrame, d: float = DAMPING) -> DataFrame:
    """Both sides of the mass identity: ``sum(rank)`` and ``(1-d) n + d * sum(rank of documents with out-links)``."""
    linked = ranks.join(edges.select(F.col("src").alias("doc")).distinct(), "doc", "left_semi")
    left = ranks.agg(F.sum("rank").alias("mass"), F.count("*").alias("n"))
    right = linked.agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("sent"))
    return left.join(F.broadcast(right)).select("n", "mass", (F.lit(1 - d) * F.col("n") + F.lit(d) * F.col("sent")).alias("due"))
