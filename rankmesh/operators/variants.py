"""Further ways to the same ranks: blocks per peer, random surfers, replicas, and routed messages."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import unit
from rankmesh.operators import onetask
from rankmesh.operators.chaotic import with_peers
from rankmesh.operators.sync import DAMPING
from rankmesh.sources.durable import colocate, discard, new_path, snapshot


def _solve_inside(d: float, inner_eps: float, max_inner: int):
    """Arrow group function: settle the ranks of one peer while what comes from other peers is held fixed."""

    def over(table: pa.Table) -> pa.Table:
        kind = table["kind"].to_numpy(zero_copy_only=False)
        doc, other, value = (table[c].to_numpy(zero_copy_only=False) for c in ("doc", "other", "value"))
        own = kind == 0
        ids, rank = doc[own], value[own].copy()
        order = np.argsort(ids)
        ids, rank = ids[order], rank[order]
        at = lambda x: np.searchsorted(ids, x)
        outside = np.zeros(len(ids))
        np.add.at(outside, at(doc[kind == 1]), value[kind == 1])
        dst, src, w = at(doc[kind == 2]), at(other[kind == 2]), value[kind == 2]
        for _ in range(max_inner):
            new = (1 - d) + d * (outside + np.bincount(dst, rank[src] * w, len(ids)))
            change = np.abs(new - rank) / np.maximum(np.abs(new), 1e-12)
            rank = new
            if change.max(initial=0.0) <= inner_eps:
                break
        return pa.table({"doc": ids, "rank": rank})

    return over


def block_rank(edges: DataFrame, nodes: DataFrame, placement: DataFrame, d: float = DAMPING, inner_eps: float = 1e-6, outer_eps: float = 1e-6, max_outer: int = 500, max_inner: int = 200, initial_rank: float = 1.0, task_links: int = 0) -> tuple[DataFrame, int]:
    """Peers solve their own documents until quiet, then exchange shares. Returns ``(ranks, outer passes)``.

    A peer's own links are one group, so a peer must fit into a task: placement bounds the group (a host's pages, a hash bucket). Graphs of at most
    ``task_links`` links go through all exchanges in one task.
    """
    if onetask.fits(edges, nodes, task_links):
        home = placement.join(nodes, "doc", "left_semi").select("doc", "peer")
        ranks = snapshot(onetask.block_passes(edges, home, d, inner_eps, outer_eps, max_outer, max_inner, initial_rank), "block")
        outer = ranks.agg(F.max("exchanges")).first()[0]
        if outer == 0:
            raise RuntimeError(f"blocks did not settle within {max_outer} exchanges")
        return ranks.select("doc", "rank"), outer or 1
    e = with_peers(edges, placement=placement)
    inside = colocate(e.where("src_peer = dst_peer").select(F.col("dst_peer").alias("peer"), F.lit(2).alias("kind"), F.col("dst").alias("doc"), F.col("src").alias("other"), (1.0 / F.col("out_n")).alias("value")), "peer")
    across = colocate(e.where("src_peer <> dst_peer").select("src", "dst", F.col("dst_peer").alias("peer"), "out_n"), "src")
    home = placement.join(nodes, "doc", "left_semi").select("doc", "peer")
    ranks = snapshot(home.withColumn("rank", F.lit(float(initial_rank))), "block")
    for outer in range(1, max_outer + 1):
        seen = Observation()
        own = ranks.select("peer", F.lit(0).alias("kind"), "doc", F.lit(0).cast("long").alias("other"), F.col("rank").alias("value"))
        shares = ranks.select(F.col("doc").alias("src"), "rank").join(across, "src").groupBy("peer", F.col("dst").alias("doc")).agg(F.sum(F.col("rank") / F.col("out_n")).alias("value"))
        came = shares.select("peer", F.lit(1).alias("kind"), "doc", F.lit(0).cast("long").alias("other"), "value")
        solved = own.unionAll(came).unionAll(inside.select("peer", "kind", "doc", "other", "value")).groupBy("peer").applyInArrow(_solve_inside(d, inner_eps, max_inner), "doc long, rank double")
        step = solved.join(ranks.select("doc", "peer", F.col("rank").alias("old")), "doc").observe(seen, F.max(F.abs(F.col("rank") - F.col("old")) / F.greatest(F.abs("rank"), F.lit(1e-12))).alias("err"))
        before, ranks = ranks, snapshot(step.select("doc", "peer", "rank"), "block")
        discard(before)
        if (seen.get["err"] or 0.0) <= outer_eps:
            break
    else:
        raise RuntimeError(f"blocks did not settle within {max_outer} exchanges")
    inside.unpersist()
    across.unpersist()
    return ranks.select("doc", "rank"), outer


def surfer_rank(edges: DataFrame, nodes: DataFrame, walks: int = 20, d: float = DAMPING, seed: int = 1, max_steps: int = 1000) -> DataFrame:
    """Monte-Carlo estimate: ``walks`` surfers start at every document and go on with chance ``d``; visits times ``(1-d) / walks`` estimate the rank.

    Moves are hashes of (seed, step, start, walk), joined on (document, slot) of a numbered out-link list. Each step is a folder of its own that
    holds the surfers still on their way; all walks end, or ``max_steps`` is an error.
    """
    spark = edges.sparkSession
    numbered = edges.select("src", "dst", "out_n", (F.row_number().over(Window.partitionBy("src").orderBy("dst")) - 1).alias("slot"))
    numbered = colocate(numbered, "src", "slot")
    counts = edges.select("src", "out_n").distinct().persist()
    root = new_path(spark, "walk")
    at = nodes.select(F.col("doc").alias("start"), F.explode(F.sequence(F.lit(1), F.lit(walks))).alias("walk")).withColumn("doc", F.col("start"))
    at.write.parquet(f"{root}/step=0")
    for k in range(1, max_steps + 1):
        at = spark.read.schema(at.schema).parquet(f"{root}/step={k - 1}")
        draw = lambda tag, k=k: unit(F.concat_ws("/", F.lit(f"{seed}{tag}{k}"), F.col("start").cast("string"), F.col("walk").cast("string")))
        go = at.where(draw("go") < d).join(counts, F.col("doc") == F.col("src")).drop("src")
        go = go.withColumn("slot", F.floor(draw("to") * F.col("out_n")).cast("int")).select("start", "walk", F.col("doc").alias("src"), "slot")
        seen = Observation()
        at = go.join(numbered, ["src", "slot"]).select("start", "walk", F.col("dst").alias("doc")).observe(seen, F.count("*").alias("n"))
        at.write.parquet(f"{root}/step={k}")
        if not seen.get["n"]:
            break
    else:
        raise RuntimeError(f"surfers still move after {max_steps} steps")
    numbered.unpersist()
    counts.unpersist()
    total = spark.read.parquet(root).groupBy("doc").agg(F.count("*").alias("n"))
    return nodes.join(total, "doc", "left").select("doc", (F.coalesce("n", F.lit(0)) * F.lit((1 - d) / walks)).alias("rank"))


def copies_of(documents: DataFrame) -> DataFrame:
    """Exact copies by text digest: ``(doc_id, copy_of)``; the smallest id is the source and is not listed."""
    keyed = documents.where("text is not null").select("doc_id", F.md5("text").alias("digest"))
    source = keyed.groupBy("digest").agg(F.min("doc_id").alias("copy_of"))
    return keyed.join(source, "digest").where("doc_id <> copy_of").select("doc_id", "copy_of")


def copy_ranks(ranks: DataFrame, replicas: DataFrame) -> DataFrame:
    """Each copy carries the rank of its source: ``(doc_id, copy_of, rank)``."""
    return replicas.join(ranks.select(F.col("doc").alias("copy_of"), "rank"), "copy_of").select("doc_id", "copy_of", "rank")


def route_cost(edges: DataFrame, sends: DataFrame, peers: int, cached: bool) -> DataFrame:
    """Hops of all messages: ``sends(doc, times)`` says how often a document sent.

    Without a cache each message is routed in about half the log of the number of peers; with one only the first message of a (source peer,
    document) pair is routed, the others go straight.
    """
    routed = float(np.ceil(np.log2(max(2, peers)) / 2))
    pairs = edges.where("src_peer <> dst_peer").join(sends, edges.src == sends.doc).groupBy("src_peer", "dst").agg(F.sum("times").alias("n"))
    hops = (F.lit(routed) + F.col("n") - 1) if cached else F.col("n") * F.lit(routed)
    return pairs.agg(F.sum("n").alias("messages"), F.sum(hops).alias("hops"))
