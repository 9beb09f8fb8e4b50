"""Multi-word AND search: ship everything, forward the best share, Bloom filters, vectors mixed with rank.

All queries of a workload run in one plan: per step the surviving documents meet the postings of the next term. A step moves only
what was forwarded, which is the traffic that is measured.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import cosine
from rankmesh.sources.durable import snapshot


def arity(queries: DataFrame) -> int:
    return queries.agg(F.max(F.size("terms"))).first()[0] or 0


def _lists(queries: DataFrame, postings: DataFrame, step: int) -> DataFrame:
    """Postings of the ``step``-th term of each query (queries are a bounded workload and are broadcast)."""
    wanted = queries.select("qid", F.get("terms", F.lit(step)).alias("term")).where("term is not null")
    return postings.join(F.broadcast(wanted), "term").select("qid", "doc", "rank")


def keep_count(n: Column, fraction: float, floor_hits: int) -> Column:
    """How many of ``n`` hits go on: the share rounded up, or all of them if that is below the floor."""
    share = F.ceil(n * F.lit(float(fraction)) - F.lit(1e-9))
    return F.when(share < floor_hits, n).otherwise(share)


def trim(hits: DataFrame, fraction: float, floor_hits: int = 20) -> DataFrame:
    """The best hits of each query, by rank and then id."""
    order = Window.partitionBy("qid").orderBy(F.desc("rank"), "doc")
    n = hits.groupBy("qid").agg(F.count("*").alias("n"))
    return hits.withColumn("pos", F.row_number().over(order)).join(F.broadcast(n), "qid").where(F.col("pos") <= keep_count(F.col("n"), fraction, floor_hits)).drop("n")


def _run(queries: DataFrame, postings: DataFrame, fraction: float | None, floor_hits: int, trim_final: bool) -> tuple[DataFrame, DataFrame]:
    steps, spark = arity(queries), queries.sparkSession
    lengths = queries.select("qid", F.size("terms").alias("size"))
    had, sent, hits = [], [], None
    for k in range(steps):
        now = _lists(queries, postings, k)
        hits = now if hits is None else _meet(hits, now, lengths, k)
        hits = snapshot(hits, "hits")
        had.append(hits.groupBy("qid").agg(F.count("*").alias("n")).select("qid", F.lit(k + 1).alias("step"), F.col("n").alias("had")))
        if fraction is not None:
            cut = trim(hits.select("qid", "doc", "rank"), fraction, floor_hits).select("qid", "doc", "rank")
            # a query that has ended is not trimmed again, and without ``trim_final`` its last list goes out whole
            whole = lengths.where(F.col("size") <= (k if trim_final else k + 1)).select("qid")
            cut = cut.join(F.broadcast(whole), "qid", "left_anti").unionAll(hits.select("qid", "doc", "rank").join(F.broadcast(whole), "qid", "left_semi"))
            hits = snapshot(cut, "hits")
        sent.append(hits.groupBy("qid").agg(F.count("*").alias("n")).select("qid", F.lit(k + 1).alias("step"), F.col("n").alias("sent")))
    if hits is None:
        empty = queries.select("qid").limit(0)
        return empty.selectExpr("qid", "0 pos", "cast(0 as bigint) doc", "0D rank"), empty.selectExpr("qid", "0 step", "0L had", "0L sent")
    hop = spark.createDataFrame([(k + 1,) for k in range(steps)], "step int")
    grid = lengths.join(F.broadcast(hop), F.col("step") <= F.col("size")).select("qid", "step")
    union = lambda xs: xs[0] if len(xs) == 1 else union([xs[0].unionAll(xs[1]), *xs[2:]])
    hops = grid.join(union(had), ["qid", "step"], "left").join(union(sent), ["qid", "step"], "left").fillna(0, ["had", "sent"])
    order = Window.partitionBy("qid").orderBy(F.desc("rank"), "doc")
    return hits.select("qid", F.row_number().over(order).alias("pos"), "doc", "rank"), hops


def _meet(hits: DataFrame, now: DataFrame, lengths: DataFrame, k: int) -> DataFrame:
    """Intersect the forwarded hits with the next list; shorter queries keep theirs."""
    met = hits.join(now.select("qid", "doc"), ["qid", "doc"], "left_semi")
    done = hits.join(F.broadcast(lengths.where(F.col("size") <= k).select("qid")), "qid", "left_semi")
    return met.unionByName(done)


def full_transfer_search(queries: DataFrame, postings: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Baseline: all ids travel at each hop and to the user. Returns ``hits(qid, pos, doc, rank)`` and ``hops(qid, step, had, sent)``."""
    return _run(queries, postings, None, 0, False)


def incremental_search(queries: DataFrame, postings: DataFrame, fraction: float, floor_hits: int = 20, trim_final: bool = True, term_order: str = "given") -> tuple[DataFrame, DataFrame]:
    """Forward only the best share from term to term. ``term_order="rarest"`` visits the terms by ascending list length."""
    if term_order == "rarest":
        queries = rarest_first(queries, postings)
    return _run(queries, postings, fraction, floor_hits, trim_final)


def rarest_first(queries: DataFrame, postings: DataFrame) -> DataFrame:
    words = queries.select("qid", F.explode("terms").alias("term"))
    df = postings.join(F.broadcast(words.select("term").distinct()), "term", "left_semi").groupBy("term").agg(F.count("*").alias("df"))
    ranked = words.join(df, "term", "left").select("qid", F.struct(F.coalesce("df", F.lit(0)).alias("df"), "term").alias("t"))
    return ranked.groupBy("qid").agg(F.transform(F.sort_array(F.collect_list("t")), lambda t: t["term"]).alias("terms"))


def ranked_search(queries: DataFrame, postings: DataFrame, k: int) -> DataFrame:
    """The ``k`` best of the exact intersection."""
    hits, _ = full_transfer_search(queries, postings)
    return hits.where(F.col("pos") <= k)


def next_batch(hits: DataFrame, after_rank: float, after_doc: int, n: int) -> DataFrame:
    """Continuation by key: the next ``n`` hits of a ranked list behind ``(rank, doc)``."""
    behind = (F.col("rank") < after_rank) | ((F.col("rank") == after_rank) & (F.col("doc") > after_doc))
    return hits.where(behind).orderBy(F.desc("rank"), "doc").limit(n)


def traffic(hops: DataFrame) -> DataFrame:
    """Ids that travel per query: between owners and to the user."""
    return hops.groupBy("qid").agg(F.sum("sent").alias("ids"))


def traffic_reduction(base_hops: DataFrame, hops: DataFrame) -> DataFrame:
    """``(qid, base, ids, ratio)``."""
    b = traffic(base_hops).select("qid", F.col("ids").alias("base"))
    return b.join(traffic(hops), "qid").where("ids > 0").select("qid", "base", "ids", (F.col("base") / F.col("ids")).alias("ratio"))


def bloom_search(queries: DataFrame, postings: DataFrame, fpp: float = 0.01, fraction: float | None = None, floor_hits: int = 20) -> tuple[DataFrame, DataFrame]:
    """Two-step AND with Bloom filters in place of id lists.

    The owner of the first term sends a filter of its (trimmed) list; the owner of the next term returns its candidates that pass, and a recheck join removes the
    false ones. Further terms repeat that. Returns exact ``hits(qid, doc, rank)`` and ``cost(qid, step, bits, candidates, false_positives)``.
    A filter is a set of bit positions in long form (one row per set bit), so no row ever holds a whole filter.
    """
    steps = arity(queries)
    hashes = max(1, round(-math.log2(fpp)))
    hits, cost = _lists(queries, postings, 0), None
    for k in range(1, steps):
        if fraction is not None:
            hits = trim(hits.select("qid", "doc", "rank"), fraction, floor_hits).select("qid", "doc", "rank")
        hits = snapshot(hits, "hits")
        size = hits.groupBy("qid").agg(F.count("*").alias("n")).withColumn("bits", F.greatest(F.lit(64), F.ceil(F.col("n") * F.lit(-math.log(fpp) / math.log(2) ** 2))).cast("long"))
        size = F.broadcast(size)
        spots = lambda: F.explode(F.array_distinct(F.array(*[F.pmod(F.xxhash64(F.lit(h), "doc"), F.col("bits")) for h in range(hashes)])))
        filled = hits.join(size, "qid").select("qid", spots().alias("bit")).distinct()
        now = _lists(queries, postings, k).join(size, "qid")
        need = now.select("qid", "doc", "rank", "bits", F.size(F.array_distinct(F.array(*[F.pmod(F.xxhash64(F.lit(h), "doc"), F.col("bits")) for h in range(hashes)]))).alias("need"), spots().alias("bit"))
        rest = snapshot(hits.join(F.broadcast(queries.where(F.size("terms") <= k).select("qid")), "qid", "left_semi").select("qid", "doc", "rank"), "rest")  # shorter queries are done
        passed = need.join(filled, ["qid", "bit"], "left_semi").groupBy("qid", "doc", "rank", "bits", "need").agg(F.count("*").alias("got")).where("got = need")
        passed = snapshot(passed.select("qid", "doc", "rank", "bits"), "candidates")
        true = passed.join(hits.select("qid", "doc"), ["qid", "doc"], "left_semi").select("qid", "doc", "rank")
        step = passed.groupBy("qid").agg(F.max("bits").alias("bits"), F.count("*").alias("candidates")).join(true.groupBy("qid").agg(F.count("*").alias("t")), "qid", "left")
        step = step.select("qid", F.lit(k).alias("step"), "bits", "candidates", (F.col("candidates") - F.coalesce("t", F.lit(0))).alias("false_positives"))
        cost = step if cost is None else cost.unionAll(step)
        hits = true.unionAll(rest)
    return hits, cost


def blended_search(asked: DataFrame, vectors: DataFrame, ranks: DataFrame, alpha: float, k: int) -> DataFrame:
    """``alpha * cosine + (1 - alpha) * rank / max(rank)``, the best ``k`` for each of a bounded set of query vectors ``asked(qid, v)``."""
    top = ranks.agg(F.max("rank").alias("top"))
    docs = vectors.join(ranks, "doc").join(F.broadcast(top)).select("doc", "v", (F.col("rank") / F.col("top")).alias("r"))
    scored = docs.join(F.broadcast(asked.select("qid", F.col("v").alias("q")))).select("qid", "doc", (F.lit(alpha) * cosine(F.col("q"), F.col("v")) + F.lit(1.0 - alpha) * F.col("r")).alias("score"))
    order = Window.partitionBy("qid").orderBy(F.desc("score"), "doc")
    return scored.withColumn("pos", F.row_number().over(order)).where(F.col("pos") <= k).select("qid", "pos", "doc", "score")


def routed_vector_search(asked: DataFrame, vectors: DataFrame, ranks: DataFrame, placement: DataFrame, alpha: float, k: int, hops: int = 2, fanout: int = 2, neighbours: int = 4) -> tuple[DataFrame, DataFrame]:
    """Forwarding: a query goes from its first peer to the ``fanout`` closest known neighbours, for ``hops`` hops, and only visited peers answer.

    Peers are known by the mean of their vectors; a peer knows the ``neighbours`` peers that follow it on the ring of peer numbers. Returns hits and ``visited(qid, peer, hop)``.
    """
    placed = vectors.join(placement, "doc")
    dims = placed.select("peer", F.posexplode("v").alias("i", "x")).groupBy("peer", "i").agg(F.avg("x").alias("x"))
    centre = dims.groupBy("peer").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "x"))), lambda s: s["x"]).alias("c")).persist()
    n = centre.count()
    visited = asked.select("qid", F.col("v").alias("q"), F.pmod(F.col("qid"), F.lit(n)).cast("int").alias("peer"), F.lit(0).alias("hop"))
    frontier = visited
    for h in range(1, hops + 1):
        known = frontier.select("qid", "q", F.explode(F.transform(F.sequence(F.lit(1), F.lit(neighbours)), lambda s: F.pmod(F.col("peer") + s * s, F.lit(n)).cast("int"))).alias("peer")).distinct()
        known = known.join(visited.select("qid", "peer"), ["qid", "peer"], "left_anti").join(F.broadcast(centre), "peer")
        order = Window.partitionBy("qid").orderBy(F.desc(cosine(F.col("q"), F.col("c"))), "peer")
        frontier = snapshot(known.withColumn("k", F.row_number().over(order)).where(F.col("k") <= fanout).select("qid", "q", "peer", F.lit(h).alias("hop")), "frontier")
        visited = visited.unionAll(frontier)
    top = ranks.agg(F.max("rank").alias("top"))
    local = placed.join(ranks, "doc").join(F.broadcast(top)).join(F.broadcast(visited.select("qid", "q", "peer")), "peer")
    score = F.lit(alpha) * cosine(F.col("q"), F.col("v")) + F.lit(1.0 - alpha) * F.col("rank") / F.col("top")
    order = Window.partitionBy("qid").orderBy(F.desc("score"), "doc")
    hits = local.select("qid", "doc", score.alias("score")).withColumn("pos", F.row_number().over(order)).where(F.col("pos") <= k).select("qid", "pos", "doc", "score")
    return hits, visited.select("qid", "peer", "hop")
