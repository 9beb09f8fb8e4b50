"""Exact top-k inner-product search with the threshold algorithm over sorted per-dimension lists.

The candidates are dealt into blocks of bounded size. In a block each dimension has a list of its rows sorted by
component. A query descends the lists together (from the top where its component is positive, from the bottom where it is
negative) in growing strides; rows met for the first time are scored whole. The bound is the score of a made-up row that holds the component
last read from each list; the search of a block ends as soon as the bound cannot beat the k-th best score found so far.
Queries meet every block (block by block, nothing is broadcast); the best of the blocks are merged by score and id.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankmesh.llm.common import stash
from rankmesh.llm.vectors import finite, matrix


LONG = np.iinfo(np.int64)


def magnitude(x: np.ndarray) -> int:
    return max(abs(int(x.min())), abs(int(x.max()))) if x.size else 0


def as_long(score: np.ndarray) -> np.ndarray:
    """Scores as longs; those beyond the range are cut to it."""
    if score.dtype == object:
        return np.array([min(max(int(v), LONG.min), LONG.max) for v in score], np.int64)
    return score.astype(np.int64)


class Lists:
    """Sorted lists of one block of integer vectors."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, queries_max: int):
        # scores are integers: single precision is exact while their largest intermediate value stays below 2**24
        largest = magnitude(x) * queries_max * x.shape[1]
        self.kind = np.float32 if largest < 1 << 24 else np.float64 if largest < 1 << 53 else np.object_
        order = np.argsort(ids, kind="stable")
        self.ids, self.x = ids[order], x[order]
        self.rows = np.ascontiguousarray(self.x.astype(self.kind))
        self.order = np.argsort(self.x, axis=0, kind="stable").T.copy()

    def top(self, q: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray, int]:
        """``(scores, ids, depth)`` of the best ``k`` rows without the query's own, ties to the smaller id."""
        n = len(self.ids)
        dims = np.flatnonzero(q)
        vec = q.astype(self.kind)
        seen = np.zeros(n, bool)
        best_s, best_r = np.zeros(0, np.int64), np.zeros(0, np.int64)
        lo, hi = 0, min(n, 32)
        up = q[dims] > 0
        while True:
            if not len(dims):
                seen[:] = False
                fresh = np.arange(n)
            else:
                touched = np.zeros(n, bool)
                touched[self.order[dims[~up], lo:hi].ravel()] = True
                touched[self.order[dims[up], n - hi : n - lo].ravel()] = True
                fresh = np.flatnonzero(touched & ~seen)
                seen |= touched
            if len(fresh):
                score = (self.rows @ vec)[fresh] if len(fresh) * 3 > n else self.rows[fresh] @ vec
                keep = self.ids[fresh] != own
                s, r = np.concatenate([best_s, as_long(score[keep])]), np.concatenate([best_r, fresh[keep]])
                if len(s) > k:
                    kth = np.partition(s, len(s) - k)[len(s) - k]
                    near = np.flatnonzero(s >= kth)
                    near = near[np.lexsort((r[near], -s[near]))][:k]
                    s, r = s[near], r[near]
                best_s, best_r = s, r
            if hi >= n or not len(dims) or seen.all():
                break
            edge = np.where(up, self.x[self.order[dims, n - hi], dims], self.x[self.order[dims, hi - 1], dims])
            bound = sum(int(a) * int(b) for a, b in zip(q[dims], edge, strict=True))
            if len(best_s) >= k and best_s.min() > bound:
                break
            lo, hi = hi, min(n, hi * 4)
        order = np.lexsort((best_r, -best_s))[:k]
        return best_s[order], self.ids[best_r[order]], hi


def search_block(k: int):
    """Arrow group function: rows of one candidate block and one query block."""

    def over(table: pa.Table) -> pa.Table:
        ids, x = table["vec_id"].to_numpy(), matrix(table["v"], np.int64)
        asks = table["ask"].to_numpy(zero_copy_only=False).astype(bool)
        out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        if asks.any() and not asks.all():
            lists = Lists(ids[~asks], x[~asks], magnitude(x[asks]))
            for own, q in zip(ids[asks], x[asks], strict=True):
                s, i, _ = lists.top(q, own, k)
                out.append((np.full(len(s), own), i, s))
        cols = [np.concatenate([np.zeros(0, np.int64), *[o[c] for o in out]]).astype(np.int64) for c in range(3)]
        return pa.table({"query_id": cols[0], "vec_id": cols[1], "score": cols[2]})

    return over


def top_k(vectors: DataFrame, k: int = 5, every: int = 50, scale: int = 256, block: int = 16384, query_block: int = 512) -> DataFrame:
    """The ``k`` best rows for each query (rows whose id is divisible by ``every``), by integer inner product.

    Returns ``query_id long, rank int, vec_id long, score long``. Vectors that are null, empty or hold null or non-finite components, and null ids,
    take no part. Equal rows of one id count once; a query is never its own candidate. Vectors of another length than the
    query's are no candidates. Fewer candidates than ``k``: all of them. Equal scores: smaller id first. Components are taken as doubles;
    integers and scores beyond the range of a long are cut to it.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("e")).where(F.col("vec_id").isNotNull() & finite(F.col("e")))
    rows = rows.select("vec_id", F.transform("e", lambda c: F.floor(c.cast("double") * F.lit(float(scale)))).alias("v")).distinct()
    rows = stash(rows.withColumn("dim", F.size("v")), "integers")
    is_query = F.pmod("vec_id", F.lit(every)) == 0
    sizes = rows.groupBy("dim").agg(F.count("*").alias("n"), F.count_if(is_query).alias("m"))
    placed = rows.join(sizes, "dim").withColumn("nd", F.ceil(F.col("n") / block).cast("int")).withColumn("nq", F.ceil(F.greatest("m", F.lit(1)) / query_block).cast("int"))
    span = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    d_of, q_of = F.pmod(F.xxhash64("vec_id"), F.col("nd")).cast("int"), F.pmod(F.xxhash64(F.lit(7), "vec_id"), F.col("nq")).cast("int")
    data = placed.where("m > 0").select("dim", d_of.alias("d"), F.explode(span("nq")).alias("q"), "vec_id", "v", F.lit(False).alias("ask"))
    asks = placed.where(is_query).select("dim", F.explode(span("nd")).alias("d"), q_of.alias("q"), "vec_id", "v", F.lit(True).alias("ask"))
    width = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # a number of its own: small groups that cost much time are not merged into one task
    best = data.unionAll(asks).repartition(width, "dim", "d", "q").groupBy("dim", "d", "q").applyInArrow(search_block(k), "query_id long, vec_id long, score long")
    best = best.distinct()
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
