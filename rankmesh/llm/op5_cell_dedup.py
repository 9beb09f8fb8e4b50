"""Embedding near-duplicates: spherical k-means cells, blocked cosine products, one representative per group.

Equal vectors of a label are collapsed first. Centroids are fitted on a bounded sample of distinct vectors (``sample`` for each cell, chosen by a
hash; at most ``max_cells`` cells, beyond which a cell grows and is compared in more pairs of blocks, with the same result); every vector is
indexed in its nearest cell (home) and in each cell whose border it may cross together with a partner: with ``u`` the unit
normal between two centroids, a partner at the angle of the threshold moves the projection on ``u`` by at most its sine, and in
``dim`` dimensions typically by ``sine / sqrt(dim)``. ``reach`` multiplies the typical value (``None``: the full sine, no loss at all).
A pair is compared in the home cell of its smaller id only, so it counts once. Large cells are dealt out as pairs of blocks.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import components, hash_share, stash
from rankmesh.llm.vectors import finite, matrix


def unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)  # no overflow of squares
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """Unit centroids of unit rows; starts from evenly spaced rows, empty cells keep their centroid."""
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(rounds):
        home = (x @ c.T).argmax(axis=1)
        total = np.zeros_like(c)
        np.add.at(total, home, x)
        norm = np.linalg.norm(total, axis=1, keepdims=True)
        c = np.where(norm > 1e-12, total / np.maximum(norm, 1e-12), c)
    return c


def cells_of(x: np.ndarray, centroids: np.ndarray, margin: float | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(row, cell, is_home)`` of every place where a vector is indexed; ``margin`` is the share of the sine that counts."""
    sim = x @ centroids.T
    home = sim.argmax(axis=1)
    apart = np.sqrt(np.maximum(0.0, 2 - 2 * centroids @ centroids.T))
    near = sim[np.arange(len(x)), home][:, None] - sim <= margin * apart[home]
    near[np.arange(len(x)), home] = True
    row, cell = np.nonzero(near)
    return row, cell, cell == home[row]


def pair_links(threshold: float):
    """Arrow group function: links inside one pair of blocks of one cell."""

    def over(table: pa.Table) -> pa.Table:
        ids, n = table["id"].to_numpy(), table["n"].to_numpy()
        home, other = table["as_home"].to_numpy(zero_copy_only=False).astype(bool), ~table["as_home"].to_numpy(zero_copy_only=False).astype(bool)
        x = unit(matrix(table["v"]))
        hx, hid, hn = x[home], ids[home], n[home]
        mx, mid, mn = x[other], ids[other], n[other]
        gain_h, gain_m = np.zeros(len(hid), np.int64), np.zeros(len(mid), np.int64)
        a, b = [], []
        top: dict[int, int] = {}

        def find(v: int) -> int:
            while top.setdefault(v, v) != v:
                top[v] = top[top[v]]
                v = top[v]
            return v

        for at in range(0, len(hid), 256):
            hit = (hx[at : at + 256] @ mx.T >= threshold) & (hid[at : at + 256, None] < mid[None, :])
            gain_h[at : at + 256] += hit @ mn
            gain_m += hn[at : at + 256] @ hit
            for r in np.flatnonzero(hit.any(axis=1)):
                p = find(int(hid[at + r]))
                for q in map(int, mid[hit[r]]):
                    if (t := find(q)) != p:
                        top[t] = p
                        a.append(int(hid[at + r]))
                        b.append(q)
        who = np.concatenate([hid[gain_h > 0], mid[gain_m > 0], np.array(a, np.int64)])
        to = pa.array([None] * int((gain_h > 0).sum() + (gain_m > 0).sum()) + b, pa.int64())
        gain = np.concatenate([gain_h[gain_h > 0], gain_m[gain_m > 0], np.zeros(len(a), np.int64)])
        return pa.table({"a": pa.array(who.astype(np.int64)), "b": to, "gain": pa.array(gain.astype(np.int64))})

    return over


def near_duplicates(vectors: DataFrame, threshold: float = 0.93, per_cell: int = 2000, max_cells: int = 4096, sample: int = 8, block: int = 1024, reach: float | None = 4.0) -> DataFrame:
    """Links and groups of ``vectors(vec_id, embedding, label)``.

    Returns ``vec_id long, n_links long, component_id long, kept boolean``, one row per distinct (vec_id, label, embedding). Vectors that are
    null, empty, zero or hold null or non-finite components, a null label or a null id link with nothing: they stand alone and are
    kept. Vectors of different length never link. An empty table gives an empty result; other columns are ignored.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"), F.col("label").cast("string").alias("label")).distinct()
    ok = finite(F.col("v")) & F.exists("v", lambda c: c != 0) & F.col("vec_id").isNotNull() & F.col("label").isNotNull()
    rows = stash(rows.withColumn("ok", F.coalesce(ok, F.lit(False))), "vectors")
    distinct = rows.where("ok").groupBy("label", "v").agg(F.min("vec_id").alias("id"), F.countDistinct("vec_id").alias("n"))
    distinct = stash(distinct.withColumn("grp", F.concat_ws("/", F.size("v").cast("string"), "label")), "distinct")
    total = distinct.count()
    if not total:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))

    k = max(1, min(max_cells, math.ceil(total / per_cell)))
    some = distinct.select("id", "v").where(hash_share(F.col("id"), max(2048, sample * k), total)).collect()  # at most about sample * max_cells
    some = [(r[1],) for r in sorted(some, key=lambda r: r[0])]
    by_dim: dict[int, np.ndarray] = {}
    for d in {len(r[0]) for r in some}:
        x = unit(np.array([r[0] for r in some if len(r[0]) == d]))
        by_dim[d] = spherical_kmeans(x, min(k, len(x)))
    sine = math.sqrt(1 - threshold * threshold)

    def index(batches):
        for batch in batches:
            dims = np.array([len(v) for v in batch.column(3)])
            for d in np.unique(dims):
                part = batch.filter(pa.array(dims == d))
                c = by_dim.get(int(d), np.eye(1, int(d)))
                margin = sine if reach is None else min(sine, reach * sine / math.sqrt(d))
                row, cell, home = cells_of(unit(matrix(part.column(3))), c, margin)
                got = part.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([*got.columns, pa.array(cell.astype(np.int32)), pa.array(home)], [*batch.schema.names, "cell", "home"])

    indexed = stash(distinct.select("grp", "id", "n", "v").mapInArrow(index, "grp string, id long, n long, v array<double>, cell int, home boolean"), "cells")
    sizes = indexed.groupBy("grp", "cell").agg(F.count("*").alias("m"), F.count_if("home").alias("homes")).where("m > 1 and homes > 0")
    placed = indexed.join(sizes, ["grp", "cell"]).withColumn("nb", F.ceil(F.col("m") / F.lit(block)).cast("int")).withColumn("s", F.pmod(F.xxhash64("id"), F.col("nb")).cast("int"))
    span = F.sequence(F.lit(0), F.col("nb") - 1)
    as_home = placed.where("home").select("grp", "cell", F.col("s").alias("i"), F.explode(span).alias("j"), "id", "n", "v", F.lit(True).alias("as_home"))
    as_other = placed.select("grp", "cell", F.explode(span).alias("i"), F.col("s").alias("j"), "id", "n", "v", F.lit(False).alias("as_home"))
    found = stash(as_home.unionAll(as_other).groupBy("grp", "cell", "i", "j").applyInArrow(pair_links(threshold), "a long, b long, gain long"), "found")

    links = found.where("b is null").groupBy(F.col("a").alias("id")).agg(F.sum("gain").alias("gain"))
    comp = components(found.where("b is not null").select("a", "b"))
    known = (
        distinct.join(links, "id", "left").join(comp, F.col("id") == F.col("node"), "left")
        .select("label", "v", F.coalesce("component", "id").alias("comp"), (F.coalesce("gain", F.lit(0)) + F.col("n") - 1).alias("links"))
    )
    out = rows.where("ok").join(known, ["label", "v"]).select("vec_id", F.col("links").cast("long").alias("n_links"), F.col("comp").alias("component_id"), (F.col("comp") == F.col("vec_id")).alias("kept"))
    alone = rows.where("not ok").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    return out.unionAll(alone)
