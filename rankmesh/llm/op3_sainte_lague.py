"""Mixing sources to target weights by Sainte-Laguë apportionment of equal-token blocks.

Every source gets a token target. The tokens of a source are dealt into shards by document hash and each shard is
cut into blocks of near-equal tokens (documents in seeded order). Blocks are apportioned to sources, and the
quota of a source to its shards, by the highest quotients ``votes / (2 * seats + 1)``. In a shard with ``nb`` blocks and
quota ``q`` every block is taken ``q div nb`` times and the first ``q mod nb`` blocks of a seeded permutation once more.

Only one row per shard takes part in the apportionment; texts never move for it.
"""

from __future__ import annotations

import heapq
import math
import re
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankmesh.llm.common import map_texts, stash

WORD = r"[^\x20\x09-\x0D]+"


def water_fill(weights: np.ndarray, caps: np.ndarray, total: float) -> np.ndarray:
    """Shares of ``total`` by weight, none above its cap; what a cap cuts off is shared anew by weight."""
    out, free = np.zeros(len(weights)), np.ones(len(weights), bool)
    left = float(total)
    while free.any():
        share = weights * (left / weights[free].sum())
        over = free & (share > caps)
        if not over.any():
            out[free] = share[free]
            break
        out[over] = caps[over]
        left -= float(caps[over].sum())
        free &= ~over
    return out


def apportion(votes: np.ndarray, seats: int, caps: np.ndarray) -> np.ndarray:
    """Seats by highest quotients, none above its cap; equal quotients go to the earlier party."""
    votes, caps = np.asarray(votes, float), np.asarray(caps, np.int64)
    caps = np.where(votes > 0, caps, 0)
    seats = int(min(seats, caps.sum()))
    if seats <= 0:
        return np.zeros(len(votes), np.int64)
    at = lambda d: np.minimum(caps, np.floor(votes / d + 0.5).astype(np.int64))
    low, high = votes[votes > 0].min() / (4.0 * (caps.max() + 1)), votes.max() * 4.0
    for _ in range(100):  # a divisor that gives no seat too many
        mid = math.sqrt(low * high)
        low, high = (mid, high) if at(mid).sum() > seats else (low, mid)
    got = at(high)
    heap = [(-votes[i] / (2 * got[i] + 1), i) for i in range(len(votes)) if got[i] < caps[i]]
    heapq.heapify(heap)
    for _ in range(seats - int(got.sum())):
        _, i = heapq.heappop(heap)
        got[i] += 1
        if got[i] < caps[i]:
            heapq.heappush(heap, (-votes[i] / (2 * got[i] + 1), i))
    return got


def source_plan(weights: tuple[float, ...], epochs: int):
    """Targets and block quotas of all sources (one row each): a pandas function over the single group of sources."""

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.assign(none=pdf.source.isna()).sort_values(["none", "source"], kind="stable").reset_index(drop=True)
        size = pdf.source_size.to_numpy(float)
        w = np.array([weights[i % len(weights)] for i in range(len(pdf))], float)
        target = water_fill(w, epochs * size, size.sum())
        blocks = pdf.blocks.to_numpy(np.int64)
        votes = np.divide(target * blocks, size, out=np.zeros(len(pdf)), where=size > 0)
        quota = apportion(votes, int(math.floor(votes.sum() + 0.5)), epochs * blocks)
        return pdf.assign(target=target, source_quota=quota)[["skey", "source_size", "target", "source_quota"]]

    return plan


def shard_plan(epochs: int, seed: int):
    """Quota, step and start of every shard of a source."""

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("shard", kind="stable").reset_index(drop=True)
        nb = pdf.nb.to_numpy(np.int64)
        quota = apportion(pdf.shard_size.to_numpy(float), int(pdf.source_quota.iloc[0]), epochs * nb)
        steps, starts = [], []
        for n, shard, key in zip(nb, pdf.shard, pdf.skey, strict=True):
            r = zlib.crc32(f"{seed}/{key}/{shard}".encode("utf-8", "surrogatepass"))
            n = max(1, int(n))
            step = max(1, int(n * (0.38 + 0.24 * (r % 1000) / 1000)))
            while math.gcd(step, n) != 1:
                step += 1
            steps.append(step)
            starts.append((r // 1000) % n)
        return pdf.assign(quota=quota, step=steps, start=starts)[["skey", "shard", "source_size", "target", "shard_size", "nb", "quota", "step", "start"]]

    return plan


def dealt(rows: DataFrame, weights: tuple[float, ...] = (1, 2, 3), epochs: int = 3, block_tokens: int = 32, shard_docs: int = 4096, seed: int = 11) -> DataFrame:
    """``rows(doc_id, source, size, ...)`` with ``first`` (first token within the shard) and the plan of their shards."""
    skey = F.when(F.col("source").isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), F.col("source")))
    small = stash(rows.select("doc_id", "source", "size"), "sizes")
    shards = max(1, math.ceil(small.count() / shard_docs))
    shard = F.pmod(F.xxhash64(F.lit(seed), F.col("doc_id")), F.lit(shards)).cast("int")
    nb = F.when(F.col("shard_size") > 0, F.greatest(F.lit(1), F.round(F.col("shard_size") / F.lit(block_tokens)))).otherwise(0)
    cut = small.withColumn("skey", skey).withColumn("shard", shard).groupBy("skey", "shard").agg(F.min("source").alias("source"), F.sum("size").alias("shard_size"))
    cut = stash(cut.withColumn("nb", nb.cast("long")), "shards")
    by_source = cut.groupBy("skey").agg(F.min("source").alias("source"), F.sum("shard_size").alias("source_size"), F.sum("nb").alias("blocks"))
    plan = by_source.groupBy(F.lit("all").alias("one")).applyInPandas(source_plan(tuple(weights), epochs), "skey string, source_size long, target double, source_quota long")
    full = cut.join(plan, "skey").groupBy("skey").applyInPandas(
        shard_plan(epochs, seed),
        "skey string, shard int, source_size long, target double, shard_size long, nb long, quota long, step long, start long",
    )
    full = stash(full, "shard-plan")
    placed = rows.withColumn("skey", skey).withColumn("shard", shard)
    seen = Window.partitionBy("skey", "shard").orderBy(F.xxhash64(F.lit(seed + 1), F.col("doc_id")), "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    return placed.withColumn("first", F.coalesce(F.sum("size").over(seen), F.lit(0))).join(full, ["skey", "shard"])


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def mix(docs: DataFrame, **options) -> DataFrame:
    """How many words of every document the mix takes.

    Returns ``doc_id long, size long, source_size long, target double, taken long`` for every row of ``docs``. Null text has
    size 0 and takes 0; the null source is a source of its own, last in order. Repeated rows count as often as they stand.
    An empty table gives an empty result; other columns are ignored. ``taken`` never exceeds ``epochs`` times the size.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"))
    taken = """
        case when size = 0 then 0L else aggregate(
            sequence(((first + 1) * nb - 1) div shard_size, ((first + size) * nb - 1) div shard_size), 0L,
            (s, i) -> s + (least(((i + 1) * shard_size) div nb, first + size) - greatest((i * shard_size) div nb, first))
                * (quota div nb + case when pmod(step * i + start, nb) < quota % nb then 1 else 0 end)) end"""
    return dealt(slim, **options).select("doc_id", "size", "source_size", "target", F.expr(taken).cast("long").alias("taken"))


def _passes(text: str, size: int, first: int, total: int, nb: int, quota: int, step: int, start: int) -> list[str]:
    """Texts that a document gives to the mix: pass ``p`` holds its words of blocks taken at least ``p`` times."""
    i, last = ((first + 1) * nb - 1) // total, ((first + size) * nb - 1) // total
    cuts = []
    for k in range(i, last + 1):
        copies = quota // nb + ((step * k + start) % nb < quota % nb)
        cuts.append((max(k * total // nb, first) - first, min((k + 1) * total // nb, first + size) - first, copies))
    least, most = min(c[2] for c in cuts), max(c[2] for c in cuts)
    out = [text] * least
    if most > least:
        spans = [m.span() for m in re.finditer(WORD, text)]
        for p in range(least + 1, most + 1):
            pieces: list[list[int]] = []
            for a, b, copies in cuts:
                if copies >= p and b > a:
                    if pieces and pieces[-1][1] == a:
                        pieces[-1][1] = b
                    else:
                        pieces.append([a, b])
            out.append("\n".join(text[spans[a][0] : spans[b - 1][1]] for a, b in pieces))
    return out


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself, with the columns of ``docs``: one row per pass over a document.

    A block that is taken three times stands in three rows; a row holds the taken stretches of its document, joined by
    line feeds (the text unchanged if all of it is taken). Documents of which nothing is taken have no row; texts without a word go.
    """
    columns, own, at = docs.columns, docs.schema, docs.columns.index("text")
    # the row travels as one struct, so none of its columns can clash with those of the plan
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), F.struct(*[F.col(c).alias(f"c{i}") for i, c in enumerate(columns)]).alias("row"))
    plan = ("size", "first", "shard_size", "nb", "quota", "step", "start")

    def over(batches):
        for b in batches:
            if not b.num_rows:
                continue
            args = [b.column(len(columns) + i).to_pylist() for i in range(len(plan))]
            picked, texts = [], []
            for r, (text, *rest) in enumerate(zip(b.column(at).to_pylist(), *args, strict=True)):
                got = _passes(text, *rest)
                picked += [r] * len(got)
                texts += got
            take = pa.array(picked, pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(texts, b.column(i).type) if i == at else b.column(i).take(take) for i in range(len(columns))], names=columns)

    placed = dealt(rows, **options).where("size > 0 and quota > 0")
    return map_texts(placed.select(*[F.col("row")[f"c{i}"].alias(f"c{i}") for i in range(len(columns))], *plan), over, own)
