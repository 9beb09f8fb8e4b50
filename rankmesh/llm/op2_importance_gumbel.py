"""Quality selection by importance resampling.

Two bag-of-hashed-n-gram models are compared: one of the target text (documents labelled good) and one of all raw text. The
log weight of a document is the summed log ratio of its unigrams and bigrams. Adding Gumbel noise and keeping the ``k`` largest
keys draws ``k`` documents without replacement with chances in proportion to the weights; what is not drawn is rejected.

The raw model counts every n-gram of every document. The target model is fitted on at most ``labelled`` good documents
(about as many, by a hash of the id), and ``k`` is the number of documents above the log weight that best parts good from bad among at most ``labelled``
labelled documents of each kind. The k-th largest key is found from three bounded histograms, not by a sort of the corpus.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import hash_share, map_texts, stash, unit_noise

SLICE = 1 << 17
STEP = 1 << 20  # keys are compared in units of 2**-20 nats


def buckets_of(text: str | None, buckets: int):
    """Hash buckets of the unigrams and bigrams, in slices of bounded size."""
    words = (text or "").lower().encode("utf-8", "surrogatepass").split()
    last = np.zeros(0, np.uint32)
    for at in range(0, len(words), SLICE):
        h = np.fromiter(map(zlib.crc32, words[at : at + SLICE]), np.uint32)
        yield h % np.uint32(buckets)
        two = np.concatenate([last, h])
        yield (two[:-1] * np.uint32(0x9E3779B1) + two[1:] * np.uint32(0x85EBCA77) >> np.uint32(4)) % np.uint32(buckets)
        last = h[-1:]


def count_models(docs: DataFrame, target: DataFrame, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """N-gram counts per bucket of all of ``docs`` and of those whose id is in ``target(doc_id)`` (bounded, broadcast)."""

    def count(batches):
        raw, good = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for b in batches:
            for text, is_good in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                for h in buckets_of(text.as_py(), buckets):
                    c = np.bincount(h, minlength=buckets)
                    raw += c
                    if is_good:
                        good += c
        at = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(raw[at]), pa.array(good[at])], ["b", "raw", "good"])

    flagged = docs.select("doc_id", "text").join(F.broadcast(target.select("doc_id", F.lit(True).alias("good"))), "doc_id", "left")
    rows = map_texts(flagged.select("text", F.coalesce("good", F.lit(False))), count, "b int, raw long, good long")
    raw, good = np.zeros(buckets), np.zeros(buckets)
    for r in rows.groupBy("b").agg(F.sum("raw").alias("raw"), F.sum("good").alias("good")).collect():  # one row per bucket
        raw[r.b], good[r.b] = r.raw, r.good
    return raw, good


def log_weights(docs: DataFrame, ratio: np.ndarray) -> DataFrame:
    """``(doc_id, n_grams, log_weight)``; the weight is null without n-grams."""
    buckets, table = len(ratio), ratio.astype(np.float64)

    def weigh(batches):
        for b in batches:
            n, w = [], []
            for text in b.column(1):
                parts = [(len(h), float(table[h].sum())) for h in buckets_of(text.as_py(), buckets)]
                n.append(sum(p[0] for p in parts))
                w.append(sum(p[1] for p in parts) if n[-1] else None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(w, pa.float64())], ["doc_id", "n_grams", "log_weight"])

    return map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), weigh, "doc_id long, n_grams long, log_weight double")


def best_cut(good: np.ndarray, bad: np.ndarray) -> float:
    """Middle of the widest gap among the cuts with the highest mean of the two hit rates; -inf without both kinds."""
    if not len(good) or not len(bad):
        return float("-inf")
    values = np.unique(np.concatenate([good, bad]))
    edges = np.concatenate([[values[0] - 1], (values[1:] + values[:-1]) / 2])
    width = np.concatenate([[0.0], values[1:] - values[:-1]])
    kept = 1 - np.searchsorted(np.sort(good), edges) / len(good)
    gone = np.searchsorted(np.sort(bad), edges) / len(bad)
    hit = kept + gone
    top = np.flatnonzero(hit >= hit.max() - 1e-12)
    return float(edges[top[width[top].argmax()]])


def kth_largest(keys: DataFrame, k: int) -> int | None:
    """The k-th largest of the long column ``q`` (within +-2**43), by three rounds of bounded histograms."""
    if k <= 0:
        return None
    low, left = -(1 << 43), k
    for shift in (28, 14, 0):
        span = 1 << (shift + (16 if shift == 28 else 14))
        inside = keys.where((F.col("q") >= low) & (F.col("q") < low + span))
        bins = inside.groupBy(F.shiftright(F.col("q") - F.lit(low), shift).alias("b")).count().collect()  # at most 2**16 bins
        for b, n in sorted(((r.b, r["count"]) for r in bins), reverse=True):
            if n >= left:
                low += b << shift
                break
            left -= n
        else:
            return None
    return low


def resample(docs: DataFrame, labels: DataFrame, k: int | None = None, buckets: int = 10_000, labelled: int = 20_000, seed: int = 5) -> DataFrame:
    """Importance weight and fate of every document.

    ``labels(doc_id, quality)`` names good (1) and bad (0) documents. Returns ``doc_id long, n_grams long, log_weight double, key double,
    kept boolean``. ``k``: how many to draw (default: as many as lie above the fitted cut; all with text if there are no labels of both kinds).
    Null or blank texts have no weight and are never drawn. Documents with the k-th key all stay, so equal rows share their fate. Null ids
    are weighed like others, under one noise. An empty table gives an empty result; other columns are ignored.
    """
    marked = labels.where("doc_id is not null and quality is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "quality").distinct()
    count = {r.quality: r["count"] for r in marked.where("quality in (0, 1)").groupBy("quality").count().collect()}  # two rows
    pick = lambda q: marked.where((F.col("quality") == q) & hash_share(F.col("doc_id"), labelled, count.get(q, 0))).select("doc_id")
    spark = docs.sparkSession
    chosen = {q: [r[0] for r in pick(q).collect()] for q in (1, 0)}
    as_ids = lambda q: spark.createDataFrame([(i,) for i in chosen[q]], "doc_id long")
    raw, good = count_models(docs, as_ids(1), buckets)
    smooth = lambda c: np.log(c + 1.0) - np.log(c.sum() + buckets)
    ratio = smooth(good) - smooth(raw) if good.sum() else np.zeros(buckets)
    weights = stash(log_weights(docs, ratio), "weights")
    if k is None:
        seen = {q: np.array([r[0] for r in weights.where("log_weight is not null").join(F.broadcast(as_ids(q)), "doc_id", "left_semi").select("log_weight").limit(2 * labelled).collect()]) for q in (1, 0)}
        k = weights.where(F.col("log_weight") >= F.lit(best_cut(seen[1], seen[0]))).count()
    noise = -F.log(-F.log(unit_noise(F.col("doc_id"), seed)))
    bound = F.lit(float((1 << 43) - 1))
    q = F.greatest(F.least(F.floor((F.col("log_weight") + noise) * STEP).cast("double"), bound), -bound).cast("long")
    keyed = weights.withColumn("key", F.col("log_weight") + noise).withColumn("q", q)
    edge = kth_largest(keyed.where("log_weight is not null").select("q"), k)
    kept = F.lit(False) if not k else F.lit(True) if edge is None else F.col("q") >= F.lit(edge)
    return keyed.select("doc_id", "n_grams", "log_weight", "key", (F.col("log_weight").isNotNull() & kept).alias("kept"))


def keep_drawn(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """Rows of ``docs`` that the resampling draws."""
    gone = resample(docs, labels, **options).where("not kept and doc_id is not null").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
