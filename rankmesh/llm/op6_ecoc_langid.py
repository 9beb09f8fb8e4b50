"""Language identification with error-correcting output codes.

Every language has a binary codeword. One linear n-gram classifier per bit learns to tell the languages with a 1
from those with a 0. A text is scored by all of them; the language whose codeword has the smallest summed logistic loss
against the margins is chosen (loss-weighted decoding). The distance between the two best words says how safe the choice is: small
gaps are flagged as ambiguous.

Features are byte trigrams of the lower-cased letters of the whole text, hashed into a fixed number of buckets,
square-rooted and normalised. The classifiers are fitted on a bounded sample (about ``per_language`` rows of each language and ``most_rows`` of all, by
a hash of the id); features of the sample are made on the executors, and only this matrix reaches the driver (16 KB a row, however many languages).
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import hash_share

ASCII = bytes(c if chr(c).isalpha() or c > 127 else 32 for c in range(256))


def features(text: str | None, buckets: int) -> np.ndarray | None:
    """Normalised hashed trigram profile, or None if there is no letter."""
    if not text or not (text.isalpha() or any(map(str.isalpha, text))):
        return None
    raw = text.lower().encode("utf-8", "surrogatepass").translate(ASCII)
    b = np.frombuffer(b" " + b" ".join(raw.split()) + b" ", np.uint8).astype(np.uint32)
    total = np.zeros(buckets)
    for at in range(0, len(b) - 2, 1 << 20):
        p = b[at : at + (1 << 20) + 2]
        h = (p[:-2] * np.uint32(0x9E3779B1) ^ p[1:-1] * np.uint32(0x85EBCA77) ^ p[2:] * np.uint32(0xC2B2AE3D)) * np.uint32(0x27D4EB2F)
        total += np.bincount(h >> np.uint32(32 - int(buckets).bit_length() + 1), minlength=buckets)
    v = np.sqrt(total)
    return (v / (np.linalg.norm(v) or 1.0)).astype(np.float32)


def codewords(n: int, length: int | None = None, seed: int = 3) -> np.ndarray:
    """``(n, bits)`` of 0/1. Up to five languages: the exhaustive code; more: seeded dense words with the widest smallest distance of many draws."""
    if n == 1:
        return np.ones((1, 1), np.int8)
    if n <= 5:
        cols = [[1 if i == 0 or i in s else 0 for i in range(n)] for r in range(n - 1) for s in combinations(range(1, n), r)]
        return np.array(cols, np.int8).T
    bits = length or int(10 * np.ceil(np.log2(n)))
    rng, best, wide = np.random.default_rng(seed), None, -1
    for _ in range(200):
        code = rng.integers(0, 2, (n, bits), dtype=np.int8)
        if (code.sum(0) % n == 0).any():
            continue
        gap = min(int((code[i + 1 :] != code[i]).sum(1).min()) for i in range(n - 1))
        if gap > wide:
            best, wide = code, gap
    if best is None:
        raise ValueError("no code found")
    return best


def fit(x: np.ndarray, y: np.ndarray, code: np.ndarray, rounds: int = 150, rate: float = 8.0, decay: float = 1e-5) -> np.ndarray:
    """Weights ``(features + 1, bits)`` of one logistic classifier per bit; languages weigh the same."""
    x = np.hstack([x, np.ones((len(x), 1), np.float32)])
    target = code[y].astype(np.float32)
    count = np.bincount(y, minlength=len(code))
    weight = (1.0 / (np.maximum(count, 1)[y] * max(1, (count > 0).sum()))).astype(np.float32)[:, None]
    w, speed = np.zeros((x.shape[1], code.shape[1]), np.float32), np.zeros((x.shape[1], code.shape[1]), np.float32)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        speed = 0.9 * speed - rate * (x.T @ ((p - target) * weight) + decay * w)
        w += speed
    return w


def decode(margins: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(best, score, gap)``: nearest codeword by summed logistic loss, its softmax share, and its lead in loss per bit."""
    sign = 2.0 * code - 1.0
    loss = np.logaddexp(0.0, -margins[:, None, :] * sign[None, :, :]).mean(axis=2)
    best = loss.argmin(axis=1)
    part = np.exp(-(loss - loss.min(axis=1, keepdims=True)) * code.shape[1])
    ordered = np.sort(loss, axis=1)
    gap = ordered[:, 1] - ordered[:, 0] if loss.shape[1] > 1 else np.ones(len(loss))
    return best, 1.0 / part.sum(axis=1), gap


def identify(docs: DataFrame, train: DataFrame, buckets: int = 4096, per_language: int = 400, most_rows: int = 8000, ambiguous_below: float = 0.15) -> DataFrame:
    """Language of every text of ``docs(doc_id, text)``; classifiers learn from ``train(doc_id, text, lang)``.

    Returns ``doc_id, lang_pred, score, ambiguous``. A text that is null or has no letter is ``und`` with score 0 and flagged. If ``train``
    has no labelled text, everything is ``und``. Ties between codewords go to the smaller language name. Repeated rows give repeated
    results, an empty table an empty one; other columns are ignored, long texts are counted in slices.
    """
    spark = docs.sparkSession
    usable = train.where("lang is not null and text is not null").select("doc_id", "lang", "text")
    counts = usable.groupBy("lang").agg(F.count("*").alias("n")).collect()  # one row per language
    langs = sorted(r.lang for r in counts)

    def profile(batches):
        for b in batches:
            got = [features(t, buckets) for t in b.column(1).to_pylist()]
            keep = [i for i, v in enumerate(got) if v is not None]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(keep, pa.int64())), pa.array([got[i].tobytes() for i in keep], pa.binary())], ["lang", "v"])

    weights = code = None
    if langs:
        wanted = max(1, min(per_language, most_rows // len(langs)))
        size = F.broadcast(spark.createDataFrame([(r.lang, r.n) for r in counts], "lang string, n long"))
        # rows that repeat an id and a text are one
        some = usable.join(size, "lang").where(hash_share(F.coalesce("doc_id", F.lit(0)), wanted, F.col("n"))).dropDuplicates(["lang", "doc_id", "text"])
        rows = some.select("lang", "text").mapInArrow(profile, "lang string, v binary").collect()
        rows.sort(key=lambda r: (r.lang, bytes(r.v)))
        if rows:
            code = codewords(len(langs))
            x = np.stack([np.frombuffer(r.v, np.float32) for r in rows])
            weights = fit(x, np.array([langs.index(r.lang) for r in rows]), code)

    def predict(batches):
        for b in batches:
            n = b.num_rows
            names, score, flag = ["und"] * n, np.zeros(n), np.ones(n, bool)
            if weights is not None:
                margins, rows = np.zeros((n, weights.shape[1])), []
                for i, t in enumerate(b.column(1)):
                    v = features(t.as_py(), buckets)
                    if v is not None:
                        margins[i] = v @ weights[:-1] + weights[-1]
                        rows.append(i)
                if rows:
                    best, s, gap = decode(margins[rows], code)
                    for i, k in zip(rows, best, strict=True):
                        names[i] = langs[k]
                    score[rows], flag[rows] = s, gap < ambiguous_below
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(names), pa.array(score), pa.array(flag)], ["doc_id", "lang_pred", "score", "ambiguous"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(predict, "doc_id long, lang_pred string, score double, ambiguous boolean")
