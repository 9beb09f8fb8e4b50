"""Line dedup with a fixed-depth template tree.

A line descends a tree of fixed depth: its number of tokens, then its leading tokens (tokens with a digit are a wildcard
on every level). In the leaf its variable fields are generalised: besides tokens with digits, a token becomes a wildcard if fewer than
``support`` distinct lines of the leaf have it at its place, as long as at least ``similar`` of the tokens stay constant; otherwise
the line keeps its own template. Lines of the same template fall together. A template that recurs across documents is dropped
everywhere but in its smallest document, so no content is lost altogether.

Only hashes are counted and joined: equal lines are combined before any shuffle by template, a leaf is read as a sorted run
of its *distinct* lines, and leaves with more than ``leaf_lines`` of them are generalised by counting in DataFrame aggregates instead, with the same result.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import map_texts, stash

DIGIT = re.compile(r"\d")
WILD = b"<*>"
#: A token of so many characters, some beyond ASCII, is a passage in a script without spaces, not a word or a field.
PASSAGE = 16


def tokens_of(line: str) -> list[bytes]:
    """Tokens of a line, those with a digit as wildcards; of a passage without spaces only the digits."""
    found = line.encode("utf-8", "surrogatepass").split()
    if DIGIT.search(line):
        found = [masked(t, t.decode("utf-8", "surrogatepass")) for t in found]
    return found


def masked(token: bytes, text: str) -> bytes:
    if not DIGIT.search(text):
        return token
    return re.sub(r"\d+", "<*>", text).encode("utf-8", "surrogatepass") if is_passage(token) else WILD


def is_passage(token: bytes) -> bool:
    return len(token) > PASSAGE and not token.isascii() and len(token.decode("utf-8", "surrogatepass")) >= PASSAGE


def length_of(tokens: list[bytes]) -> int:
    """Tokens of a line; a passage without spaces counts one for every two characters."""
    return sum(len(t.decode("utf-8", "surrogatepass")) // 2 if is_passage(t) else 1 for t in tokens)


def place(tokens: list[bytes], depth: int) -> tuple[int, int]:
    """Leaf of the tree and template of the masked line, as signed hashes."""
    leaf = xxhash.xxh64_intdigest(b"%d " % len(tokens) + b" ".join(tokens[:depth]), 1)
    own = xxhash.xxh64_intdigest(b" ".join(tokens), 2)
    return leaf - (1 << 64) * (leaf >> 63), own - (1 << 64) * (own >> 63)


def read_lines(docs: DataFrame, depth: int) -> DataFrame:
    """``(doc_id, leaf, line, n, tokens)`` for each distinct masked line of each document; tokens as packed 4-byte hashes."""

    def over(batches):
        for b in batches:
            ids, leaves, own, count, packed = [], [], [], [], []
            for i, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                seen = set()
                for line in (text.as_py() or "").split("\n"):
                    tokens = tokens_of(line)
                    if not tokens:
                        continue
                    leaf, own_hash = place(tokens, depth)
                    if own_hash in seen:
                        continue
                    seen.add(own_hash)
                    ids.append(i)
                    leaves.append(leaf)
                    own.append(own_hash)
                    count.append(length_of(tokens))
                    packed.append(np.fromiter(map(zlib.crc32, tokens), np.uint32, len(tokens)).tobytes())
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(leaves, pa.int64()), pa.array(own, pa.int64()), pa.array(count, pa.int32()), pa.array(packed, pa.binary())],
                ["doc_id", "leaf", "line", "n", "tokens"],
            )

    texts = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_texts(texts, over, "doc_id long, leaf long, line long, n int, tokens binary")


WILD_HASH = zlib.crc32(WILD)


def generalise(tokens: np.ndarray, common: np.ndarray, lines: np.ndarray, similar: float) -> np.ndarray:
    """Template of every line (rows of token hashes of one length): hash of the constant tokens, or the line itself."""
    fixed = common & (tokens != WILD_HASH)
    enough = (common | (tokens == WILD_HASH)).mean(axis=1) >= similar
    out = lines.copy()
    shown = np.where(fixed, tokens, WILD_HASH).astype(np.uint32)
    for r in np.flatnonzero(enough):
        h = xxhash.xxh64_intdigest(shown[r].tobytes(), 3)
        out[r] = h - (1 << 64) * (h >> 63)
    return out


def leaf_runs(support: int, similar: float):
    """mapInArrow function over distinct lines sorted by leaf: ``(line, template)``."""

    def run(lines: list[int], packed: list[bytes]):
        tokens = np.frombuffer(b"".join(packed), np.uint32).reshape(len(lines), -1)
        common = np.zeros(tokens.shape, bool)
        for j in range(tokens.shape[1]):
            _, inverse, count = np.unique(tokens[:, j], return_inverse=True, return_counts=True)
            common[:, j] = count[inverse] >= support
        return generalise(tokens, common, np.array(lines, np.int64), similar)

    def over(batches):
        leaf, lines, packed = None, [], []
        out: tuple[list[int], list[int]] = ([], [])

        def close():
            if lines:
                got = run(lines, packed)
                out[0].extend(lines)
                out[1].extend(got.tolist())
                lines.clear()
                packed.clear()

        for b in batches:
            for at, line, tokens in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if at != leaf:
                    close()
                    leaf = at
                lines.append(line)
                packed.append(tokens)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64())], ["line", "template"])
                out = ([], [])
        close()
        if out[0]:
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64())], ["line", "template"])

    return over


def big_leaves(distinct: DataFrame, support: int, similar: float) -> DataFrame:
    """The same as ``leaf_runs`` for leaves of any size, by counting (leaf, place, token) in aggregates."""

    def unpack(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array([np.frombuffer(t, np.uint32).astype(np.int64) for t in b.column(2).to_pylist()], pa.list_(pa.int64()))], ["leaf", "line", "ts"]
            )

    def pack(batches):
        for b in batches:
            out = []
            for line, places in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                places = sorted(places, key=lambda p: p["pos"])
                t = np.array([[p["t"] for p in places]], np.uint32)
                out.append(int(generalise(t, np.array([[p["c"] >= support for p in places]]), np.array([line], np.int64), similar)[0]))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.int64())], ["line", "template"])

    flat = distinct.select("leaf", "line", "tokens").mapInArrow(unpack, "leaf long, line long, ts array<long>").select("leaf", "line", F.posexplode("ts").alias("pos", "t"))
    counts = flat.groupBy("leaf", "pos", "t").agg(F.count("*").alias("c"))
    back = flat.join(counts, ["leaf", "pos", "t"]).groupBy("line").agg(F.collect_list(F.struct("pos", "t", "c")).alias("places"))
    return back.mapInArrow(pack, "line long, template long")


def recurring_lines(docs: DataFrame, depth: int = 3, support: int = 2, similar: float = 0.8, min_docs: int = 2, short_tokens: int = 8, short_min_docs: int = 8, leaf_lines: int = 20_000) -> DataFrame:
    """``(doc_id, line)``: hashes of masked lines that a document loses."""
    rows = stash(read_lines(docs, depth), "lines")
    per_leaf = rows.groupBy("leaf").agg(F.min("line").alias("a"), F.max("line").alias("b")).where("a <> b").select("leaf")
    distinct = rows.select("leaf", "line", "tokens").join(per_leaf, "leaf", "left_semi").groupBy("leaf", "line").agg(F.any_value("tokens").alias("tokens"))
    distinct = stash(distinct, "distinct-lines")
    big = stash(distinct.groupBy("leaf").count().where(F.col("count") > leaf_lines).select("leaf"), "big-leaves")
    width = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    small = distinct.join(big, "leaf", "left_anti").repartition(width, "leaf").sortWithinPartitions("leaf", "line")
    templates = small.mapInArrow(leaf_runs(support, similar), "line long, template long")
    if not big.isEmpty():
        templates = templates.unionAll(big_leaves(distinct.join(big, "leaf", "left_semi"), support, similar))
    moved = stash(templates.where("line <> template"), "templates")
    placed = rows.select("doc_id", "line", "n").join(moved, "line", "left").select("doc_id", "line", "n", F.coalesce("template", "line").alias("template"))
    placed = stash(placed, "placed")
    per_doc = placed.select("doc_id", "template", "n").distinct()
    common = per_doc.groupBy("template").agg(F.count("*").alias("docs"), F.min("doc_id").alias("first"), F.max("n").alias("n"))
    common = common.where(F.col("docs") >= F.when(F.col("n") >= short_tokens, min_docs).otherwise(short_min_docs)).select("template", "first")
    return placed.join(common, "template").where("doc_id <> first").select("doc_id", "line")


def drop_recurring_lines(docs: DataFrame, count_col: str | None = None, depth: int = 3, **options) -> DataFrame:
    """``docs`` without the lines whose template recurs in other documents; same columns, one row per row.

    A template counts once per document id and must stand in ``min_docs`` documents (``short_min_docs`` if it has fewer than
    ``short_tokens`` tokens, a passage in a script without spaces counting one for every two characters); it stays in the smallest of them. Blank lines are kept. Null texts and rows with a null id are
    unchanged and count nowhere. Rows that repeat an id are one document. An empty table gives an empty result. With ``count_col`` the number of dropped
    lines is added as a column of that name.
    """
    columns = docs.columns
    gone = recurring_lines(docs, depth, **options).groupBy("doc_id").agg(F.collect_set("line").alias("lost"))
    at = columns.index("text")

    def over(batches):
        for b in batches:
            texts, dropped = [], []
            for text, lost in zip(b.column(at), b.column(len(columns)).to_pylist(), strict=True):
                t = text.as_py()
                if not lost or t is None:
                    texts.append(t)
                    dropped.append(0)
                    continue
                lost, kept, lines = set(lost), [], t.split("\n")
                for line in lines:
                    tokens = tokens_of(line)
                    if not tokens or place(tokens, depth)[1] not in lost:
                        kept.append(line)
                texts.append("\n".join(kept))
                dropped.append(len(lines) - len(kept))
            arrays = [pa.array(texts, pa.string()) if i == at else b.column(i) for i in range(len(columns))]
            names = list(columns)
            if count_col:
                arrays.append(pa.array(dropped, pa.int64()))
                names.append(count_col)
            yield pa.RecordBatch.from_arrays(arrays, names)

    # the row travels as one struct, so none of its columns can clash
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.struct(*[F.col(c).alias(f"c{i}") for i, c in enumerate(columns)]).alias("row"))
    joined = rows.join(gone, "doc_id", "left").select(*[F.col("row")[f"c{i}"].alias(f"c{i}") for i in range(len(columns))], "lost")
    schema = docs.schema if not count_col else docs.withColumn(count_col, F.lit(0).cast("long")).schema
    return map_texts(joined, over, schema)
