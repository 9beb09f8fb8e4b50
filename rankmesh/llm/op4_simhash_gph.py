"""SimHash near-duplicates through a generalised pigeonhole search.

A 64-bit fingerprint is a majority vote over the XXH64 values of all word shingles. Fingerprints within
``radius`` differing bits are linked; documents are grouped by reachability over the links.

Search. The 64 bits are cut into parts; correlated bits share a part. Part ``i`` gets its own threshold
``t_i`` with ``sum(t_i) = radius - parts + 1``: two fingerprints within ``radius`` bits must agree up to ``t_i`` bits
in at least one part (``-1``: the part is not probed). A dynamic programme picks the number of parts and the thresholds
that make the fewest expected candidates and probes; the expectation comes from a bounded sample of fingerprints, so
the choice only moves cost, never the result. Each distinct fingerprint probes the buckets of its parts and every bucket is
verified on all 64 bits.

Fingerprints a few bits apart are texts that are all but equal. A given Jaccard similarity of the distinct shingles (``similar_documents``) is another
question: at 0.8 about every seventh bit differs, too many for one fingerprint of 64 bits. There each text has several independent fingerprints (words) of its distinct
shingles, each searched by a pigeonhole plan of its own; a pair that meets in a bucket of any word is compared on 192 bits, and every link is verified on the exact
shingle sets, before it enters the forest.

Bounded work: equal fingerprints are collapsed first; a bucket of more than ``block`` members is dealt
out as pairs of blocks; inside a block the links are reduced to a spanning forest (a search that takes
reached members out of the pool), so links never grow with the square of a group.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import components, hash_share, map_texts, stash

#: What a probe row costs in units of one comparison (shuffle and sort against an XOR and a bit count).
ROW_COST = 1000.0
CHUNK = 1 << 16  # shingles voted at once: bounds memory for very long texts


def shingle_hashes(text: str | None, shingle: int):
    """XXH64 values of the word shingles, repeats included, in slices of bounded size (a text is never split into words as a whole)."""
    rest, words = (text or "").encode("utf-8", "surrogatepass").lower(), []
    while rest:
        part = rest.split(None, CHUNK)
        rest = part.pop() if len(part) > CHUNK else b""
        first, words = not words, words + part
        if first and not rest and 0 < len(words) <= shingle:
            yield np.array([xxhash.xxh64_intdigest(b" ".join(words), 42)], dtype="<u8")
            return
        grams = map(b" ".join, zip(*(words[j:] for j in range(shingle)), strict=False))
        yield np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(42)), dtype="<u8")
        words = words[len(words) - shingle + 1 :]


def vote(hashes) -> int:
    """64-bit unsigned majority of slices of hashes (zero if there is none)."""
    votes, total = np.zeros(64, np.int64), 0
    for h in hashes:
        bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        votes += bits.sum(axis=0, dtype=np.int32)
        total += len(h)
    bits = np.packbits((2 * votes > total).astype(np.uint8), bitorder="little") if total else np.zeros(8, np.uint8)
    return int(bits.view("<u8")[0])


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """64-bit unsigned fingerprint of one text (zero if it has no word)."""
    return vote(shingle_hashes(text, shingle))


BINS = 64


def sketch(text: str | None, shingle: int) -> tuple[int, bytes]:
    """Number of distinct shingles of one text and their sketch."""
    return sketch_of(shingle_hashes(text, shingle))


def sketch_of(hashes) -> tuple[int, bytes]:
    """Number of distinct shingles and their sketch: per bin 0 (empty) or a byte of the smallest hash that falls into it."""
    parts = [np.unique(h) for h in hashes]
    if not parts:
        return 0, bytes(BINS)
    h = np.unique(np.concatenate(parts)) * np.uint64(0x9E3779B97F4A7C15)  # spreads the values; a bijection on 64 bits
    least = np.full(BINS, np.iinfo(np.uint64).max, np.uint64)
    at = (h >> np.uint64(58)).astype(np.int64)  # 64 bins
    np.minimum.at(least, at, h)
    seen = np.bincount(at, minlength=BINS) > 0
    return len(h), np.where(seen, least % np.uint64(255) + np.uint64(1), 0).astype(np.uint8).tobytes()


def sketch_similarity(one: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Estimated Jaccard similarity of one sketch with many: equal bins among the bins that are not empty in both."""
    used = (many > 0) | (one > 0)
    return ((many == one) & used).sum(axis=1) / np.maximum(1, used.sum(axis=1))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """``(doc_id, fp)`` for every row; ``fp`` is the fingerprint as a signed long."""

    def read(batches):
        for b in batches:
            fp = np.array([fingerprint(t.as_py(), shingle) for t in b.column(1)], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return map_texts(src, read, "doc_id long, fp long")


# --- plan of the search -------------------------------------------------------------------------------------


def group_bits(sample: np.ndarray, parts: int) -> list[list[int]]:
    """Cut 64 bits into ``parts`` groups of near-equal width so that correlated bits fall together."""
    bits = (sample[:, None] >> np.arange(64, dtype=np.uint64)) & np.uint64(1)
    if len(sample) > 1:
        with np.errstate(invalid="ignore", divide="ignore"):
            tie = np.nan_to_num(np.abs(np.corrcoef(bits.T.astype(float))))
    else:
        tie = np.zeros((64, 64))
    free, out = set(range(64)), []
    for p in range(parts):
        width = len(free) // (parts - p)
        first = max(sorted(free), key=lambda b: tie[b, sorted(free)].sum())
        group = [first]
        free.discard(first)
        while len(group) < width:
            best = max(sorted(free), key=lambda b: tie[b, group].sum())
            group.append(best)
            free.discard(best)
        out.append(sorted(group))
    return out


def ball(bits: list[int], t: int) -> list[int]:
    """XOR masks that move a value by at most ``t`` of the given bits."""
    return [sum(1 << b for b in c) for r in range(t + 1) for c in combinations(bits, r)] if t >= 0 else []


def near_share(sample: np.ndarray, group: list[int], radius: int) -> list[float]:
    """Estimated share of pairs that differ in at most 0..radius bits of the group."""
    mask = np.uint64(sum(1 << b for b in group))
    hits, n = np.zeros(65, np.int64), len(sample)
    for at in range(n - 1):
        hits += np.bincount(np.bitwise_count((sample[at] ^ sample[at + 1 :]) & mask), minlength=65)
    hits = np.cumsum(hits)[: radius + 1]
    ones = np.array([(((sample >> np.uint64(b)) & np.uint64(1)).mean()) for b in group]) if n else np.full(len(group), 0.5)
    law = np.zeros(radius + 1)
    law[0] = 1.0
    for q in 2 * ones * (1 - ones):
        law = law * (1 - q) + np.concatenate([[0], law[:-1]]) * q
    pairs = max(1, n * (n - 1) // 2)
    return list(np.maximum(hits / pairs, np.cumsum(law)))


def allocate(costs: list[list[float]], budget: int) -> tuple[float, list[int]]:
    """Cheapest thresholds with the given sum; ``costs[i][t + 1]`` is the cost of threshold ``t`` in part ``i``."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for row in costs:
        nxt: dict[int, tuple[float, list[int]]] = {}
        for used, (cost, chosen) in best.items():
            for t, c in enumerate(row, start=-1):
                cand = (cost + c, [*chosen, t])
                if used + t not in nxt or cand < nxt[used + t]:
                    nxt[used + t] = cand
        best = nxt
    return best[budget]


def plan_search(sample: np.ndarray, n: int, radius: int = 2, parts: tuple[int, ...] = (2, 3, 4)) -> list[tuple[int, int, list[int]]]:
    """``[(mask, threshold, flips)]`` of the cheapest plan for ``n`` distinct fingerprints."""
    plans = []
    for m in parts:
        groups = group_bits(sample, m)
        costs = []
        for g in groups:
            near = near_share(sample, g, radius)
            probes, row = 0.0, [0.0]
            for t in range(radius + 1):
                probes = float(len(ball(g, t)))
                row.append(ROW_COST * n * probes + near[t] * n * n / 2)
            costs.append(row)
        cost, ts = allocate(costs, radius - m + 1)
        plans.append((cost, m, [(sum(1 << b for b in g), t, ball(g, t)) for g, t in zip(groups, ts, strict=True) if t >= 0]))
    return min(plans, key=lambda p: (p[0], p[1]))[2]


# --- verification inside buckets ----------------------------------------------------------------------------


def forest(fp: np.ndarray, ids: np.ndarray, radius: int) -> tuple[list, list]:
    """Spanning forest of the links among the members of one bucket."""
    pool, a, b = np.arange(len(fp)), [], []
    while len(pool):
        queue, pool = [pool[0]], pool[1:]
        while queue and len(pool):
            x = queue.pop()
            hit = np.bitwise_count(fp[pool] ^ fp[x]) <= radius
            if hit.any():
                got = pool[hit]
                pool = pool[~hit]
                queue.extend(got)
                a.append(np.full(len(got), ids[x]))
                b.append(ids[got])
    return a, b


def verify_runs(radius: int, small: int = 24):
    """mapInArrow function over rows sorted by bucket: emits verified links as a forest per bucket."""

    def links(key: np.ndarray, fp: np.ndarray, ids: np.ndarray):
        cut = np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1
        starts = np.concatenate([[0], cut])
        sizes = np.diff(np.concatenate([starts, [len(fp)]]))
        of_run = np.repeat(np.arange(len(starts)), sizes)
        a, b = [], []
        keep = np.repeat(sizes <= small, sizes)
        r, f, i = of_run[keep], fp[keep], ids[keep]
        for d in range(1, int(min(small, sizes.max(initial=0)))):
            hit = np.flatnonzero((r[d:] == r[:-d]) & (np.bitwise_count(f[d:] ^ f[:-d]) <= radius))
            a.append(i[hit])
            b.append(i[hit + d])
        for k in np.flatnonzero(sizes > small):
            run = slice(starts[k], starts[k] + sizes[k])
            x, y = forest(fp[run], ids[run], radius)
            a += x
            b += y
        a = np.concatenate([np.zeros(0, np.int64), *a])
        b = np.concatenate([np.zeros(0, np.int64), *b])
        return pa.RecordBatch.from_arrays([pa.array(a.astype(np.int64)), pa.array(b.astype(np.int64))], ["a", "b"])

    def over(batches):
        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns[:7]]
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
            key = np.stack(cols[:5], axis=1)
            last = int(np.flatnonzero((key != key[-1]).any(axis=1)).max(initial=-1)) + 1
            held = [c[last:] for c in cols]
            if last:
                yield links(key[:last], cols[5][:last].view(np.uint64), cols[6][:last])
        if held is not None:
            yield links(np.stack(held[:5], axis=1), held[5].view(np.uint64), held[6])

    return over


def hamming_links(fps: DataFrame, radius: int = 2, sample: int = 2048, block: int = 4096) -> DataFrame:
    """Links ``(a, b)`` between the ids of distinct ``fps(fp long, id long)``, enough to reach all that is reachable."""
    n = fps.count()
    some = sorted(r[0] for r in fps.select("fp").where(hash_share(F.col("fp"), sample, n)).collect())  # about ``sample`` of the distinct ones
    plan = plan_search(np.array(some, dtype=np.int64).view(np.uint64), n, radius, (2, 3, 4) if radius < 4 else (radius // 2, 2 * (radius + 1) // 3, radius + 1))
    signed = lambda v: F.lit(v - (1 << 64) if v >= 1 << 63 else v).cast("long")
    # constants fold into one literal: a column per probe would make a method so long that compiling it takes hundreds of MB
    probes = F.array(*[
        F.struct(F.lit(i).alias("part"), signed(mask).alias("mask"), signed(x).alias("flip")) for i, (mask, _, flips) in enumerate(plan) for x in flips
    ])
    rows = fps.select("fp", "id", F.explode(probes).alias("p")).select(
        "p.part", F.col("fp").bitwiseAND(F.col("p.mask")).bitwiseXOR(F.col("p.flip")).alias("key"), F.lit(0).alias("cls"), "fp", "id"
    )
    bucket = ["part", "key", "cls"]
    sizes = rows.groupBy(*bucket).agg(F.count("*").alias("m")).where("m > 1")
    if sum(1 << mask.bit_count() for mask, _, _ in plan) <= 1 << 11:
        sizes = F.broadcast(sizes)  # at most so many buckets: all values of all parts
    dealt = (
        rows.join(sizes, bucket)
        .withColumn("nb", F.ceil(F.col("m") / F.lit(block)).cast("int"))
        .withColumn("s", F.pmod(F.xxhash64("fp", "id", "part"), F.col("nb")).cast("int"))
        .withColumn("o", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
        .select(*bucket, F.least("s", "o").alias("i"), F.greatest("s", "o").alias("j"), "fp", "id")
    )
    width = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    place = [*bucket, "i", "j"]
    return (
        dealt.repartition(width, *place)
        .sortWithinPartitions(*place)
        .select(*[F.col(c).cast("long") for c in (*place, "fp", "id")])
        .mapInArrow(verify_runs(radius), "a long, b long")
    )


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, radius: int = 2, block: int = 4096) -> DataFrame:
    """Fingerprint and component of every row of ``docs``.

    Returns ``doc_id long, fingerprint string, component_id long``. Null or blank texts have fingerprint zero and
    link like any other. A null id takes part in nothing: its component is null. Repeated rows give repeated
    results, an empty table an empty result; other columns are ignored. A very long text is voted in slices.
    """
    fps = stash(fingerprints(docs, id_col, text_col, shingle), "fingerprints")
    distinct = stash(fps.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("id")), "distinct")
    comp = components(hamming_links(distinct, radius, block=block))
    known = distinct.join(comp, distinct.id == comp.node, "left").select("fp", F.coalesce("component", "id").alias("component_id"))
    out = fps.join(known, "fp", "left")
    return out.select(
        "doc_id",
        F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"),
        F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"),
    )


# --- similarity of shingle sets -------------------------------------------------------------------------------

#: Share of the pairs just at the asked similarity that may miss every bucket; pairs above it miss far less often.
MISS = 3e-6
#: Words that pairs of a bucket are compared on.
COMPARED = 3


def bit_gap(similar: float) -> float:
    """Share of fingerprint bits that differ between two large sets of the given Jaccard similarity: the angle of their indicator vectors over pi."""
    return float(np.arccos(2 * similar / (1 + similar)) / np.pi)


def compared_radius(similar: float) -> int:
    """Differing bits of ``COMPARED`` words up to which a pair is verified: 4.5 deviations above the mean of small sets, whose bits differ somewhat more often."""
    gap, bits = min(0.5, bit_gap(similar) + 0.036), 64 * COMPARED
    return int(bits * gap + 4.5 * np.sqrt(bits * gap * (1 - gap)))


def word_plan(n: int, similar: float, parts: tuple[int, ...] = (4, 5, 6, 7, 8)) -> tuple[int, int]:
    """``(words, parts of a word)`` with the least expected cost for ``n`` sets: so many words that at most ``MISS`` of the pairs meet in no part."""
    plans = []
    for m in parts:
        widths = [64 // m + (k < 64 % m) for k in range(m)]
        alone = np.prod([1 - (1 - bit_gap(similar)) ** w for w in widths])
        words = max(COMPARED, int(np.ceil(np.log(MISS) / np.log(alone))))
        plans.append((words * sum(ROW_COST * n + n * n / 2 ** (w + 1) for w in widths), words, m))
    return min(plans)[1:]


@lru_cache
def word_salts(words: int) -> tuple[np.ndarray, np.ndarray]:
    xor, odd = np.random.default_rng(4).integers(0, 1 << 63, (2, words), np.uint64)
    return xor, odd * np.uint64(2) + np.uint64(1)


def word_fingerprints(ids: np.ndarray, words: int) -> np.ndarray:
    """Independent 64-bit SimHash fingerprints of one set of shingle hashes: the bits of word ``k`` are majorities over the ``k``-th mix of the hashes."""
    xor, odd = word_salts(words)
    votes = np.zeros(64 * words, np.int64)
    for at in range(0, len(ids), 255):  # so many ones fit into a byte
        h = (ids[at : at + 255, None] ^ xor) * odd
        h ^= h >> np.uint64(32)
        h *= odd
        h ^= h >> np.uint64(29)
        h *= np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
        votes += np.unpackbits(h.view(np.uint8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint8)
    return np.packbits((2 * votes > len(ids)).astype(np.uint8), bitorder="little").view("<u8")


def shingle_ids(text: str | None, shingle: int) -> np.ndarray:
    """Distinct shingle hashes of a text, sorted."""
    parts = [np.unique(h) for h in shingle_hashes(text, shingle)]
    return np.unique(np.concatenate(parts)) if parts else np.zeros(0, "<u8")


def prefix_keys(ids: np.ndarray, similar: float) -> list[int]:
    """The hashes of a set that come first in one fixed order, so many that two sets of the given similarity share at least one."""
    if not len(ids):
        return []
    order = np.sort(ids * np.uint64(0x9E3779B97F4A7C15))
    return order[: len(ids) - int(np.ceil(similar * len(ids) - 1e-9)) + 1].view(np.int64).tolist()


def similar_forest(sets: list[np.ndarray], ids: np.ndarray, similar: float) -> tuple[list, list]:
    """Spanning forest of the pairs of one bucket whose sets have the given Jaccard similarity, all counted exactly."""
    sizes = np.array([len(x) for x in sets])
    values, place = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    a, b, pool, marked = [], [], np.arange(len(sets)), np.zeros(len(values), bool)
    flat, heads = place, starts[:-1]  # sets of the pool, one after another
    while len(pool):
        queue, drop = [pool[0]], np.arange(len(pool)) == 0
        while queue:
            left = ~drop
            if drop.any():
                flat, pool = flat[np.repeat(left, sizes[pool])], pool[left]
                heads = np.concatenate([[0], np.cumsum(sizes[pool])])[:-1].astype(np.int64)
            if not len(pool):
                break
            x = queue.pop()
            own = place[starts[x] : starts[x + 1]]
            marked[own] = True
            both = np.add.reduceat(marked[flat].astype(np.int64), heads)
            marked[own] = False
            drop = both / (sizes[x] + sizes[pool] - both) >= similar
            got = pool[drop]
            queue.extend(got)
            a.append(np.full(len(got), ids[x]))
            b.append(ids[got])
    return a, b


def verify_sets(similar: float):
    """mapInArrow function over rows ``(key, i, j, id, shingles)`` sorted by bucket: verified links as a forest per bucket."""

    def over(batches):
        now, ids, sets = None, [], []
        a, b = [], []

        def close():
            if len(ids) > 1:
                x, y = similar_forest(sets, np.array(ids, np.int64), similar)
                a.extend(x)
                b.extend(y)
            ids.clear()
            sets.clear()

        def links():
            rows = [np.concatenate([np.zeros(0, np.int64), *x]).astype(np.int64) for x in (a, b)]
            a.clear()
            b.clear()
            return pa.RecordBatch.from_arrays([pa.array(x) for x in rows], ["a", "b"])

        for batch in batches:
            for key, i, j, id_, packed in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if (key, i, j) != now:
                    close()
                    now = key, i, j
                ids.append(id_)
                sets.append(np.frombuffer(packed, "<u8"))
            yield links()
        close()
        yield links()

    return over


def close_groups(fp: np.ndarray, radius: int, tile: int = 64) -> np.ndarray:
    """Label of each row of ``fp`` (one row of words each): rows reachable over pairs within ``radius`` bits share one."""
    n = len(fp)
    label, a, b, hits = np.arange(n), [], [], 0
    words = [np.ascontiguousarray(w) for w in fp.T]
    apart = lambda x, y: sum(np.bitwise_count(w[x] ^ w[y]) for w in words)  # noqa: E731  (at most 192: fits a byte)
    for at in range(0, n, tile):
        near = apart(np.s_[at : at + tile, None], np.s_[None, at:]) <= radius
        i, j = np.divmod(np.flatnonzero(near), n - at)
        a.append(i[i < j] + at)
        b.append(j[i < j] + at)
        hits += len(a[-1])
        if hits > 32 * n:  # large groups: a search that takes reached rows out of the pool
            pool = np.arange(n)
            while len(pool):
                root, queue, pool = pool[0], [pool[0]], pool[1:]
                while queue and len(pool):
                    hit = apart(pool, queue.pop()) <= radius
                    label[pool[hit]] = root
                    queue.extend(pool[hit])
                    pool = pool[~hit]
            return label
    a, b = (np.concatenate([np.zeros(0, np.int64), *x]) for x in (a, b))
    while len(a):
        least = np.minimum(label[a], label[b])
        if (label[a] == least).all() and (label[b] == least).all():
            break
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
    return label


def close_runs(radius: int):
    """mapInArrow function over rows ``(key, id, words)`` sorted by key: ``(key, id)`` of the rows that are close to others of their bucket, a key a group."""

    def groups(key: np.ndarray, ids: np.ndarray, fp: np.ndarray):
        cut = np.concatenate([[0], np.flatnonzero(key[1:] != key[:-1]) + 1, [len(key)]])
        keys, members = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for lo, hi in zip(cut[:-1], cut[1:], strict=True):
            if hi - lo > 1:
                label = close_groups(fp[lo:hi], radius)
                many = np.bincount(label)[label] > 1
                keys.append(ids[lo:hi][label[many]] * np.int64(0x5851F42D4C957F2D) ^ np.int64(key[lo]))
                members.append(ids[lo:hi][many])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), pa.array(np.concatenate(members))], ["key", "id"])

    def over(batches):
        held = []
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            key, ids, fp = cols[0], cols[1], np.stack([c.view(np.uint64) for c in cols[2:]], axis=1)
            first = int(np.searchsorted(key, key[-1]))
            if held and (first or held[-1][0][-1] != key[0]):
                whole = [np.concatenate(x) for x in zip(*held, (key[:first], ids[:first], fp[:first]), strict=True)]
                held = []
                yield groups(*whole)
            elif first:
                yield groups(key[:first], ids[:first], fp[:first])
            held.append((key[first:], ids[first:], fp[first:]))
        if held:
            yield groups(*[np.concatenate(x) for x in zip(*held, strict=True)])

    return over


def word_candidates(distinct: DataFrame, n: int, parts: int, similar: float, sample: int = 512) -> DataFrame:
    """``(key, id)``: groups of ids of ``distinct(id, words)`` that share a part of a word and are close on ``COMPARED`` words; all that may be similar meet in some group.

    Each word has the plan of ``plan_search`` at the radius that one agreeing part implies: a pair within ``parts - 1`` bits in any word always meets.
    """
    some = sorted(tuple(r[0]) for r in distinct.select("words").where(hash_share(F.col("id"), sample, n)).collect() if r[0])  # about ``sample`` of the sets
    if not some:
        some = [tuple(r[0]) for r in distinct.select("words").where("size(words) > 0").limit(1).collect()]
    signed = lambda v: F.lit(v - (1 << 64) if v >= 1 << 63 else v).cast("long")
    probes, part = [], 0
    for k, word in enumerate(np.array(some, dtype=np.int64).T):
        for mask, _, flips in plan_search(word.view(np.uint64), n, parts - 1, (parts,)):
            probes += [F.struct(F.lit(part).alias("part"), F.lit(k).alias("word"), signed(mask).alias("mask"), signed(x).alias("flip")) for x in flips]
            part += 1
    if not probes:
        return distinct.where("false").select(F.lit(0).cast("long").alias("key"), "id")
    compared = [F.col("words")[k].alias(f"w{k}") for k in range(COMPARED)]
    rows = distinct.where("size(words) > 0").select("id", "words", F.explode(F.array(*probes)).alias("p"))
    # buckets are named by a hash: two of one name are one bucket, which the comparison sorts out
    key = F.xxhash64("p.part", F.expr("words[p.word]").bitwiseAND(F.col("p.mask")).bitwiseXOR(F.col("p.flip"))).bitwiseAND(F.lit(0x7FFFFFFF)).cast("int")
    width = int(distinct.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = rows.select(key.alias("key"), "id", *compared).repartition(width, "key").sortWithinPartitions("key")
    return dealt.mapInArrow(close_runs(compared_radius(similar)), "key long, id long")


def similar_links(docs: DataFrame, rows: DataFrame, shingle: int, similar: float, block: int = 1 << 19) -> DataFrame:
    """Verified links ``(a, b)`` between the ids of a bucket of ``rows(key, id, n)``; a bucket of more than ``block`` shingles is dealt out as pairs of blocks."""
    sizes = rows.groupBy("key").agg(
        F.count("*").alias("m"), F.sum("n").alias("total"), F.min("id").alias("lo"), F.max("id").alias("hi"), F.bit_xor(F.xxhash64("id")).alias("mix"), F.sum(F.xxhash64("id").cast("decimal(38,0)")).alias("sum")
    )
    # many buckets of a group have the same members: one of each kind is enough
    sizes = sizes.where("m > 1").groupBy("m", "total", "lo", "hi", "mix", "sum").agg(F.min("key").alias("key")).select("key", "total")
    members = stash(
        rows.join(sizes, "key")
        .withColumn("nb", F.ceil(F.col("total") / F.lit(block)).cast("int"))
        .withColumn("s", F.pmod(F.xxhash64("id", "key"), F.col("nb")).cast("int"))
        .withColumn("o", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
        .select("key", F.least("s", "o").alias("i"), F.greatest("s", "o").alias("j"), "id"),
        "members",
    )

    def pack(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shingle_ids(t.as_py(), shingle).tobytes() for t in b.column(1)], pa.binary())], ["id", "shingles"])

    wanted = stash(members.select("id").distinct(), "wanted")  # few: as a table of its own its size is known, and texts need not be shuffled for it
    asked = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(wanted, "id", "left_semi")
    width = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    place = ["key", "i", "j"]
    dealt = members.join(map_texts(asked, pack, "id long, shingles binary"), "id").select(*place, "id", "shingles")
    return map_texts(dealt.repartition(width, *place).sortWithinPartitions(*place), verify_sets(similar), "a long, b long")


def similar_documents(docs: DataFrame, shingle: int = 5, similar: float = 0.8, exact: bool = False) -> DataFrame:
    """``(doc_id, component_id)``: documents reachable over pairs with at least the given similarity of their distinct word shingles.

    Candidates come from SimHash fingerprints and their pigeonhole search (``word_candidates``), links from the exact sets: no pair below is linked, and a pair just at the
    similarity is missed in ``MISS`` of cases. ``exact`` misses none: candidates then share one of the first fifth of their shingles in a fixed order (more keys, and
    large buckets for common shingles). Equal sets, the empty one too, are one group. Same rules for nulls, blanks, repeats and empty tables as ``near_duplicates``.
    """
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    total = src.count()
    words, parts = word_plan(total, similar)
    keys = (lambda x: prefix_keys(x, similar)) if exact else (lambda x: word_fingerprints(x, words).view(np.int64).tolist() if len(x) else [])

    def read(batches):
        for b in batches:
            sets = [shingle_ids(t.as_py(), shingle) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([len(x) for x in sets], pa.int64()), pa.array([xxhash.xxh3_128_digest(x.tobytes()) for x in sets], pa.binary()), pa.array([keys(x) for x in sets], pa.list_(pa.int64()))],
                ["doc_id", "n", "mark", "words"],
            )

    sets = stash(map_texts(src, read, "doc_id long, n long, mark binary, words array<long>"), "sets")
    first = sets.groupBy("mark").agg(F.min("doc_id").alias("id"))
    known = stash(first, "distinct")
    distinct = stash(sets.join(known, "mark").where("doc_id = id").select("id", "n", "words"), "words")
    if exact:
        rows = distinct.select(F.explode("words").alias("key"), "id", "n")
    else:
        rows = stash(word_candidates(distinct, total, parts, similar), "candidates").join(distinct.select("id", "n"), "id")
    comp = components(similar_links(src, rows, shingle, similar))
    known = known.join(comp, known.id == comp.node, "left").select("mark", F.coalesce("component", "id").alias("component_id"))
    return sets.select("doc_id", "mark").join(known, "mark").select("doc_id", "component_id")


def drop_near_duplicates(docs: DataFrame, shingle: int = 5, similar: float = 0.8) -> DataFrame:
    """Rows of ``docs`` whose id is the smallest of its group (one document of each group stays); rows without an id stay."""
    comp = similar_documents(docs, shingle, similar)
    losers = comp.where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(losers, "doc_id", "left_anti").select(*docs.columns)
