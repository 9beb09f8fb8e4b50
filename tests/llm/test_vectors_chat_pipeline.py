"""Vectors, chat threads, components, and the pipeline."""

import random
from collections import Counter

import numpy as np
import pytest

from rankmesh.llm import op5_cell_dedup as cells
from rankmesh.llm import op7_quote_threads as quotes
from rankmesh.llm import op9_threshold_topk as topk
from rankmesh.llm.common import components

SCHEMA = "vec_id long, embedding array<float>, label int"


def brute_components(ids, near):
    top = {i: i for i in ids}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in near:
        x, y = sorted((find(a), find(b)))
        top[y] = x
    return {i: find(i) for i in ids}


def test_components_match_brute_force(spark):
    r = random.Random(5)
    edges = [(r.randrange(300), r.randrange(300)) for _ in range(200)] + [(1000 + i, 1001 + i) for i in range(70)] + [(2000, 2001 + i) for i in range(50)] + [(7, None), (8, 8)]
    got = {x.node: x.component for x in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    pairs = [(a, b) for a, b in edges if b is not None and a != b]
    assert got == brute_components({x for p in pairs for x in p}, pairs)
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def vectors(n=400, dim=16, seed=0):
    r = np.random.default_rng(seed)
    base = r.normal(size=(40, dim))
    x = base[r.integers(0, 40, n)] + r.normal(size=(n, dim)) * r.choice([0.02, 0.12, 0.4], n)[:, None]
    x[20:30] = x[20]  # exact copies
    x = (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)
    label = r.integers(0, 2, n)
    label[20:30] = 1
    return [(i, [float(v) for v in row], int(k)) for i, (row, k) in enumerate(zip(x, label, strict=True))]


@pytest.mark.parametrize("options", [{}, {"per_cell": 30, "block": 16, "reach": None}, {"per_cell": 30, "block": 64}])
def test_links_match_brute_force(spark, options):
    rows = vectors()
    x, label = np.array([r[1] for r in rows]), np.array([r[2] for r in rows])
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (x @ x.T >= 0.93) & (label[:, None] == label[None, :])
    np.fill_diagonal(near, False)
    got = {r.vec_id: r for r in cells.near_duplicates(spark.createDataFrame(rows, SCHEMA), **options).collect()}
    links = np.array([got[i].n_links for i in range(len(rows))])
    if options.get("reach", 4.0) is None or not options:
        assert (links == near.sum(axis=1)).all()
        want = brute_components(range(len(rows)), [(i, j) for i, j in zip(*np.nonzero(near), strict=True)])
        assert {i: r.component_id for i, r in got.items()} == want
    else:
        assert (links <= near.sum(axis=1)).all() and links.sum() >= 0.97 * near.sum()  # recall
    assert all(r.kept == (r.vec_id == r.component_id) for r in got.values())


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_recall_of_planted_pairs_in_many_cells(spark, seed):
    """64 dimensions, pairs planted at cosines from 0.93 to 1, about a hundred cells: no false link, recall per band."""
    r = np.random.default_rng(seed)
    n, dim = 3000, 64
    x = r.normal(size=(n, dim))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    cos = r.uniform(0.9301, 0.9999, n)
    side = r.normal(size=(n, dim))
    side -= (side * x).sum(1, keepdims=True) * x
    side /= np.linalg.norm(side, axis=1, keepdims=True)
    both = np.concatenate([x, cos[:, None] * x + np.sqrt(1 - cos**2)[:, None] * side])
    rows = [(i, [float(v) for v in row], 1) for i, row in enumerate(both)]
    near = both @ both.T >= 0.93
    np.fill_diagonal(near, False)
    got = {g.vec_id: g for g in cells.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), per_cell=60).collect()}
    links = np.array([got[i].n_links for i in range(2 * n)])
    assert (links <= near.sum(axis=1)).all()
    for low in (0.93, 0.94, 0.96, 0.98):
        band = (cos >= low) & (cos < low + 0.02)
        assert (links[:n][band] > 0).mean() >= 0.97, low


def test_awkward_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(1, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, [1.0, 0.0], None), (4, None, 1), (5, [0.0, 0.0], 1), (6, [nan, 1.0], 1), (7, [inf, 1.0], 1), (8, [None, 1.0], 1), (None, [1.0, 0.0], 1), (9, [], 1), (10, [1.0, 0.0, 0.0], 1), (11, [3e38, 0.0], 1)]
    df = spark.createDataFrame(rows, SCHEMA).selectExpr("*", "1 as grp", "2 as cell")
    got = Counter(tuple(r) for r in cells.near_duplicates(df).collect())
    alone = [(i, 0, i, True) for i in (3, 4, 5, 6, 7, 8, 9, 10)] + [(None, 0, None, True)]
    assert got == Counter([(1, 2, 1, True), (2, 2, 1, False), (11, 2, 1, False), *alone])
    assert cells.near_duplicates(df.limit(0)).count() == 0
    best = topk.top_k(df, k=2, every=1).where("query_id = 1").orderBy("rank").collect()
    assert [(r.vec_id, r.score) for r in best] == [(11, 2**63 - 1), (2, 65536)]
    assert topk.top_k(df.limit(0)).count() == 0


@pytest.mark.parametrize("block,query_block", [(16384, 512), (64, 3)])
def test_top_k_matches_brute_force(spark, block, query_block):
    rows = vectors(300, 8, 3) + [(1000 + i, [0.5] * 8, 0) for i in range(30)] + [(2000, [0.0] * 8, 0)]
    v = {i: np.floor(256 * np.array(e)).astype(int) for i, e, _ in rows}
    got = topk.top_k(spark.createDataFrame(rows, SCHEMA), k=5, every=50, block=block, query_block=query_block)
    want = []
    for q in v:
        if q % 50 == 0:
            best = sorted((-int(v[q] @ v[o]), o) for o in v if o != q)[:5]
            want += [(q, k + 1, o, -s) for k, (s, o) in enumerate(best)]
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_threshold_search_stops_early():
    r = np.random.default_rng(1)
    x = r.integers(-20, 20, (5000, 3))
    x[77] = (250, 250, 250)
    lists = topk.Lists(np.arange(5000), x, 256)
    scores, ids, depth = lists.top(np.array([200, 200, 100]), -1, 1)
    assert ids.tolist() == [77] and scores.tolist() == [250 * 500] and depth < 500


# --- 7 chat ------------------------------------------------------------------------------------------------------------------------

CHAT = [
    (1, 0, "user", "How do I sort a list?\nIn place, please."),
    (1, 1, "assistant", "On Monday, user wrote:\n> How do I sort a list?\nCall sort() on it."),
    (1, 2, "user", "> > how do I sort a LIST?\n> Call sort() on it.\nThanks, and reversed?"),
    (1, 3, "assistant", ">> call sort() on it\n> Thanks, and reversed?\nPass reverse=True."),
    (1, 4, "user", "A new topic."),
    (2, 0, "user", "> Pass reverse=True.\nSeen elsewhere: good."),
    (2, 1, "user", "> never said anywhere\nhm"),
    (3, 0, None, None),
    (None, 1, "user", "> A new topic.\nlost"),
]


def test_threads(spark):
    df = spark.createDataFrame(CHAT, "conv_id long, turn long, role string, text string").selectExpr("*", "1 as body", "2 as lines", "3 as depth")
    got = {(r.conv_id, r.turn): r for r in quotes.reply_threads(df).collect()}
    assert len(got) == len(CHAT)
    parent = {k: (r.parent_conv, r.parent_turn) for k, r in got.items()}
    assert parent[1, 1] == (1, 0) and parent[1, 2] == (1, 1) and parent[1, 3] == (1, 2)
    assert parent[2, 0] == parent[1, 4] == parent[2, 1] == parent[3, 0] == parent[None, 1] == (None, None)
    assert got[1, 3].depth == 3 and (got[1, 3].root_conv, got[1, 3].root_turn) == (1, 0)
    assert got[1, 1].body == "Call sort() on it." and got[1, 2].body == "Thanks, and reversed?" and got[1, 2].max_level == 2 and got[3, 0].body == ""
    assert got[1, 0].formatted == "<|user|>\nHow do I sort a list?\nIn place, please.\n<|end|>"


def test_deeper_quotes_are_linked(spark):
    rows = [(1, 0, "user", "known line"), (1, 1, "assistant", "> known line\nan answer"), (1, 2, "user", ">> known line\n> an edited answer\nwhy"), (1, 3, "user", ">> known line\n> an answer\nso")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.turn: r for r in quotes.reply_threads(df).collect()}
    assert (got[2].parent_conv, got[2].parent_turn, got[2].root_turn, got[2].depth) == (1, 0, 0, 1)
    assert (got[3].parent_turn, got[3].depth) == (1, 2)
    assert {t: [tuple(x) for x in r.links] for t, r in got.items()} == {0: [], 1: [(1, 1, 0, 1)], 2: [(2, 1, 0, 1)], 3: [(1, 1, 1, 1), (2, 1, 0, 1)]}


def plain_parents(rows):
    """Parents and links by plain Python over all messages, without joins on hashes."""
    import regex

    norm = lambda t: regex.sub(r"[^\p{L}\p{N}]+", " ", t.lower()).strip()

    def parse(text):
        out = []
        for line in (text or "").replace("\r\n", "\n").replace("\r", "\n").split("\n"):
            marks = regex.match(r"^\s*>[\s>]*", line)
            m = marks.group() if marks else ""
            out.append((m.count(">"), line[len(m):], norm(line[len(m):])))
        return out

    def units(words):
        return {" ".join(words[i : i + 5]) for i in range(len(words) - 4)} if len(words) >= 5 else {("short", " ".join(words))}

    bodies, asks = {}, {}
    for c, t, text in rows:
        lines = parse(text)
        own = [(level, content, p) for i, (level, content, p) in enumerate(lines) if level == 0 and not (content.startswith("On ") and content.endswith("wrote:") and i + 1 < len(lines) and lines[i + 1][0])]
        words = " ".join(p for *_, p in own if p).split()
        short = [p for p in [*(p for *_, p in own), " ".join(words)] if p and len(p.split()) < 5]
        bodies[c, t] = (units(words) if len(words) >= 5 else set()) | {("short", p) for p in short}
        runs, last = [], (0, "")
        for level, _, p in lines:
            if level and (last[0] != level or not last[1]):
                runs.append((level, []))
            if level:
                runs[-1][1].append(p)
            last = (level, p)
        asks[c, t] = {(level, " ".join(" ".join(ps).split())) for level, ps in runs if any(ps)}
    out = {}
    for (c, t), quoted in asks.items():
        votes = Counter()
        for level, text in quoted:
            own, hits = units(text.split()), Counter()
            for u in own:
                near = [k for k in bodies if k[0] == c and k[1] < t and u in bodies[k]]
                far = [k for k in bodies if u in bodies[k]]
                if near:
                    hits[min(near)] += 1
                elif far and min(far) < (c, t) and not isinstance(u, tuple):
                    hits[min(far)] += 1
            for o, n in hits.items():
                if 2 * n >= len(own) and (o[0] == c or n >= quotes.FAR):
                    votes[level, o] += n
        links = sorted((level, *o, n) for (level, o), n in votes.items())
        best = max(((-level, n, o) for (level, o), n in votes.items()), default=None)
        out[c, t] = (best[2] if best else (None, None), links)
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_threads_match_plain_python(spark, seed):
    """Generated threads: nested, wrapped anew, partly quoted, edited, shared between conversations."""
    r = random.Random(seed)
    vocabulary = [f"w{i}é" for i in range(400)]
    shared = " ".join(r.choice(vocabulary) for _ in range(25))
    rows = []
    for c in range(25):
        said = []
        for t in range(r.randrange(1, 8)):
            own = " ".join(r.choice(vocabulary) for _ in range(r.choice([1, 3, 8, 40])))
            text = own if r.random() < 0.8 else f"{own}\n{shared}"
            quote = []
            if said and r.random() < 0.8:
                for level, k in enumerate(sorted(r.sample(range(len(said)), min(len(said), r.choice([1, 1, 2]))), reverse=True), 1):
                    words = said[k].split()
                    cut = words[r.randrange(len(words)) :] if r.random() < 0.3 else words
                    if r.random() < 0.3:
                        cut = [w if r.random() < 0.9 else "edited" for w in cut]
                    wide = r.choice([3, 7, 100])
                    block = [("> " * level if r.random() < 0.5 else ">" * level + " ") + " ".join(cut[i : i + wide]).upper() for i in range(0, len(cut), wide)]
                    quote = block + ([">" * level] if r.random() < 0.3 else []) + quote
                if r.random() < 0.5:
                    quote = ["On Monday, someone wrote:", *quote]
            if r.random() < 0.1:
                quote.append(f"> {shared}")
            rows.append((c, t, "\n".join([*quote, text])))
            said.append(own)
    df = spark.createDataFrame([(c, t, "user", x) for c, t, x in rows], "conv_id long, turn long, role string, text string")
    got = {(x.conv_id, x.turn): ((x.parent_conv, x.parent_turn), [tuple(y) for y in x.links]) for x in quotes.reply_threads(df).collect()}
    want = plain_parents(rows)
    assert got == want
    assert sum(p != (None, None) for p, _ in want.values()) > 25 and any(p[0] not in (None, k[0]) for k, (p, _) in want.items())


def test_passages_of_other_conversations(spark):
    long = "this passage is long enough that nobody else would write it by chance"
    rows = [(1, 0, "user", f"Yes\n{long}"), (2, 0, "user", "> Yes\nno link"), (2, 1, "user", "> " + long.replace(" nobody", "\n> nobody") + "\nlinked")]
    got = {(r.conv_id, r.turn): r for r in quotes.reply_threads(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got[2, 0].parent_conv is None and (got[2, 1].parent_conv, got[2, 1].parent_turn) == (1, 0)


def test_common_quotes_do_not_multiply(spark):
    rows = [(c, t, "user", "hello there" if t == 0 else f"> hello there\nreply {c} {t}") for c in range(60) for t in range(4)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = quotes.reply_threads(df).collect()
    assert len(got) == len(rows) and all((r.parent_conv, r.parent_turn) == (r.conv_id, 0) for r in got if r.turn)


def test_threads_are_native_and_whole(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet")
    out = quotes.reply_threads(df)
    assert "Python" not in out._jdf.queryExecution().toString() and "Arrow" not in out._jdf.queryExecution().toString()
    assert Counter((r.conv_id, r.turn, r.body) for r in out.collect()) == Counter((r.conv_id, r.turn, r.text) for r in df.collect())
    assert quotes.reply_threads(df.limit(0)).count() == 0


# --- pipeline ----------------------------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark):
    import corpus_pipeline
    from tests.llm.test_text_operators import brute_lines, shingle_set

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = [docs]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        from rankmesh.llm.common import stash

        seen.append(stash(stage(spark, seen[-1], sf), "test-stage"))
        assert seen[-1].columns == docs.columns
    quality, lines, near, mixed = seen[1:]
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r.doc_id for r in quality.collect()}
    good = [i for i, v in labels.items() if v]
    assert sum(i in kept for i in good) >= 0.9 * len(good)
    rows = [(r.doc_id, r.text) for r in quality.collect()]
    assert {r.doc_id: r.text for r in lines.collect()} == brute_lines(rows)
    sets = {r.doc_id: shingle_set(r.text) for r in lines.collect()}
    comp = brute_components(sets, [(a, b) for a in sets for b in sets if b < a and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])])
    want, got = {i for i, c in comp.items() if i == c}, {r.doc_id for r in near.collect()}
    assert len(want ^ got) <= 0.02 * len(want)  # borderline pairs are judged by an estimate
    total = sum(len(r.text.split()) for r in near.collect())
    assert abs(sum(len(r.text.split()) for r in mixed.collect()) - total) < 0.02 * total
    out = corpus_pipeline.run(spark, sf).collect()
    assert Counter(r.doc_id for r in out) == Counter(r.doc_id for r in mixed.collect())
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0


def test_all_queries_are_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)) and "pipeline" in names
