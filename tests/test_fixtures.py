"""Worked examples and closed forms."""

import pytest
from pyspark.sql import functions as F

from rankmesh.operators import edits, graph, measures, onetask, search, sync, variants
from rankmesh.operators.chaotic import Run, chaotic_rank, chaotic_solve, present_peers, with_peers
from rankmesh.sources.durable import colocate

D = 0.85


def edges_of(spark, links):
    return graph.clean_links(spark.createDataFrame(links, "src long, dst long"))


def plain(links, d=D, passes=400):
    """The fixed point by plain iteration."""
    links = {(a, b) for a, b in links if a != b}
    docs, out = {x for p in links for x in p}, {}
    for a, _ in links:
        out[a] = out.get(a, 0) + 1
    rank = dict.fromkeys(docs, 1.0)
    for _ in range(passes):
        new = dict.fromkeys(docs, 1 - d)
        for a, b in links:
            new[b] += d * rank[a] / out[a]
        rank = new
    return rank


def ranked(spark, links, lone=(), **options):
    e = edges_of(spark, links)
    nodes = graph.nodes_of(e).union(spark.createDataFrame([(x,) for x in lone], "doc long"))
    return {r.doc: r["rank"] for r in sync.sync_rank(e, nodes, max_passes=10, **options).collect()}


def test_closed_forms(spark):
    assert ranked(spark, [(1, 2), (2, 1)], lone=[9]) == pytest.approx({1: 1, 2: 1, 9: 0.15})
    assert ranked(spark, [(1, 2), (2, 3)]) == pytest.approx({1: 0.15, 2: 0.2775, 3: 0.385875})
    assert ranked(spark, [(i, 9) for i in range(4)])[9] == pytest.approx(0.66)
    assert ranked(spark, [(9, i) for i in range(4)])[2] == pytest.approx(0.181875)
    assert ranked(spark, [(1, 2), (2, 3)], form="scaled") == pytest.approx({1: 0.15 / D, 2: 0.2775 / D, 3: 0.385875 / D})


@pytest.mark.parametrize("d", [0.5, 0.95])
def test_other_dampings(spark, d):
    assert ranked(spark, [(1, 2), (2, 3)], d=d)[3] == pytest.approx((1 - d) * (1 + d + d * d))


def test_dirty_links(spark):
    raw = spark.createDataFrame([(1, 2), (1, 2), (1, 1), (1, 7), (None, 2), (2, None)], "src long, dst long")
    nodes = spark.createDataFrame([(1,), (2,)], "doc long")
    assert sorted(map(tuple, graph.clean_links(raw, nodes).collect())) == [(1, 2, 1)]
    assert graph.clean_links(raw).count() == 2
    assert graph.clean_links(raw, drop_self=False).where("src = 1").first().out_n == 3
    assert graph.clean_links(raw, nodes, collapse=False).count() == 2
    empty = graph.clean_links(raw.limit(0))
    assert sync.sync_rank(empty, nodes, max_passes=3).count() == 2 and sync.sync_rank(empty, nodes.limit(0), max_passes=3).count() == 0


SMALL = [(1, 2), (1, 3), (2, 3), (3, 1), (4, 3), (4, 5), (5, 4), (5, 1), (6, 1)]


@pytest.mark.parametrize("options", [{}, {"visibility": "actual", "error_mode": "absolute"}, {"compare_to": "shown", "announce_initial": True}, {"p_deliver": 0.6}])
def test_every_form_reaches_the_reference(spark, options):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e)
    want = plain(SMALL)
    got = chaotic_rank(e, n, 1e-2, peers=3, **options)
    assert {r.doc: r["rank"] for r in got.ranks.collect()} == pytest.approx(want, rel=0.1)


def test_churn_reaches_the_reference_and_empties_its_queue(spark):
    e = edges_of(spark, SMALL)
    got = chaotic_rank(e, graph.nodes_of(e), [Run(0, 1e-2, 1.0), Run(1, 1e-2, 0.5)], peers=4)
    want = plain(SMALL)
    for run in (0, 1):
        assert {r.doc: r["rank"] for r in got.ranks.where(F.col("run") == run).collect()} == pytest.approx(want, rel=0.1)
    log = got.pass_log.collect()
    assert got.passes[1] > got.passes[0] and max(r.queued for r in log) <= e.count()
    assert [r.queued for r in log if r.run == 1][-1] == 0
    assert sum(present_peers(500, 0.75, 3)) == 375


def test_messages_count_cross_peer_links_only(spark):
    e = edges_of(spark, SMALL)
    one = chaotic_rank(e, graph.nodes_of(e), 1e-4, peers=1).pass_log.agg(F.sum("cross_msgs"), F.sum("local_updates")).first()
    assert one[0] == 0 and one[1] > 0
    two = edges_of(spark, [(1, 2), (2, 1)])
    placement = spark.createDataFrame([(1, 0), (2, 1)], "doc long, peer int")
    n = graph.nodes_of(two)
    assert chaotic_rank(two, n, 1e-3, placement=placement).pass_log.agg(F.sum("cross_msgs")).first()[0] == 0  # already at rest
    assert chaotic_rank(two, n, 1e-3, placement=placement, initial_rank=0.5).pass_log.agg(F.sum("cross_msgs")).first()[0] > 0


def test_smaller_thresholds_cost_more_and_err_less(spark):
    nodes = spark.range(800).select(F.col("id").alias("doc"))
    e = graph.clean_links(graph.powerlaw_links(nodes, 800, density=3.0))
    got = chaotic_rank(e, nodes, [Run(0, 1e-1), Run(1, 1e-2), Run(2, 1e-3)], peers=50)
    exact = sync.sync_rank(e, nodes, tol=1e-5, max_passes=200)
    worst = [measures.relative_error(got.ranks.where(F.col("run") == r), exact).agg(F.max("err")).first()[0] for r in range(3)]
    sent = [got.pass_log.where(F.col("run") == r).agg(F.sum("cross_msgs")).first()[0] for r in range(3)]
    assert worst[0] > worst[1] > worst[2] and worst[2] < 0.01 and sent[0] < sent[1] < sent[2]
    assert min(r["rank"] for r in exact.collect()) >= 0.15 - 1e-12
    mass = sync.rank_mass(exact, e).first()
    assert mass.mass == pytest.approx(mass.due)


def test_general_solver(spark):
    entries = spark.createDataFrame([(1, 2, 0.5), (2, 1, -0.25), (2, 3, 0.1), (3, 1, 0.2)], "row long, col long, val double")
    c = spark.createDataFrame([(1, 1.0), (2, 2.0), (3, 0.0)], "row long, val double")
    x = {r.row: r.x for r in chaotic_solve(entries, c, eps=1e-6).collect()}
    assert x[1] == pytest.approx(1 + 0.5 * x[2], abs=1e-4) and x[2] == pytest.approx(2 - 0.25 * x[1] + 0.1 * x[3], abs=1e-4) and x[3] == pytest.approx(0.2 * x[1], abs=1e-4)


def test_insert_example_and_joint_inserts(spark):
    e = edges_of(spark, [(1, 2), (1, 3), (1, 4), (2, 5), (2, 6)])
    seeds = spark.createDataFrame([(1,)], "doc long")
    one = edits.insert_reach(e, seeds, [1e-6], damped=False).first()
    assert (one.path_len, one.coverage) == (2, 5)
    assert edits.insert_reach(e, seeds, [0.5], damped=True).first().path_len == 1
    grow = edges_of(spark, SMALL)
    start = sync.sync_rank(grow, graph.nodes_of(grow), tol=1e-5, max_passes=200)
    new = spark.createDataFrame([(10,), (11,)], "doc long")
    links = [(10, 3), (10, 4), (11, 3), (11, 4)]
    ranks, grown, log = edits.insert_documents(start, grow, spark.createDataFrame(links, "src long, dst long"), new, eps=1e-3)
    assert {r.doc: r["rank"] for r in ranks.collect()} == pytest.approx(plain(SMALL + links), rel=1e-2)
    single = sum(edits.insert_documents(start, grow, spark.createDataFrame(links[k : k + 2], "src long, dst long"), new.where(F.col("doc") == 10 + k // 2), eps=1e-3)[2].count() for k in (0, 2))
    assert log.count() <= single
    back, _, _ = edits.delete_documents(ranks, grown, new, eps=1e-3, rescale_in_links=True)
    assert {r.doc: r["rank"] for r in back.collect()} == pytest.approx(plain(SMALL), rel=1e-2)


def test_delete_keeps_or_rescales_shares(spark):
    e = edges_of(spark, [(1, 2), (1, 3)])
    start = sync.sync_rank(e, graph.nodes_of(e), tol=1e-11, max_passes=50)
    gone = spark.createDataFrame([(3,)], "doc long")
    kept, _, _ = edits.delete_documents(start, e, gone, eps=1e-3)
    spread, _, _ = edits.delete_documents(start, e, gone, eps=1e-3, rescale_in_links=True)
    assert {r.doc: r["rank"] for r in kept.collect()} == pytest.approx({1: 0.15, 2: 0.15 + 0.1275 / 2})
    assert {r.doc: r["rank"] for r in spread.collect()} == pytest.approx({1: 0.15, 2: 0.2775})
    peers = spark.createDataFrame([(1, 0), (2, 0), (3, 1)], "doc long, peer int")
    assert edits.apply_peer_change(start, e, peers, 1, "transient")[2] is None
    assert edits.apply_peer_change(start, e, peers, 1, "gone", 1e-10)[0].count() == 2


def test_blocks_surfers_and_replicas(spark):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e)
    want = plain(SMALL)
    got, outer = variants.block_rank(e, n, n.withColumn("peer", F.pmod("doc", F.lit(2)).cast("int")), inner_eps=1e-6, outer_eps=1e-4)
    assert {r.doc: r["rank"] for r in got.collect()} == pytest.approx(want, rel=1e-2)
    guess = {r.doc: r["rank"] for r in variants.surfer_rank(e, n, walks=400).collect()}  # until the last walk has ended
    assert guess == pytest.approx(want, rel=0.3)
    with pytest.raises(RuntimeError):
        variants.surfer_rank(e, n, walks=400, max_steps=2)
    docs = spark.createDataFrame([(1, "a"), (2, "b"), (3, "a"), (4, None)], "doc_id long, text string")
    assert [tuple(r) for r in variants.copies_of(docs).collect()] == [(3, 1)]


def test_blocks_in_one_task_are_those_of_the_exchanges(spark):
    links = [*SMALL, (50, 51), (51, 52), (52, 50), (50, 1), (7, 7)]
    e = edges_of(spark, links)
    n = graph.nodes_of(e)
    home = n.withColumn("peer", F.pmod("doc", F.lit(3)).cast("int"))
    loose = {"inner_eps": 1e-4, "outer_eps": 0.1}
    one, passes = variants.block_rank(e, n, home, **loose, task_links=1000)
    many, outer = variants.block_rank(e, n, home, **loose, task_links=2)  # too large for a task
    assert passes == outer and {r.doc: r["rank"] for r in one.collect()} == pytest.approx({r.doc: r["rank"] for r in many.collect()}, rel=1e-12)
    one, _ = variants.block_rank(e, n, home, inner_eps=1e-10, outer_eps=1e-8, task_links=1000)
    assert {r.doc: r["rank"] for r in one.collect()} == pytest.approx(plain(links), rel=1e-6)
    with pytest.raises(RuntimeError):
        variants.block_rank(e, n, home, **loose, max_outer=2, task_links=1000)


@pytest.mark.parametrize("options", [{}, {"visibility": "actual"}, {"error_mode": "absolute", "compare_to": "shown", "announce_initial": True}])
def test_packed_passes_are_those_of_the_task(spark, options):
    links = [*SMALL, (50, 51), (51, 52), (52, 50), (50, 1), (51, 99)]
    e = edges_of(spark, links)
    n = graph.nodes_of(e).where("doc <> 99").union(spark.createDataFrame([(77,)], "doc long"))  # 99: a link to an unknown document
    runs = [Run(0, 1e-1), Run(1, 1e-5)]
    small, packed = (chaotic_rank(e, n, runs, peers=3, **size, **options) for size in ({"task_links": 1000}, {"packed_links": 1000}))
    ranks = [{(r.run, r.doc): r["rank"] for r in x.ranks.collect()} for x in (small, packed)]
    assert ranks[0] == pytest.approx(ranks[1], rel=1e-12) and len(ranks[1]) == 2 * n.count()
    assert small.passes == packed.passes
    logs = [sorted(tuple(r)[:6] for r in x.pass_log.collect()) for x in (small, packed)]
    assert logs[0] == logs[1]
    with pytest.raises(RuntimeError):
        chaotic_rank(e, n, runs, peers=3, packed_links=1000, max_passes=2, **options)


def test_time_model(spark):
    links = [(0, 1, 2), (0, 2, 1), (1, 0, 1), (2, 0, 4)]
    m = spark.createDataFrame(links, "src_peer int, dst_peer int, links long")
    assert {r.src_peer: r.seconds for r in measures.pass_time(m, 24.0, 1.0).collect()} == {0: 4.0, 1: 2.0, 2: 5.0}
    both = measures.time_by_rate(m, {"x": 24.0}, 1.0).first()
    assert (both.serial_s, both.slowest_s) == (8.0, 5.0)
    assert measures.message_bytes(440.3e6) / (32 * 1024) / 3600 == pytest.approx(87.9, rel=0.03)


def test_routes(spark):
    e = with_peers(edges_of(spark, [(1, 2), (1, 3), (2, 3)]), placement=spark.createDataFrame([(1, 0), (2, 1), (3, 2)], "doc long, peer int"))
    sends = spark.createDataFrame([(1, 4), (2, 4), (3, 4)], "doc long, times int")
    plain, cached = variants.route_cost(e, sends, 16, False).first(), variants.route_cost(e, sends, 16, True).first()
    assert plain.messages == cached.messages == 12 and plain.hops == 24 and cached.hops == 3 * (2 + 3)


def test_error_profile(spark):
    err = spark.createDataFrame([(i, i / 1000.0) for i in range(1, 1001)], "doc long, err double")
    got = {r.pct: r.rel_err for r in measures.error_profile(err).collect()}
    assert got == pytest.approx({50.0: 0.5, 75.0: 0.75, 90.0: 0.9, 99.0: 0.99, 99.9: 0.999, 100.0: 1.0, 0.0: 0.5005})
    rough = {r.pct: r.rel_err for r in measures.error_profile(err, approximate=True).collect()}
    assert rough == pytest.approx(got, abs=0.01)
    assert measures.within(err, 0.25).first().share == pytest.approx(0.25)


def test_forwarding_rule(spark):
    sizes = [19, 100, 199, 200, 201, 250]
    df = spark.createDataFrame([(n,) for n in sizes], "n long").select(search.keep_count(F.col("n"), 0.1, 20).alias("k"))
    assert [r.k for r in df.collect()] == [19, 100, 20, 20, 21, 25]


def test_searches(spark):
    posts = [(t, d, 1, (d * 37 % 101) / 10) for t, step in (("a", 1), ("b", 2), ("c", 3)) for d in range(0, 600, step)]
    index = spark.createDataFrame(posts, "term string, doc long, tf int, rank double")
    qs = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "b", "c"]), (3, ["a", "none"]), (4, ["c"])], "qid int, terms array<string>")
    full, hops = search.full_transfer_search(qs, index)
    n = {r.qid: r["count"] for r in full.groupBy("qid").count().collect()}
    assert n == {1: 300, 2: 100, 4: 200}
    assert {(r.qid, r.step): r.sent for r in hops.collect()} == {(1, 1): 600, (1, 2): 300, (2, 1): 600, (2, 2): 300, (2, 3): 100, (3, 1): 600, (3, 2): 0, (4, 1): 200}
    same, _ = search.incremental_search(qs, index, 1.0)
    assert sorted(map(tuple, same.collect())) == sorted(map(tuple, full.collect()))
    few, cut = search.incremental_search(qs, index, 0.1)
    assert {(r.qid, r.step): r.sent for r in cut.collect()}[1, 1] == 60
    assert few.join(full, ["qid", "doc"], "left_anti").count() == 0
    whole, _ = search.incremental_search(qs, index, 0.1, trim_final=False)
    assert whole.where("qid = 1").count() >= few.where("qid = 1").count()
    exact, cost = search.bloom_search(qs.where("qid < 3"), index, 0.01)
    assert sorted((r.qid, r.doc) for r in exact.collect()) == sorted((r.qid, r.doc) for r in full.where("qid < 3").collect())
    bad = cost.agg(F.sum("false_positives").alias("f"), F.sum("candidates").alias("c")).first()
    assert bad.f <= 0.03 * bad.c
    first = [tuple(r) for r in full.where("qid = 1").orderBy("pos").limit(10).select("doc", "rank").collect()]
    page = search.next_batch(full.where("qid = 1"), first[4][1], first[4][0], 5).select("doc", "rank").collect()
    assert [tuple(r) for r in page] == first[5:]
    assert search.ranked_search(qs, index, 3).where("qid = 4").count() == 3


def test_degree_tails(spark):
    import numpy as np

    n = 100_000
    raw = graph.powerlaw_links(spark.range(n).select(F.col("id").alias("doc")), n)
    out = np.array([r[0] for r in raw.groupBy("src").count().select("count").collect()])
    x = out[(out >= 5) & (out < 200)]
    alpha = 1 + len(x) / np.log(x / 4.5).sum()
    assert abs(alpha - 2.4) < 0.3


def test_reach_says_when_the_bound_cuts(spark):
    from rankmesh.queries.ranks import reach_table

    chain, ring = [(k, k + 1) for k in range(50)], [(100, 101), (101, 100)]
    seeds = spark.createDataFrame([(0,), (100,)], "doc long")
    got = reach_table(edges_of(spark, chain + ring), seeds, [1e-3], False, 60, allow_cut=True).first()
    assert (got.seeds, got.cut, got.path_len) == (2, 1, 55.0)  # the chain ends after 50 hops, the ring never


def test_loops_raise_at_their_bounds(spark):
    ring = edges_of(spark, [(100, 101), (101, 100)])
    seeds = spark.createDataFrame([(100,)], "doc long")
    with pytest.raises(RuntimeError, match="still move"):
        edits.insert_reach(ring, seeds, [1e-3], damped=False, max_hops=30)
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e)
    with pytest.raises(RuntimeError, match="did not settle"):
        chaotic_rank(e, n, 1e-6, peers=3, max_passes=3)
    assert chaotic_rank(e, n, 1e-6, peers=3, max_passes=3, allow_cut=True).cut == {0}
    with pytest.raises(RuntimeError, match="did not settle"):
        sync.sync_rank(e, n, tol=1e-9, max_passes=5)
    with pytest.raises(RuntimeError, match="still move"):
        variants.surfer_rank(e, n, walks=5, max_steps=1)


@pytest.mark.parametrize("options", [{}, {"error_mode": "absolute", "compare_to": "shown"}, {"visibility": "actual"}, {"presence": 0.75}, {"p_deliver": 0.8}])
def test_sparse_passes_equal_full_ones(spark, options):
    nodes = spark.range(60).select(F.col("id").alias("doc"))
    e = graph.clean_links(graph.powerlaw_links(nodes, 60, density=2.0))
    options = dict(options)
    presence = options.pop("presence", 1.0)
    runs = [Run(0, 5e-1, presence), Run(1, 2e-1, presence)]
    plain, sparse = (chaotic_rank(e, nodes, runs, peers=4, max_passes=100, **options, **way) for way in ({"chain": 1, "sparse_below": 0.0}, {"chain": 3, "sparse_from": 0, "sparse_below": 0.9}))
    assert plain.passes == sparse.passes
    ranks = lambda g: {(r.run, r.doc): r["rank"] for r in g.ranks.collect()}
    assert ranks(sparse) == pytest.approx(ranks(plain), rel=1e-12)
    log = lambda g: sorted((r.run, r["pass"], r.frontier, r.cross_msgs, r.local_updates, r.queued) for r in g.pass_log.collect())
    assert log(sparse) == log(plain)


def test_sparse_passes_write_what_they_touch(spark, monkeypatch):
    """Rows written per pass fall with the frontier."""
    from rankmesh.operators import chaotic

    wrote, write = [], chaotic._Changes.write

    def counted(self, rows, at):
        write(self, rows, at)
        wrote.append(spark.read.parquet(self.paths[-1]).count())

    monkeypatch.setattr(chaotic._Changes, "write", counted)
    nodes = spark.range(500).select(F.col("id").alias("doc"))
    e = graph.clean_links(graph.powerlaw_links(nodes, 500, density=2.0))
    got = chaotic_rank(e, nodes, 1e-3, peers=10, sparse_from=0, sparse_below=0.95, chain=1)
    front = [r.frontier for r in got.pass_log.orderBy("pass").collect()]
    assert len(wrote) > 5 and wrote[-1] < wrote[1] / 4 and front[-1] == 0


def test_a_deleted_document_that_returns_restores_all_ranks(spark):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e)
    start = sync.sync_rank(e, n, tol=1e-12, max_passes=400)
    gone = spark.createDataFrame([(3,), (5,)], "doc long")
    left, _, _ = edits.delete_documents(start, e, gone, eps=1e-10)
    back, _ = edits.reinsert_documents(left, e, gone, eps=1e-10)
    want = {r.doc: r["rank"] for r in start.collect()}
    assert {r.doc: r["rank"] for r in back.collect()} == pytest.approx(want, abs=1e-7) and 3 not in {r.doc for r in left.collect()}


def test_rank_correlation_is_that_of_positions(spark):
    import pandas as pd

    rows = [(i, float(1 + (i * 37) % 50), float(1 + (i * 11) % 13)) for i in range(200)]
    a, b = (spark.createDataFrame([(r[0], r[k]) for r in rows], "doc long, rank double") for k in (1, 2))
    want = pd.Series([r[1] for r in rows]).rank().corr(pd.Series([r[2] for r in rows]).rank())
    assert measures.rank_correlation(a, b).first()["corr"] == pytest.approx(want)


def test_bloom_search_of_the_whole_workload(spark):
    from rankmesh.queries import searches

    sf = "/root/testdata/sf0.001"
    got = {(r.qid, r.doc) for r in searches.search_bloom_workload(spark, sf).collect()}
    assert got == {(r.qid, r.doc) for r in searches._full(spark, sf)[0].collect()} and max(q for q, _ in got) > 100


@pytest.mark.parametrize("trim_final", [True, False])
def test_a_longer_query_beside_it_does_not_trim_an_ended_one_again(spark, trim_final):
    posts = [(t, d, 1, (d * 37 % 101) / 10) for t in ("a", "b", "c") for d in range(2000)]
    index = spark.createDataFrame(posts, "term string, doc long, tf int, rank double")
    one, two, three = (1, ["a"]), (2, ["a", "b"]), (3, ["a", "b", "c"])
    hits = lambda *qs: {(r.qid, r.doc) for r in search.incremental_search(spark.createDataFrame(list(qs), "qid int, terms array<string>"), index, 0.5, trim_final=trim_final)[0].collect()}
    assert hits(one, two, three) == hits(one) | hits(two) | hits(three)


@pytest.mark.parametrize("options", [{}, {"compare_to": "shown", "announce_initial": True}])
def test_passes_in_one_task_equal_those_in_jobs(spark, options):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e).union(spark.createDataFrame([(99,)], "doc long"))
    runs = [Run(0, 0.3, 1.0), Run(1, 0.2, 0.75)]
    jobs, task = (chaotic_rank(e, n, runs, peers=4, keep_queue=True, task_links=k, **options) for k in (0, 100))
    rows = lambda df, *cols: sorted(tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in df.select(*cols).collect())
    assert task.passes == jobs.passes and max(task.passes.values()) > 3
    for name, cols in (("ranks", "run doc rank"), ("pass_log", "run pass frontier cross_msgs local_updates queued max_err"), ("queue_log", "run pass peer queued")):
        assert rows(getattr(task, name), *cols.split()) == rows(getattr(jobs, name), *cols.split()), name
    with pytest.raises(RuntimeError):
        chaotic_rank(e, n, runs, peers=4, max_passes=1, task_links=100, **options)


def test_synchronous_passes_in_one_task_equal_those_in_jobs(spark):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e).union(spark.createDataFrame([(99,)], "doc long"))
    rows = lambda df: sorted(tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in df.collect())
    assert rows(sync.sync_rank(e, n, max_passes=4, form="scaled", task_links=100)) == rows(sync.sync_rank(e, n, max_passes=4, form="scaled"))
    assert rows(sync.rank_history(e, n, 3, task_links=100)) == rows(sync.rank_history(e, n, 3))
    assert sync.rank_history(e.limit(0), n.limit(0), 2, task_links=100).count() == 0


def test_packed_synchronous_passes_and_the_history_beside_exact_ranks(spark):
    e = edges_of(spark, [*SMALL, (50, 51), (51, 52), (52, 50), (50, 1), (51, 99)])
    n = graph.nodes_of(e).where("doc <> 99").union(spark.createDataFrame([(77,)], "doc long"))  # 99: a link to an unknown document
    rows = lambda df, *cols: sorted(tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in df.select(*cols).collect())
    for options in ({"max_passes": 4, "form": "scaled"}, {"max_passes": 1, "initial_rank": 2.0}, {"max_passes": 0}, {"max_passes": 9}):
        assert rows(sync.sync_rank(e, n, packed_links=100, **options), "doc", "rank") == rows(sync.sync_rank(e, n, task_links=100, **options), "doc", "rank")
    exact = sync.sync_rank(e, n, max_passes=60, task_links=100).where("doc <> 51")
    plain_history, beside = sync.rank_history(e, n, 5, task_links=100), sync.rank_history(e, n, 5, packed_links=100, beside=exact)
    assert rows(sync.rank_history(e, n, 5, packed_links=100), "pass", "doc", "rank") == rows(plain_history, "pass", "doc", "rank")
    one, other = (measures.relative_error(h, exact, ("pass",)) for h in (plain_history, beside))
    assert rows(one, "pass", "doc", "signed", "err") == rows(other, "pass", "doc", "signed", "err")
    plans = [x._jdf.queryExecution().executedPlan().toString() for x in (one, other)]
    assert "Join" in plans[0] and "Join" not in plans[1] and "Exchange hash" not in plans[1]
    assert sync.rank_history(e.limit(0), n.limit(0), 2, packed_links=100).count() == 0


@pytest.mark.parametrize("options", [{}, {"compare_to": "shown", "announce_initial": True}])
def test_packed_passes_with_absent_peers_equal_those_in_jobs(spark, monkeypatch, options):
    e = edges_of(spark, SMALL)
    n = graph.nodes_of(e).union(spark.createDataFrame([(99,)], "doc long"))
    runs = [Run(0, 0.3, 1.0), Run(1, 0.2, 0.75), Run(2, 1e-4, 0.5)]
    taken, way = [], onetask.packed_passes
    monkeypatch.setattr(onetask, "packed_passes", lambda *a: taken.append(1) or way(*a))
    jobs, packed = (chaotic_rank(e, n, runs, peers=4, keep_queue=True, **size, **options) for size in ({"task_links": 100}, {"packed_links": 100}))
    rows = lambda df, *cols: sorted(tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in df.select(*cols).collect())
    assert taken and packed.passes == jobs.passes and max(packed.passes.values()) > 3
    for name, cols in (("ranks", "run doc rank"), ("pass_log", "run pass frontier cross_msgs local_updates queued max_err"), ("queue_log", "run pass peer queued")):
        assert rows(getattr(packed, name), *cols.split()) == rows(getattr(jobs, name), *cols.split()), name


@pytest.mark.parametrize("turn", range(6))
def test_a_change_of_exactly_the_threshold_is_not_shown(spark, turn):
    """In-links of 1, 9 and 51 out-links move the rank from 1 to 10/9, a tenth of it, whatever the order of the sum."""
    from itertools import permutations

    outs = list(permutations((1, 9, 51)))[turn]
    links = [(s, 0) for s in (1, 2, 3)] + [(s, 1000 * s + k) for s, n in zip((1, 2, 3), outs, strict=True) for k in range(n - 1)]
    e = edges_of(spark, links)
    got = chaotic_rank(e, graph.nodes_of(e), 0.1, max_passes=1, allow_cut=True, keep_history=True)
    others = {s for s in (1, 2, 3)} | {d for _, d in links if d}
    assert got.pass_log.first().frontier == len(others)


def test_streamed_deletes_are_all_applied(spark):
    from rankmesh.queries import streams

    sf = "/root/testdata/sf0.001"
    gone = {r.user_id for r in spark.read.parquet(f"{sf}/events.parquet").where("event_type = 'error'").collect()}
    pages = {r.page_id for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    left = {r.doc for r in streams.incremental_ranks(spark, sf).collect()}
    assert left == pages - gone and len(pages & gone) > 6


@pytest.mark.parametrize("passes", [1, 2, 5])
def test_plan_of_chained_passes_is_linear(spark, passes):
    e = edges_of(spark, SMALL)
    nodes = spark.createDataFrame(graph.nodes_of(e).collect(), "doc long")
    links = colocate(sync.step_links(e, nodes), "src")
    ranks = nodes.withColumn("rank", F.lit(1.0))
    for _ in range(passes):
        ranks = sync.rank_step(ranks, links)
    plan = ranks._jdf.queryExecution()
    logical = outside_of_cache(plan.optimizedPlan().toString())
    assert "Cartesian" not in logical and "Python" not in logical and logical.count("Join Inner") == logical.count("Aggregate") == passes
    ranks.collect()
    # one exchange for the starting ranks, and one for the shares of each pass; the links are read in place
    assert outside_of_cache(plan.executedPlan().toString().split("== Initial Plan ==")[0]).count("Exchange hashpartitioning") <= passes + 1
    links.unpersist()


def outside_of_cache(plan: str) -> str:
    """A plan without what stands below its cached tables."""
    out, cached = [], None
    for line in plan.split("\n"):
        depth = len(line) - len(line.lstrip(" :+-*("))
        if cached is not None and depth > cached:
            continue
        cached = depth if "InMemoryRelation" in line else None
        out.append(line)
    return "\n".join(out)


def test_vocabulary_and_walk_read_their_tables(spark):
    from rankmesh.queries import ranks, searches

    sf = "/root/testdata/sf0.001"
    assert any("/documents.parquet" in f for f in searches.vocabulary(spark, sf).inputFiles())
    walk, parts = ranks.udtf_walk(spark, sf), spark.read.parquet(f"{sf}/part.parquet").count()
    assert any("/part.parquet" in f for f in walk.inputFiles()) and walk.where("step = 9").count() == parts


def test_reach_in_one_task_equals_that_in_jobs(spark):
    e = edges_of(spark, SMALL)
    seeds = spark.createDataFrame([(1,), (2,), (6,)], "doc long")
    rows = lambda links: sorted(map(tuple, edits.insert_reach(e, seeds, [0.3, 0.1], task_links=links).collect()))
    assert rows(100) == rows(0) and len(rows(100)) == 6
    with pytest.raises(Exception, match="still move"):
        edits.insert_reach(e, seeds, [0.1], max_hops=1, task_links=100).collect()
