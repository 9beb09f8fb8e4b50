"""Queries on ranks: solvers, thresholds, churn, edits, and the measures of the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import quantise
from rankmesh.operators import edits, graph, measures, sync, variants
from rankmesh.operators.onetask import LINKS, PACKED
from rankmesh.operators.chaotic import Run, chaotic_rank, chaotic_solve, with_peers
from rankmesh.queries.common import (
    S_CROSS, S_DOCS, S_EVENTS, S_LAYERS, S_PAGES, S_PARTS, doc_edges, doc_nodes, doc_ranks, event_edges, event_nodes, event_ranks, layer_links, memo, page_edges, page_nodes,
    part_edges, part_nodes, q, query, s_chaotic, s_churn, s_peer, s_ranks, s_unit, sq,
)
from rankmesh.queries.graphs import host_placement
from rankmesh.sources.durable import snapshot
from rankmesh.sources.tables import table

PASSES = 20
#: Passes after which ranks count as exact.
EXACT = 150
EPS = [0.2, 1e-1, 1e-2, 1e-3, 1e-4, 1e-5, 1e-6]


def s_final(graph_sql: str, passes: int = PASSES, base: str = "0.15", out: str = "rank") -> str:
    return f"WITH RECURSIVE {graph_sql}, {s_ranks(passes, base)} SELECT doc, {sq(out)} AS rank_q FROM r WHERE pass = {passes}"


def _ranked(edges, nodes, **options) -> DataFrame:
    return sync.sync_rank(edges, nodes, max_passes=PASSES, **options).select("doc", q("rank"))


@query("rank_sync_pages", s_final(S_PAGES))
def rank_sync_pages(spark, sf_dir):
    return _ranked(page_edges(spark, sf_dir), page_nodes(spark, sf_dir))


@query("rank_sync_parts", s_final(S_PARTS))
def rank_sync_parts(spark, sf_dir):
    return _ranked(part_edges(spark, sf_dir), part_nodes(spark, sf_dir))


@query("rank_sync_events", s_final(S_EVENTS))
def rank_sync_events(spark, sf_dir):
    return event_ranks(spark, sf_dir)


@query("rank_sync_docs", s_final(S_DOCS))
def rank_sync_docs(spark, sf_dir):
    return doc_ranks(spark, sf_dir).select("doc", F.round(F.col("rank") * 1e6).cast("long").alias("rank_q"))


@query("rank_sync_layers", s_final(S_LAYERS, 6))
def rank_sync_layers(spark, sf_dir):
    """A layered graph is done after as many passes as it has layers."""
    e = graph.clean_links(layer_links(spark, sf_dir))
    return sync.sync_rank(e, graph.nodes_of(e), max_passes=6).select("doc", q("rank"))


@query("rank_sync_scaled", s_final(S_PARTS, base=repr(0.15 / 0.85)))
def rank_sync_scaled(spark, sf_dir):
    return _ranked(part_edges(spark, sf_dir), part_nodes(spark, sf_dir), form="scaled")


@query("rank_power_iteration", s_final(S_PARTS, out="rank / (SELECT count(*) FROM nodes) * 1000"))
def rank_power_iteration(spark, sf_dir):
    """The dominant vector (sum 1, here per mille): nobody is without out-links, so it is the reference divided by the number of documents."""
    return sync.power_iteration(part_edges(spark, sf_dir), part_nodes(spark, sf_dir), passes=PASSES).select("doc", q("rank", scale=1e9))


@query("rank_mass", f"WITH RECURSIVE {S_EVENTS}, {s_ranks(6)} SELECT CAST(pass AS INTEGER) AS pass, {sq('sum(rank)', '1e3')} AS mass_q FROM r GROUP BY pass")
def rank_mass(spark, sf_dir):
    h = sync.rank_history(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), 6)
    return h.groupBy("pass").agg(F.sum("rank").alias("mass")).select("pass", q("mass", scale=1e3))


# --- threshold-driven ranks ---------------------------------------------------------------------------------------


def s_chaotic_ranks(graph_sql: str, eps: list[float], **options) -> str:
    return f"WITH RECURSIVE {graph_sql}, {s_chaotic(eps, **options)} SELECT CAST(eps * 1e6 AS BIGINT) AS eps_ppm, doc, {sq('rank')} AS rank_q FROM c JOIN stop USING (eps, pass)"


def _chaotic(spark, sf_dir, eps: list[float], **options):
    got = chaotic_rank(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), [Run(i, e) for i, e in enumerate(eps)], task_links=LINKS, **options)
    return got, F.broadcast(spark.createDataFrame([(i, round(e * 1e6)) for i, e in enumerate(eps)], "run int, eps_ppm long"))


def _chaotic_ranks(spark, sf_dir, eps, **options) -> DataFrame:
    got, names = _chaotic(spark, sf_dir, eps, **options)
    return got.ranks.join(names, "run").select("eps_ppm", "doc", q("rank"))


@query("rank_chaotic_shown", s_chaotic_ranks(S_EVENTS, [1e-1, 1e-3]))
def rank_chaotic_shown(spark, sf_dir):
    return _chaotic_ranks(spark, sf_dir, [1e-1, 1e-3])


@query("rank_chaotic_actual", s_chaotic_ranks(S_EVENTS, [1e-1, 1e-3], visibility="actual"))
def rank_chaotic_actual(spark, sf_dir):
    return _chaotic_ranks(spark, sf_dir, [1e-1, 1e-3], visibility="actual")


@query("rank_chaotic_absolute", s_chaotic_ranks(S_EVENTS, [1e-1, 1e-3], mode="absolute"))
def rank_chaotic_absolute(spark, sf_dir):
    return _chaotic_ranks(spark, sf_dir, [1e-1, 1e-3], error_mode="absolute")


@query("rank_chaotic_drift_safe", s_chaotic_ranks(S_EVENTS, [1e-1, 1e-3], compare="shown"))
def rank_chaotic_drift_safe(spark, sf_dir):
    return _chaotic_ranks(spark, sf_dir, [1e-1, 1e-3], compare_to="shown")


@query("rank_chaotic_announced", f"WITH RECURSIVE {S_PAGES}, {s_churn([(0, 1.0)], 1e-3, announce=True, p_deliver=0.7)} SELECT doc, {sq('rank')} AS rank_q FROM c JOIN ends USING (run, pass) WHERE kind = 0")
def rank_chaotic_announced(spark, sf_dir):
    """All starting values announced and messages delayed at random (page graph)."""
    got = chaotic_rank(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), 1e-3, announce_initial=True, p_deliver=0.7, max_passes=2000)
    return got.ranks.select("doc", q("rank"))


@query("pass_log", f"""WITH RECURSIVE {S_EVENTS}, {S_CROSS}, {s_chaotic([1e-1, 1e-3])}
    SELECT CAST(eps * 1e6 AS BIGINT) AS eps_ppm, CAST(c.pass AS INTEGER) AS pass, CAST(count_if(active) AS BIGINT) AS frontier, CAST(coalesce(sum(cross_out) FILTER (active), 0) AS BIGINT) AS cross_msgs
    FROM c JOIN stop USING (eps) LEFT JOIN crossing ON crossing.doc = c.doc WHERE c.pass <= stop.pass GROUP BY 1, 2""")
def pass_log(spark, sf_dir):
    got, names = _chaotic(spark, sf_dir, [1e-1, 1e-3])
    return got.pass_log.join(names, "run").select("eps_ppm", "pass", "frontier", "cross_msgs")


def _sweep(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """The threshold sweep of the quality and traffic tables: ranks and log, once per session."""
    parts: dict[str, DataFrame] = {}

    def run():
        got, names = _chaotic(spark, sf_dir, EPS, visibility="shown", packed_links=PACKED)
        parts["log"] = got.pass_log.join(names, "run").select("eps_ppm", "pass", "frontier", "cross_msgs")
        return got.ranks.join(names, "run").select("eps_ppm", "doc", "rank")

    ranks = memo(spark, sf_dir, "sweep-ranks", run, durable=True)
    return ranks, memo(spark, sf_dir, "sweep-log", lambda: parts["log"])


def _exact(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "exact-events", lambda: sync.sync_rank(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), max_passes=EXACT, cut_every=10, task_links=LINKS, packed_links=PACKED), durable=True)


@query("messages_by_eps", f"""WITH RECURSIVE {S_EVENTS}, {S_CROSS}, {s_chaotic(EPS, 160)}
    SELECT CAST(eps * 1e6 AS BIGINT) AS eps_ppm, CAST(sum(cross_out) FILTER (active) AS BIGINT) AS messages, {sq('(sum(cross_out) FILTER (active))::DOUBLE / (SELECT count(*) FROM nodes)')} AS per_node_q
    FROM c JOIN crossing USING (doc) GROUP BY eps""")
def messages_by_eps(spark, sf_dir):
    _, log = _sweep(spark, sf_dir)
    n = event_nodes(spark, sf_dir).count()
    got = log.groupBy("eps_ppm").agg(F.sum("cross_msgs").alias("messages")).withColumn("per_node", F.col("messages") / F.lit(float(n)))
    return got.select("eps_ppm", "messages", q("per_node"))


_S_EXACT = s_ranks(EXACT, name="x")
_SHARES = ", ".join(f"({x!r}::DOUBLE)" for x in measures.SHARES)
S_QUALITY = f"""{S_EVENTS}, {_S_EXACT}, {s_chaotic(EPS, 160)}, p AS (SELECT doc, rank AS exact FROM x WHERE pass = {EXACT}),
    err AS MATERIALIZED (SELECT CAST(eps * 1e6 AS BIGINT) AS eps_ppm, abs(rank - exact) / exact AS err FROM c JOIN stop USING (eps, pass) JOIN p USING (doc)),
    placed AS (SELECT eps_ppm, err, row_number() OVER (PARTITION BY eps_ppm ORDER BY err) AS k, count(*) OVER (PARTITION BY eps_ppm) AS n FROM err),
    quality AS (
        SELECT eps_ppm, 100 * s AS pct, {sq('min(err) FILTER (k >= ceil(s * n))', '1e9')} AS rel_err_q FROM placed, (VALUES {_SHARES}) t(s) GROUP BY eps_ppm, s
        UNION ALL SELECT eps_ppm, 0::DOUBLE, {sq('avg(err)', '1e9')} FROM err GROUP BY eps_ppm)"""


@query("quality_by_eps", f"WITH RECURSIVE {S_QUALITY} SELECT * FROM quality")
def quality_by_eps(spark, sf_dir):
    """Largest error among the best share of documents, per threshold, in billionths; pct 0 is the mean."""
    ranks, _ = _sweep(spark, sf_dir)
    err = measures.relative_error(ranks, _exact(spark, sf_dir), ("eps_ppm",))
    return measures.error_profile(err, ("eps_ppm",)).select("eps_ppm", "pct", q("rel_err", scale=1e9))


@query("quality_pivot", f"WITH RECURSIVE {S_QUALITY} SELECT pct, " + ", ".join(f'max(rel_err_q) FILTER (eps_ppm = {round(x * 1e6)}) AS "{round(x * 1e6)}"' for x in EPS) + " FROM quality GROUP BY pct")
def quality_pivot(spark, sf_dir):
    long = quality_by_eps(spark, sf_dir)
    return long.groupBy("pct").pivot("eps_ppm", [round(e * 1e6) for e in EPS]).agg(F.first("rel_err_q"))


@query("count_above", f"""WITH RECURSIVE {S_EVENTS}, {_S_EXACT}, {s_chaotic([0.2, 1e-3], 120)}, p AS (SELECT doc, rank AS exact FROM x WHERE pass = {EXACT})
    SELECT CAST(eps * 1e6 AS BIGINT) AS eps_ppm, b AS bound, CAST(count_if(abs(rank - exact) / exact >= b) AS BIGINT) AS n FROM c JOIN stop USING (eps, pass) JOIN p USING (doc), (VALUES (0.0001::DOUBLE), (0.001::DOUBLE), (0.01::DOUBLE), (0.1::DOUBLE)) t(b) GROUP BY 1, 2""")
def count_above(spark, sf_dir):
    ranks, _ = _sweep(spark, sf_dir)
    err = measures.relative_error(ranks.where("eps_ppm in (200000, 1000)"), _exact(spark, sf_dir), ("eps_ppm",))
    return measures.count_above(err, [1e-4, 1e-3, 1e-2, 1e-1], ("eps_ppm",))


@query("within_one_percent_by_pass", f"""WITH RECURSIVE {S_EVENTS}, {s_ranks(30)}, {_S_EXACT}, p AS (SELECT doc, rank AS exact FROM x WHERE pass = {EXACT})
    SELECT CAST(pass AS INTEGER) AS pass, {sq('avg(CAST(abs(rank - exact) / exact <= 0.01::DOUBLE AS INTEGER))')} AS one_q, {sq('avg(CAST(abs(rank - exact) / exact <= 0.001::DOUBLE AS INTEGER))')} AS tenth_q FROM r JOIN p USING (doc) GROUP BY pass""")
def within_one_percent_by_pass(spark, sf_dir):
    exact = _exact(spark, sf_dir)
    h = sync.rank_history(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), 30, task_links=LINKS, packed_links=PACKED, beside=exact)
    err = measures.relative_error(h, exact, ("pass",))
    return err.groupBy("pass").agg(F.avg((F.col("err") <= 0.01).cast("double")).alias("one"), F.avg((F.col("err") <= 0.001).cast("double")).alias("tenth")).select("pass", q("one"), q("tenth"))


@query("passes_to_quality", f"""WITH RECURSIVE {S_EVENTS}, {s_ranks(80)}, {_S_EXACT}, p AS (SELECT doc, rank AS exact FROM x WHERE pass = {EXACT}), worst AS (SELECT pass, max(abs(rank - exact) / exact) AS w FROM r JOIN p USING (doc) GROUP BY pass)
    SELECT CAST(round(b * 1e6) AS BIGINT) AS bound_ppm, CAST(max(pass) FILTER (w > b) + 1 AS INTEGER) AS passes FROM worst, (VALUES (0.1::DOUBLE), (0.01::DOUBLE), (0.001::DOUBLE)) t(b) GROUP BY b""")
def passes_to_quality(spark, sf_dir):
    """Passes until every document is within a tenth, a hundredth, a thousandth of its exact rank."""
    exact = _exact(spark, sf_dir)
    h = sync.rank_history(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), 80, task_links=LINKS, packed_links=PACKED, beside=exact)
    got = measures.passes_to_quality(measures.relative_error(h, exact, ("pass",)), [0.1, 0.01, 0.001])
    return got.select(F.round(F.col("bound") * 1e6).cast("long").alias("bound_ppm"), "passes")


CHURN = [(0, 1.0), (1, 0.75), (2, 0.5)]
CHURN_EPS = 1e-4
S_CHURN = f"WITH RECURSIVE {S_EVENTS}, {S_CROSS}, {s_churn(CHURN, CHURN_EPS)}"


def _churn(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Log and waiting messages per peer of the event graph with all, three quarters and half of 500 peers present, once per session."""
    parts: dict[str, DataFrame] = {}

    def run():
        got = chaotic_rank(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), [Run(r, CHURN_EPS, p) for r, p in CHURN], max_passes=5000, keep_queue=True, task_links=LINKS, packed_links=PACKED)
        parts["queue"] = got.queue_log
        return got.pass_log

    names = F.broadcast(spark.createDataFrame([(r, round(100 * p)) for r, p in CHURN], "run int, present_pct int"))
    log = memo(spark, sf_dir, "churn-log", run)
    return log.join(names, "run"), memo(spark, sf_dir, "churn-queue", lambda: parts["queue"]).join(names, "run")


@query("passes_by_size_presence", S_CHURN + " SELECT (SELECT count(*) FROM nodes) AS nodes, CAST(round(100 * presence) AS INTEGER) AS present_pct, CAST(pass AS INTEGER) AS passes FROM ends JOIN sweep USING (run)")
def passes_by_size_presence(spark, sf_dir):
    """Passes to quiet at the printed threshold with all, three quarters and half of 500 peers present; the size is that of the folder."""
    log, _ = _churn(spark, sf_dir)
    n = event_nodes(spark, sf_dir).count()
    return log.groupBy("present_pct").agg(F.max("pass").alias("passes")).select(F.lit(n).cast("long").alias("nodes"), "present_pct", "passes")


@query("churn_queue", S_CHURN + """ SELECT CAST(round(100 * presence) AS INTEGER) AS present_pct, CAST(pass AS INTEGER) AS pass, CAST(count_if(active) AS BIGINT) AS frontier,
    CAST(coalesce(sum(cross_out) FILTER (active), 0) AS BIGINT) AS cross_msgs, CAST(count_if(kind = 1) AS BIGINT) AS queued, (SELECT count(*) FROM edges) AS bound
    FROM c JOIN sweep USING (run) LEFT JOIN crossing ON crossing.doc = c.doc AND kind = 0 GROUP BY 1, 2""")
def churn_queue(spark, sf_dir):
    """Messages waiting at each pass, and their bound: all out-links."""
    log, _ = _churn(spark, sf_dir)
    return log.select("present_pct", "pass", "frontier", "cross_msgs", "queued").withColumn("bound", F.lit(event_edges(spark, sf_dir).count()).cast("long"))


@query("churn_queue_by_peer", S_CHURN + f""" SELECT CAST(round(100 * presence) AS INTEGER) AS present_pct, {s_peer('src')} AS peer, CAST(max(n) AS BIGINT) AS most, CAST(sum(n) AS BIGINT) AS message_passes
    FROM (SELECT run, pass, src, count(*) AS n FROM c WHERE kind = 1 GROUP BY ALL) JOIN sweep USING (run) GROUP BY 1, 2""".replace("SELECT run, pass, src, count(*)", f"SELECT run, pass, min(src) AS src, count(*)").replace("GROUP BY ALL", f"GROUP BY run, pass, {s_peer('src')}"))
def churn_queue_by_peer(spark, sf_dir):
    """What each source peer has to hold back: the most at one pass, and the sum over all passes."""
    _, queue = _churn(spark, sf_dir)
    return queue.groupBy("present_pct", "peer").agg(F.max("queued").alias("most"), F.sum("queued").alias("message_passes"))


# --- edits -----------------------------------------------------------------------------------------------------------

REACH_EPS = [0.2, 1e-1, 1e-2, 1e-3, 1e-4, 1e-5]
SEEDS = 1000
FEW = 100


def s_reach(damped: bool, eps: list[float], seeds: int) -> str:
    f = "0.85::DOUBLE" if damped else "1::DOUBLE"
    values = ", ".join(f"({e!r}::DOUBLE)" for e in eps)
    return f"""
    seeds AS (SELECT doc FROM nodes WHERE doc IN (SELECT src FROM edges) ORDER BY md5(concat('s', doc::VARCHAR)) LIMIT {seeds}), reach_eps(eps) AS (VALUES {values}),
    h AS (
        SELECT s.doc AS seed, eps, 1 AS hop, e.dst AS doc, sum(1::DOUBLE * {f} / e.out_n) AS delta FROM seeds s JOIN edges e ON e.src = s.doc, reach_eps GROUP BY ALL
        UNION ALL
        SELECT seed, eps, hop + 1, doc, sum(delta) FROM (SELECT h.seed, h.eps, h.hop, e.dst AS doc, h.delta * {f} / e.out_n AS delta FROM h JOIN edges e ON e.src = h.doc WHERE abs(h.delta) > h.eps)
        GROUP BY seed, eps, hop, doc)"""


def s_reach_table(damped: bool, eps: list[float], seeds: int) -> str:
    return f"""WITH RECURSIVE {S_EVENTS}, {s_reach(damped, eps, seeds)}, per AS (SELECT eps, seed, max(hop) AS path_len, count(DISTINCT doc) AS coverage FROM h GROUP BY eps, seed)
    SELECT CAST(round(eps * 1e6) AS BIGINT) AS eps_ppm, {sq('avg(path_len)')} AS path_len_q, {sq('avg(coverage)')} AS coverage_q, max(path_len) AS longest, count(*) AS seeds FROM per GROUP BY eps"""


def reach_table(edges, seeds, eps: list[float], damped: bool, max_hops: int = 10_000, allow_cut: bool = False) -> DataFrame:
    """Mean path length and coverage per threshold, the longest path, and how many seeds the bound on hops may have cut (their depths are lower bounds)."""
    per = edits.insert_reach(edges, seeds, eps, damped=damped, max_hops=max_hops, allow_cut=allow_cut, task_links=LINKS)
    return per.groupBy(F.round(F.col("eps") * 1e6).cast("long").alias("eps_ppm")).agg(
        F.avg("path_len").alias("path_len"), F.avg("coverage").alias("coverage"), F.max("path_len").alias("longest"), F.count("*").alias("seeds"), F.count_if(F.col("path_len") >= max_hops).alias("cut")
    )


def _reach(spark, sf_dir, damped: bool, eps: list[float], n: int) -> DataFrame:
    e = event_edges(spark, sf_dir)
    seeds = event_nodes(spark, sf_dir).join(e.select(F.col("src").alias("doc")), "doc", "left_semi").orderBy(F.md5(F.concat(F.lit("s"), F.col("doc").cast("string")))).limit(n)
    return reach_table(e, seeds, eps, damped).select("eps_ppm", q("path_len"), q("coverage"), "longest", "seeds")


@query("insert_reach", s_reach_table(True, REACH_EPS, SEEDS))
def insert_reach(spark, sf_dir):
    """1000 inserts, damped, each followed until all differences are within the threshold."""
    return _reach(spark, sf_dir, True, REACH_EPS, SEEDS)


@query("insert_reach_undamped", s_reach_table(False, REACH_EPS[:4], SEEDS))
def insert_reach_undamped(spark, sf_dir):
    """Undamped differences end only where documents without out-links take them up; no bound on hops cuts them."""
    return _reach(spark, sf_dir, False, REACH_EPS[:4], SEEDS)


@query("insert_reach_undamped_deep", s_reach_table(False, REACH_EPS[:5], FEW))
def insert_reach_undamped_deep(spark, sf_dir):
    """Down to 1e-4 paths have hundreds of hops, hence fewer seeds."""
    return _reach(spark, sf_dir, False, REACH_EPS[:5], FEW)


def _fixture(spark, links: list[tuple[int, int]]) -> tuple[DataFrame, DataFrame]:
    e = graph.clean_links(spark.createDataFrame(links, "src long, dst long"))
    return e, graph.nodes_of(e)


@query("insert_example", f"SELECT doc::BIGINT AS doc, {sq('x')} AS increment_q FROM (VALUES (2, 1::DOUBLE / 3), (3, 1::DOUBLE / 3), (4, 1::DOUBLE / 3), (5, 1::DOUBLE / 6), (6, 1::DOUBLE / 6)) t(doc, x)")
def insert_example(spark, sf_dir):
    """The worked example: document 1 has three out-links, one of which has two of its own."""
    e, _ = _fixture(spark, [(1, 2), (1, 3), (1, 4), (2, 5), (2, 6)])
    first = e.where("src = 1").select(F.lit(0).alias("k"), F.lit(1e-6).alias("eps"), F.col("dst").alias("doc"), (F.lit(1.0) / F.col("out_n")).alias("delta"))
    log = edits.cascade(first, e, ["k"], factor="plain")
    return log.groupBy("doc").agg(F.sum("delta").alias("increment")).select("doc", q("increment"))


def _chosen(spark, sf_dir, n: int = 10) -> DataFrame:
    return page_nodes(spark, sf_dir).orderBy(F.md5(F.concat(F.lit("d"), F.col("doc").cast("string")))).limit(n)


def _page_exact(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "exact-pages", lambda: sync.sync_rank(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), max_passes=EXACT, cut_every=10, task_links=LINKS))


CUT_EPS = 1e-3


def s_delete(gone: str, out_n: str, seeds: str) -> str:
    """Ranks after the cascade of a delete: the 20-pass ranks plus all differences that were sent."""
    return f"""WITH RECURSIVE {S_PAGES}, {s_ranks(PASSES)}, k AS (SELECT doc, rank FROM r WHERE pass = {PASSES}), gone AS MATERIALIZED ({gone}),
    kept AS MATERIALIZED (SELECT src, dst, out_n AS was, {out_n} AS out_n FROM edges WHERE src NOT IN (SELECT doc FROM gone) AND dst NOT IN (SELECT doc FROM gone)),
    seeds AS (SELECT doc, sum(delta) AS delta FROM (SELECT dst AS doc, -rank * 0.85::DOUBLE / out_n AS delta FROM edges JOIN k ON k.doc = src WHERE src IN (SELECT doc FROM gone) AND dst NOT IN (SELECT doc FROM gone) {seeds}) GROUP BY doc),
    h AS (SELECT 1 AS hop, doc, delta FROM seeds UNION ALL
        SELECT hop + 1, doc, sum(delta) FROM (SELECT h.hop, e.dst AS doc, h.delta * 0.85::DOUBLE / e.out_n AS delta FROM h JOIN kept e ON e.src = h.doc WHERE abs(h.delta) > {CUT_EPS}::DOUBLE) GROUP BY hop, doc)
    SELECT k.doc, {sq('any_value(rank) + coalesce(sum(delta), 0)')} AS rank_q FROM k LEFT JOIN h ON h.doc = k.doc WHERE k.doc NOT IN (SELECT doc FROM gone) GROUP BY k.doc"""


S_CHOSEN = "SELECT doc FROM nodes ORDER BY md5(concat('d', doc::VARCHAR)) LIMIT 10"


def _page_ranks(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "r-pages", lambda: sync.sync_rank(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), max_passes=PASSES))


@query("delete_protocol", s_delete(S_CHOSEN, "out_n", ""))
def delete_protocol(spark, sf_dir):
    """Deleted shares are taken back; documents that linked to the deleted ones keep their old counts."""
    ranks, _, _ = edits.delete_documents(_page_ranks(spark, sf_dir), page_edges(spark, sf_dir), _chosen(spark, sf_dir), eps=CUT_EPS)
    return ranks.select("doc", q("rank"))


@query("delete_rescaled", s_delete(S_CHOSEN, "count(*) OVER (PARTITION BY src)", "UNION ALL SELECT dst, rank * 0.85::DOUBLE * (1::DOUBLE / out_n - 1::DOUBLE / was) FROM kept JOIN k ON k.doc = src WHERE out_n < was"))
def delete_rescaled(spark, sf_dir):
    ranks, _, _ = edits.delete_documents(_page_ranks(spark, sf_dir), page_edges(spark, sf_dir), _chosen(spark, sf_dir), eps=CUT_EPS, rescale_in_links=True)
    return ranks.select("doc", q("rank"))


CASCADE_EPS = 1e-9


def s_page_exact(more_nodes: str = "", more_edges: str = "", gone: str = "SELECT NULL::BIGINT AS doc WHERE false") -> str:
    """Exact ranks of the page graph after a change, computed anew."""
    changed = S_PAGES.replace("nodes AS MATERIALIZED", "nodes0 AS MATERIALIZED").replace("edges AS MATERIALIZED", "edges0 AS MATERIALIZED")
    return f"""WITH RECURSIVE {changed}, chosen AS MATERIALIZED (SELECT doc FROM nodes0 ORDER BY md5(concat('d', doc::VARCHAR)) LIMIT 3), gone AS MATERIALIZED ({gone}),
    nodes AS MATERIALIZED (SELECT doc FROM nodes0 WHERE doc NOT IN (SELECT doc FROM gone) {more_nodes}),
    links AS MATERIALIZED (SELECT src, dst FROM edges0 WHERE src NOT IN (SELECT doc FROM gone) AND dst NOT IN (SELECT doc FROM gone) {more_edges}),
    edges AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS out_n FROM links), {s_ranks(EXACT)}
    SELECT doc, {sq('rank', '1e4')} AS rank_q FROM r WHERE pass = {EXACT}"""


@query("insert_equals_recompute", s_page_exact("UNION ALL SELECT 10000000 + n FROM range(10) t(n)", "UNION ALL SELECT 10000000 + n, doc FROM range(10) t(n), chosen"))
def insert_equals_recompute(spark, sf_dir):
    """Ranks after ten documents were inserted in one go; the SQL computes the larger graph anew."""
    new = spark.range(10).select((F.lit(10_000_000) + F.col("id")).alias("doc"))
    links = new.join(_chosen(spark, sf_dir, 3).withColumnRenamed("doc", "dst")).select(F.col("doc").alias("src"), "dst")
    ranks, _, _ = edits.insert_documents(_page_exact(spark, sf_dir), page_edges(spark, sf_dir), links, new, eps=CASCADE_EPS)
    return ranks.select("doc", q("rank", scale=1e4))


@query("delete_equals_recompute", s_page_exact(gone="SELECT doc FROM nodes0 ORDER BY md5(concat('d', doc::VARCHAR)) LIMIT 10"))
def delete_equals_recompute(spark, sf_dir):
    """Ranks after ten documents were deleted and their in-links' shares spread anew; the SQL computes the residual graph."""
    ranks, _, _ = edits.delete_documents(_page_exact(spark, sf_dir), page_edges(spark, sf_dir), _chosen(spark, sf_dir), eps=CASCADE_EPS, rescale_in_links=True)
    return ranks.select("doc", q("rank", scale=1e4))


@query("delete_then_insert_ranks", s_page_exact())
def delete_then_insert_ranks(spark, sf_dir):
    """Ten documents go and come back with their links: all ranks are what they were."""
    e, gone = page_edges(spark, sf_dir), _chosen(spark, sf_dir)
    left, _, _ = edits.delete_documents(_page_exact(spark, sf_dir), e, gone, eps=CASCADE_EPS)
    ranks, _ = edits.reinsert_documents(snapshot(left, "left"), e, gone, eps=CASCADE_EPS)
    return ranks.select("doc", q("rank", scale=1e4))


@query("bulk_peer_leave", s_delete(f"SELECT doc FROM nodes WHERE {s_peer('doc', 50)} = 7", "out_n", ""))
def bulk_peer_leave(spark, sf_dir):
    from rankmesh.functions.expr import hash_peer

    placement = page_nodes(spark, sf_dir).withColumn("peer", hash_peer(F.col("doc"), 50))
    ranks, _, _ = edits.apply_peer_change(_page_ranks(spark, sf_dir), page_edges(spark, sf_dir), placement, 7, "gone", eps=CUT_EPS)
    return ranks.select("doc", q("rank"))


# --- variants ------------------------------------------------------------------------------------------------------------


@query("block_rank", s_final(S_PAGES, 120).replace(sq("rank"), sq("rank", "1e3")))
def block_rank(spark, sf_dir):
    """Hosts settle their own pages between exchanges; the fixed point is that of the reference."""
    ranks, _ = variants.block_rank(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), host_placement(table(spark, sf_dir, "pages")), inner_eps=1e-10, outer_eps=1e-8, task_links=LINKS)
    return ranks.select("doc", q("rank", scale=1e3))


_go, _to = (s_unit(f"concat('1{t}', (k + 1)::VARCHAR, '/', start::VARCHAR, '/', walk::VARCHAR)") for t in ("go", "to"))


@query("surfer_rank", f"""WITH RECURSIVE {S_PAGES}, numbered AS MATERIALIZED (SELECT src, dst, out_n, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS slot FROM edges),
    w AS (SELECT doc AS start, walk, 0 AS k, doc FROM nodes, range(1, 41) t(walk) UNION ALL SELECT start, walk, k + 1, dst FROM w JOIN numbered ON src = doc AND slot = CAST(floor({_to} * out_n) AS BIGINT) WHERE {_go} < 0.85::DOUBLE)
    SELECT nodes.doc, {sq('count(start) * (0.15::DOUBLE / 40)')} AS rank_q FROM nodes LEFT JOIN w USING (doc) GROUP BY nodes.doc""")
def surfer_rank(spark, sf_dir):
    return variants.surfer_rank(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), walks=40).select("doc", q("rank"))


@query("chaotic_solve", s_final(S_PAGES, 120).replace(sq("rank"), sq("rank", "1e3")).replace("SELECT doc,", "SELECT doc AS row,").replace("rank_q", "x_q"))
def chaotic_solve_query(spark, sf_dir):
    """The general solver on the rank system: ``B = d / out_n``, ``c = 1 - d``."""
    entries = page_edges(spark, sf_dir).select(F.col("dst").alias("row"), F.col("src").alias("col"), (F.lit(0.85) / F.col("out_n")).alias("val"))
    constants = page_nodes(spark, sf_dir).select(F.col("doc").alias("row"), F.lit(0.15).alias("val"))
    return chaotic_solve(entries, constants, eps=1e-9).select("row", q("x", scale=1e3))


@query("replica_ranks", f"""WITH RECURSIVE {S_DOCS}, {s_ranks(PASSES)}, s AS (SELECT md5(text) AS m, min(doc_id) AS copy_of FROM documents WHERE text IS NOT NULL GROUP BY 1)
    SELECT d.doc_id, s.copy_of, {sq('rank')} AS rank_q FROM documents d JOIN s ON md5(d.text) = s.m JOIN r ON r.doc = s.copy_of AND r.pass = {PASSES} WHERE d.doc_id <> s.copy_of""")
def replica_ranks(spark, sf_dir):
    got = variants.copy_ranks(doc_ranks(spark, sf_dir), variants.copies_of(table(spark, sf_dir, "documents")))
    return got.select("doc_id", "copy_of", F.round(F.col("rank") * 1e6).cast("long").alias("rank_q"))


# --- operators over ranks ----------------------------------------------------------------------------------------------------

S_Q = f"WITH RECURSIVE {S_EVENTS}, {s_ranks(PASSES)}, v AS (SELECT doc, {sq('rank')} AS rank_q FROM r WHERE pass = {PASSES})"


@query("top_docs", S_Q + " SELECT doc, rank_q FROM v ORDER BY rank_q DESC, doc LIMIT 20")
def top_docs(spark, sf_dir):
    return event_ranks(spark, sf_dir).orderBy(F.desc("rank_q"), "doc").limit(20)


@query("top_docs_per_host", f"""WITH RECURSIVE {S_PAGES}, {s_ranks(PASSES)}, h AS (SELECT page_id AS doc, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages)
    SELECT host, doc, rank_q, CAST(pos AS INTEGER) AS pos FROM (SELECT host, doc, rank_q, row_number() OVER (PARTITION BY host ORDER BY rank_q DESC, doc) AS pos FROM (SELECT h.host, r.doc, {sq('rank')} AS rank_q FROM r JOIN h USING (doc) WHERE pass = {PASSES})) WHERE pos <= 3""")
def top_docs_per_host(spark, sf_dir):
    r = rank_sync_pages(spark, sf_dir).join(graph.page_hosts(table(spark, sf_dir, "pages")).withColumnRenamed("page_id", "doc"), "doc")
    order = Window.partitionBy("host").orderBy(F.desc("rank_q"), "doc")
    return r.withColumn("pos", F.row_number().over(order)).where("pos <= 3").select("host", "doc", "rank_q", "pos")


@query("rank_positions", S_Q + f""" SELECT doc, {s_peer('doc', 8)} AS peer, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, {sq('percent_rank() OVER w')} AS pr_q, {sq('cume_dist() OVER w')} AS cd_q
    FROM v WINDOW w AS (PARTITION BY {s_peer('doc', 8)} ORDER BY rank_q DESC)""")
def rank_positions(spark, sf_dir):
    from rankmesh.functions.expr import hash_peer

    r = event_ranks(spark, sf_dir).withColumn("peer", hash_peer(F.col("doc"), 8))
    w = Window.partitionBy("peer").orderBy(F.desc("rank_q"))
    out = r.select("doc", "peer", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))
    return out.select("doc", "peer", "r", "dr", q("pr"), q("cd"))


@query("top_share_ntile", S_Q + f""" SELECT peer, CAST(tile AS INTEGER) AS tile, CAST(sum(rank_q) AS BIGINT) AS mass_q FROM (SELECT {s_peer('doc', 8)} AS peer, rank_q, ntile(10) OVER (PARTITION BY {s_peer('doc', 8)} ORDER BY rank_q DESC, doc) AS tile FROM v) GROUP BY peer, tile""")
def top_share_ntile(spark, sf_dir):
    from rankmesh.functions.expr import hash_peer

    r = event_ranks(spark, sf_dir).withColumn("peer", hash_peer(F.col("doc"), 8))
    r = r.withColumn("tile", F.ntile(10).over(Window.partitionBy("peer").orderBy(F.desc("rank_q"), "doc")))
    return r.groupBy("peer", "tile").agg(F.sum("rank_q").alias("mass_q"))


@query("rank_mass_curve", S_Q + f""" SELECT peer, doc, CAST(sum(rank_q) OVER w AS BIGINT) AS upto_q, CAST(first_value(doc) OVER w AS BIGINT) AS best FROM (SELECT {s_peer('doc', 8)} AS peer, * FROM v) WINDOW w AS (PARTITION BY peer ORDER BY rank_q DESC, doc ROWS UNBOUNDED PRECEDING)""")
def rank_mass_curve(spark, sf_dir):
    from rankmesh.functions.expr import hash_peer

    r = event_ranks(spark, sf_dir).withColumn("peer", hash_peer(F.col("doc"), 8))
    w = Window.partitionBy("peer").orderBy(F.desc("rank_q"), "doc").rowsBetween(Window.unboundedPreceding, 0)
    return r.select("peer", "doc", F.sum("rank_q").over(w).alias("upto_q"), F.first("doc").over(w).alias("best"))


@query("pass_deltas", f"""WITH RECURSIVE {S_PAGES}, {s_ranks(8)}, d AS (SELECT pass, rank - lag(rank) OVER (PARTITION BY doc ORDER BY pass) AS delta FROM r)
    SELECT CAST(pass AS INTEGER) AS pass, {sq('max(abs(delta))')} AS max_delta_q, {sq('sum(abs(delta))')} AS sum_delta_q FROM d WHERE delta IS NOT NULL GROUP BY pass""")
def pass_deltas(spark, sf_dir):
    h = sync.rank_history(page_edges(spark, sf_dir), page_nodes(spark, sf_dir), 8)
    d = h.withColumn("delta", F.col("rank") - F.lag("rank").over(Window.partitionBy("doc").orderBy("pass"))).where("delta is not null")
    return d.groupBy("pass").agg(F.max(F.abs("delta")).alias("max_delta"), F.sum(F.abs("delta")).alias("sum_delta")).select("pass", q("max_delta"), q("sum_delta"))


@query("rank_diff", f"""WITH RECURSIVE {S_EVENTS}, {s_chaotic([1e-1, 1e-3])}, k AS (SELECT eps, doc, {sq('rank')} AS q FROM c JOIN stop USING (eps, pass))
    SELECT coalesce(a.doc, b.doc) AS doc, a.q AS a_q, b.q AS b_q FROM (SELECT * FROM k WHERE eps > 0.01) a FULL JOIN (SELECT * FROM k WHERE eps < 0.01) b ON a.doc = b.doc WHERE a.q IS DISTINCT FROM b.q""")
def rank_diff(spark, sf_dir):
    r = _chaotic_ranks(spark, sf_dir, [1e-1, 1e-3])
    side = lambda ppm, name: r.where(F.col("eps_ppm") == ppm).select("doc", F.col("rank_q").alias(name))
    return side(100000, "a_q").join(side(1000, "b_q"), "doc", "full").where(~F.col("a_q").eqNullSafe(F.col("b_q")))


@query("stale_error", f"""WITH RECURSIVE {S_EVENTS}, {s_ranks(10)} SELECT {sq('max(abs(a.rank - b.rank) / b.rank)')} AS max_q, {sq('avg(abs(a.rank - b.rank) / b.rank)')} AS avg_q FROM r a JOIN r b USING (doc) WHERE a.pass = 5 AND b.pass = 10""")
def stale_error(spark, sf_dir):
    """How far an older table of ranks is from a newer one."""
    h = sync.rank_history(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), 10)
    err = measures.relative_error(h.where("pass = 5").drop("pass"), h.where("pass = 10").drop("pass"))
    return err.agg(F.max("err").alias("max"), F.avg("err").alias("avg")).select(q("max"), q("avg"))


@query("approx_error_profile")
def approx_error_profile(spark, sf_dir):
    ranks, _ = _sweep(spark, sf_dir)
    return measures.error_profile(measures.relative_error(ranks, _exact(spark, sf_dir), ("eps_ppm",)), ("eps_ppm",), approximate=True)


def s_order(rows: str) -> str:
    """Mean positions of the log-rank buckets of ``rows(doc, rank)``."""
    return f"(SELECT doc, avg(k) OVER (PARTITION BY b) AS at FROM (SELECT doc, b, row_number() OVER (ORDER BY b) AS k FROM (SELECT doc, floor(ln(greatest(rank, 1e-12::DOUBLE)) * 1000) AS b FROM {rows})))"


@query("rank_agreement", f"""WITH RECURSIVE {S_EVENTS}, {_S_EXACT}, {s_chaotic([1e-2], 160)}, a AS MATERIALIZED (SELECT doc, {sq('rank')} / 1e6::DOUBLE AS rank FROM c JOIN stop USING (eps, pass)),
    b AS MATERIALIZED (SELECT doc, {sq('rank')} / 1e6::DOUBLE AS rank FROM x WHERE pass = {EXACT})
    SELECT (SELECT count(*) / 100::DOUBLE FROM (SELECT doc FROM a ORDER BY rank DESC, doc LIMIT 100) JOIN (SELECT doc FROM b ORDER BY rank DESC, doc LIMIT 100) USING (doc)) AS overlap,
        (SELECT {sq('corr(p.at, o.at)')} FROM {s_order('a')} p JOIN {s_order('b')} o USING (doc)) AS corr_q""")
def rank_agreement(spark, sf_dir):
    """Overlap of the best 100 documents with the exact ones, and correlation of the orders, at threshold 1e-2."""
    ranks, _ = _sweep(spark, sf_dir)
    rounded = (quantise(F.col("rank")) / F.lit(1e6)).alias("rank")
    a, b = ranks.where("eps_ppm = 10000").select("doc", rounded), _exact(spark, sf_dir).select("doc", rounded)
    return measures.topk_overlap(a, b, 100).join(measures.rank_correlation(a, b)).select("overlap", q("corr"))


@query("mass_identity", f"""WITH RECURSIVE {S_EVENTS}, {_S_EXACT}, p AS (SELECT doc, rank FROM x WHERE pass = {EXACT})
    SELECT count(*) AS n, {sq('sum(rank)', '1e3')} AS mass_q, {sq('0.15::DOUBLE * count(*) + 0.85::DOUBLE * sum(rank) FILTER (doc IN (SELECT src FROM edges))', '1e3')} AS due_q FROM p""")
def mass_identity(spark, sf_dir):
    """At the fixed point the mass of all ranks equals ``(1-d) n`` plus what documents with out-links pass on."""
    return sync.rank_mass(_exact(spark, sf_dir), event_edges(spark, sf_dir)).select("n", q("mass", scale=1e3), q("due", scale=1e3))


@query("summary_table", f"""WITH RECURSIVE {S_QUALITY}, {S_CROSS}, {s_reach(True, REACH_EPS[:4], SEEDS)},
    sent AS (SELECT eps, sum(cross_out) FILTER (active) AS m FROM c JOIN crossing USING (doc) GROUP BY eps),
    steps AS (SELECT m - lag(m) OVER (ORDER BY eps DESC) AS step FROM sent WHERE eps < 0.2::DOUBLE),
    paths AS (SELECT eps, avg(path_len) AS p FROM (SELECT eps, seed, max(hop) AS path_len FROM h GROUP BY eps, seed) GROUP BY eps)
    SELECT 'convergence' AS property, (SELECT max(pass) FROM stop WHERE eps = 1e-4::DOUBLE) < 200 AS ok UNION ALL SELECT 'quality', (SELECT max(err) FROM err WHERE eps_ppm = 1000) < 0.01
    UNION ALL SELECT 'messages', (SELECT max(step) < 3 * min(step) FROM steps) UNION ALL SELECT 'inserts', (SELECT max(p) FROM paths) < 40""")
def summary_table(spark, sf_dir):
    """The claims of the summary as measured flags."""
    ranks, log = _sweep(spark, sf_dir)
    per = log.groupBy("eps_ppm").agg(F.max("pass").alias("p"), F.sum("cross_msgs").alias("m")).collect()  # a row for each threshold
    passes, msgs = {r.eps_ppm: r.p for r in per}, {r.eps_ppm: r.m for r in per}
    worst = measures.relative_error(ranks.where("eps_ppm = 1000"), _exact(spark, sf_dir)).agg(F.max("err")).first()[0]
    longest = max(r.path_len_q for r in _reach(spark, sf_dir, True, REACH_EPS[:4], SEEDS).collect()) / 1e6
    steps = [msgs[b] - msgs[a] for a, b in zip((100000, 10000, 1000, 100, 10), (10000, 1000, 100, 10, 1), strict=True)]
    rows = [
        ("convergence", passes[100] < 200),
        ("quality", worst < 0.01),
        ("messages", max(steps) < 3 * min(steps)),  # logarithmic: equal steps per decade
        ("inserts", longest < 40),
    ]
    return spark.createDataFrame(rows, "property string, ok boolean")


@query("udtf_walk", "WITH RECURSIVE n AS (SELECT count(*) AS n FROM part), w AS (SELECT p_partkey AS seed, 0 AS step, p_partkey AS doc FROM part UNION ALL SELECT seed, step + 1, (doc * 7919 + 1) % n FROM w, n WHERE step < 9) SELECT * FROM w")
def udtf_walk(spark, sf_dir):
    """A deterministic walk from every part over the ring of parts as a table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="seed long, step int, doc long")
    class Walk:
        def eval(self, seed: int, steps: int, n: int):
            at = seed
            for k in range(steps):
                yield seed, k, at
                at = (at * 7919 + 1) % n

    spark.udtf.register("walk", Walk)
    seeds = part_nodes(spark, sf_dir)
    seeds.createOrReplaceTempView("walk_seeds")
    return spark.sql(f"SELECT w.* FROM walk_seeds AS s, LATERAL walk(s.doc, 10, {seeds.count()}) w")
