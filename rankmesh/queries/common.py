"""Registration of queries, shared inputs, and the SQL fragments of the oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.functions.expr import QUANT_OFFSET, quantise
from rankmesh.operators import graph, sync
from rankmesh.operators.chaotic import chaotic_rank
from rankmesh.sources.durable import snapshot
from rankmesh.sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a query function and, if given, its oracle."""

    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


_MEMO: dict[tuple, DataFrame] = {}


def memo(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], DataFrame], durable: bool = False) -> DataFrame:
    """An input that several queries share, computed once per session and folder; ``durable``: what ``make`` returns reads a snapshot already."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _MEMO:
        _MEMO[key] = make() if durable else snapshot(make(), name)
    return _MEMO[key]


# --- shared inputs -------------------------------------------------------------------------------------------


def event_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("doc"))


def event_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    def make():
        nodes = event_nodes(spark, sf_dir)
        return graph.clean_links(graph.powerlaw_links(nodes, nodes.count()))

    return memo(spark, sf_dir, "g-events", make)


def doc_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("doc"))


def doc_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    def make():
        nodes = doc_nodes(spark, sf_dir)
        return graph.clean_links(graph.powerlaw_links(nodes, nodes.count()))

    return memo(spark, sf_dir, "g-docs", make)


def part_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("doc"))


def part_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return memo(spark, sf_dir, "g-parts", lambda: graph.clean_links(graph.part_sequence(table(spark, sf_dir, "lineitem"))))


def page_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc"))


def page_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return memo(spark, sf_dir, "g-pages", lambda: graph.clean_links(graph.page_links(table(spark, sf_dir, "pages"))))


def layer_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: table(spark, sf_dir, n)
    return memo(spark, sf_dir, "g-layers", lambda: graph.order_layers(t("orders"), t("lineitem"), t("supplier"), t("nation")))


def doc_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks of the document graph after 20 passes, quantised so that equal ranks are equal in every engine."""

    def make():
        r = sync.sync_rank(doc_edges(spark, sf_dir), doc_nodes(spark, sf_dir), max_passes=20)
        return r.select("doc", (quantise(F.col("rank")) / F.lit(1e6)).alias("rank"))

    return memo(spark, sf_dir, "r-docs", make)


#: The search corpus is ranked by threshold-driven passes on so many peers.
CORPUS_EPS, CORPUS_PEERS = 1e-3, 50


def corpus_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Threshold-driven ranks of the documents that the searches run on, quantised like ``doc_ranks``."""

    def make():
        r = chaotic_rank(doc_edges(spark, sf_dir), doc_nodes(spark, sf_dir), CORPUS_EPS, peers=CORPUS_PEERS).ranks
        return r.select("doc", (quantise(F.col("rank")) / F.lit(1e6)).alias("rank"))

    return memo(spark, sf_dir, "r-corpus", make)


def event_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    def make():
        r = sync.sync_rank(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), max_passes=20)
        return r.select("doc", quantise(F.col("rank")).alias("rank_q"))

    return memo(spark, sf_dir, "r-events", make)


def q(name: str, alias: str | None = None, scale: float = 1e6) -> Column:
    return quantise(F.col(name), scale).alias(alias or f"{name}_q")


# --- SQL fragments ---------------------------------------------------------------------------------------------


def sq(x: str, scale: str = "1e6") -> str:
    return f"CAST(floor(({x}) * {scale}::DOUBLE + {QUANT_OFFSET}::DOUBLE) AS BIGINT)"


def s_hash(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 8))::BIGINT"


def s_unit(x: str) -> str:
    return f"(({s_hash(x)}::DOUBLE + 0.5::DOUBLE) / 4294967296::DOUBLE)"


def s_peer(doc: str, peers: int = 500) -> str:
    return f"CAST({s_hash(f'''concat('peer', {doc}::VARCHAR)''')} % {peers} AS INTEGER)"


def s_powerlaw(source: str, key: str, k_in: float = 2.1, k_out: float = 2.4, cap: int = 200, salt: str = "g") -> str:
    """CTEs ``nodes`` and ``edges`` of the power-law graph over the dense ids of a table."""
    a = 1.0 / (k_in - 1.0)
    u_out, u_to = s_unit(f"concat('{salt}o', doc::VARCHAR)"), s_unit(f"concat('{salt}t', doc::VARCHAR, '/', slot::VARCHAR)")
    return f"""
    nodes AS MATERIALIZED (SELECT {key} AS doc FROM {source}),
    total AS (SELECT count(*) AS n FROM nodes),
    slots AS (SELECT doc, unnest(generate_series(1, greatest(1, CAST(least({cap}, floor(pow({u_out}, ({-1.0 / (k_out - 1.0)!r})::DOUBLE))) AS BIGINT)))) AS slot FROM nodes),
    drawn AS (SELECT doc AS src, (CAST(least(n, floor(pow((pow(n::DOUBLE, ({1.0 - a!r})::DOUBLE) - 1::DOUBLE) * {u_to} + 1::DOUBLE, ({1.0 / (1.0 - a)!r})::DOUBLE))) AS BIGINT) * 7919) % n AS dst FROM slots, total),
    linked AS (SELECT DISTINCT src, dst FROM drawn WHERE src <> dst),
    edges AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS out_n FROM linked)"""


S_EVENTS = s_powerlaw("events", "event_id")
S_DOCS = s_powerlaw("documents", "doc_id")
S_PARTS = """
    nodes AS MATERIALIZED (SELECT p_partkey AS doc FROM part),
    linked AS (SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem)
        WHERE dst IS NOT NULL AND src <> dst),
    edges AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS out_n FROM linked)"""
S_PAGE_RAW = """
    owners AS (SELECT page_id AS owner, md5(page_id::VARCHAR) AS guid FROM pages),
    hrefs AS (SELECT page_id AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages),
    keyed AS (SELECT src, md5(href) AS k FROM hrefs),
    found AS (SELECT keyed.src, keyed.k, coalesce(o.owner, (SELECT owner FROM owners ORDER BY guid LIMIT 1)) AS dst FROM keyed ASOF LEFT JOIN owners o ON keyed.k <= o.guid)"""
S_PAGES = S_PAGE_RAW + """,
    nodes AS MATERIALIZED (SELECT page_id AS doc FROM pages),
    linked AS (SELECT DISTINCT src, dst FROM found WHERE src <> dst),
    edges AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS out_n FROM linked)"""
_L = graph.LAYER
S_LAYERS = f"""
    layered AS MATERIALIZED (
        SELECT DISTINCT l_orderkey AS src, {_L} + l_partkey AS dst, 0 AS layer FROM lineitem SEMI JOIN orders ON l_orderkey = o_orderkey
        UNION ALL SELECT DISTINCT {_L} + l_partkey, {2 * _L} + l_suppkey, 1 FROM lineitem SEMI JOIN orders ON l_orderkey = o_orderkey
        UNION ALL SELECT {2 * _L} + s_suppkey, {3 * _L} + s_nationkey, 2 FROM supplier
        UNION ALL SELECT {3 * _L} + n_nationkey, {4 * _L} + n_regionkey, 3 FROM nation),
    linked AS (SELECT DISTINCT src, dst FROM layered),
    nodes AS MATERIALIZED (SELECT src AS doc FROM linked UNION SELECT dst FROM linked),
    edges AS MATERIALIZED (SELECT src, dst, count(*) OVER (PARTITION BY src) AS out_n FROM linked)"""


def s_ranks(passes: int, base: str = "0.15", name: str = "r") -> str:
    """Recursive CTE of the synchronous passes."""
    return f"""
    {name} AS (
        SELECT 0 AS pass, doc, 1::DOUBLE AS rank FROM nodes
        UNION ALL
        SELECT pass + 1, doc, {base}::DOUBLE + 0.85::DOUBLE * sum(share) FROM (
            SELECT {name}.pass, e.dst AS doc, {name}.rank / e.out_n AS share FROM {name} JOIN edges e ON e.src = {name}.doc
            UNION ALL SELECT pass, doc, 0::DOUBLE FROM {name}) WHERE pass < {passes} GROUP BY pass, doc)"""


def s_chaotic(eps: list[float], passes: int = 80, mode: str = "relative", visibility: str = "shown", compare: str = "previous") -> str:
    """Recursive CTE of threshold-driven passes: ``c(eps, pass, doc, acc, rank, shown, active, delta)`` and ``stop(eps, pass)``."""
    table_ = ", ".join(f"({e!r}::DOUBLE)" for e in eps)

    def values(acc: str, rank: str, shown: str) -> str:
        new = f"(0.15::DOUBLE + {acc})"
        old = rank if compare == "previous" else shown
        err = f"abs({new} - {old})" + (f" / greatest(abs({new}), 1e-12::DOUBLE)" if mode == "relative" else "")
        act = f"({err} > eps)"
        if visibility == "shown":
            return f"{acc} AS acc, {new} AS rank, CASE WHEN {act} THEN {new} ELSE {shown} END AS shown, {act} AS active, CASE WHEN {act} THEN {new} - {shown} ELSE 0 END AS delta"
        return f"{acc} AS acc, {new} AS rank, {new} AS shown, {act} AS active, {new} - {rank} AS delta"

    return f"""
    sweep(eps) AS (VALUES {table_}),
    start AS MATERIALIZED (SELECT doc, coalesce(a, 0::DOUBLE) AS acc FROM nodes LEFT JOIN (SELECT dst, sum(0.85::DOUBLE / out_n) AS a FROM edges GROUP BY dst) ON dst = doc),
    c AS (
        SELECT eps, 1 AS pass, doc, {values('acc', '1::DOUBLE', '1::DOUBLE')} FROM start, sweep
        UNION ALL
        SELECT eps, pass + 1, doc, {values('acc', 'rank', 'shown')} FROM (
            SELECT eps, pass, doc, max(rank) AS rank, max(shown) AS shown, sum(acc) AS acc FROM (
                SELECT eps, pass, doc, rank, shown, acc FROM c
                UNION ALL SELECT c.eps, c.pass, e.dst, NULL, NULL, c.delta * (0.85::DOUBLE / e.out_n) FROM c JOIN edges e ON e.src = c.doc WHERE c.delta <> 0)
            WHERE pass < {passes} GROUP BY eps, pass, doc)),
    stop AS (SELECT eps, min(pass) AS pass FROM (SELECT eps, pass, count_if(active) AS a FROM c GROUP BY eps, pass) WHERE a = 0 GROUP BY eps)"""


S_CROSS = f"crossing AS MATERIALIZED (SELECT src AS doc, count_if({s_peer('src')} <> {s_peer('dst')}) AS cross_out FROM edges GROUP BY src)"


def s_churn(runs: list[tuple[int, float]], eps: float, announce: bool = False, p_deliver: float = 1.0, peers: int = 500, seed: int = 1, longest: int = 2000) -> str:
    """Recursive CTE of passes with absent peers or delayed messages: ``c`` holds state rows (``kind`` 0) and the waiting differences of links (``kind`` 1) of each
    ``(run, pass)``; a run ends once nobody is active or has something unread and nothing waits. ``ends(run, pass)`` has its last pass."""
    values = ", ".join(f"({r}, {p!r}::DOUBLE)" for r, p in runs)
    late = f" AND {s_unit(f'''concat('{seed}/', n.pass::VARCHAR, '/', n.src::VARCHAR, '/', n.dst::VARCHAR)''')} < {p_deliver!r}::DOUBLE" if p_deliver < 1 else ""

    def values_of(acc: str, rank: str, shown: str, dirty: str, here: str, first: bool) -> str:
        new = f"CASE WHEN {here} THEN 0.15::DOUBLE + {acc} ELSE {rank} END"
        act = f"({here} AND " + ("true" if first else f"abs({new} - {rank}) / greatest(abs({new}), 1e-12::DOUBLE) > {eps!r}::DOUBLE") + ")"
        return f"{acc} AS acc, {new} AS rank, CASE WHEN {act} THEN {new} ELSE {shown} END AS shown, {dirty} AND NOT {here} AS dirty, {act} AS active, CASE WHEN {act} THEN {new} - {shown} ELSE 0 END AS delta"

    here = f"(d.pos <= CAST(floor(presence * {peers}) AS BIGINT))"
    return f"""
    sweep(run, presence) AS (VALUES {values}),
    order_ AS MATERIALIZED (SELECT pass, peer, row_number() OVER (PARTITION BY pass ORDER BY md5(concat('{seed}/', pass::VARCHAR, '/', peer::VARCHAR))) AS pos FROM range(1, {longest + 1}) t(pass), range(0, {peers}) u(peer)),
    links AS MATERIALIZED (SELECT src, dst, {s_peer('src', peers)} AS sp, {s_peer('dst', peers)} AS dp, 0.85::DOUBLE / out_n AS w FROM edges),
    origin AS MATERIALIZED (SELECT doc, {s_peer('doc', peers)} AS peer, coalesce(a, 0::DOUBLE) AS acc FROM nodes LEFT JOIN (SELECT dst, sum(w) AS a FROM links GROUP BY dst) ON dst = doc),
    c AS (
        SELECT run, 1::BIGINT AS pass, 0 AS kind, doc, NULL::BIGINT AS src, {values_of('acc', '1::DOUBLE', '1::DOUBLE', 'true', here, announce)} FROM origin s, sweep JOIN order_ d ON d.pass = 1 WHERE d.peer = s.peer
        UNION ALL
        (WITH live AS (SELECT DISTINCT run FROM c WHERE active OR dirty OR kind = 1),
        routed AS MATERIALIZED (
            SELECT n.*, p.pos <= CAST(floor(presence * {peers}) AS BIGINT) AND t.pos <= CAST(floor(presence * {peers}) AS BIGINT){late} AS ready
            FROM (SELECT run, pass, src, dst, any_value(sp) AS sp, any_value(dp) AS dp, sum(add) AS add FROM (
                    SELECT c.run, c.pass, l.src, l.dst, l.sp, l.dp, c.delta * l.w AS add FROM c JOIN links l ON l.src = c.doc WHERE c.kind = 0 AND c.active
                    UNION ALL SELECT c.run, c.pass, c.src, c.doc, l.sp, l.dp, c.acc FROM c JOIN links l ON l.src = c.src AND l.dst = c.doc WHERE c.kind = 1) GROUP BY run, pass, src, dst) n
            JOIN sweep USING (run) JOIN order_ p ON p.pass = n.pass AND p.peer = n.sp JOIN order_ t ON t.pass = n.pass AND t.peer = n.dp)
        SELECT run, s.pass + 1, 0, s.doc, NULL::BIGINT, {values_of('s.acc', 's.rank', 's.shown', 's.dirty', here, False)}
        FROM (SELECT run, pass, doc, max(rank) AS rank, max(shown) AS shown, sum(acc) AS acc, bool_or(dirty) AS dirty FROM (
                SELECT run, pass, doc, rank, shown, acc, dirty FROM c WHERE kind = 0 UNION ALL SELECT run, pass, dst, NULL, NULL, add, true FROM routed WHERE ready) GROUP BY run, pass, doc) s
        JOIN sweep USING (run) JOIN origin b ON b.doc = s.doc JOIN order_ d ON d.pass = s.pass + 1 AND d.peer = b.peer WHERE run IN (FROM live)
        UNION ALL SELECT run, pass + 1, 1, dst, src, add, NULL, NULL, false, false, 0 FROM routed WHERE NOT ready)),
    ends AS (SELECT run, max(pass) AS pass FROM c GROUP BY run)"""
