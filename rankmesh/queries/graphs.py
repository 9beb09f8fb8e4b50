"""Queries on graphs, placement, and the plain operators around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import hash_peer, quantise
from rankmesh.operators import graph, measures, sync
from rankmesh.operators.chaotic import Run, chaotic_rank, with_peers
from rankmesh.operators.onetask import LINKS
from rankmesh.queries.common import (
    S_CROSS, S_EVENTS, S_LAYERS, S_PAGE_RAW, S_PAGES, S_PARTS, event_edges, event_nodes, layer_links, page_edges, page_nodes, part_edges, q, query, s_chaotic, s_peer, sq,
)
from rankmesh.sources.tables import read_edges, table, write_edges
from rankmesh.sources.durable import new_path


@query("scan_documents", "SELECT doc_id, lang, n_chars FROM documents WHERE n_chars > 100")
def scan_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").where("n_chars > 100").select("doc_id", "lang", "n_chars")


@query("page_hrefs", """SELECT page_id, CAST(pos - 1 AS INTEGER) AS pos, href FROM (
    SELECT page_id, unnest(l) AS href, generate_subscripts(l, 1) AS pos FROM (SELECT page_id, regexp_extract_all(html, 'href="([^"]*)"', 1) AS l FROM pages))""")
def page_hrefs(spark, sf_dir):
    return graph.hrefs(table(spark, sf_dir, "pages"))


@query("page_host", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages")
def page_host(spark, sf_dir):
    return graph.page_hosts(table(spark, sf_dir, "pages"))


@query("doc_guid", "SELECT doc_id, md5(doc_id::VARCHAR) AS guid FROM documents")
def doc_guid(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", F.md5(F.col("doc_id").cast("string")).alias("guid"))


@query("placement_hash", f"SELECT event_id AS doc, {s_peer('event_id')} AS peer FROM events")
def placement_hash(spark, sf_dir):
    return event_nodes(spark, sf_dir).select("doc", hash_peer(F.col("doc"), 500).alias("peer"))


def host_placement(pages: DataFrame) -> DataFrame:
    """Peers of pages by host: hosts are numbered by name (one row per host is ordered, never the pages)."""
    hosts = graph.page_hosts(pages)
    numbers = hosts.select("host").distinct().withColumn("peer", F.row_number().over(Window.orderBy("host")) - 1)
    return hosts.join(F.broadcast(numbers), "host").select(F.col("page_id").alias("doc"), "peer")


S_HOSTS = "hosted AS (SELECT page_id AS doc, CAST(dense_rank() OVER (ORDER BY regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) - 1 AS INTEGER) AS peer FROM pages)"


@query("placement_host", f"WITH {S_HOSTS} SELECT doc, peer FROM hosted")
def placement_host(spark, sf_dir):
    return host_placement(table(spark, sf_dir, "pages"))


S_RING = """points AS (SELECT p::BIGINT AS peer, md5(concat('v', p, '/', v)) AS guid FROM generate_series(0, 49) a(p), generate_series(0, 7) b(v)),
    placed AS (SELECT page_id AS doc, md5(page_id::VARCHAR) AS k FROM pages)"""


@query("placement_ring", f"""WITH {S_RING} SELECT placed.doc, coalesce(o.peer, (SELECT peer FROM points ORDER BY guid LIMIT 1)) AS peer
    FROM placed ASOF LEFT JOIN points o ON placed.k <= o.guid""")
def placement_ring(spark, sf_dir):
    """Consistent hashing: 50 peers with eight virtual points each."""
    points = spark.range(400).select((F.col("id") % 50).alias("owner"), F.md5(F.concat(F.lit("v"), (F.col("id") % 50).cast("string"), F.lit("/"), F.floor(F.col("id") / 50).cast("string"))).alias("guid"))
    keys = table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc"), F.md5(F.col("page_id").cast("string")).alias("key"))
    return keys.join(graph.ring_owner(keys, points), "key").select("doc", F.col("owner").alias("peer"))


@query("ring_owner", f"WITH {S_PAGE_RAW} SELECT DISTINCT k AS key, dst AS owner FROM found")
def ring_owner(spark, sf_dir):
    pages = table(spark, sf_dir, "pages")
    keys = graph.hrefs(pages).select(F.md5("href").alias("key"))
    return graph.ring_owner(keys, pages.select(F.col("page_id").alias("owner"), F.md5(F.col("page_id").cast("string")).alias("guid")))


@query("peer_load", f"""WITH {S_EVENTS}, homes AS (SELECT doc, {s_peer('doc')} AS peer FROM nodes)
    SELECT peer, count(*) AS docs, CAST(sum(coalesce(n, 0)) AS BIGINT) AS out_links FROM homes LEFT JOIN (SELECT src, count(*) AS n FROM edges GROUP BY src) ON src = doc GROUP BY peer""")
def peer_load(spark, sf_dir):
    out = event_edges(spark, sf_dir).groupBy(F.col("src").alias("doc")).agg(F.count("*").alias("n"))
    homes = event_nodes(spark, sf_dir).withColumn("peer", hash_peer(F.col("doc"), 500))
    return homes.join(out, "doc", "left").groupBy("peer").agg(F.count("*").alias("docs"), F.sum(F.coalesce("n", F.lit(0))).alias("out_links"))


@query("graph_powerlaw_edges", f"WITH {S_EVENTS} SELECT src, dst, out_n FROM edges")
def graph_powerlaw_edges(spark, sf_dir):
    return event_edges(spark, sf_dir)


@query("graph_powerlaw_degrees", f"""WITH {S_EVENTS}, i AS (SELECT degree, count(*) AS n_in FROM (SELECT count(*) AS degree FROM edges GROUP BY dst) GROUP BY degree),
    o AS (SELECT degree, count(*) AS n_out FROM (SELECT count(*) AS degree FROM edges GROUP BY src) GROUP BY degree)
    SELECT coalesce(i.degree, o.degree) AS degree, coalesce(n_in, 0) AS n_in, coalesce(n_out, 0) AS n_out FROM i FULL JOIN o ON i.degree = o.degree""")
def graph_powerlaw_degrees(spark, sf_dir):
    return graph.degree_histogram(event_edges(spark, sf_dir))


@query("graph_page_links", f"WITH {S_PAGES} SELECT src, dst FROM linked")
def graph_page_links(spark, sf_dir):
    return page_edges(spark, sf_dir).select("src", "dst")


@query("graph_part_sequence", f"WITH {S_PARTS} SELECT src, dst, out_n FROM edges")
def graph_part_sequence(spark, sf_dir):
    return part_edges(spark, sf_dir)


@query("graph_order_layers", f"WITH {S_LAYERS} SELECT src, dst, layer FROM layered")
def graph_order_layers(spark, sf_dir):
    return layer_links(spark, sf_dir)


@query("dangling_docs", f"WITH {S_EVENTS} SELECT doc FROM nodes WHERE doc NOT IN (SELECT src FROM edges)")
def dangling_docs(spark, sf_dir):
    return graph.dangling(event_nodes(spark, sf_dir), event_edges(spark, sf_dir))


@query("orphan_docs", f"WITH {S_EVENTS} SELECT doc FROM nodes WHERE doc NOT IN (SELECT dst FROM edges)")
def orphan_docs(spark, sf_dir):
    return graph.orphans(event_nodes(spark, sf_dir), event_edges(spark, sf_dir))


@query("no_out_links", f"WITH {S_EVENTS} SELECT count(*) AS docs, count_if(n IS NULL)::BIGINT AS silent FROM nodes LEFT JOIN (SELECT src, count(*) AS n FROM edges GROUP BY src) ON src = doc")
def no_out_links(spark, sf_dir):
    out = event_edges(spark, sf_dir).groupBy(F.col("src").alias("doc")).agg(F.count("*").alias("n"))
    return event_nodes(spark, sf_dir).join(out, "doc", "left").agg(F.count("*").alias("docs"), F.count_if(F.col("n").isNull()).alias("silent"))


@query("mutual_links", f"WITH {S_PARTS} SELECT a.src, a.dst FROM linked a JOIN linked b ON a.src = b.dst AND a.dst = b.src WHERE a.src < a.dst")
def mutual_links(spark, sf_dir):
    e = part_edges(spark, sf_dir).select("src", "dst")
    return e.join(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"]).where("src < dst").select("src", "dst")


@query("two_hop", f"WITH {S_EVENTS} SELECT a.src, count(DISTINCT b.dst) AS n FROM linked a JOIN linked b ON a.dst = b.src GROUP BY a.src")
def two_hop(spark, sf_dir):
    e = event_edges(spark, sf_dir)
    pairs = e.select("src", F.col("dst").alias("mid")).join(e.select(F.col("src").alias("mid"), "dst"), "mid").select("src", "dst").distinct()
    return pairs.groupBy("src").agg(F.count("*").alias("n"))


@query("degree_stats", f"""WITH {S_EVENTS}, d AS (SELECT count(*) AS n FROM edges GROUP BY src)
    SELECT 'min' AS stat, {sq('min(n)::DOUBLE')} AS value_q FROM d UNION ALL SELECT 'max', {sq('max(n)::DOUBLE')} FROM d UNION ALL SELECT 'avg', {sq('avg(n)')} FROM d
    UNION ALL SELECT 'stddev', {sq('stddev_samp(n)')} FROM d UNION ALL SELECT 'p50', {sq('quantile_cont(n, 0.5)::DOUBLE')} FROM d UNION ALL SELECT 'p99', {sq('quantile_cont(n, 0.99)::DOUBLE')} FROM d""")
def degree_stats(spark, sf_dir):
    d = event_edges(spark, sf_dir).groupBy("src").agg(F.count("*").alias("n"))
    wide = d.agg(F.min("n").cast("double").alias("min"), F.max("n").cast("double").alias("max"), F.avg("n").alias("avg"), F.stddev("n").alias("stddev"), F.percentile("n", 0.5).alias("p50"), F.percentile("n", 0.99).alias("p99"))
    pairs = F.array(*[F.struct(F.lit(c).alias("stat"), quantise(F.col(c)).alias("value_q")) for c in ("min", "max", "avg", "stddev", "p50", "p99")])
    return wide.select(F.inline(pairs))


@query("one_pass", f"""WITH {S_EVENTS} SELECT doc, {sq('0.15::DOUBLE + 0.85::DOUBLE * coalesce(s, 0)')} AS rank_q FROM nodes LEFT JOIN (SELECT dst, sum(1::DOUBLE / out_n) AS s FROM edges GROUP BY dst) ON dst = doc""")
def one_pass(spark, sf_dir):
    ranks = event_nodes(spark, sf_dir).withColumn("rank", F.lit(1.0))
    return sync.rank_step(ranks, sync.step_links(event_edges(spark, sf_dir), event_nodes(spark, sf_dir))).select("doc", q("rank"))


S_SHARES = f"WITH {S_EVENTS} SELECT dst, {sq('sum(1::DOUBLE / out_n)')} AS share_q FROM edges GROUP BY dst"


@query("share_sum", S_SHARES)
def share_sum(spark, sf_dir):
    return event_edges(spark, sf_dir).groupBy("dst").agg(F.sum(F.lit(1.0) / F.col("out_n")).alias("share")).select("dst", q("share"))


@query("share_sum_salted", S_SHARES)
def share_sum_salted(spark, sf_dir):
    """Two-stage sum for hubs: partial sums per (receiver, salt), then per receiver."""
    salted = event_edges(spark, sf_dir).withColumn("salt", F.pmod(F.xxhash64("src"), F.lit(16)))
    part = salted.groupBy("dst", "salt").agg(F.sum(F.lit(1.0) / F.col("out_n")).alias("share"))
    return part.groupBy("dst").agg(F.sum("share").alias("share")).select("dst", q("share"))


@query("cross_peer_links", f"WITH {S_EVENTS} SELECT {s_peer('src', 8)} AS src_peer, {s_peer('dst', 8)} AS dst_peer, src, dst FROM edges WHERE {s_peer('src', 8)} <> {s_peer('dst', 8)}")
def cross_peer_links(spark, sf_dir):
    return with_peers(event_edges(spark, sf_dir), 8).where("src_peer <> dst_peer").select("src_peer", "dst_peer", "src", "dst")


S_MATRIX = f"WITH {S_EVENTS}, m AS (SELECT {s_peer('src', 8)} AS src_peer, {s_peer('dst', 8)} AS dst_peer, count(*) AS links FROM edges GROUP BY 1, 2)"


@query("link_matrix", S_MATRIX + " SELECT * FROM m WHERE src_peer <> dst_peer")
def link_matrix(spark, sf_dir):
    return measures.link_matrix(with_peers(event_edges(spark, sf_dir), 8))


@query("link_matrix_cube", S_MATRIX + " SELECT src_peer, dst_peer, CAST(sum(links) AS BIGINT) AS links FROM m GROUP BY CUBE (src_peer, dst_peer)")
def link_matrix_cube(spark, sf_dir):
    return measures.link_matrix(with_peers(event_edges(spark, sf_dir), 8), cross_only=False).cube("src_peer", "dst_peer").agg(F.sum("links").alias("links"))


@query("link_matrix_pivot", S_MATRIX + " SELECT src_peer, " + ", ".join(f"CAST(sum(links) FILTER (dst_peer = {p}) AS BIGINT) AS p{p}" for p in range(8)) + " FROM m GROUP BY src_peer")
def link_matrix_pivot(spark, sf_dir):
    m = measures.link_matrix(with_peers(event_edges(spark, sf_dir), 8), cross_only=False)
    wide = m.groupBy("src_peer").pivot("dst_peer", list(range(8))).agg(F.sum("links"))
    return wide.select("src_peer", *[F.col(str(p)).alias(f"p{p}") for p in range(8)])


RATES = {"32KB": 32 * 1024.0, "200KB": 200 * 1024.0, "T3": 5.6e6}
S_FULL_MATRIX = f"WITH {S_EVENTS}, m AS (SELECT {s_peer('src')} AS src_peer, {s_peer('dst')} AS dst_peer, count(*) AS links FROM edges GROUP BY 1, 2)"


@query("time_by_rate", S_FULL_MATRIX + f""", per AS (SELECT src_peer, sum(links)::DOUBLE AS links FROM m WHERE src_peer <> dst_peer GROUP BY src_peer), rates(rate, b) AS (VALUES {", ".join(f"('{k}', {v}::DOUBLE)" for k, v in RATES.items())})
    SELECT rate, {sq('sum(links * 24::DOUBLE / b)')} AS serial_q, {sq('max(links * 24::DOUBLE / b) + 60')} AS slowest_q FROM per, rates GROUP BY rate""")
def time_by_rate(spark, sf_dir):
    got = measures.time_by_rate(measures.link_matrix(with_peers(event_edges(spark, sf_dir))), RATES)
    return got.select("rate", q("serial_s", "serial_q"), q("slowest_s", "slowest_q"))


@query("network_calls", S_FULL_MATRIX + " SELECT count(*) AS calls FROM m WHERE src_peer <> dst_peer")
def network_calls(spark, sf_dir):
    return measures.network_calls(with_peers(event_edges(spark, sf_dir)))


@query("web_scale_days", f"""WITH RECURSIVE {S_PAGES}, {S_CROSS}, {s_chaotic([1e-3, 1e-1], 160)}
    SELECT CASE WHEN eps < 0.01 THEN '1e-3' ELSE '1e-1' END AS eps, {sq('3e9::DOUBLE * ((sum(cross_out) FILTER (active))::DOUBLE / (SELECT count(*) FROM nodes)) * 24 / 5.6e6 / 86400', '1e3')} AS days_q FROM c JOIN crossing USING (doc) GROUP BY c.eps""")
def web_scale_days(spark, sf_dir):
    """Days that the messages of three billion documents take over a fast line, by the messages a page that ranking the page graph has sent."""
    n, runs = page_nodes(spark, sf_dir), [Run(0, 1e-3), Run(1, 1e-1)]
    log = chaotic_rank(page_edges(spark, sf_dir), n, runs, task_links=LINKS).pass_log
    sent = log.groupBy("run").agg(F.sum("cross_msgs").alias("m")).join(F.broadcast(n.agg(F.count("*").alias("n"))))
    days = F.lit(3e9) * (F.col("m") / F.col("n")) * measures.MESSAGE_BYTES / F.lit(5.6e6) / F.lit(86400.0)
    return sent.select(F.when(F.col("run") == 0, "1e-3").otherwise("1e-1").alias("eps"), days.alias("days")).select("eps", q("days", "days_q", 1e3))


@query("cache_storage", f"WITH {S_EVENTS} SELECT {s_peer('src')} AS peer, count(*) AS out_links FROM edges GROUP BY 1")
def cache_storage(spark, sf_dir):
    return measures.cache_storage(with_peers(event_edges(spark, sf_dir)))


@query("route_hops", f"""WITH {S_EVENTS}, pairs AS (SELECT {s_peer('src')} AS sp, dst, count(*) * 3 AS n FROM edges WHERE {s_peer('src')} <> {s_peer('dst')} GROUP BY 1, 2)
    SELECT true AS cached, CAST(sum(n) AS BIGINT) AS messages, CAST(sum(5 + n - 1) AS BIGINT) AS hops FROM pairs UNION ALL SELECT false, CAST(sum(n) AS BIGINT), CAST(sum(n * 5) AS BIGINT) FROM pairs""")
def route_hops(spark, sf_dir):
    from rankmesh.operators.variants import route_cost

    e, sends = with_peers(event_edges(spark, sf_dir)), event_nodes(spark, sf_dir).withColumn("times", F.lit(3))
    one = lambda cached: route_cost(e, sends, 500, cached).select(F.lit(cached).alias("cached"), "messages", F.col("hops").cast("long").alias("hops"))
    return one(True).unionAll(one(False))


@query("web_server_peers", f"""WITH {S_PAGES}, {S_HOSTS} SELECT 'host' AS placement, count_if(a.peer <> b.peer)::BIGINT AS cross_links FROM edges JOIN hosted a ON a.doc = src JOIN hosted b ON b.doc = dst
    UNION ALL SELECT 'hash', count_if({s_peer('src')} <> {s_peer('dst')})::BIGINT FROM edges""")
def web_server_peers(spark, sf_dir):
    pages, e = table(spark, sf_dir, "pages"), page_edges(spark, sf_dir)
    count = lambda edges, name: edges.agg(F.lit(name).alias("placement"), F.count_if(F.col("src_peer") != F.col("dst_peer")).alias("cross_links"))
    return count(with_peers(e, placement=host_placement(pages)), "host").unionAll(count(with_peers(e), "hash"))


@query("host_sizes", "SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, count(*) AS pages, CAST(sum(strlen(html)) AS BIGINT) AS bytes FROM pages GROUP BY 1")
def host_sizes(spark, sf_dir):
    pages = table(spark, sf_dir, "pages").withColumn("host", F.expr("try_parse_url(url, 'HOST')"))
    return pages.groupBy("host").agg(F.count("*").alias("pages"), F.sum(F.octet_length("html")).alias("bytes"))


S_HOSTED_LINKS = f"WITH {S_PAGES}, h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS lang FROM pages), l AS (SELECT host, lang FROM edges JOIN h ON page_id = src)"


def _hosted_links(spark, sf_dir):
    h = table(spark, sf_dir, "pages").select(F.col("page_id").alias("src"), F.expr("try_parse_url(url, 'HOST')").alias("host"), F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("lang"))
    return page_edges(spark, sf_dir).join(h, "src")


@query("traffic_rollup", S_HOSTED_LINKS + " SELECT host, lang, count(*) AS msgs FROM l GROUP BY ROLLUP (host, lang)")
def traffic_rollup(spark, sf_dir):
    return _hosted_links(spark, sf_dir).rollup("host", "lang").agg(F.count("*").alias("msgs"))


@query("traffic_grouping_sets", S_HOSTED_LINKS + " SELECT host, lang, CAST(grouping(host) AS INTEGER) AS no_host, count(*) AS msgs FROM l GROUP BY GROUPING SETS ((host), (lang))")
def traffic_grouping_sets(spark, sf_dir):
    _hosted_links(spark, sf_dir).createOrReplaceTempView("hosted_links")
    return spark.sql("SELECT host, lang, CAST(grouping(host) AS INT) AS no_host, count(*) AS msgs FROM hosted_links GROUP BY GROUPING SETS ((host), (lang))")


@query("edge_formats", f"""WITH {S_PARTS} SELECT f AS format, count(*) AS links, CAST(sum(src) AS BIGINT) AS src_sum, CAST(sum(dst) AS BIGINT) AS dst_sum
    FROM edges, (VALUES ('csv'), ('json'), ('orc'), ('parquet'), ('text')) t(f) GROUP BY f""")
def edge_formats(spark, sf_dir):
    """The edge list written and read again in every format."""
    out = None
    for fmt in ("csv", "json", "orc", "parquet", "text"):
        path = new_path(spark, f"edges-{fmt}")
        write_edges(part_edges(spark, sf_dir), path, fmt)
        row = read_edges(spark, path, fmt).agg(F.lit(fmt).alias("format"), F.count("*").alias("links"), F.sum("src").alias("src_sum"), F.sum("dst").alias("dst_sum"))
        out = row if out is None else out.unionAll(row)
    return out


@query("mixed_types", """SELECT layer, CAST(count(*) AS BIGINT) AS links, CAST(count(DISTINCT src) AS BIGINT) AS sources FROM (""" + f"WITH {S_LAYERS} SELECT * FROM layered" + ") GROUP BY layer")
def mixed_types(spark, sf_dir):
    return layer_links(spark, sf_dir).groupBy("layer").agg(F.count("*").alias("links"), F.countDistinct("src").alias("sources"))
