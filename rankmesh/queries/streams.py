"""Queries on the edit log, batch and streaming, and message-driven ranks."""

from __future__ import annotations

from pyspark.sql import functions as F

from rankmesh.operators import edits as cascades
from rankmesh.operators import graph, sync
from rankmesh.queries.common import S_PAGES, S_PARTS, page_edges, page_nodes, part_edges, part_nodes, q, query, s_ranks, sq
from rankmesh.queries.ranks import CASCADE_EPS, _page_exact, s_page_exact
from rankmesh.sources.durable import snapshot
from rankmesh.sources.tables import table
from rankmesh.streaming import edits
from rankmesh.streaming.messages import stream_rank

S_OP = "CASE event_type WHEN 'signup' THEN 'insert' WHEN 'view' THEN 'link' WHEN 'click' THEN 'link' WHEN 'error' THEN 'delete' WHEN 'purchase' THEN 'join' ELSE 'other' END"
S_EDITS = f"edits AS (SELECT event_id AS edit_id, ts, {S_OP} AS op, user_id AS doc, CASE WHEN {S_OP} = 'link' THEN CAST(json_extract(props, '$.k') AS BIGINT) END AS target FROM events)"


def _batch(spark, sf_dir):
    return edits.parse_edits(table(spark, sf_dir, "events"))


def _stream(spark, sf_dir):
    return edits.parse_edits(edits.read_stream(spark, sf_dir))


@query("edits_parse", f"WITH {S_EDITS} SELECT edit_id, epoch_us(ts) AS us, op, doc FROM edits")
def edits_parse(spark, sf_dir):
    return _batch(spark, sf_dir).select("edit_id", F.unix_micros("ts").alias("us"), "op", "doc")


@query("edit_targets", f"WITH {S_EDITS} SELECT doc, target, count(*) AS n FROM edits WHERE op = 'link' GROUP BY doc, target")
def edit_targets(spark, sf_dir):
    return _batch(spark, sf_dir).where("op = 'link'").groupBy("doc", "target").agg(F.count("*").alias("n"))


@query("edits_per_hour", f"WITH {S_EDITS} SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, op, count(*) AS n, CAST(date_diff('day', DATE '2024-01-01', CAST(date_trunc('hour', ts) AS DATE)) AS INTEGER) AS day FROM edits GROUP BY ALL")
def edits_per_hour(spark, sf_dir):
    e = _batch(spark, sf_dir).withColumn("h", F.date_trunc("hour", "ts"))
    return e.groupBy(F.unix_timestamp("h").alias("hour"), "op", F.datediff(F.to_date("h"), F.lit("2024-01-01").cast("date")).alias("day")).agg(F.count("*").alias("n"))


@query("edit_pairs", f"WITH {S_EDITS} SELECT d.edit_id AS del, i.edit_id AS ins FROM edits d JOIN edits i ON d.doc = i.doc AND d.op = 'delete' AND i.op = 'insert' AND i.ts >= d.ts AND i.ts <= d.ts + INTERVAL 1 HOUR")
def edit_pairs(spark, sf_dir):
    return edits.delete_then_insert(_batch(spark, sf_dir))


@query("edit_pairs_stream", f"WITH {S_EDITS} SELECT d.edit_id AS del, i.edit_id AS ins FROM edits d JOIN edits i ON d.doc = i.doc AND d.op = 'delete' AND i.op = 'insert' AND i.ts >= d.ts AND i.ts <= d.ts + INTERVAL 1 HOUR")
def edit_pairs_stream(spark, sf_dir):
    return edits.run_to_table(edits.delete_then_insert(_stream(spark, sf_dir)), "pairs")


def _seconds(df, col: str):
    return df.select(F.unix_timestamp(col).alias(col), *[c for c in df.columns if c != col])


@query("edits_tumbling", f"WITH {S_EDITS} SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS window_start, op, count(*) AS n FROM edits GROUP BY ALL")
def edits_tumbling(spark, sf_dir):
    return _seconds(edits.run_to_table(edits.tumbling(_stream(spark, sf_dir)), "tumbling", "complete"), "window_start")


@query("edits_sliding", f"WITH {S_EDITS} SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) - 3600 * k AS window_start, op, count(*) AS n FROM edits, (VALUES (0), (1)) t(k) GROUP BY ALL")
def edits_sliding(spark, sf_dir):
    return _seconds(edits.run_to_table(edits.sliding(_stream(spark, sf_dir)), "sliding", "complete"), "window_start")


@query("edit_sessions", f"""WITH {S_EDITS}, g AS (SELECT doc, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY doc ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM edits), s AS (SELECT doc, ts, sum(fresh) OVER (PARTITION BY doc ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
    SELECT epoch_us(min(ts)) AS start_us, doc, count(*) AS n FROM s GROUP BY doc, k""")
def edit_sessions(spark, sf_dir):
    got = edits.run_to_table(edits.sessions(_stream(spark, sf_dir)), "sessions", "complete")
    return got.select(F.unix_micros("session_start").alias("start_us"), "doc", "n")


@query("edits_dedup", f"WITH {S_EDITS} SELECT op, count(*) AS n FROM edits GROUP BY op")
def edits_dedup(spark, sf_dir):
    """Every message sent twice, counted once."""
    s = _stream(spark, sf_dir)
    twice = s.select("*", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy")).drop("copy")
    return edits.run_to_table(edits.deduplicated(twice), "dedup").groupBy("op").agg(F.count("*").alias("n"))


@query("edits_late", f"""WITH {S_EDITS}, w AS (SELECT date_trunc('hour', ts) AS h, op, count(*) AS n FROM edits GROUP BY ALL)
    SELECT CAST(epoch(h) AS BIGINT) AS window_start, op, n FROM w WHERE h + INTERVAL 1 HOUR <= (SELECT max(ts) FROM edits) - INTERVAL 1 HOUR""")
def edits_late(spark, sf_dir):
    """Windows in append mode: only windows that the watermark has closed come out."""
    return _seconds(edits.run_to_table(edits.tumbling(_stream(spark, sf_dir)), "late"), "window_start")


@query("edits_with_ranks", f"WITH RECURSIVE {S_PARTS}, {s_ranks(20)}, {S_EDITS} SELECT edit_id, {sq('rank')} AS rank_q FROM edits LEFT JOIN (SELECT doc, rank FROM r WHERE pass = 20) k USING (doc)")
def edits_with_ranks(spark, sf_dir):
    ranks = sync.sync_rank(part_edges(spark, sf_dir), part_nodes(spark, sf_dir), max_passes=20)
    return edits.run_to_table(edits.with_ranks(_stream(spark, sf_dir), ranks).select("edit_id", "rank"), "ranked").select("edit_id", q("rank"))


@query("stream_rank_small")
def stream_rank_small(spark, sf_dir):
    """Message-driven ranks of a small graph beside the reference."""
    e = graph.clean_links(spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4), (4, 2), (5, 1)], "src long, dst long"))
    nodes = graph.nodes_of(e)
    exact = sync.sync_rank(e, nodes, tol=1e-7, max_passes=200).select("doc", F.col("rank").alias("exact"))
    return stream_rank(spark, e, nodes, eps=5e-2).join(exact, "doc")


@query("stream_rank_pages")
def stream_rank_pages(spark, sf_dir):
    """Message-driven ranks of the page graph beside the reference."""
    e, nodes = page_edges(spark, sf_dir), page_nodes(spark, sf_dir)
    exact = _page_exact(spark, sf_dir).select("doc", F.col("rank").alias("exact"))
    return stream_rank(spark, e, nodes, eps=1e-2).join(exact, "doc")


def incremental_ranks(spark, sf_dir):
    """Ranks after all deletes of the stream, applied batch by batch, each within ``eps`` of its end."""
    held = {"ranks": _page_exact(spark, sf_dir), "edges": page_edges(spark, sf_dir), "done": -1}

    def apply(batch, batch_id):
        if batch_id <= held["done"]:
            return
        gone = batch.where("op = 'delete'").select("doc").distinct().join(held["ranks"], "doc", "left_semi").select("doc")
        ranks, edges, _ = cascades.delete_documents(held["ranks"], held["edges"], gone, eps=CASCADE_EPS, rescale_in_links=True)
        held.update(ranks=snapshot(ranks, "ranks"), edges=snapshot(edges, "edges"), done=batch_id)

    edits.apply_in_batches(_stream(spark, sf_dir), "parts", apply)
    return held["ranks"]


@query("stream_incremental", s_page_exact(gone=f"SELECT DISTINCT user_id::BIGINT AS doc FROM events WHERE {S_OP} = 'delete' AND user_id IS NOT NULL"))
def stream_incremental(spark, sf_dir):
    """Ranks after deletes that arrive as a stream and are applied batch by batch; the SQL computes the pages that are left anew."""
    return incremental_ranks(spark, sf_dir).select("doc", q("rank", scale=1e4))
