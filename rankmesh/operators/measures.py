"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MESSAGE_BYTES = 24  # a 128-bit id and a 64-bit value
SHARES = (0.5, 0.75, 0.9, 0.99, 0.999, 1.0)


def relative_error(measured: DataFrame, exact: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """``(keys..., doc, signed, err)`` of ranks against the exact ones; ``measured`` may have them beside its own, as ``exact`` (see ``sync.rank_history``)."""
    ref = exact.select("doc", F.col("rank").alias("exact"))
    signed = (F.col("rank") - F.col("exact")) / F.col("exact")
    met = measured if "exact" in measured.columns else measured.join(ref, "doc")
    return met.select(*keys, "doc", signed.alias("signed"), F.abs(signed).alias("err"))


def error_profile(err: DataFrame, keys: tuple[str, ...] = (), approximate: bool = False) -> DataFrame:
    """Largest error among the best share of documents, for several shares, and the mean: ``(keys..., pct, rel_err)``; pct 0 is the mean.

    Exact: the error at position ``ceil(share * n)`` in ascending order, from a distributed sort per key. Approximate: one pass of percentile sketches.
    """
    if approximate:
        cols = [F.percentile_approx("err", s, 10000).alias(f"p{i}") for i, s in enumerate(SHARES)]
        wide = err.groupBy(*keys).agg(*cols, F.avg("err").alias("mean"))
    else:
        n = err.groupBy(*keys).agg(F.count("*").alias("n"))
        hist = err.groupBy(*keys, "err").agg(F.count("*").alias("c"))
        joined = hist.join(n, list(keys)) if keys else hist.join(F.broadcast(n))
        run = Window.partitionBy(*keys).orderBy("err") if keys else Window.orderBy("err")
        at = joined.withColumn("upto", F.sum("c").over(run))
        cols = [F.min(F.when(F.col("upto") >= F.ceil(F.lit(s) * F.col("n")), F.col("err"))).alias(f"p{i}") for i, s in enumerate(SHARES)]
        wide = at.groupBy(*keys).agg(*cols, (F.sum(F.col("err") * F.col("c")) / F.sum("c")).alias("mean"))
    pairs = F.array(*[F.struct(F.lit(100.0 * s).alias("pct"), F.col(f"p{i}").alias("rel_err")) for i, s in enumerate(SHARES)], F.struct(F.lit(0.0).alias("pct"), F.col("mean").alias("rel_err")))
    return wide.select(*keys, F.explode(pairs).alias("x")).select(*keys, "x.pct", "x.rel_err")


def within(err: DataFrame, bound: float, keys: tuple[str, ...] = ()) -> DataFrame:
    return err.groupBy(*keys).agg(F.avg((F.col("err") <= bound).cast("double")).alias("share"))


def count_above(err: DataFrame, bounds: list[float], keys: tuple[str, ...] = ()) -> DataFrame:
    rows = F.explode(F.array(*[F.lit(float(b)) for b in bounds])).alias("bound")
    return err.select(*keys, "err", rows).groupBy(*keys, "bound").agg(F.count_if(F.col("err") >= F.col("bound")).alias("n"))


def topk_overlap(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """Share of the best ``k`` documents of ``a`` that are among the best ``k`` of ``b``."""
    top = lambda r: r.orderBy(F.desc("rank"), "doc").limit(k).select("doc")
    return top(a).join(top(b), "doc").agg((F.count("*") / F.lit(float(k))).alias("overlap"))


def rank_correlation(a: DataFrame, b: DataFrame, buckets: int = 1000) -> DataFrame:
    """Correlation of rank orders (Spearman): positions are the running sum of a histogram over ``buckets`` per unit of log rank, equal ranks at their mean position.

    The histograms are bounded by the range of ranks, so nothing is sorted globally but them.
    """
    both = a.select("doc", F.col("rank").alias("x")).join(b.select("doc", F.col("rank").alias("y")), "doc")
    place = lambda c: F.floor(F.log(F.greatest(F.col(c), F.lit(1e-12))) * buckets).alias(f"{c}_at")
    both = both.select(place("x"), place("y")).groupBy("x_at", "y_at").agg(F.count("*").alias("n"))

    def positions(c: str) -> DataFrame:
        hist = both.groupBy(f"{c}_at").agg(F.sum("n").alias("m"))
        upto = F.sum("m").over(Window.orderBy(f"{c}_at"))
        return hist.select(f"{c}_at", (upto - (F.col("m") - 1) / 2.0).alias(c))

    placed = both.join(positions("x"), "x_at").join(positions("y"), "y_at")
    mean = lambda e: F.sum(e * F.col("n")) / F.sum("n")
    m = placed.agg(mean(F.col("x")).alias("mx"), mean(F.col("y")).alias("my"), mean(F.col("x") * F.col("y")).alias("xy"), mean(F.col("x") * F.col("x")).alias("xx"), mean(F.col("y") * F.col("y")).alias("yy"))
    return m.select(((F.col("xy") - F.col("mx") * F.col("my")) / F.sqrt((F.col("xx") - F.col("mx") * F.col("mx")) * (F.col("yy") - F.col("my") * F.col("my")))).alias("corr"))


def passes_to_quality(err: DataFrame, bounds: list[float]) -> DataFrame:
    """First pass from which on the error of every document is within each bound: ``(bound, passes)`` from ``err(pass, doc, err)``."""
    worst = err.groupBy("pass").agg(F.max("err").alias("worst"))
    rows = worst.select("pass", "worst", F.explode(F.array(*[F.lit(float(b)) for b in bounds])).alias("bound"))
    return rows.groupBy("bound").agg((F.max(F.when(F.col("worst") > F.col("bound"), F.col("pass"))) + 1).alias("passes"))


def message_bytes(messages: float, size: int = MESSAGE_BYTES) -> float:
    return messages * size


def link_matrix(edges: DataFrame, cross_only: bool = True) -> DataFrame:
    """Links between peers: ``(src_peer, dst_peer, links)``."""
    rows = edges.where("src_peer <> dst_peer") if cross_only else edges
    return rows.groupBy("src_peer", "dst_peer").agg(F.count("*").alias("links"))


def pass_time(matrix: DataFrame, rate: float, compute_s: float = 60.0, size: int = MESSAGE_BYTES) -> DataFrame:
    """Time of one pass per peer: its computation plus the serial transfer of its messages."""
    return matrix.groupBy("src_peer").agg((F.lit(float(compute_s)) + F.sum("links") * F.lit(size / rate)).alias("seconds"))


def time_by_rate(matrix: DataFrame, rates: dict[str, float], compute_s: float = 60.0, size: int = MESSAGE_BYTES) -> DataFrame:
    """Both readings for each rate: all messages over one line, and the slowest peer of a pass."""
    spark = matrix.sparkSession
    table = F.broadcast(spark.createDataFrame([(k, float(v)) for k, v in rates.items()], "rate string, bytes_s double"))
    per_peer = matrix.groupBy("src_peer").agg(F.sum("links").alias("links"))
    seconds = F.col("links") * F.lit(float(size)) / F.col("bytes_s")
    return per_peer.join(table).groupBy("rate").agg(F.sum(seconds).alias("serial_s"), (F.max(seconds) + F.lit(float(compute_s))).alias("slowest_s"))


def scale_days(messages_per_doc: float, rate: float, docs: float = 3e9, size: int = MESSAGE_BYTES) -> float:
    return docs * messages_per_doc * size / rate / 86400.0


def network_calls(edges: DataFrame) -> DataFrame:
    """Batched calls of one full pass: distinct pairs of peers."""
    return edges.where("src_peer <> dst_peer").select("src_peer", "dst_peer").distinct().agg(F.count("*").alias("calls"))


def cache_storage(edges: DataFrame) -> DataFrame:
    """Addresses a peer may keep: its out-links."""
    return edges.groupBy(F.col("src_peer").alias("peer")).agg(F.count("*").alias("out_links"))


def index_messages(postings: DataFrame) -> DataFrame:
    """Index-update messages of one refresh: one for each document and distinct term."""
    return postings.agg(F.countDistinct("doc").alias("docs"), F.count("*").alias("messages"))


def crawl_cost(documents: DataFrame, pages: DataFrame, edges: DataFrame, update_messages: int, edits: DataFrame | None = None, id_bytes: int = 16, value_bytes: int = 8) -> DataFrame:
    """Bytes of the ways to rank: fetch all bodies; fetch links and give ranks back; peers exchange messages. With ``edits(op)`` also those of one notice to a
    ranking server for each insert and delete, which saves it a second crawl of links.
    """
    full = documents.agg(F.sum("n_chars").alias("b")).select(F.lit("full_crawl").alias("plan"), F.col("b").cast("long").alias("bytes"))
    bodies = pages.agg(F.sum(F.octet_length("html")).alias("b")).select(F.lit("page_crawl").alias("plan"), F.col("b").cast("long").alias("bytes"))
    n = edges.agg(F.count("*").alias("e"), F.countDistinct("src").alias("s"))
    links = n.select(F.lit("link_crawl").alias("plan"), (F.col("e") * 2 * id_bytes + F.col("s") * (id_bytes + value_bytes)).cast("long").alias("bytes"))
    peers = n.select(F.lit("messages").alias("plan"), F.lit(update_messages * MESSAGE_BYTES).cast("long").alias("bytes"))
    plans = full.unionAll(bodies).unionAll(links).unionAll(peers)
    if edits is not None:
        told = edits.agg(F.count_if(F.col("op").isin("insert", "delete")).alias("n"))
        plans = plans.unionAll(told.select(F.lit("edit_notices").alias("plan"), (F.col("n") * MESSAGE_BYTES).cast("long").alias("bytes")))
    return plans
