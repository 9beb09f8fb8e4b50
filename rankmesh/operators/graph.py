"""Link graphs: cleaning, synthesis, extraction from pages, and graphs derived from relational tables.

An edge list is ``edges(src long, dst long, out_n long)``; ``out_n`` is the number of out-links of ``src``. Nodes are ``nodes(doc long)``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import unit


def clean_links(links: DataFrame, nodes: DataFrame | None = None, drop_self: bool = True, collapse: bool = True) -> DataFrame:
    """Links ``(src, dst)`` as an edge list: nulls go; self-links, repeats and links to unknown documents go unless switched off."""
    links = links.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src is not null and dst is not null")
    if drop_self:
        links = links.where("src <> dst")
    if nodes is not None:
        for end in ("src", "dst"):
            links = links.join(nodes.select(F.col("doc").alias(end)), end, "left_semi")
    if collapse:
        links = links.distinct()
    counts = links.groupBy("src").agg(F.count("*").alias("out_n"))
    return links.join(counts, "src").select("src", "dst", "out_n")


def powerlaw_links(nodes: DataFrame, n: int, k_in: float = 2.1, k_out: float = 2.4, density: float = 1.0, cap: int = 200, salt: str = "g") -> DataFrame:
    """Links of a graph with power-law degrees over the dense ids ``0 .. n-1``.

    The out-degree of a document inverts the tail ``k_out``; each link draws a popularity rank from a Zipf law of exponent ``1/(k_in-1)`` by its
    inverse and scatters ranks over ids with a multiplier. Every draw hashes (salt, id, slot): no state, no shuffle, any size.
    """
    a = 1.0 / (k_in - 1.0)
    key = F.col("doc").cast("string")
    degree = F.least(F.lit(cap), F.floor(F.lit(float(density)) * F.pow(unit(F.concat(F.lit(f"{salt}o"), key)), F.lit(-1.0 / (k_out - 1.0))))).cast("int")
    slots = nodes.select("doc", F.explode(F.sequence(F.lit(1), F.greatest(degree, F.lit(1)))).alias("slot"))
    u = unit(F.concat(F.lit(f"{salt}t"), F.col("doc").cast("string"), F.lit("/"), F.col("slot").cast("string")))
    top = float(n) ** (1.0 - a) - 1.0
    rank = F.least(F.lit(n), F.floor(F.pow(F.lit(top) * u + F.lit(1.0), F.lit(1.0 / (1.0 - a))))).cast("long")
    return slots.select(F.col("doc").alias("src"), F.pmod(rank * F.lit(7919), F.lit(n)).cast("long").alias("dst"))


def hrefs(pages: DataFrame) -> DataFrame:
    """``(page_id, pos, href)`` of all link targets in the page source."""
    found = F.regexp_extract_all(F.col("html"), F.lit('href="([^"]*)"'), 1)
    return pages.select("page_id", F.posexplode(found).alias("pos", "href"))


def page_hosts(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", F.expr("try_parse_url(url, 'HOST')").alias("host"))


def ring_owner(keys: DataFrame, owners: DataFrame) -> DataFrame:
    """Owner of each key on a hash ring: the owner with the next guid (``guid >= key``), wrapping around.

    ``keys(key)`` and ``owners(owner, guid)`` hold hex strings. Rows are dealt by the first two hex digits; each deal is swept once in
    descending order, and only keys behind the last owner of their deal look up the first owner of the next one (a table of at most 256 rows).
    """
    owners = owners.select(F.col("guid").alias("key"), F.col("owner"))
    both = owners.unionByName(keys.select("key").distinct().withColumn("owner", F.lit(None).cast("long")))
    both = both.withColumn("deal", F.substring("key", 1, 2))
    sweep = Window.partitionBy("deal").orderBy(F.desc("key"), F.col("owner").desc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    swept = both.withColumn("is_key", F.col("owner").isNull()).withColumn("own", F.last("owner", ignorenulls=True).over(sweep)).where("is_key")
    firsts = owners.groupBy(F.substring("key", 1, 2).alias("deal")).agg(F.min(F.struct("key", "owner")).alias("first"))
    deals = owners.sparkSession.range(256).select(F.lower(F.lpad(F.hex("id"), 2, "0")).alias("deal")).join(F.broadcast(firsts), "deal", "left")
    after = Window.orderBy("deal").rowsBetween(1, Window.unboundedFollowing)  # 256 rows
    whole = Window.orderBy("deal").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    fallback = deals.select("deal", F.coalesce(F.first("first.owner", ignorenulls=True).over(after), F.first("first.owner", ignorenulls=True).over(whole)).alias("next_owner"))
    return swept.join(F.broadcast(fallback), "deal").select("key", F.coalesce("own", "next_owner").alias("owner"))


def page_links(pages: DataFrame, mode: str = "ring") -> DataFrame:
    """Links between pages. ``ring``: a href belongs to the page with the next guid on the ring. ``url``: only hrefs that equal a page URL link."""
    found = hrefs(pages)
    if mode == "url":
        targets = pages.groupBy("url").agg(F.min("page_id").alias("dst"))
        return found.join(targets, F.col("href") == F.col("url")).select(F.col("page_id").alias("src"), "dst")
    keyed = found.select(F.col("page_id").alias("src"), F.md5("href").alias("key"))
    owners = pages.select(F.col("page_id").alias("owner"), F.md5(F.col("page_id").cast("string")).alias("guid"))
    return keyed.join(ring_owner(keyed, owners), "key").select("src", F.col("owner").alias("dst"))


def part_sequence(lineitem: DataFrame) -> DataFrame:
    """Links from each part of an order to the next one in the order."""
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return lineitem.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst")).where("dst is not null")


LAYER = 10_000_000_000


def order_layers(orders: DataFrame, lineitem: DataFrame, supplier: DataFrame, nation: DataFrame) -> DataFrame:
    """Layered acyclic graph order -> part -> supplier -> nation -> region; ids carry their layer."""
    tag = lambda layer, c: (F.lit(layer * LAYER) + F.col(c).cast("long"))
    line = lineitem.join(orders.select("o_orderkey"), lineitem.l_orderkey == F.col("o_orderkey"), "left_semi")
    steps = [
        line.select(tag(0, "l_orderkey").alias("src"), tag(1, "l_partkey").alias("dst"), F.lit(0).alias("layer")),
        line.select(tag(1, "l_partkey").alias("src"), tag(2, "l_suppkey").alias("dst"), F.lit(1).alias("layer")),
        supplier.select(tag(2, "s_suppkey").alias("src"), tag(3, "s_nationkey").alias("dst"), F.lit(2).alias("layer")),
        nation.select(tag(3, "n_nationkey").alias("src"), tag(4, "n_regionkey").alias("dst"), F.lit(3).alias("layer")),
    ]
    out = steps[0]
    for s in steps[1:]:
        out = out.unionAll(s)
    return out.distinct()


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("doc")).distinct()


def dangling(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Documents without out-links."""
    return nodes.join(edges.select(F.col("src").alias("doc")), "doc", "left_anti")


def orphans(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Documents without in-links."""
    return nodes.join(edges.select(F.col("dst").alias("doc")), "doc", "left_anti")


def degree_histogram(edges: DataFrame) -> DataFrame:
    """``(degree, n_in, n_out)``: how many documents have so many in- and out-links."""
    n_in = edges.groupBy("dst").count().groupBy(F.col("count").alias("degree")).agg(F.count("*").alias("n_in"))
    n_out = edges.groupBy("src").count().groupBy(F.col("count").alias("degree")).agg(F.count("*").alias("n_out"))
    return n_in.join(n_out, "degree", "full").select("degree", F.coalesce("n_in", F.lit(0)).alias("n_in"), F.coalesce("n_out", F.lit(0)).alias("n_out"))
