"""Queries on terms, the index, and search."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankmesh.functions.expr import hash_peer
from rankmesh.operators import measures, search, text
from rankmesh.operators.chaotic import chaotic_rank
from rankmesh.queries.common import CORPUS_EPS, S_CROSS, S_DOCS, corpus_ranks, doc_edges, doc_nodes, memo, q, query, s_chaotic, s_hash, s_peer, sq
from rankmesh.sources.tables import table
from rankmesh.streaming.edits import parse_edits

_STOP = ", ".join(f"'{w}'" for w in text.STOPWORDS)
S_TOKENS = """toks AS (SELECT doc_id AS doc, unnest(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+')) AS term FROM documents)"""
S_COUNTS = S_TOKENS + f", counts AS MATERIALIZED (SELECT term, doc, CAST(count(*) AS INTEGER) AS tf FROM toks WHERE term <> '' AND term NOT IN ({_STOP}) GROUP BY term, doc)"
S_VOCAB = S_COUNTS + ", vocab AS MATERIALIZED (SELECT term, df, CAST(row_number() OVER (ORDER BY df DESC, term) AS INTEGER) AS pos FROM (SELECT term, count(*) AS df FROM counts GROUP BY term ORDER BY df DESC, term LIMIT 1880))"
S_INDEX = f"{S_DOCS}, {s_chaotic([CORPUS_EPS], 160)}, {S_VOCAB}, rk AS MATERIALIZED (SELECT doc, {sq('rank')} AS rank_q FROM c JOIN stop USING (eps, pass)), post AS MATERIALIZED (SELECT term, doc, tf, rank_q FROM counts SEMI JOIN vocab USING (term) JOIN rk USING (doc))"
S_QUERIES = """
    pool AS (SELECT pos, term FROM vocab WHERE pos <= 100),
    two AS (SELECT [a.term, b.term] AS terms FROM pool a JOIN pool b ON a.pos < b.pos), three AS (SELECT [a.term, b.term, c.term] AS terms FROM pool a JOIN pool b ON a.pos < b.pos JOIN pool c ON b.pos < c.pos),
    qs AS MATERIALIZED (
        SELECT CAST(row_number() OVER (ORDER BY k) AS INTEGER) AS qid, terms FROM (SELECT terms, md5(concat('1/', array_to_string(terms, '/'))) AS k FROM two ORDER BY k LIMIT 20)
        UNION ALL SELECT CAST(100 + row_number() OVER (ORDER BY k) AS INTEGER), terms FROM (SELECT terms, md5(concat('1/', array_to_string(terms, '/'))) AS k FROM three ORDER BY k LIMIT 20))"""


def s_search(tag: str, fraction: float | None) -> str:
    """CTEs of a search over up to three terms: ``{tag}_sent(qid, step, sent)`` and ``{tag}_hits``."""
    keep = f"CASE WHEN ceil(n * {fraction}::DOUBLE - 1e-9) < 20 THEN n ELSE ceil(n * {fraction}::DOUBLE - 1e-9) END" if fraction else "n"
    out = []
    for k in (1, 2, 3):
        if k == 1:
            src = "SELECT qid, doc, rank_q FROM qs JOIN post ON post.term = qs.terms[1]"
        else:
            src = f"SELECT x.qid, x.doc, x.rank_q FROM {tag}{k - 1} x JOIN qs USING (qid) SEMI JOIN post ON post.term = qs.terms[{k}] AND post.doc = x.doc WHERE len(qs.terms) >= {k} UNION ALL SELECT x.qid, x.doc, x.rank_q FROM {tag}{k - 1} x JOIN qs USING (qid) WHERE len(qs.terms) < {k}"
        cut = keep if k < 3 else f"CASE WHEN len(terms) >= 3 THEN {keep} ELSE n END"
        out.append(f"{tag}{k} AS MATERIALIZED (SELECT qid, doc, rank_q FROM (SELECT w.*, qs.terms, row_number() OVER (PARTITION BY qid ORDER BY rank_q DESC, doc) AS pos, count(*) OVER (PARTITION BY qid) AS n FROM ({src}) w JOIN qs USING (qid)) WHERE pos <= {cut})")
    steps = " UNION ALL ".join(f"SELECT qs.qid, CAST({k} AS INTEGER) AS step, count(x.doc) AS sent FROM qs LEFT JOIN {tag}{k} x USING (qid) WHERE len(terms) >= {k} GROUP BY qs.qid" for k in (1, 2, 3))
    return ", ".join(out) + f", {tag}_sent AS ({steps}), {tag}_hits AS (SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY rank_q DESC, doc) AS INTEGER) AS pos, doc, rank_q FROM {tag}3)"


S_BASE = f"WITH RECURSIVE {S_INDEX}, {S_QUERIES}"


def counts(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "term-counts", lambda: text.term_counts(table(spark, sf_dir, "documents")))


def vocab(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "vocab", lambda: text.vocabulary(counts(spark, sf_dir)))


def index(spark, sf_dir) -> DataFrame:
    return memo(spark, sf_dir, "index", lambda: text.build_index(counts(spark, sf_dir), vocab(spark, sf_dir), corpus_ranks(spark, sf_dir)))


def workload(spark, sf_dir) -> DataFrame:
    """20 two-word and 20 three-word queries (numbered from 101)."""

    def make():
        v = vocab(spark, sf_dir)
        return text.make_queries(v, 2).unionAll(text.make_queries(v, 3).withColumn("qid", F.col("qid") + 100))

    return memo(spark, sf_dir, "workload", make)


def rank_q(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*cols, F.round(F.col("rank") * 1e6).cast("long").alias("rank_q"))


@query("tokens", f"WITH {S_TOKENS} SELECT doc, term, count(*) AS n FROM toks WHERE term <> '' GROUP BY doc, term")
def tokens(spark, sf_dir):
    return text.tokens(table(spark, sf_dir, "documents")).groupBy("doc", "term").agg(F.count("*").alias("n"))


@query("vocabulary", f"WITH {S_VOCAB} SELECT term, df, pos FROM vocab")
def vocabulary(spark, sf_dir):
    """Counted from the texts in the query's own plan, not from what the session keeps."""
    return text.vocabulary(text.term_counts(table(spark, sf_dir, "documents")))


@query("top_terms", f"WITH {S_VOCAB} SELECT term, df, pos FROM vocab WHERE pos <= 100")
def top_terms(spark, sf_dir):
    return vocab(spark, sf_dir).where("pos <= 100")


@query("approx_terms")
def approx_terms(spark, sf_dir):
    """Number of distinct terms by sketch and exactly."""
    return text.tokens(table(spark, sf_dir, "documents")).agg(F.approx_count_distinct("term", 0.02).alias("approx"), F.countDistinct("term").alias("exact"))


@query("rank_corpus", f"WITH RECURSIVE {S_DOCS}, {s_chaotic([CORPUS_EPS], 160)} SELECT doc, {sq('rank')} AS rank_q FROM c JOIN stop USING (eps, pass)")
def rank_corpus(spark, sf_dir):
    """Ranks of the search corpus: threshold-driven, on 50 peers."""
    return rank_q(corpus_ranks(spark, sf_dir), "doc")


@query("postings", f"WITH RECURSIVE {S_INDEX} SELECT term, doc, tf, rank_q FROM post")
def postings(spark, sf_dir):
    return rank_q(index(spark, sf_dir), "term", "doc", "tf")


@query("postings_grouped", f"""WITH RECURSIVE {S_INDEX} SELECT term, count(*) AS n, min(CASE WHEN k = 1 THEN doc END) AS first_doc, CAST(sum(rank_q) FILTER (k <= 10) AS BIGINT) AS top10_q
    FROM (SELECT *, row_number() OVER (PARTITION BY term ORDER BY rank_q DESC, doc) AS k FROM post) GROUP BY term""")
def postings_grouped(spark, sf_dir):
    """Best ten entries of every term as a sorted array, the list length beside it."""
    g = text.grouped_postings(index(spark, sf_dir), top=10)
    total = F.aggregate("entries", F.lit(0).cast("long"), lambda s, e: s + F.round(e["rank"] * 1e6).cast("long"))
    return g.select("term", "n", F.col("entries")[0]["doc"].alias("first_doc"), total.alias("top10_q"))


@query("publish_ranks", f"WITH RECURSIVE {S_INDEX} SELECT term, CAST(sum(rank_q + CASE WHEN doc % 10 = 0 THEN 1000000 ELSE 0 END) AS BIGINT) AS mass_q FROM post GROUP BY term")
def publish_ranks(spark, sf_dir):
    """Index after update messages of every tenth document."""
    deltas = corpus_ranks(spark, sf_dir).where("doc % 10 = 0").select("doc", (F.col("rank") + 1.0).alias("rank"))
    return text.publish_ranks(index(spark, sf_dir), deltas).groupBy("term").agg(F.sum(F.round(F.col("rank") * 1e6).cast("long")).alias("mass_q"))


@query("queries_generated", f"{S_BASE} SELECT qid, array_to_string(terms, ' ') AS terms FROM qs")
def queries_generated(spark, sf_dir):
    return workload(spark, sf_dir).select("qid", F.array_join("terms", " ").alias("terms"))


def _term_docs(spark, sf_dir, pos: int) -> DataFrame:
    one = vocab(spark, sf_dir).where(F.col("pos") == pos).select("term")
    return counts(spark, sf_dir).join(F.broadcast(one), "term").select(F.col("doc").alias("doc_id"))


S_TERM = lambda p: f"SELECT doc AS doc_id FROM counts JOIN vocab USING (term) WHERE pos = {p}"


@query("terms_and", f"WITH {S_VOCAB} ({S_TERM(1)}) INTERSECT ({S_TERM(2)})")
def terms_and(spark, sf_dir):
    return _term_docs(spark, sf_dir, 1).intersect(_term_docs(spark, sf_dir, 2))


@query("terms_or", f"WITH {S_VOCAB} ({S_TERM(1)}) UNION ({S_TERM(2)})")
def terms_or(spark, sf_dir):
    return _term_docs(spark, sf_dir, 1).union(_term_docs(spark, sf_dir, 2)).distinct()


@query("terms_not", f"WITH {S_VOCAB} ({S_TERM(1)}) EXCEPT ({S_TERM(2)})")
def terms_not(spark, sf_dir):
    return _term_docs(spark, sf_dir, 1).exceptAll(_term_docs(spark, sf_dir, 2))


@query("labelled_hits", f"WITH {S_VOCAB} {S_TERM(1).replace('doc AS doc_id', 'counts.doc AS doc_id')} AND doc IN (SELECT doc_id FROM labels WHERE quality = 1) AND doc NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def labelled_hits(spark, sf_dir):
    labels = table(spark, sf_dir, "labels")
    hits = _term_docs(spark, sf_dir, 1).join(labels.where("quality = 1").select("doc_id"), "doc_id", "left_semi")
    return hits.join(labels.where("toxic = 1").select("doc_id"), "doc_id", "left_anti")


def _full(spark, sf_dir):
    hits = memo(spark, sf_dir, "full-hits", lambda: search.full_transfer_search(workload(spark, sf_dir), index(spark, sf_dir))[0])
    hops = memo(spark, sf_dir, "full-hops", lambda: search.full_transfer_search(workload(spark, sf_dir), index(spark, sf_dir))[1])
    return hits, hops


def _trimmed(spark, sf_dir, fraction: float):
    both: dict[str, DataFrame] = {}

    def part(k):
        if not both:
            both["hits"], both["hops"] = search.incremental_search(workload(spark, sf_dir), index(spark, sf_dir), fraction)
        return both[k]

    return memo(spark, sf_dir, f"hits-{fraction}", lambda: part("hits")), memo(spark, sf_dir, f"hops-{fraction}", lambda: part("hops"))


@query("search_full", f"{S_BASE}, {s_search('f', None)} SELECT qid, step, sent FROM f_sent")
def search_full(spark, sf_dir):
    return _full(spark, sf_dir)[1].select("qid", "step", "sent")


@query("search_incremental_10", f"{S_BASE}, {s_search('a', 0.1)} SELECT qid, pos, doc, rank_q FROM a_hits")
def search_incremental_10(spark, sf_dir):
    return rank_q(_trimmed(spark, sf_dir, 0.1)[0], "qid", "pos", "doc")


@query("search_incremental_20", f"{S_BASE}, {s_search('a', 0.2)} SELECT qid, pos, doc, rank_q FROM a_hits")
def search_incremental_20(spark, sf_dir):
    return rank_q(_trimmed(spark, sf_dir, 0.2)[0], "qid", "pos", "doc")


@query("search_ranked", f"{S_BASE}, {s_search('f', None)} SELECT qid, pos, doc, rank_q FROM f_hits WHERE pos <= 10")
def search_ranked(spark, sf_dir):
    return rank_q(_full(spark, sf_dir)[0].where("pos <= 10"), "qid", "pos", "doc")


_S_TRAFFIC = """ids_{t} AS (SELECT qid, sum(sent) AS ids FROM {t}_sent GROUP BY qid)"""


@query("search_traffic", f"""{S_BASE}, {s_search('f', None)}, {s_search('a', 0.1)}, {s_search('b', 0.2)}, {_S_TRAFFIC.format(t='f')}, {_S_TRAFFIC.format(t='a')}, {_S_TRAFFIC.format(t='b')},
    per AS (SELECT 10 AS percent, x.qid, f.ids AS base, x.ids FROM ids_a x JOIN ids_f f USING (qid) UNION ALL SELECT 20, x.qid, f.ids, x.ids FROM ids_b x JOIN ids_f f USING (qid)),
    h AS (SELECT 10 AS percent, qid, count(*) AS hits FROM a_hits GROUP BY qid UNION ALL SELECT 20, qid, count(*) FROM b_hits GROUP BY qid), hf AS (SELECT qid, count(*) AS hits FROM f_hits GROUP BY qid)
    SELECT CAST(CASE WHEN qid > 100 THEN 3 ELSE 2 END AS INTEGER) AS arity, percent, {sq('avg(base::DOUBLE / ids)')} AS reduction_q, {sq('sum(base)::DOUBLE / sum(ids)')} AS reduction_of_sums_q, {sq('avg(coalesce(h.hits, 0))')} AS hits_q, {sq('avg(coalesce(hf.hits, 0))')} AS base_q
    FROM per LEFT JOIN h USING (percent, qid) LEFT JOIN hf USING (qid) WHERE ids > 0 GROUP BY 1, 2""")
def search_traffic(spark, sf_dir):
    """Traffic reduction and hits per arity and forwarded share: mean of ratios and ratio of sums."""
    base_hits, base_hops = _full(spark, sf_dir)
    n_base = base_hits.groupBy("qid").agg(F.count("*").alias("n_base"))
    out = None
    for percent in (10, 20):
        hits, hops = _trimmed(spark, sf_dir, percent / 100)
        n = hits.groupBy("qid").agg(F.count("*").alias("n"))
        per = search.traffic_reduction(base_hops, hops).join(n, "qid", "left").join(n_base, "qid", "left").fillna(0, ["n", "n_base"])
        per = per.groupBy(F.when(F.col("qid") > 100, 3).otherwise(2).alias("arity")).agg(F.avg("ratio").alias("reduction"), (F.sum("base") / F.sum("ids")).alias("reduction_of_sums"), F.avg("n").alias("hits"), F.avg("n_base").alias("base"))
        row = per.select("arity", F.lit(percent).alias("percent"), q("reduction"), q("reduction_of_sums"), q("hits"), q("base"))
        out = row if out is None else out.unionAll(row)
    return out


@query("next_batch", f"""{S_BASE}, {s_search('f', None)}, one AS (SELECT doc, rank_q, row_number() OVER (ORDER BY rank_q DESC, doc) AS k FROM post JOIN vocab USING (term) WHERE pos = 1) SELECT doc, rank_q FROM one WHERE k > 10 AND k <= 20""")
def next_batch(spark, sf_dir):
    """Second page of the best documents of the most frequent term."""
    one = vocab(spark, sf_dir).where("pos = 1").select("term")
    hits = index(spark, sf_dir).join(F.broadcast(one), "term").select("doc", "rank")
    last = hits.orderBy(F.desc("rank"), "doc").limit(10).orderBy("rank", F.desc("doc")).first()
    return rank_q(search.next_batch(hits, last.rank, last.doc, 10), "doc")


@query("search_rarest_first", f"""{S_BASE}, {s_search('z', 0.1).replace('qs', 'rq')} SELECT qid, CAST(sum(sent) AS BIGINT) AS sent FROM z_sent GROUP BY qid""".replace(
    "z1 AS MATERIALIZED", "rq AS MATERIALIZED (SELECT qid, list(term ORDER BY df, term) AS terms FROM (SELECT qid, unnest(terms) AS term FROM qs) JOIN vocab USING (term) GROUP BY qid), z1 AS MATERIALIZED", 1))
def search_rarest_first(spark, sf_dir):
    _, hops = search.incremental_search(workload(spark, sf_dir), index(spark, sf_dir), 0.1, term_order="rarest")
    return search.traffic(hops).select("qid", F.col("ids").alias("sent"))


@query("search_bloom_result", f"{S_BASE}, {s_search('f', None)} SELECT qid, doc FROM f_hits WHERE qid <= 100")
def search_bloom_result(spark, sf_dir):
    two = workload(spark, sf_dir).where("qid <= 100")
    return search.bloom_search(two, index(spark, sf_dir), 0.01)[0].select("qid", "doc")


@query("search_bloom_workload", f"{S_BASE}, {s_search('f', None)} SELECT qid, doc FROM f_hits")
def search_bloom_workload(spark, sf_dir):
    """The whole workload, queries of three words too."""
    return search.bloom_search(workload(spark, sf_dir), index(spark, sf_dir), 0.01)[0].select("qid", "doc")


@query("search_bloom_bytes")
def search_bloom_bytes(spark, sf_dir):
    """Filter bytes and false positives for several target rates, and on top of trimming."""
    asked, out = workload(spark, sf_dir), None
    for fpp, fraction in ((0.1, None), (0.01, None), (0.001, None), (0.01, 0.1)):
        _, cost = search.bloom_search(asked, index(spark, sf_dir), fpp, fraction)
        row = cost.agg(F.lit(fpp).alias("fpp"), F.lit(fraction).cast("double").alias("fraction"), F.sum(F.ceil(F.col("bits") / 8)).alias("bytes"), F.sum("candidates").alias("candidates"), F.sum("false_positives").alias("fp"))
        out = row if out is None else out.unionAll(row)
    return out


S_VEC = f"""ranks AS (SELECT vec_id AS doc, 0.15::DOUBLE + {s_hash("concat('v', vec_id::VARCHAR)")} % 1000 / 1000.0::DOUBLE AS rank FROM embeddings), asked AS (SELECT vec_id AS qid, embedding AS q FROM embeddings ORDER BY md5(concat('q', vec_id::VARCHAR)) LIMIT 20)"""


def _vectors(spark, sf_dir):
    from rankmesh.functions.expr import hash32

    e = table(spark, sf_dir, "embeddings")
    vectors = e.select(F.col("vec_id").alias("doc"), F.col("embedding").alias("v"))
    ranks = e.select(F.col("vec_id").alias("doc"), (F.lit(0.15) + F.pmod(hash32(F.concat(F.lit("v"), F.col("vec_id").cast("string"))), F.lit(1000)) / F.lit(1000.0)).alias("rank"))
    asked = e.orderBy(F.md5(F.concat(F.lit("q"), F.col("vec_id").cast("string")))).limit(20).select(F.col("vec_id").alias("qid"), F.col("embedding").alias("v"))
    return asked, vectors, ranks


_DOT = lambda a, b: f"list_sum(list_transform(list_zip({a}, {b}), lambda x: x[1]::DOUBLE * x[2]::DOUBLE))"
S_BLEND = "WITH " + S_VEC + f""", s AS (SELECT asked.qid, e.vec_id AS doc, {_DOT('asked.q', 'e.embedding')} / sqrt({_DOT('asked.q', 'asked.q')}) / sqrt({_DOT('e.embedding', 'e.embedding')}) AS cos, ranks.rank / (SELECT max(rank) FROM ranks) AS r
    FROM asked, embeddings e JOIN ranks ON ranks.doc = e.vec_id), a(pct) AS (VALUES (0), (50), (100)),
    k AS (SELECT pct, qid, doc, {sq('pct / 100.0::DOUBLE * cos + (100 - pct) / 100.0::DOUBLE * r', '1e5')} AS score_q FROM s, a)
    SELECT pct, qid, CAST(pos AS INTEGER) AS pos, doc, score_q FROM (SELECT *, row_number() OVER (PARTITION BY pct, qid ORDER BY score_q DESC, doc) AS pos FROM k) WHERE pos <= 10"""


@query("search_vector_blend", S_BLEND)
def search_vector_blend(spark, sf_dir):
    """Cosine mixed with rank, by rank alone, half and half, and by cosine alone; scores are compared at five decimals."""
    asked, vectors, ranks = _vectors(spark, sf_dir)
    top = ranks.agg(F.max("rank").alias("top"))
    from rankmesh.functions.expr import cosine, quantise

    docs = vectors.join(ranks, "doc").join(F.broadcast(top)).select("doc", "v", (F.col("rank") / F.col("top")).alias("r"))
    scored = docs.join(F.broadcast(asked.select("qid", F.col("v").alias("q")))).select("qid", "doc", "r", cosine(F.col("q"), F.col("v")).alias("cos"))
    mixed = scored.select("qid", "doc", F.explode(F.array(*[F.struct(F.lit(p).alias("pct"), quantise(F.lit(p / 100.0) * F.col("cos") + F.lit((100 - p) / 100.0) * F.col("r"), 1e5).alias("score_q")) for p in (0, 50, 100)])).alias("x"))
    order = Window.partitionBy("pct", "qid").orderBy(F.desc("score_q"), "doc")
    return mixed.select("x.pct", "qid", "doc", "x.score_q").withColumn("pos", F.row_number().over(order)).where("pos <= 10").select("pct", "qid", "pos", "doc", "score_q")


@query("vector_routed")
def vector_routed(spark, sf_dir):
    """Hop-limited forwarding between 16 peers, and how many of the exact ten best it finds."""
    asked, vectors, ranks = _vectors(spark, sf_dir)
    placement = vectors.select("doc", hash_peer(F.col("doc"), 16).alias("peer"))
    hits, visited = search.routed_vector_search(asked, vectors, ranks, placement, 0.5, 10)
    exact = search.blended_search(asked, vectors, ranks, 0.5, 10).select("qid", "doc", F.lit(1).alias("right"))
    found = hits.join(exact, ["qid", "doc"], "left").groupBy("qid").agg(F.count("*").alias("hits"), F.coalesce(F.sum("right"), F.lit(0)).alias("right"))
    return found.join(visited.groupBy("qid").agg(F.count("*").alias("peers")), "qid")


S_CRAWL = f"WITH RECURSIVE {S_DOCS}, {S_CROSS}, {s_chaotic([1e-3], 160)} SELECT 'full_crawl' AS plan, CAST((SELECT sum(n_chars) FROM documents) AS BIGINT) AS bytes UNION ALL SELECT 'page_crawl', CAST((SELECT sum(strlen(html)) FROM pages) AS BIGINT) UNION ALL SELECT 'link_crawl', CAST((SELECT count(*) * 32 + count(DISTINCT src) * 24 FROM edges) AS BIGINT) UNION ALL SELECT 'messages', CAST((SELECT 24 * sum(cross_out) FROM c JOIN crossing USING (doc) WHERE active) AS BIGINT) UNION ALL SELECT 'edit_notices', CAST((SELECT 24 * count(*) FROM events WHERE event_type IN ('signup', 'error')) AS BIGINT)"


@query("crawl_cost", S_CRAWL)
def crawl_cost(spark, sf_dir):
    """Bytes of crawls beside those of the messages that ranking the documents on 500 peers at 1e-3 has sent, and of the notices that save a server a second crawl."""
    e = doc_edges(spark, sf_dir)
    log = memo(spark, sf_dir, "docs-log", lambda: chaotic_rank(e, doc_nodes(spark, sf_dir), 1e-3).pass_log)
    sent = log.agg(F.sum("cross_msgs")).first()[0] or 0
    return measures.crawl_cost(table(spark, sf_dir, "documents"), table(spark, sf_dir, "pages"), e, update_messages=sent, edits=parse_edits(table(spark, sf_dir, "events")))


@query("index_update_messages", f"WITH {S_COUNTS} SELECT count(DISTINCT doc) AS docs, count(*) AS messages FROM counts")
def index_update_messages(spark, sf_dir):
    return measures.index_messages(counts(spark, sf_dir))


@query("arrow_tokens", f"WITH {S_TOKENS} SELECT doc AS doc_id, count(*) AS n FROM toks WHERE term <> '' GROUP BY doc")
def arrow_tokens(spark, sf_dir):
    """The same tokens through a plug-in tokenizer in Arrow batches."""
    import regex

    cut = regex.compile(r"[\p{L}\p{N}]+")

    @F.pandas_udf("long")
    def count(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: len(cut.findall(t.lower())) if t else 0)

    return table(spark, sf_dir, "documents").select("doc_id", count("text").alias("n")).where("n > 0")


@query("cosine_labels", "WITH c AS (SELECT label, i, avg(x::DOUBLE) AS x FROM (SELECT label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings) GROUP BY label, i) SELECT label, " + sq("sqrt(sum(x * x))", "1e5") + " AS norm_q FROM c GROUP BY label")
def cosine_labels(spark, sf_dir):
    """Length of the mean vector of each label."""
    c = table(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.avg(F.col("x").cast("double")).alias("x"))
    return c.groupBy("label").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm")).select("label", q("norm", scale=1e5))
