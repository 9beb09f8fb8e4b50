"""Terms, vocabulary and the inverted index with ranks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

# Common function words of the four languages of the corpus.
STOPWORDS = (
    "the and of to in a is that it for on was with as be by at are this or an from not "
    "der die das und ist von den mit ein eine auf für zu im dem nicht sich des als auch "
    "le la les et de des un une est que en du dans qui pour pas sur au par il "
    "el los las que y se por con una para del lo su al como más"
).split()
SPLIT = r"[^\p{L}\p{N}]+"


def tokens(documents: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc, term)`` for every token of every text, lower case, letters and digits."""
    words = F.split(F.lower(F.col(text_col)), SPLIT)
    return documents.select(F.col(id_col).alias("doc"), F.explode(words).alias("term")).where("term <> ''")


def term_counts(documents: DataFrame, stopwords: tuple[str, ...] | list[str] = tuple(STOPWORDS), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(term, doc, tf)`` without stopwords."""
    found = tokens(documents, id_col, text_col)
    if stopwords:
        found = found.where(~F.col("term").isin(list(stopwords)))
    return found.groupBy("term", "doc").agg(F.count("*").cast("int").alias("tf"))


def vocabulary(counts: DataFrame, max_terms: int = 1880) -> DataFrame:
    """``(term, df, pos)``: the most frequent terms by number of documents; ties by term."""
    df = counts.groupBy("term").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "term").limit(max_terms)
    return df.withColumn("pos", F.row_number().over(Window.orderBy(F.desc("df"), "term")))  # at most max_terms rows


def build_index(counts: DataFrame, vocab: DataFrame, ranks: DataFrame) -> DataFrame:
    """``postings(term, doc, tf, rank)`` over a bounded vocabulary; documents without a rank have rank 0."""
    kept = counts.join(F.broadcast(vocab.select("term")), "term", "left_semi")
    return kept.join(ranks, "doc", "left").select("term", "doc", "tf", F.coalesce("rank", F.lit(0.0)).alias("rank"))


def grouped_postings(postings: DataFrame, top: int | None = None) -> DataFrame:
    """``(term, n, entries)``: best entries of each term first. With ``top`` only that many, chosen before anything is grouped."""
    if top:
        order = Window.partitionBy("term").orderBy(F.desc("rank"), "doc")
        kept = postings.withColumn("k", F.row_number().over(order)).where(F.col("k") <= top)
    else:
        kept = postings
    n = postings.groupBy("term").agg(F.count("*").alias("n"))
    entry = F.struct((-F.col("rank")).alias("neg"), "doc", "tf")
    lists = kept.groupBy("term").agg(F.sort_array(F.collect_list(entry)).alias("e"))
    entries = F.transform("e", lambda x: F.struct(x["doc"].alias("doc"), (-x["neg"]).alias("rank"), x["tf"].alias("tf")))
    return lists.join(n, "term").select("term", "n", entries.alias("entries"))


def publish_ranks(postings: DataFrame, deltas: DataFrame) -> DataFrame:
    """Index after update messages ``deltas(doc, rank)`` with new ranks."""
    new = deltas.select("doc", F.col("rank").alias("new"))
    return postings.join(new, "doc", "left").select("term", "doc", "tf", F.coalesce("new", "rank").alias("rank"))


def write_index(postings: DataFrame, path: str, buckets: int = 64) -> None:
    """Index files dealt by term bucket and sorted so that the best entries of a term come first."""
    out = postings.withColumn("bucket", F.pmod(F.xxhash64("term"), F.lit(buckets)).cast("int"))
    out.repartition("bucket").sortWithinPartitions("bucket", "term", F.desc("rank"), "doc").write.mode("overwrite").partitionBy("bucket").parquet(path)


def make_queries(vocab: DataFrame, arity: int, top: int = 100, n: int = 20, seed: int = 1) -> DataFrame:
    """``(qid, terms)``: ``n`` random combinations of ``arity`` of the ``top`` terms, in hash order."""
    pool = F.broadcast(vocab.where(F.col("pos") <= top).select("pos", "term"))  # at most ``top`` rows
    combos = pool.select(F.col("pos").alias("last"), F.array("term").alias("terms"))
    for _ in range(arity - 1):
        combos = combos.join(pool, F.col("pos") > F.col("last")).select(F.col("pos").alias("last"), F.concat("terms", F.array("term")).alias("terms"))
    key = F.md5(F.concat(F.lit(f"{seed}/"), F.array_join("terms", "/")))
    best = combos.select("terms", key.alias("key")).orderBy("key").limit(n)
    return best.select(F.row_number().over(Window.orderBy("key")).alias("qid"), "terms")
