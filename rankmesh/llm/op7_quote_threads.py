"""Quotation linking for chat messages, in DataFrame functions only.

A line that begins with ``>`` marks is quoted; the number of marks is its level. A run of quoted lines of one level is a passage: its lines are joined and
normalised (lower case, letters and digits only), so it does not matter where they were wrapped. A passage is hashed in shingles of ``SHINGLE`` words, a
shorter one as a whole, and joined to the bodies of all messages through the same hashes. For each hash only its earliest message in
the conversation and its earliest message anywhere are kept, so a very common passage still has one origin and the join never multiplies rows. A message is
the origin of a passage if it holds at least half of its hashes: a quote may be cut or edited. Outside of the conversation a passage links only with
``FAR`` shingles or more in common, so that short generic ones stay apart. Passages of every level are linked; the origin with most shingles on the
lowest level that has one is the message replied to. Chains of replies are followed by doubling pointers. The result holds messages without their quotes, in reply order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import stash

# Quote prefix, attribution line before a quote, and what normalising drops.
QUOTED = r"^\s*>[\s>]*"
ATTRIBUTION = r"(?i)^\s*(on .{1,200} wrote|am .{1,200} schrieb.{0,80}|le .{1,200} a écrit|el .{1,200} escribió)\s*:\s*$"
NOISE = r"[^\p{L}\p{N}]+"
SHINGLE = 5
FAR = 4


def split_lines(text: Column) -> Column:
    """Lines of a text as structs: quote level, content without marks, normalised content."""
    lines = F.split(F.regexp_replace(F.coalesce(text, F.lit("")), "\r\n?", "\n"), "\n")

    def parse(line: Column) -> Column:
        marks = F.regexp_extract(line, QUOTED, 0)
        level = F.length(marks) - F.length(F.translate(marks, ">", ""))
        content = F.when(level > 0, F.substring(line, F.length(marks) + 1, F.length(line))).otherwise(line)
        return F.struct(level.cast("int").alias("level"), content.alias("content"), F.trim(F.regexp_replace(F.lower(content), NOISE, " ")).alias("plain"))

    return F.transform(lines, parse)


def own_lines(lines: Column) -> Column:
    """Unquoted lines, without attribution lines that stand right before a quote."""
    return F.filter(
        lines,
        lambda x, i: (x["level"] == 0) & ~(x["content"].rlike(ATTRIBUTION) & F.coalesce(F.get(lines, i + 1)["level"] > 0, F.lit(False))),
    )


def passages(lines: Column) -> Column:
    """Runs of quoted lines of one level, which an empty line ends, as ``(level, plain)`` structs."""

    def mark(x: Column, i: Column) -> Column:
        before = F.get(lines, i - 1)
        first = (i == 0) | (before["level"] != x["level"]) | (before["plain"] == "")
        return F.concat(F.when(first, F.concat(F.lit("\x02"), x["level"].cast("string"), F.lit("\x01"))).otherwise(F.lit(" ")), x["plain"])

    runs = F.split(F.array_join(F.transform(lines, mark), ""), "\x02")
    parts = F.transform(runs, lambda r: F.struct(F.substring_index(r, "\x01", 1).try_cast("int").alias("level"), F.trim(F.substring_index(r, "\x01", -1)).alias("plain")))
    return F.filter(parts, lambda p: (p["level"] > 0) & (F.length(p["plain"]) > 0))


def shingles(plain: Column) -> Column:
    """Distinct hashes of the word shingles of a normalised text, none if it has fewer words than one."""
    of = lambda words: F.transform(F.sequence(F.lit(1), F.size(words) - (SHINGLE - 1)), lambda i: F.xxhash64(F.array_join(F.slice(words, i, SHINGLE), " ")))
    made = F.transform(F.array(F.split(plain, " ")), lambda words: F.when(F.size(words) >= SHINGLE, of(words)).otherwise(F.array().cast("array<bigint>")))
    return F.array_distinct(F.flatten(made))


def short_hash(plain: Column) -> Column:
    """Hash of a text of fewer words than a shingle; null for others."""
    words = F.size(F.split(plain, " "))
    return F.when((F.length(plain) > 0) & (words < SHINGLE), F.xxhash64(F.lit("short"), plain))


def units_of(plain: Column) -> Column:
    """Hashes of a passage: its shingles, or itself if it is short."""
    return F.when(short_hash(plain).isNotNull(), F.array(short_hash(plain))).otherwise(shingles(plain))


def reply_threads(messages: DataFrame, max_doublings: int = 40) -> DataFrame:
    """Messages without quotes in reply order.

    Returns, for every row of ``messages(conv_id, turn, role, text)``: ``conv_id, turn, role, body, formatted, quoted_lines, max_level, parent_conv,
    parent_turn, root_conv, root_turn, depth, links``; ``links`` holds ``(level, conv_id, turn, hashes)`` for each level and message that passages come from, with the
    number of hashes in common. Sorting by ``root_conv, root_turn, depth, conv_id, turn`` gives the threads. A message that quotes nothing known is a root of
    depth 0. An origin must be earlier in the same conversation, or else the earliest message anywhere (and itself earlier in ``(conv_id, turn)``
    order, so there are no cycles). Ties between origins: more hashes, then the later message. Null texts are empty bodies; rows with a null
    ``conv_id`` or ``turn`` are roots and nobody's origin. Repeated rows give repeated results, rows that repeat ``(conv_id, turn)`` with other texts quote together. Other columns are ignored.
    """
    src = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    parsed = src.withColumn("lines", split_lines(F.col("text")))
    quoted = F.filter("lines", lambda x: x["level"] > 0)
    base = parsed.select(
        "conv_id", "turn", "role", F.array_join(F.transform(own_lines(F.col("lines")), lambda x: x["content"]), "\n").alias("body"),
        F.size(quoted).cast("long").alias("quoted_lines"),
        F.coalesce(F.array_max(F.transform("lines", lambda x: x["level"])), F.lit(0)).alias("max_level"),
    )
    keyed = parsed.where("conv_id is not null and turn is not null")
    said = (
        keyed.where(F.exists("lines", lambda x: x["level"] > 0))
        .select("conv_id", "turn", F.explode(passages(F.col("lines"))).alias("p"))
        .select("conv_id", "turn", "p.level", "p.plain").distinct()
        .select("conv_id", "turn", "level", F.xxhash64("plain").alias("passage"), short_hash(F.col("plain")).isNotNull().alias("short"), units_of(F.col("plain")).alias("units"))
    )
    asked = stash(said.select("conv_id", "turn", "level", "passage", "short", F.size("units").alias("of"), F.explode("units").alias("hash")), "quoted")
    parents = None
    if not asked.isEmpty():
        parents = stash(_parents(keyed, asked), "parents")
    no_links = F.array().cast("array<struct<level:int,conv_id:bigint,turn:bigint,hashes:bigint>>")
    if parents is None or parents.isEmpty():
        none = F.lit(None).cast("long")
        out = base.select("*", none.alias("parent_conv"), none.alias("parent_turn"), F.col("conv_id").alias("root_conv"), F.col("turn").alias("root_turn"), F.lit(0).alias("depth"), no_links.alias("links"))
    else:
        roots = _roots(parents, max_doublings)
        out = base.join(parents, ["conv_id", "turn"], "left").join(roots, ["conv_id", "turn"], "left")
        out = out.withColumn("root_conv", F.coalesce("root_conv", "conv_id")).withColumn("root_turn", F.coalesce("root_turn", "turn")).withColumn("depth", F.coalesce("depth", F.lit(0))).withColumn("links", F.coalesce("links", no_links))
    formatted = F.concat(F.lit("<|"), F.coalesce("role", F.lit("unknown")), F.lit("|>\n"), F.col("body"), F.lit("\n<|end|>"))
    return out.select("conv_id", "turn", "role", "body", formatted.alias("formatted"), "quoted_lines", "max_level", "parent_conv", "parent_turn", "root_conv", "root_turn", "depth", "links")


def _parents(keyed: DataFrame, asked: DataFrame) -> DataFrame:
    """``(conv_id, turn, parent_conv, parent_turn, links)`` of the messages with an origin."""
    wanted = stash(asked.select("hash").distinct(), "wanted")
    plains = F.filter(F.transform(own_lines(F.col("lines")), lambda x: x["plain"]), lambda x: F.length(x) > 0)
    bodies = keyed.select("conv_id", "turn", plains.alias("plains")).where(F.size("plains") > 0)
    # a body is read as a whole, as a quote may be wrapped anew; of short texts, each line and the body count
    whole = bodies.select("conv_id", "turn", "plains", F.array_join("plains", " ").alias("plain"))
    units = F.array_compact(F.concat(shingles(F.col("plain")), F.transform("plains", short_hash), F.array(short_hash(F.col("plain")))))
    own = whole.select("conv_id", "turn", F.explode(F.array_distinct(units)).alias("hash")).join(wanted, "hash", "left_semi")
    near = stash(own.groupBy("conv_id", "hash").agg(F.min("turn").alias("near_turn")), "near")
    far = stash(near.groupBy("hash").agg(F.min(F.struct("conv_id", "near_turn")).alias("far")), "far")
    linked = asked.join(near, ["conv_id", "hash"], "left").join(far, "hash", "left")
    is_near = F.coalesce(F.col("near_turn") < F.col("turn"), F.lit(False))
    is_far = ~F.col("short") & (F.col("far") < F.struct(F.col("conv_id"), F.col("turn").alias("near_turn")))
    origin = F.when(is_near, F.struct(F.col("conv_id").alias("c"), F.col("near_turn").alias("t"))).when(is_far, F.struct(F.col("far.conv_id").alias("c"), F.col("far.near_turn").alias("t")))
    hits = linked.select("conv_id", "turn", "level", "passage", "of", origin.alias("o")).where("o is not null").groupBy("conv_id", "turn", "level", "passage", "o").agg(F.max("of").alias("of"), F.count("*").alias("n"))
    hits = hits.where((F.col("n") * 2 >= F.col("of")) & ((F.col("o.c") == F.col("conv_id")) | (F.col("n") >= FAR)))
    votes = hits.groupBy("conv_id", "turn", "level", "o").agg(F.sum("n").alias("n"))
    link = F.struct("level", F.col("o.c").alias("conv_id"), F.col("o.t").alias("turn"), F.col("n").alias("hashes"))
    best = votes.groupBy("conv_id", "turn").agg(F.max(F.struct(-F.col("level"), "n", "o")).alias("best"), F.sort_array(F.collect_list(link)).alias("links"))
    return best.select("conv_id", "turn", F.col("best.o.c").alias("parent_conv"), F.col("best.o.t").alias("parent_turn"), "links")


def _roots(parents: DataFrame, max_doublings: int) -> DataFrame:
    """Root and depth of every message with a parent, by pointer doubling (as many rounds as the log of the longest chain)."""
    hop = parents.select("conv_id", "turn", F.col("parent_conv").alias("root_conv"), F.col("parent_turn").alias("root_turn"), F.lit(1).alias("depth"))
    for _ in range(max_doublings):
        up = hop.select(F.col("conv_id").alias("root_conv"), F.col("turn").alias("root_turn"), F.col("root_conv").alias("c2"), F.col("root_turn").alias("t2"), F.col("depth").alias("d2"))
        if hop.join(up, ["root_conv", "root_turn"], "left_semi").isEmpty():
            return hop
        hop = stash(
            hop.join(up, ["root_conv", "root_turn"], "left").select(
                "conv_id", "turn", F.coalesce("c2", "root_conv").alias("root_conv"), F.coalesce("t2", "root_turn").alias("root_turn"), (F.col("depth") + F.coalesce("d2", F.lit(0))).alias("depth")
            ),
            "roots",
        )
    raise RuntimeError("reply chains did not settle")
