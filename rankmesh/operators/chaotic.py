"""Threshold-driven asynchronous ranking.

Every document keeps an accumulator of the shares its in-links have shown it. In a pass a document recomputes its rank from the accumulator;
if that moved by more than the threshold, it shows the new value to its out-links as a *difference*. A pass is one job: the frontier (rows with ``sends``)
meets the edges, the differences are combined per receiver (one exchange, no outer join), the projection computes the next frontier, and the write
yields the counters through an observation. While many documents move, the state goes through that exchange and is written anew; later a pass writes only
the rows it touches, so its bytes fall with the frontier (the settled rows are still scanned in place). Several runs (thresholds, presence shares) can share the passes:
``run`` is a key of the state.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from rankmesh.functions.expr import hash_peer, unit
from rankmesh.operators import onetask
from rankmesh.operators.sync import DAMPING
from rankmesh.sources.durable import colocate, delete_folders, discard, new_path, snapshot


@dataclass
class Run:
    """One setting of the sweep."""

    run: int = 0
    eps: float = 1e-3
    presence: float = 1.0


@dataclass
class ChaoticResult:
    ranks: DataFrame  # run, doc, rank
    pass_log: DataFrame  # run, pass, frontier, cross_msgs, local_updates, queued, max_err
    passes: dict[int, int] = field(default_factory=dict)
    cut: frozenset = frozenset()  # runs that max_passes ended
    history: DataFrame | None = None  # run, pass, doc, rank
    queue_log: DataFrame | None = None  # run, pass, peer, queued


def with_peers(edges: DataFrame, peers: int = 500, placement: DataFrame | None = None) -> DataFrame:
    """Edges with the peers of both ends: by hash, or from ``placement(doc, peer)``."""
    if placement is None:
        return edges.withColumn("src_peer", hash_peer(F.col("src"), peers)).withColumn("dst_peer", hash_peer(F.col("dst"), peers))
    ends = lambda end: placement.select(F.col("doc").alias(end), F.col("peer").alias(f"{end}_peer"))
    return edges.join(ends("src"), "src").join(ends("dst"), "dst")


def present_peers(peers: int, share: float, at: int, seed: int = 1) -> list[bool]:
    """Which peers are present in pass ``at``: the share of them with the smallest hash of (seed, pass, peer)."""
    order = sorted(range(peers), key=lambda p: hashlib.md5(f"{seed}/{at}/{p}".encode()).hexdigest())
    chosen = set(order[: int(share * peers)])
    return [p in chosen for p in range(peers)]


def _is_present(peer: Column, runs: list[Run], peers: int, at: int, seed: int) -> Column:
    """Presence as a look-up in a literal bit string per run (peers are bounded)."""
    out = F.lit(True)
    for r in runs:
        if r.presence < 1.0:
            bits = "".join("1" if p else "0" for p in present_peers(peers, r.presence, at, seed))
            out = F.when(F.col("run") == r.run, F.substring(F.lit(bits), peer + 1, F.lit(1)) == "1").otherwise(out)
    return out


#: A change counts as above the threshold if it is by more than this share of it: equal in exact arithmetic, sums of several orders fall on either side.
TIE = 1e-12
STATIC = ("eps", "peer", "c", "cross_out", "local_out")
LOG = "run int, doc long, pass int, acc double, rank double, shown double, dirty boolean, active boolean, sends boolean, delta double"
#: Changes are folded together after so many passes.
FOLD = 8


class _Changes:
    """State of the documents in the sparse phase: a table that is read in place, and the rows that have changed since, one folder a pass.

    A pass writes only the rows it touched. The changes are folded to the latest row of each document every ``FOLD`` passes, and become a new table
    once they are as many as a quarter of it. Whatever nobody reads any more is deleted.
    """

    def __init__(self, state: DataFrame, rows: int, at: int):
        self.spark, self.rows, self.at = state.sparkSession, rows, at
        self.paths: list[str] = []
        self.table, self.source = None, None
        self._rebase(state)

    def _rebase(self, state: DataFrame) -> None:
        """Full rows become the table; those that are unread or to be sent stay in the changes."""
        table, source = self.table, self.source
        self.source = state
        self.table = colocate(state.select("run", "doc", *STATIC, "acc", "rank", "shown"), "run", "doc")
        old, self.paths, self.folded = self.paths, [], 0
        self.write(state.where("dirty or sends"), self.at)
        if table is not None:
            table.unpersist()
            discard(source)
        delete_folders(self.spark, old)

    def write(self, rows: DataFrame, at: int) -> None:
        path = new_path(self.spark, "changes")
        rows.select(*[F.lit(at).alias("pass") if c == "pass" else F.col(c) for c in (x.split()[0] for x in LOG.split(", "))]).write.parquet(path)
        self.paths.append(path)
        self.at = at

    def changes(self) -> DataFrame:
        return self.spark.read.schema(LOG).parquet(*self.paths)

    def frontier(self) -> DataFrame:
        return self.spark.read.schema(LOG).parquet(self.paths[-1]).where("sends").select("run", F.col("doc").alias("src"), "delta")

    def latest(self) -> DataFrame:
        """The last change of each document: ``(run, doc, last)``."""
        return self.changes().groupBy("run", "doc").agg(F.max(F.struct("pass", "acc", "rank", "shown", "dirty", "active", "sends", "delta")).alias("last"))

    def touched(self, adds: DataFrame) -> DataFrame:
        """Full rows of the documents that were told something or have not read what they were told."""
        last = self.changes().select("run", "doc", F.struct("pass", "acc", "rank", "shown", "dirty").alias("last"), F.lit(None).cast("double").alias("add"))
        came = adds.select("run", "doc", F.lit(None).cast(last.schema["last"].dataType).alias("last"), "add")
        met = last.unionAll(came).groupBy("run", "doc").agg(F.max("last").alias("last"), F.sum("add").alias("add")).where("add is not null or last.dirty")
        full = met.join(self.table, ["run", "doc"])
        now = lambda c: F.coalesce(F.col("last")[c], self.table[c])
        return full.select("run", "doc", *STATIC, now("rank").alias("rank"), now("shown").alias("shown"), (now("acc") + F.coalesce("add", F.lit(0.0))).alias("acc"), F.lit(True).alias("dirty"), F.col("add").isNotNull().alias("got"))

    def tidy(self, count: int) -> None:
        """Fold or rebase when it is due; ``count``: rows written by this pass."""
        self.folded += count
        if self.folded * 4 > self.rows:
            self._rebase(snapshot(self.full(), "state"))
        elif len(self.paths) > FOLD:
            old = self.paths[:-1]
            keep = self.paths[-1]
            self.paths = old
            rows, at = self.latest().select("run", "doc", "last.*"), self.at
            path = new_path(self.spark, "changes")
            rows.select(*[x.split()[0] for x in LOG.split(", ")]).write.parquet(path)
            self.paths, self.at = [path, keep], at
            delete_folders(self.spark, old)

    def full(self) -> DataFrame:
        last = self.latest()
        now = lambda c: F.coalesce(F.col("last")[c], self.table[c])
        flag = lambda c: F.coalesce(F.col("last")[c], F.lit(False))
        return self.table.join(last, ["run", "doc"], "left").select(
            "run", "doc", *STATIC, now("acc").alias("acc"), now("rank").alias("rank"), now("shown").alias("shown"), flag("dirty").alias("dirty"),
            (flag("active") & (F.col("last.pass") == self.at)).alias("active"), (flag("sends") & (F.col("last.pass") == self.at)).alias("sends"), F.coalesce("last.delta", F.lit(0.0)).alias("delta"),
        )

    def close(self) -> None:
        self.table.unpersist()
        discard(self.source)
        delete_folders(self.spark, self.paths)


def chaotic_rank(
    edges: DataFrame, nodes: DataFrame, runs: list[Run] | Run | float = 1e-3, *, d: float = DAMPING, peers: int = 500, placement: DataFrame | None = None,
    error_mode: str = "relative", compare_to: str = "previous", visibility: str = "shown", announce_initial: bool = False, p_deliver: float = 1.0,
    initial_rank: float = 1.0, max_passes: int = 400, seed: int = 1, keep_history: bool = False, keep_queue: bool = False, weight: str | None = None,
    constant: DataFrame | None = None, sparse_below: float = 0.125, sparse_from: int = 1_000_000, chain: int = 4, allow_cut: bool = False, task_links: int = 0, packed_links: int = 0,
) -> ChaoticResult:
    """Ranks of all documents for every run.

    ``visibility="shown"``: receivers know what was last announced. ``"actual"``: receivers read the true value of the last pass, silence only
    matters for counting and stopping. ``presence`` below 1 redraws the present peers in each pass: absent ones neither compute nor receive, and what is
    meant for them waits at the sender. ``p_deliver`` below 1 delays messages at random. Stops when nobody is active, nothing waits and no
    received change is unread; ``max_passes`` without that is an error, unless ``allow_cut``. ``weight`` names an edge column to use instead of ``d / out_n`` and
    ``constant(doc, c)`` replaces ``1-d`` (general solver).

    While a large share of the documents moves, the state is written anew every ``chain`` passes (one job, one exchange a pass; runs that have ended leave it). Once fewer
    than ``sparse_below`` of at least ``sparse_from`` rows send, a pass is a job that writes only the rows it touches (see ``_Changes``); with fewer rows a job costs more
    than it saves. The ways differ in cost only. ``keep_history`` keeps the ranks of every pass and never leaves the first way; ``keep_queue`` the waiting messages
    per source peer. Graphs of at most ``task_links`` links go through all passes of a run in one task (not with ``p_deliver`` or ``keep_history``), and of at most
    ``packed_links`` if peers go by hash and neither ``weight`` nor ``constant`` is named (see ``onetask.packed_passes``).
    """
    spark = edges.sparkSession
    runs = [Run(eps=runs)] if isinstance(runs, float) else [runs] if isinstance(runs, Run) else list(runs)
    churn, delayed = any(r.presence < 1.0 for r in runs), p_deliver < 1.0
    step = 1 if churn or delayed or keep_history or visibility != "shown" else max(1, chain)
    e = with_peers(edges, peers, placement) if "src_peer" not in edges.columns else edges
    e = e.select("src", "dst", "src_peer", "dst_peer", (F.col(weight) if weight else F.lit(d) / F.col("out_n")).alias("w"))
    e = colocate(e, "src")
    table = F.broadcast(spark.createDataFrame([(r.run, r.eps) for r in runs], "run int, eps double"))
    out = e.groupBy(F.col("src").alias("doc")).agg(F.count_if(F.col("src_peer") != F.col("dst_peer")).alias("cross_out"), F.count_if(F.col("src_peer") == F.col("dst_peer")).alias("local_out"))
    known = e.groupBy(F.col("dst").alias("doc")).agg((F.sum("w") * F.lit(float(initial_rank))).alias("acc"))
    home = nodes.select("doc", hash_peer(F.col("doc"), peers).alias("peer")) if placement is None else placement.select("doc", "peer")
    base = home.withColumn("c", F.lit(1.0 - d)) if constant is None else home.join(constant.select("doc", "c"), "doc", "left").fillna(0.0, ["c"])
    alone = (
        base.join(out, "doc", "left").join(known, "doc", "left").fillna(0, ["cross_out", "local_out", "acc"])
        .select("doc", "peer", "c", F.col("cross_out").cast("long"), F.col("local_out").cast("long"), F.lit(float(initial_rank)).alias("rank"), F.lit(float(initial_rank)).alias("shown"), F.col("acc").alias("acc"), F.lit(True).alias("dirty"))
    )
    state = alone.join(table).withColumn("got", F.lit(True))
    if not delayed and not keep_history and onetask.fits(edges, nodes, task_links):
        where = lambda count, share, at: present_peers(count, share, at, seed)
        got = snapshot(onetask.chaotic_passes(state, e, runs, where, peers, error_mode, compare_to, visibility, announce_initial, initial_rank, max_passes, keep_queue, TIE), "passes")
        e.unpersist()
        return _of_one_task(got, allow_cut, keep_queue)
    by_hash = placement is None and "src_peer" not in edges.columns
    if by_hash and not delayed and not keep_history and not weight and constant is None and onetask.fits(edges, nodes, packed_links):
        where = lambda count, share, at: present_peers(count, share, at, seed)
        blocks = onetask.packed(edges, nodes, peers)
        got = snapshot(onetask.packed_passes(blocks, runs, where, peers, d, error_mode, compare_to, visibility, announce_initial, initial_rank, max_passes, keep_queue, TIE), "passes")
        e.unpersist()
        return _of_one_task(got, allow_cut, keep_queue)
    log: list[tuple] = []
    passes: dict[int, int] = {}
    history: list[DataFrame] = []
    queues: list[DataFrame] = []
    ended: list[DataFrame] = []
    queue, held, sparse = None, None, None
    live = {r.run for r in runs}
    waiting: dict[int, int] = {}

    def compute(s: DataFrame, at: int) -> DataFrame:
        # a run that has ended stands still while the others go on
        here = _is_present(F.col("peer"), runs, peers, at, seed) & F.col("run").isin(sorted(live))
        old = "shown" if compare_to == "shown" else "rank"
        err = f"abs(new - {old})" + (" / greatest(abs(new), 1e-12D)" if error_mode == "relative" else "")
        first = "true" if announce_initial and at == 1 else "false"
        moved = "new - shown" if visibility == "shown" else "new - rank"
        sends = "active" if visibility == "shown" else "here and moved <> 0"
        s = s.withColumn("here", here).selectExpr("*", "if(here, c + acc, rank) as new").selectExpr("*", f"if(here, {err}, 0D) as err", f"{moved} as moved")
        s = s.selectExpr("*", f"here and (err > eps * {1 + TIE!r}D or {first}) as active").selectExpr("*", f"{sends} as sends")
        return s.selectExpr(
            "run", "doc", *STATIC, "new as rank", "if(sends, new, shown) as shown", "acc", "active", "sends", "if(sends, moved, 0D) as delta", "err",
            "dirty and not here as dirty", "here or got as changed",
        )

    def counters(s: DataFrame, seen: Observation) -> DataFrame:
        per_run = ["sum(int(changed)) as rows", "sum(int(sends)) as sends"]
        for k in (r.run for r in runs):
            act = f"run = {k} and active"
            per_run += [
                f"count_if({act}) as f{k}", f"sum(if({act}, cross_out, 0L)) as m{k}", f"sum(if({act}, local_out, 0L)) as l{k}", f"max(if(run = {k}, err, null)) as e{k}",
                f"count_if(run = {k} and dirty) as d{k}",
            ]
        return s.observe(seen, *map(F.expr, per_run))

    def messages(sent: DataFrame, at: int) -> DataFrame:
        """``(run, doc, add)`` that arrives in this pass; what cannot is merged per link and waits."""
        nonlocal queue, waiting
        sent = sent.join(e, "src").select("run", "src", "dst", "src_peer", "dst_peer", (F.col("delta") * F.col("w")).alias("add"))
        if churn or delayed:
            if queue is not None:
                sent = sent.unionByName(queue.where("not ready").drop("ready"))
            ready = _is_present(F.col("dst_peer"), runs, peers, at, seed) & _is_present(F.col("src_peer"), runs, peers, at, seed)
            if delayed:
                ready = ready & (unit(F.concat_ws("/", F.lit(f"{seed}/{at}"), F.col("src").cast("string"), F.col("dst").cast("string"))) < p_deliver)
            sent = sent.groupBy("run", "src", "dst", "src_peer", "dst_peer").agg(F.sum("add").alias("add")).withColumn("ready", ready)
            seen = Observation()
            sent = sent.observe(seen, F.lit(0).alias("none"), *[F.count_if((F.col("run") == r.run) & ~F.col("ready")).alias(f"w{r.run}") for r in runs])
            before, queue = queue, snapshot(sent, "sent")
            waiting = {r.run: seen.get[f"w{r.run}"] or 0 for r in runs}
            discard(before)
            if keep_queue:
                queues.append(snapshot(queue.where("not ready").groupBy("run", F.col("src_peer").alias("peer")).agg(F.count("*").alias("queued")).withColumn("pass", F.lit(at)), "queue"))
            sent = queue.where("ready")
        return sent.select("run", F.col("dst").alias("doc"), "add")

    def next_pass(s: DataFrame) -> DataFrame:
        """Own rows and differences meet in one aggregate. Without waiting messages the rows are named once: a zero link brings each to itself."""
        first = {"eps": "double", "peer": "int", "c": "double", "cross_out": "long", "local_out": "long", "rank": "double", "shown": "double"}
        if churn or delayed:
            adds = messages(s.where("sends").select("run", F.col("doc").alias("src"), "delta"), at)
            own = s.select("run", "doc", *first, "acc", "dirty", F.lit(False).alias("got"))
            came = adds.select("run", "doc", *[F.lit(None).cast(t).alias(c) for c, t in first.items()], F.col("add").alias("acc"), F.lit(None).cast("boolean").alias("dirty"), F.lit(True).alias("got"))
            rows = own.unionByName(came)
        else:
            rows = s.join(per_run, (s.run == per_run.at_run) & (s.doc == per_run.src) & (F.col("w").isNull() | F.col("sends"))).selectExpr(
                "run", "dst as doc", *[f"if(w is null, {c}, null) as {c}" for c in first], "if(w is null, acc, delta * w) as acc", "if(w is null, dirty, null) as dirty", "w is not null as got"
            )
        both = rows.groupBy("run", "doc").agg(*[F.expr(f"max({c}) as {c}") for c in first], F.expr("sum(acc) as acc"), F.expr("bool_or(dirty) or bool_or(got) as dirty"))
        return both.selectExpr("*", "true as got")

    if step > 1 or not (churn or delayed):
        own_links = nodes.select(F.col("doc").alias("src"), F.col("doc").alias("dst"), F.lit(None).cast("double").alias("w"))
        per_run = colocate(e.select("src", "dst", "w").unionAll(own_links).join(table.select(F.col("run").alias("at_run"))), "at_run", "src")
    else:
        per_run = None
    at = 0
    while live and at < max_passes:
        passed = []  # of this job: pass and what it observes
        if sparse is None:
            for _ in range(min(step, max_passes - at)):
                if passed:
                    state = next_pass(state)
                at += 1
                passed.append((at, Observation()))
                state = counters(compute(state, at), passed[-1][1])
            now = snapshot(state.drop("changed"), "state")
            if not keep_history:
                discard(held)
            held = state = now
        else:
            at += 1
            passed.append((at, Observation()))
            sparse.write(counters(compute(state, at), passed[0][1]).where("changed"), at)
        over = set()
        for k, seen in passed:
            got = seen.get
            for r in runs:
                if r.run in live:
                    log.append((r.run, k, got[f"f{r.run}"] or 0, got[f"m{r.run}"] or 0, got[f"l{r.run}"] or 0, waiting.get(r.run, 0), got[f"e{r.run}"] or 0.0))
                    if not got[f"f{r.run}"] and not got[f"d{r.run}"] and not waiting.get(r.run, 0):
                        over.add(r.run)
                        passes[r.run] = k
            live -= over
        if keep_history:
            history.append(state.select("run", F.lit(at).alias("pass"), "doc", "rank"))
        if not live:
            break
        if sparse is not None:
            sparse.tidy(got["rows"] or 0)
        elif not keep_history:
            rows = got["rows"] or 0
            if rows >= sparse_from and (got["sends"] or 0) < sparse_below * rows:
                sparse, state, held = _Changes(state, rows, at), None, None
            elif over:
                mine = F.col("run").isin(sorted(over))
                ended.append(snapshot(state.where(mine).select("run", "doc", "rank"), "ended"))
                state = state.where(~mine)
        state = next_pass(state) if sparse is None else sparse.touched(messages(sparse.frontier(), at))
    if per_run is not None:
        per_run.unpersist()
    if sparse is not None:
        state = snapshot(sparse.full().select("run", "doc", "rank"), "ranks")
        sparse.close()
    e.unpersist()
    if live and not allow_cut:
        raise RuntimeError(f"runs {sorted(live)} did not settle within {max_passes} passes")
    for r in runs:
        passes.setdefault(r.run, max_passes)
    table_log = spark.createDataFrame(log, "run int, pass int, frontier long, cross_msgs long, local_updates long, queued long, max_err double")
    ranks = state.select("run", "doc", "rank")
    for x in ended:
        ranks = ranks.unionAll(x)
    result = ChaoticResult(ranks, table_log, passes, frozenset(live))
    for name, parts in (("history", history), ("queue_log", queues)):
        whole = None
        for x in parts:
            whole = x if whole is None else whole.unionByName(x)
        setattr(result, name, whole)
    return result


def _of_one_task(got: DataFrame, allow_cut: bool, keep_queue: bool) -> ChaoticResult:
    ends = got.where("kind in (1, 3)").groupBy("run").agg(F.max("pass").alias("pass"), F.bool_or(F.col("kind") == 3).alias("cut")).collect()  # a row a run
    cut = frozenset(r.run for r in ends if r.cut)
    if cut and not allow_cut:
        raise RuntimeError(f"runs {sorted(cut)} did not settle within {max(r['pass'] for r in ends)} passes")
    log = got.where("kind = 1").selectExpr("run", "pass", "n1 as frontier", "n2 as cross_msgs", "n3 as local_updates", "n4 as queued", "x as max_err")
    queue = got.where("kind = 2").selectExpr("run", "cast(doc as int) as peer", "n1 as queued", "pass") if keep_queue else None
    return ChaoticResult(got.where("kind = 0").selectExpr("run", "doc", "x as rank"), log, {r.run: r["pass"] for r in ends}, cut, None, queue)


def chaotic_solve(entries: DataFrame, constants: DataFrame, eps: float = 1e-6, **options) -> DataFrame:
    """``x = B x + c`` for a matrix with spectral radius of ``|B|`` below 1: ``entries(row, col, val)``, ``constants(row, val)``; returns ``(row, x)``."""
    edges = entries.select(F.col("col").alias("src"), F.col("row").alias("dst"), F.col("val").alias("w0"), F.lit(1).alias("out_n"))
    c = constants.select(F.col("row").alias("doc"), F.col("val").alias("c"))
    got = chaotic_rank(edges, c.select("doc"), float(eps), weight="w0", constant=c, error_mode="absolute", initial_rank=0.0, **options)
    return got.ranks.select(F.col("doc").alias("row"), F.col("rank").alias("x"))
