"""Synchronous vertex programs: messages along arcs, combining, halting, aggregators.

A superstep is one plan: the active vertices meet their arcs, messages are
reduced by target (partially before the shuffle, unless that is switched off)
and meet the state again.  Arcs are placed by source once and stay there; only
messages and the rows that they change move.  Changes are written to the shared folder
after each step, with counts taken on the way; what they replace is deleted.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.skew import attach
from vertexspark.model.graph import Graph

BROADCAST_ROWS = 200_000  # largest set of senders that is sent to all workers
OVERLAY_ROWS = 1_000_000  # states of fewer rows are rewritten each step: one job, not three


@dataclass
class Combiner:
    """Commutative, associative reductions of message columns."""

    reduce: dict[str, Callable[[str], Column]]

    def apply(self, messages: DataFrame, how: str = "partial") -> DataFrame:
        """``partial``: reduced before and after the shuffle; ``none`` and ``receiver``: after it alone."""
        if how in ("none", "receiver"):
            messages = messages.repartition(partitions(messages), "dst")
        elif how != "partial":
            raise ValueError(how)
        return messages.groupBy("dst").agg(*[f(c).alias(c) for c, f in self.reduce.items()])


@dataclass
class Mirror:
    """Vertices of at least ``threshold`` arcs reach their targets through copies on every worker.

    ``auto`` takes the threshold from the expected saving (see measure.theory).
    """

    threshold: int | str = 100
    combine: bool = True


@dataclass
class VertexProgram:
    """Column expressions of one program.

    ``init``: state with id, fields and active.  ``message``: columns over the
    sender's state and w.  ``apply``: new fields and active, over the state and
    the reduced messages (null without one).  ``needs``: what an engine must offer.
    """

    init: Callable[[DataFrame], DataFrame]
    message: Callable[[int, dict], dict[str, Column]]
    combiner: Combiner
    apply: Callable[[int, dict], dict[str, Column]]
    aggregators: dict[str, Column] = field(default_factory=dict)
    master: Callable[[int, dict], dict | None] | None = None
    always: bool = False
    by_message: bool = True  # a vertex without a message keeps its fields and is not active afterwards
    needs: frozenset[str] = frozenset()


@dataclass
class JobResult:
    state: DataFrame
    log: list[dict]
    stop: str


class Account:
    """Exact messages of each step and logical worker, by technique; costs a job a step.

    raw: one per arc of a sender; combined: one per sending worker and target; lalp: hubs of
    ``threshold`` arcs send one to each worker, others all; mirrored: hubs by the automatic
    threshold likewise, others combined.

    Steps in which all vertices send are counted once.  So is a step of each run named by :meth:`begin`, as
    the same program on the same graph has the same senders by whatever technique they are reached.
    """

    TECHNIQUES = ("raw", "combined", "lalp", "mirrored")

    def __init__(self, graph: Graph, workers: int = 15, threshold: int = 100):
        from vertexspark.measure.messages import auto_threshold, placed

        arcs = graph.arcs
        deg = arcs.groupBy(F.col("src").alias("_s")).agg(F.count("*").alias("_d"))
        rows = placed(arcs, workers).join(deg, F.col("src") == F.col("_s"))
        auto = auto_threshold(arcs, workers)
        self.arcs = materialise(rows.select("src", "dst", "a", "b", (F.col("_d") >= threshold).alias("big"), (F.col("_d") >= auto).alias("hub")), "account")
        self.steps: list[dict] = []
        self.n = graph.vertices.count()
        self.seconds = 0.0  # spent on counting
        self.run: object = None
        self._known: dict[tuple, list] = {}

    def begin(self, run: object) -> None:
        """Names the program, its options and the graph of the steps to come."""
        self.run, self.seconds = run, 0.0

    def count(self, step: int, ids: DataFrame, n: int) -> dict[str, int]:
        began = time.perf_counter()
        key = ("all",) if n == self.n else (self.run, step, n)
        per = self._known.get(key)
        if per is None:
            per = self._count(ids, n)
            if n == self.n or self.run is not None:
                self._known[key] = per
        self.steps += [{"step": step, **r.asDict()} for r in per]
        self.seconds += time.perf_counter() - began
        return {t: sum(r[t] for r in per) for t in self.TECHNIQUES}

    def _count(self, ids: DataFrame, n: int) -> list:
        sent = self.arcs.join(side(ids.withColumnRenamed("id", "_i"), n), F.col("src") == F.col("_i"), "leftsemi")
        copy = F.struct("src", "b")
        return sent.groupBy(F.col("a").alias("wrk")).agg(
            F.count("*").alias("raw"), F.count_distinct("dst").alias("combined"),
            (F.count_distinct(F.when(F.col("big"), copy)) + F.count_if(~F.col("big"))).alias("lalp"),
            (F.count_distinct(F.when(F.col("hub"), copy)) + F.count_distinct(F.when(~F.col("hub"), F.col("dst")))).alias("mirrored"),
        ).collect()  # a row per worker


def partitions(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def place(arcs: DataFrame) -> DataFrame:
    """Arcs by source, kept for the whole run; lost blocks are computed anew."""
    return arcs.repartition(partitions(arcs), "src").persist()


def hubs(arcs: DataFrame, threshold: int) -> DataFrame:
    return arcs.groupBy("src").count().where(F.col("count") >= threshold).select("src")


def emit(frontier: DataFrame, arcs: DataFrame, message: dict[str, Column], senders: int | None = None) -> DataFrame:
    """Messages (dst, ...) from the frontier along its arcs."""
    met = arcs.join(frontier if senders is None else side(frontier, senders), arcs["src"] == frontier["id"])
    return met.select("dst", *[c.alias(n) for n, c in message.items()])


def side(df: DataFrame, rows: int) -> DataFrame:
    """``df`` marked for all workers where its checked size allows."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def run(graph: Graph, program: VertexProgram, max_steps: int = 10_000, combine: str = "partial", mirror: Mirror | None = None, account: Account | None = None) -> JobResult:
    """Supersteps until no vertex is active, the master stops the job, or ``max_steps``.

    In a state of ``OVERLAY_ROWS`` rows or more, what a step changes is written beside the
    state, not into it: only vertices that got a message are joined and written, and the few
    changed rows lie over the state until they are an eighth of it.  Smaller states, and
    those of programs that are always active, are rewritten each step.
    """
    graph = graph.settled()
    arcs = place(graph.arcs)
    hub = low = None
    n_big = 0
    try:
        if mirror is not None:
            threshold = mirror.threshold
            if threshold == "auto":
                from vertexspark.measure.theory import mirror_threshold

                n, m = graph.vertices.count(), arcs.count()
                threshold = mirror_threshold(m / max(n, 1), partitions(arcs))
            big = materialise(hubs(arcs, int(threshold)), "hubs")
            n_big = big.count()
            hub = arcs.join(side(big, n_big), "src", "leftsemi")
            low = arcs.join(side(big, n_big), "src", "leftanti")
        state = State(materialise(program.init(graph.vertices), "state0"))
        known: dict = {}
        log: list[dict] = []
        active = state.rows.where("active").count()
        whole = program.always or not program.by_message or bool(program.aggregators)
        for step in range(max_steps):
            if not active and not program.always:
                return JobResult(state.whole(), log, "halted")
            began = time.perf_counter()
            frontier = state.whole() if program.always else state.active()
            counts = account.count(step, frontier.select("id"), active) if account is not None else {}
            message = program.message(step, known)
            if hub is not None:
                # a hub's value goes once to each worker and meets the hub's arcs there
                own = frontier.join(side(big, n_big), frontier["id"] == big["src"], "leftsemi")
                rest = frontier.join(side(big, n_big), frontier["id"] == big["src"], "leftanti")
                sent = emit(own, hub, message, n_big).union(emit(rest, low, message, active))
            else:
                sent = emit(frontier, arcs, message, active)
            counted = Observation()
            sent = sent.observe(counted, F.count("*").alias("msgs"))
            got = program.combiner.apply(sent, "receiver" if mirror is not None and not mirror.combine else combine)
            fields = program.apply(step, known)
            noted = Observation()
            stats = {"active": F.count_if(F.coalesce(F.col("active"), F.lit(False)))} | program.aggregators
            if whole or state.n < OVERLAY_ROWS or active > state.n // 8:
                last = state.whole()
                new = last.join(got, last["id"] == got["dst"], "left")
                new = _applied(new, state.columns, fields)
                state.replace(materialise(new.observe(noted, *[c.alias(n) for n, c in stats.items()]), f"state{step + 1}"))
            else:
                received = materialise(got, f"got{step + 1}")
                n_got = received.count()
                met = state.of(received, n_got)
                changed = materialise(_applied(met, state.columns, fields).observe(noted, *[c.alias(n) for n, c in stats.items()]), f"changed{step + 1}")
                state.overlay(changed, n_got)
                release(received)
            seen = noted.get
            log.append({"step": step, "senders": active, "msgs": counted.get["msgs"], "ms": 1000 * (time.perf_counter() - began)} | counts | {k: v for k, v in seen.items() if k != "active"})
            active = seen["active"]
            if program.master is not None:
                given = program.master(step, dict(seen))
                if given is None:
                    return JobResult(state.whole(), log, "converged")
                known = given
        return JobResult(state.whole(), log, "max_steps")
    finally:
        arcs.unpersist()


def _applied(met: DataFrame, columns: list[str], fields: dict[str, Column]) -> DataFrame:
    kept = [c for c in columns if c not in fields]
    return met.select(*kept, *[c.alias(n) for n, c in fields.items()]).select(*columns)


class State:
    """Vertices and their fields: a written table and, over it, the rows that later steps changed."""

    def __init__(self, rows: DataFrame):
        self.rows, self.columns, self.n = rows, rows.columns, rows.count()
        self.over: DataFrame | None = None
        self.newest: DataFrame | None = None
        self.n_over = 0

    def replace(self, rows: DataFrame) -> None:
        for old in (self.rows, self.over, self.newest):
            release(old)
        self.rows, self.over, self.newest, self.n_over = rows, None, None, 0

    def whole(self) -> DataFrame:
        if self.over is None:
            return self.rows
        return self.rows.join(side(self.over.select("id"), self.n_over), "id", "leftanti").select(*self.columns).union(self.over)

    def active(self) -> DataFrame:
        """Vertices that are active: after a step only those that it changed can be."""
        return (self.rows if self.newest is None else self.newest).where("active")

    def of(self, received: DataFrame, n: int) -> DataFrame:
        """The rows of the receivers with their messages; the state is scanned, not shuffled, while they are few."""
        got = side(received, n)
        base = self.rows.join(got, self.rows["id"] == received["dst"])
        if self.over is None:
            return base
        return base.join(side(self.over.select("id"), self.n_over), "id", "leftanti").select(*base.columns).union(self.over.join(got, self.over["id"] == received["dst"]).select(*base.columns))

    def overlay(self, changed: DataFrame, n: int) -> None:
        if self.over is None:
            over = changed
        else:
            older = self.over
            rest = older.join(side(changed.select("id"), n), "id", "leftanti").select(*self.columns)
            over = materialise(rest.union(changed), "over")
            release(older)
            if self.newest is not older:
                release(self.newest)
        self.over, self.newest = over, changed
        self.n_over = over.count()
        if self.n_over > self.n // 8:
            rows = materialise(self.whole(), "merged")
            newest = self.newest
            if self.over is not newest:
                release(self.over)
            release(self.rows)
            self.rows, self.over, self.n_over = rows, None, 0


def request(state: DataFrame, key: str, values: list[str], naive: bool = False) -> DataFrame:
    """``state`` with the ``values`` of the vertex named in column ``key``, prefixed by key.

    Requests for one target are merged before they travel, and so is the answer: it is copied to
    as many places as the target's askers are dealt to, so that a vertex that nearly all others ask,
    as the root of a giant tree, is answered everywhere at once.  The naive way sends one
    request and one answer for every asking row.
    """
    table = state.select(F.col("id").alias("_t"), *[F.col(v).alias(f"{key}_{v}") for v in values])
    if naive:
        return state.join(table, state[key] == table["_t"], "left").drop("_t")
    sizes = state.groupBy(key).agg(F.count("*").alias("n")).where(F.col(key).isNotNull())
    answers = sizes.join(table, sizes[key] == table["_t"]).select(key, *[f"{key}_{v}" for v in values])
    total = state.count()
    if total <= BROADCAST_ROWS:  # the askers' targets are no more than the askers
        return state.join(F.broadcast(answers), key, "left").select(*state.columns, *[f"{key}_{v}" for v in values])
    return attach(state, answers, key, sizes, total, F.col("id"), "left").select(*state.columns, *[f"{key}_{v}" for v in values])
