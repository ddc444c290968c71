"""Gather, apply, scatter over a vertex cut, synchronously or block by block.

A vertex that is scheduled gathers over its in-arcs, applies the sum to its
value, and schedules its out-neighbours if the value moved.  Arcs lie where a
vertex cut puts them; the partial sums of a vertex's copies are made there before
they meet (partial aggregation).  Synchronously, all scheduled vertices see the
values of the step before.  In blocks, the vertices of a block see what earlier blocks of
the same sweep committed, and a vertex that is scheduled again before its turn runs
once.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.placement import replicas, vertex_cut
from vertexspark.core.superstep import JobResult, side
from vertexspark.model.graph import Graph


@dataclass
class GasProgram:
    """Column expressions of one program.

    ``init``: id and fields.  ``gather``: columns over the neighbour's fields (prefixed n_),
    src, dst and w.  ``total``: the commutative, associative reduction of each.  ``apply``:
    new fields over the old ones and the totals (null where nothing was gathered).  ``moved``: whether
    out-neighbours are scheduled, over the new fields and the old ones (prefixed o_).
    """

    init: Callable[[DataFrame], DataFrame]
    gather: dict[str, Column]
    total: dict[str, Callable[[str], Column]]
    apply: dict[str, Column]
    moved: Column


def gas_run(graph: Graph, program: GasProgram, blocks: int = 1, max_steps: int = 10_000, cut: str = "random", parts: int = 8, start: DataFrame | None = None) -> JobResult:
    """Runs until nothing is scheduled.  ``blocks``: 1 is synchronous, more are taken in turn.

    ``start`` (id): what is scheduled first, all vertices if not given.  The log has updates, and msgs: two
    for every copy but one of each vertex that ran (a partial sum in, the new value out).
    """
    graph = graph.settled()
    arcs = vertex_cut(graph.arcs, parts, cut).repartition(parts, "part").persist()  # computed anew where lost
    state = materialise(program.init(graph.vertices), "gas0")
    columns = state.columns
    copies = materialise(replicas(arcs), "copies")
    block = F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")
    due = materialise((start if start is not None else state).select("id").distinct(), "due0")
    n_due, log = due.count(), []
    try:
        for step in range(max_steps * blocks):
            if not n_due:
                return JobResult(state, log, "halted")
            began = time.perf_counter()
            turn = due if blocks == 1 else due.where(block == step % blocks)
            n_turn = n_due if blocks == 1 else turn.count()
            if not n_turn:
                continue
            pull = arcs.join(side(turn.withColumnRenamed("id", "_t"), n_turn), F.col("dst") == F.col("_t")).drop("_t")
            near = state.select(F.col("id").alias("n_id"), *[F.col(c).alias(f"n_{c}") for c in columns if c != "id"])
            met = pull.join(near, pull["src"] == near["n_id"])
            got = met.select("dst", *[c.alias(n) for n, c in program.gather.items()]).groupBy("dst").agg(*[f(n).alias(n) for n, f in program.total.items()])
            mine = turn.withColumnRenamed("id", "_t").join(got, F.col("_t") == F.col("dst"), "left").drop("dst")
            new = state.join(side(mine, n_turn), state["id"] == F.col("_t"), "left")
            ran = F.col("_t").isNotNull()
            new = new.select("id", *[F.when(ran, program.apply.get(c, F.col(c))).otherwise(F.col(c)).alias(c) for c in columns if c != "id"], *[F.col(c).alias(f"o_{c}") for c in columns if c != "id"], ran.alias("_ran"))
            new = new.withColumn("_moved", F.col("_ran") & F.coalesce(program.moved, F.lit(False)))
            last, state = state, materialise(new.select(*columns, "_ran", "_moved"), f"gas{step + 1}")
            far = state.where("_moved").select(F.col("id").alias("_m"))
            n_far = far.count()
            msgs = copies.join(side(turn, n_turn), "id").agg(F.coalesce(F.sum(2 * (F.col("n") - 1)), F.lit(0))).first()[0]
            woken = arcs.join(side(far, n_far), arcs["src"] == F.col("_m")).select(F.col("dst").alias("id"))
            rest = woken if blocks == 1 else due.where(block != step % blocks).union(woken)
            old, due = due, materialise(rest.distinct(), f"due{step + 1}")
            n_due = due.count()
            release(last)
            release(old)
            keep = state._scratch
            state = state.select(*columns)
            state._scratch = keep
            log.append({"step": step, "updates": n_turn, "moved": n_far, "msgs": msgs, "ms": 1000 * (time.perf_counter() - began)})
        return JobResult(state, log, "max_steps")
    finally:
        arcs.unpersist()


def ranks(graph: Graph, exact: bool = True, eps: float = 0.0, damping: float = 0.85) -> GasProgram:
    """Random-walk ranks, in integers (see ``algo.ranking``) or as numbers that move by more than ``eps``."""
    from vertexspark.algo.ranking import BASE, SHARE, UNIT

    def init(v: DataFrame) -> DataFrame:
        deg = graph.arcs.groupBy("src").agg(F.count("*").alias("deg"))
        one = F.lit(UNIT).cast("long") if exact else F.lit(1.0)
        return v.join(deg, v["id"] == deg["src"], "left").select("id", one.alias("rank"), F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))

    if exact:
        new = (F.lit(BASE) + F.expr(f"({SHARE} * coalesce(m, 0)) div 100")).cast("long")
        return GasProgram(init, {"m": F.expr("n_rank div n_deg")}, {"m": F.sum}, {"rank": new}, F.col("rank") != F.col("o_rank"))
    new = F.lit(1 - damping) + damping * F.coalesce(F.col("m"), F.lit(0.0))
    return GasProgram(init, {"m": F.col("n_rank") / F.col("n_deg")}, {"m": F.sum}, {"rank": new}, F.abs(F.col("rank") - F.col("o_rank")) > eps)


def least(value: str, init: Callable[[DataFrame], DataFrame], along: Column) -> GasProgram:
    """The fixpoint of a minimum: ``along`` is what comes along an arc."""
    better = F.col("m").isNotNull() & (F.col(value).isNull() | (F.col("m") < F.col(value)))
    moved = F.col(value).isNotNull() & (F.col(f"o_{value}").isNull() | (F.col(value) < F.col(f"o_{value}")))
    return GasProgram(init, {"m": along}, {"m": F.min}, {value: F.when(better, F.col("m")).otherwise(F.col(value))}, moved)


def hashmin(graph: Graph, **options) -> JobResult:
    """(id, cc): smallest id of each component."""
    return gas_run(graph, least("cc", lambda v: v.select("id", F.col("id").alias("cc")), F.col("n_cc")), **options)


def sssp(graph: Graph, source: int, **options) -> JobResult:
    """(id, dist) from ``source``; first the source's neighbours are scheduled."""
    graph = graph.settled()
    weight = F.col("w") if graph.weighted else F.lit(1)
    init = lambda v: v.select("id", F.when(F.col("id") == source, F.lit(0)).cast("long").alias("dist"))
    start = graph.arcs.where(F.col("src") == source).select(F.col("dst").alias("id"))
    return gas_run(graph, least("dist", init, F.col("n_dist") + weight), start=start, **options)


def pagerank(graph: Graph, exact: bool = True, eps: float = 0.0, **options) -> JobResult:
    graph = graph.settled()
    return gas_run(graph, ranks(graph, exact, eps), **options)


def greedy_coloring(graph: Graph, **options) -> JobResult:
    """(id, color): the least colour that no neighbour has, for a vertex that clashes with one of smaller id."""
    used = F.sequence(F.lit(0), F.size("used"))
    clash = F.array_contains(F.col("low"), F.col("color"))
    new = F.when(F.coalesce(clash, F.lit(False)), F.array_min(F.array_except(used, F.col("used"))).cast("int")).otherwise(F.col("color"))
    gather = {"used": F.col("n_color"), "low": F.when(F.col("src") < F.col("dst"), F.col("n_color"))}
    program = GasProgram(lambda v: v.select("id", F.lit(0).cast("int").alias("color")), gather, {"used": F.collect_set, "low": F.collect_set}, {"color": new}, F.col("color") != F.col("o_color"))
    return gas_run(graph, program, **options)
