"""Random-walk ranks: synchronous, to a tolerance, in integers, selective and block-asynchronous."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.superstep import Account, Combiner, JobResult, Mirror, VertexProgram, place, run
from vertexspark.model.graph import Graph

UNIT = 1_000_000_000
BASE, SHARE = 150_000_000, 85  # of the integer variant


def _with_degree(graph: Graph, value) -> DataFrame:
    deg = graph.arcs.groupBy("src").agg(F.count("*").alias("deg"))
    v = graph.vertices
    return v.join(deg, v["id"] == deg["src"], "left").select("id", value.alias("rank"), F.coalesce("deg", F.lit(0)).cast("long").alias("deg"), F.lit(True).alias("active"))


def program(graph: Graph, damping: float = 0.85, tol: float | None = None, exact: bool = False) -> VertexProgram:
    """Every vertex starts at 1 and is 1 - d plus d times what it receives; sinks send nothing."""
    if exact:
        new = (F.lit(BASE) + F.expr(f"({SHARE} * coalesce(m, 0)) div 100")).cast("long")
        message = lambda step, known: {"m": F.expr("rank div deg")}
        start = F.lit(UNIT).cast("long")
    else:
        new = F.lit(1 - damping) + F.lit(damping) * F.coalesce(F.col("m"), F.lit(0.0))
        message = lambda step, known: {"m": F.col("rank") / F.col("deg")}
        start = F.lit(1.0)
    fields = {"rank": new, "active": F.lit(True)}
    if tol is None:
        return VertexProgram(lambda v: _with_degree(graph, start), message, Combiner({"m": F.sum}), lambda step, known: fields, by_message=False)
    fields = {"rank": new, "gap": F.abs(new - F.col("rank")), "active": F.lit(True)}
    master = lambda step, seen: None if (seen["gap"] or 0) <= tol else {}
    return VertexProgram(lambda v: _with_degree(graph, start).withColumn("gap", F.lit(0.0)), message, Combiner({"m": F.sum}), lambda step, known: fields, {"gap": F.max("gap")}, master)


def pagerank(graph: Graph, steps: int = 10, damping: float = 0.85, tol: float | None = None, exact: bool = False, combine: str = "partial", mirror: Mirror | None = None, account: Account | None = None) -> JobResult:
    graph = graph.settled()
    return run(graph, program(graph, damping, tol, exact), steps, combine, mirror, account)


def pagerank_scheduled(graph: Graph, eps: float = 0.01, damping: float = 0.85, blocks: int = 1, max_sweeps: int = 200) -> JobResult:
    """Only vertices with a changed in-neighbour recompute; with several blocks, later ones see earlier results.

    A vertex wakes its out-neighbours when its rank moved by more than ``eps``.
    """
    graph = graph.settled()
    out = _with_degree(graph, F.lit(1.0)).withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    state = materialise(out, "async")
    into = place(graph.transposed().arcs)  # src: the vertex that gathers, dst: its in-neighbour
    log, updates = [], 0
    try:
        for sweep in range(max_sweeps):
            moved = 0
            for b in range(blocks):
                turn = state.where((F.col("block") == b) & F.col("active")).select("id")
                pull = into.join(turn, into["src"] == turn["id"], "leftsemi")
                value = state.select(F.col("id").alias("_n"), (F.col("rank") / F.col("deg")).alias("share"))
                total = pull.join(value, pull["dst"] == value["_n"]).groupBy("src").agg(F.sum("share").alias("m"))
                new = F.lit(1 - damping) + damping * F.coalesce(F.col("m"), F.lit(0.0))
                mine = (F.col("block") == b) & F.col("active")
                nxt = state.join(total, state["id"] == total["src"], "left").drop("src").withColumn("fresh", F.when(mine, new).otherwise(F.col("rank")))
                nxt = nxt.withColumn("far", mine & (F.abs(F.col("fresh") - F.col("rank")) > eps)).withColumn("active", F.col("active") & ~mine)
                nxt = materialise(nxt.select("id", F.col("fresh").alias("rank"), "deg", "active", "block", "far", mine.alias("ran")), f"async{sweep}_{b}")
                release(state)
                n_far, n_ran = nxt.agg(F.count_if("far"), F.count_if("ran")).first()
                updates += n_ran
                far = nxt.where("far").select(F.col("id").alias("_f"))
                woken = into.join(far, into["dst"] == far["_f"], "leftsemi").select(F.col("src").alias("_w")).distinct()
                state = materialise(nxt.join(woken, nxt["id"] == woken["_w"], "left").select("id", "rank", "deg", (F.col("active") | F.col("_w").isNotNull()).alias("active"), "block"), f"woken{sweep}_{b}")
                release(nxt)
                moved += n_far
            log.append({"step": sweep, "moved": moved, "updates": updates})
            if not state.where("active").limit(1).count():
                return JobResult(state, log, "halted")
        return JobResult(state, log, "max_steps")
    finally:
        into.unpersist()
