"""Blocks of vertices as units of computation.

A block holds its vertices and the arcs that end in them.  In a round every block that
got a better value from outside runs its kernel until nothing changes inside, whatever the
number of hops; only values of arcs between blocks travel between rounds.  Rounds thus
grow with the hops between blocks, not with the diameter.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from vertexspark.algo.star_components import labels
from vertexspark.core.lineage import materialise, release
from vertexspark.core.superstep import JobResult
from vertexspark.model.graph import Graph

NONE = np.iinfo(np.int64).max
BLOCK_ARCS = 500_000  # of a block on average
#: A kernel gets values, and local arcs as (from, to, weight), and returns the values at its fixpoint.
Kernel = Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], np.ndarray]


def relax(values: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Least of a vertex's value and those along its arcs plus their weights."""
    while True:
        known = values[src] != NONE
        before = values.copy()
        np.minimum.at(values, dst[known], values[src[known]] + w[known])
        if np.array_equal(before, values):
            return values


def unite(values: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> np.ndarray:
    """The same for arcs without weight in both directions: the least value of each local component, by hooking instead of hop by hop."""
    at, root = labels(src, dst)
    of = np.arange(len(values))
    of[at] = root
    least = values.copy()
    np.minimum.at(least, of, values)
    return least[of]


def ranges(graph: Graph, blocks: int) -> Callable[[str], Column]:
    """Blocks of neighbouring ids, of about equal numbers of vertices and arcs: as few arcs as
    there may be lie between blocks where neighbours have close keys, whatever the number of keys.
    """
    rows = graph.vertices.select("id").union(graph.arcs.select("dst"))
    error = max(1e-5, 0.1 / blocks)
    bounds = np.unique(np.array(rows.approxQuantile("id", [k / blocks for k in range(1, blocks)], error), dtype=np.int64))

    @F.arrow_udf("long")
    def block(ids: pa.Array) -> pa.Array:
        return pa.array(np.searchsorted(bounds, ids.to_numpy(zero_copy_only=False), side="right"), pa.int64())

    return lambda c: block(F.col(c))


def block_run(graph: Graph, init: DataFrame, kernel: Kernel = relax, weight: Column | None = None, of: Callable[[str], Column] | None = None, blocks: int | None = None, max_rounds: int = 10_000) -> JobResult:
    """(id, value) at the fixpoint of a minimum; ``init``: id, value (null for none).

    ``of``: gives the block of the id in a column, ranges of ids by default; their number, ``blocks`` at least, grows with the arcs.
    """
    graph = graph.settled()
    of = of or ranges(graph, max(blocks or 4, graph.arcs.count() // BLOCK_ARCS))
    w = weight if weight is not None else F.lit(0)
    arcs = materialise(graph.arcs.select("src", "dst", w.cast("long").alias("w"), of("src").alias("a"), of("dst").alias("b")), "dealt")
    inner = materialise(arcs.where("a = b").select(F.col("b").alias("block"), "src", "dst", "w"), "inner")
    outer = materialise(arcs.where("a <> b").select("src", "dst", "w"), "outer")
    release(arcs)
    state = materialise(init.select("id", "value", of("id").alias("block"), F.lit(True).alias("moved")), "blocks0")
    log: list[dict] = []

    def run(key: tuple, table: pa.Table) -> pa.Table:
        kind = table.column("kind").to_numpy()
        src, dst, x = (table.column(c).to_numpy() for c in ("src", "dst", "x"))
        own = kind == 0
        ids = src[own]
        by = np.argsort(ids)
        ids = ids[by]
        old = x[own][by]
        values = old.copy()
        came = kind == 2  # a value from outside
        np.minimum.at(values, np.searchsorted(ids, dst[came]), x[came])
        local = kind == 1
        values = kernel(values, np.searchsorted(ids, src[local]), np.searchsorted(ids, dst[local]), x[local])
        return pa.table({"id": pa.array(ids), "value": pa.array(np.where(values == NONE, 0, values), pa.int64(), mask=values == NONE), "block": pa.array([key[0].as_py()] * len(ids), pa.int64()), "moved": pa.array(values < old)})

    lit = lambda v: F.lit(v).cast("long")
    for k in range(max_rounds):
        began = time.perf_counter()
        moved = state.where("moved AND value IS NOT NULL").select(F.col("id").alias("_m"), "value")
        sent = outer.join(moved, outer["src"] == moved["_m"]).groupBy("dst").agg(F.min(F.col("value") + F.col("w")).alias("x"))
        # the first round runs all blocks, later ones those that a better value reached
        came = materialise(sent.join(state.select("id", "block", F.col("value").alias("old")), sent["dst"] == F.col("id")).where("old IS NULL OR x < old").select("block", "dst", "x"), f"came{k}")
        n = came.count()
        if k and not n:
            return JobResult(state.select("id", "value"), log, "halted")
        due = came.select("block").distinct()
        live = state if not k else state.join(due, "block", "leftsemi")
        near = inner if not k else inner.join(due, "block", "leftsemi")
        rows = live.select("block", lit(0).alias("kind"), F.col("id").alias("src"), lit(0).alias("dst"), F.coalesce("value", lit(int(NONE))).alias("x"))
        rows = rows.union(near.select("block", lit(1), "src", "dst", "w")).union(came.select("block", lit(2), lit(0), "dst", "x"))
        done = rows.groupBy("block").applyInArrow(run, "id long, value long, block long, moved boolean")
        if k:
            done = done.union(state.join(due, "block", "leftanti").select("id", "value", "block", F.lit(False)))
        else:  # what stood at the start is news to other blocks
            done = done.withColumn("moved", F.lit(True))
        last, state = state, materialise(done, f"blocks{k + 1}")
        release(last)
        release(came)
        log.append({"step": k, "msgs": n, "updates": state.where("moved").count(), "ms": 1000 * (time.perf_counter() - began)})
    return JobResult(state.select("id", "value"), log, "max_steps")


def sssp(graph: Graph, source: int, **options) -> JobResult:
    graph = graph.settled()
    start = graph.vertices.select("id", F.when(F.col("id") == source, F.lit(0)).cast("long").alias("value"))
    return block_run(graph, start, weight=F.col("w") if graph.weighted else F.lit(1), **options)


def components(graph: Graph, **options) -> JobResult:
    graph = graph.settled()
    kernel = {} if graph.directed else {"kernel": unite}
    return block_run(graph, graph.vertices.select("id", F.col("id").alias("value")), **(kernel | options))
