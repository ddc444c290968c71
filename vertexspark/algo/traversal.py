"""Shortest paths, breadth-first levels, label flooding and the pivot shortcut."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertexspark.algo.star_components import SERIAL_EDGES, labels, star_components
from vertexspark.core.lineage import materialise, release
from vertexspark.core.superstep import Account, Combiner, JobResult, Mirror, VertexProgram, place, run
from vertexspark.functions.mixer import P, mix
from vertexspark.model.graph import Graph


def sssp(graph: Graph, source: int, combine: str = "partial", mirror: Mirror | None = None, account: Account | None = None) -> JobResult:
    """Distance from ``source`` and a predecessor; null where there is no path."""
    far = F.lit(None).cast("long")
    start = lambda v: v.select("id", F.when(F.col("id") == source, F.lit(0)).otherwise(far).cast("long").alias("dist"), far.alias("prev"), (F.col("id") == source).alias("active"))
    better = F.col("m").isNotNull() & (F.col("dist").isNull() | (F.col("m") < F.col("dist")))
    fields = {"dist": F.when(better, F.col("m")).otherwise(F.col("dist")), "prev": F.when(better, F.col("via")).otherwise(F.col("prev")), "active": better}
    weight = F.col("w") if graph.weighted else F.lit(1)
    combiner = Combiner({"m": F.min, "via": lambda c: F.min_by(c, F.struct("m", c))})  # ties to the smaller id
    return run(graph, VertexProgram(start, lambda s, k: {"m": F.col("dist") + weight, "via": F.col("id")}, combiner, lambda s, k: fields, needs=frozenset({"edge_values"})), combine=combine, mirror=mirror, account=account)


def canonical_tree(graph: Graph, dist: DataFrame, source: int) -> DataFrame:
    """For each reached vertex the smallest in-neighbour that lies on a shortest path."""
    a, b = dist.select(F.col("id").alias("src"), F.col("dist").alias("ds")), dist.select(F.col("id").alias("dst"), F.col("dist").alias("dd"))
    tight = graph.arcs.join(a, "src").join(b, "dst").where(F.col("ds") + (F.col("w") if graph.weighted else F.lit(1)) == F.col("dd"))
    best = tight.where(F.col("dst") != source).groupBy("dst").agg(F.min("src").alias("prev"))
    return dist.join(best, dist["id"] == best["dst"], "left").select("id", "dist", best["prev"])


def path(tree: DataFrame, target: int) -> DataFrame:
    """(hop, id) from ``target`` back to the source, by a recursive query."""
    tree.createOrReplaceTempView("_tree")
    return tree.sparkSession.sql(f"WITH RECURSIVE p(hop, id) AS (SELECT 0, CAST({target} AS BIGINT) UNION ALL SELECT p.hop + 1, t.prev FROM p JOIN _tree t ON t.id = p.id WHERE t.prev IS NOT NULL) SELECT hop, id FROM p")


def bfs(graph: Graph, source: int, combine: str = "partial", mirror: Mirror | None = None, account: Account | None = None) -> JobResult:
    """Hops from ``source``; null where there is no path."""
    start = lambda v: v.select("id", F.when(F.col("id") == source, F.lit(0)).cast("long").alias("level"), (F.col("id") == source).alias("active"))
    new = F.col("level").isNull() & F.col("m").isNotNull()
    fields = {"level": F.coalesce("level", "m"), "active": new}
    return run(graph, VertexProgram(start, lambda s, k: {"m": F.col("level") + 1}, Combiner({"m": F.min}), lambda s, k: fields), combine=combine, mirror=mirror, account=account)


def hashmin(graph: Graph, combine: str = "partial", mirror: Mirror | None = None, frontier: bool = True, account: Account | None = None, max_steps: int = 10_000, start: DataFrame | None = None) -> JobResult:
    """Smallest id of each component by flooding; without a frontier every vertex always sends.

    ``start``: the state of a stopped run (id, cc, active) to go on from.
    """
    given = start
    start = lambda v: given if given is not None else v.select("id", F.col("id").alias("cc"), F.lit(True).alias("active"))
    less = F.coalesce(F.col("m") < F.col("cc"), F.lit(False))
    fields = {"cc": F.least("cc", "m"), "active": less}
    master = None if frontier else (lambda step, seen: None if not seen["active"] else {})
    return run(graph, VertexProgram(start, lambda s, k: {"m": F.col("cc")}, Combiner({"m": F.min}), lambda s, k: fields, master=master, always=not frontier), max_steps, combine, mirror, account)


def relax_blocks(graph: Graph, start: DataFrame, value: str, step, blocks: int = 4, max_sweeps: int = 2000) -> JobResult:
    """Block-asynchronous fixpoint of a minimum: blocks pull in turn and see what earlier blocks committed.

    ``start``: id and the value; ``step``: the value that comes along an arc.
    """
    into = place(graph.settled().transposed().arcs)
    state = materialise(start.select("id", value, F.lit(True).alias("fresh"), F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("block")), "blocks")
    log, quiet, k = [], 0, 0
    try:
        while quiet < blocks and k < max_sweeps * blocks:
            b = k % blocks
            # what changed since this block's last turn is still marked for it
            sent = state.where(F.col(value).isNotNull()).select(F.col("id").alias("_n"), F.col(value).alias("_v"))
            mine = state.where(F.col("block") == b).select("id")
            got = into.join(mine, into["src"] == mine["id"], "leftsemi").join(sent, F.col("dst") == F.col("_n")).groupBy("src").agg(F.min(step(F.col("_v"))).alias("m"))
            new = state.join(got, state["id"] == got["src"], "left")
            less = F.col("m").isNotNull() & (F.col(value).isNull() | (F.col("m") < F.col(value)))
            last = state
            state = materialise(new.select("id", F.when(less, F.col("m")).otherwise(F.col(value)).alias(value), less.alias("fresh"), "block"), f"block{k}")
            release(last)
            moved = state.where("fresh").count()
            log.append({"step": k, "updates": moved})
            quiet = 0 if moved else quiet + 1
            k += 1
        return JobResult(state, log, "halted" if quiet >= blocks else "max_steps")
    finally:
        into.unpersist()


def hashmin_async(graph: Graph, blocks: int = 4) -> JobResult:
    graph = graph.settled()
    return relax_blocks(graph, graph.vertices.select("id", F.col("id").alias("cc")), "cc", lambda v: v, blocks)


def sssp_async(graph: Graph, source: int, blocks: int = 4) -> JobResult:
    graph = graph.settled()
    start = graph.vertices.select("id", F.when(F.col("id") == source, F.lit(0)).cast("long").alias("dist"))
    weight = F.col("w") if graph.weighted else F.lit(1)
    return relax_blocks(graph, start, "dist", lambda v: v + weight, blocks)


BLOCK_ARCS = 1_000_000  # of a block on average; a task holds a slice of them


def collapsed(arcs: DataFrame, blocks: int) -> DataFrame:
    """(src, dst): the arcs of every block as stars around the smallest vertices that the block connects."""

    def stars(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros((2, 0), np.int64)
        for b in batches:  # what is held are the stars of the slices read so far
            held = np.concatenate([held, np.array([b.column("src").to_numpy(), b.column("dst").to_numpy()])], axis=1)
            ids, least = labels(held[0], held[1])
            held = np.array([ids, least])[:, ids != least]
        yield pa.RecordBatch.from_arrays([pa.array(held[0]), pa.array(held[1])], names=["src", "dst"])

    # neighbouring keys share a block, so that local structure is settled inside
    block = F.pmod(F.shiftright(F.least("src", "dst"), 10), F.lit(blocks))
    return arcs.select("src", "dst", block.alias("block")).groupBy("block").applyInArrow(stars, "src long, dst long")


def block_components(graph: Graph, blocks: int | None = None) -> DataFrame:
    """Components with blocks of arcs as units.

    In a round every block replaces its arcs by stars; blocks are dealt anew, as the
    stars' centres are other vertices, until no arc changes.  What is left is contracted.
    """
    graph = graph.settled()
    arcs = graph.arcs.where("src < dst").select("src", "dst")
    n = arcs.count()
    for k in range(3):
        now = materialise(collapsed(arcs, blocks or max(8, n // BLOCK_ARCS)), f"collapsed{k}")
        less = now.count()
        release(arcs)
        arcs, done = now, less == n
        n = less
        if done or n < SERIAL_EDGES:
            break
    found = star_components(arcs, serial_below=SERIAL_EDGES)
    v = graph.vertices
    return v.join(found.withColumnRenamed("id", "_i"), v["id"] == F.col("_i"), "left").select("id", F.coalesce("cc", "id").alias("cc"))


PIVOT_SAMPLE = 1000


def sampled_pivot(graph: Graph, sample: int = PIVOT_SAMPLE, seed: int = 1) -> int:
    """The vertex of most arcs among about ``sample`` vertices drawn by hash, ties to the smallest id."""
    n = graph.vertices.count()
    drawn = graph.vertices.where(mix(F.col("id"), seed) < int(P * min(1.0, sample / max(n, 1))))
    deg = graph.arcs.join(F.broadcast(drawn), graph.arcs["src"] == drawn["id"], "leftsemi").groupBy("src").count()
    best = deg.orderBy(F.desc("count"), "src").first()
    return best["src"] if best else graph.vertices.agg(F.min("id")).first()[0]


def single_pivot(graph: Graph, pivot: int | None = None) -> DataFrame:
    """Components: first the one of a pivot, drawn from a sample, by breadth-first search, then the rest by flooding."""
    graph = graph.settled()
    if pivot is None:
        pivot = sampled_pivot(graph)
    reached = materialise(bfs(graph, pivot).state.where("level IS NOT NULL").select("id"), "reached")
    least = reached.agg(F.min("id")).first()[0]
    rest = graph.arcs.join(reached, graph.arcs["src"] == reached["id"], "leftanti")
    others = graph.vertices.join(reached, "id", "leftanti")
    tail = hashmin(Graph(rest, vertices_=others)).state.select("id", "cc")
    return reached.select("id", F.lit(least).cast("long").alias("cc")).union(tail)
