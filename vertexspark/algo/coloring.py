"""Graph colouring: rounds of independent sets on a shrinking graph, and greedy repair."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.superstep import JobResult
from vertexspark.functions.mixer import P, mix, mix_int
from vertexspark.model.graph import Graph


def by_independent_sets(graph: Graph, seed: int = 1, maximal: bool = True, clean: str = "eager", serial_below: int = 0, max_rounds: int = 1_000_000) -> JobResult:
    """(id, color).  A vertex of d live neighbours stands for the set with probability 1/(2d); of two
    adjacent ones the smaller id wins.  ``maximal``: a colour is used until no vertex can take it.
    ``clean``: coloured vertices leave the arcs at once, or (``on_demand``) are skipped when met.
    ``serial_below``: live arcs that are fewer are finished in one task with the same draws.
    """
    arcs = materialise(graph.arcs.select("src", "dst"), "arcs")
    state = materialise(graph.vertices.select("id", F.lit(None).cast("int").alias("color"), F.lit(False).alias("barred")), "colors")
    color, log = 0, []
    for k in range(max_rounds):
        free = state.where("color IS NULL")
        can = free.where("NOT barred").select("id")
        if clean == "on_demand":
            live = arcs.join(free.select(F.col("id").alias("src")), "src", "leftsemi").join(free.select(F.col("id").alias("dst")), "dst", "leftsemi")
        else:
            live = arcs
        n_free, n_can = free.count(), can.count()
        if not n_free:
            return JobResult(state.select("id", "color"), log, "halted")
        if not n_can:  # the set is maximal: next colour
            state = state.withColumn("barred", F.lit(False))
            color += 1
            continue
        n_live = live.count() if serial_below else None
        if serial_below and n_live < serial_below:
            done = _serial(state, live, color, k, seed, maximal)
            log.append({"step": k, "serial": n_live})
            return JobResult(materialise(done, "serial"), log, "halted")
        open_ = live.join(can.select(F.col("id").alias("src")), "src", "leftsemi").join(can.select(F.col("id").alias("dst")), "dst", "leftsemi")
        deg = open_.groupBy("src").agg(F.count("*").alias("d"))
        drawn = can.join(deg, can["id"] == deg["src"], "left").where(F.col("d").isNull() | (2 * F.col("d") * mix(F.col("id"), seed * 7919 + k) < P)).select("id")
        drawn = materialise(drawn, f"drawn{k}")
        beaten = open_.join(drawn.select(F.col("id").alias("src")), "src", "leftsemi").join(drawn.select(F.col("id").alias("dst")), "dst", "leftsemi").where("dst < src").select(F.col("src").alias("id")).distinct()
        won = materialise(drawn.join(beaten, "id", "leftanti"), f"won{k}")
        near = live.join(won.select(F.col("id").alias("src")), "src", "leftsemi").select(F.col("dst").alias("n")).distinct()
        last = state
        nxt = state.join(won.select(F.col("id").alias("w")), state["id"] == F.col("w"), "left").join(near, state["id"] == near["n"], "left")
        state = materialise(nxt.select("id", F.when(F.col("w").isNotNull(), F.lit(color)).otherwise(F.col("color")).cast("int").alias("color"), (F.col("barred") | F.col("n").isNotNull()).alias("barred")), f"colors{k}")
        release(last)
        release(drawn)
        if clean == "eager":
            older = arcs
            arcs = materialise(arcs.join(won.select(F.col("id").alias("src")), "src", "leftanti").join(won.select(F.col("id").alias("dst")), "dst", "leftanti"), f"arcs{k}")
            release(older)
        log.append({"step": k, "color": color, "free": n_free, "won": won.count(), "arcs": n_live if serial_below else None})
        if not maximal:
            state = state.withColumn("barred", F.lit(False))
            color += 1
    return JobResult(state.select("id", "color"), log, "max_rounds")


def _serial(state: DataFrame, live: DataFrame, color: int, k: int, seed: int, maximal: bool) -> DataFrame:
    """Finish in one task; the arcs are bounded by the caller."""
    free = state.where("color IS NULL")
    rest = free.select(F.col("id").alias("src"), F.lit(None).cast("long").alias("dst"), "barred").union(live.select("src", "dst", F.lit(False)))

    def finish(batches, color=color, k=k):
        import pyarrow as pa

        barred, near = set(), {}
        for x in batches:
            for a, b, bar in zip(x.column(0).to_pylist(), x.column(1).to_pylist(), x.column(2).to_pylist(), strict=True):
                near.setdefault(a, set())
                if b is None:
                    if bar:
                        barred.add(a)
                else:
                    near[a].add(b)
        colors: dict[int, int] = {}
        while near:
            can = [v for v in near if v not in barred]
            if not can:
                barred.clear()
                color += 1
                k += 1
                continue
            drawn = set()
            for v in can:
                d = sum(u not in barred for u in near[v])
                if not d or 2 * d * mix_int(v, seed * 7919 + k) < P:
                    drawn.add(v)
            won = [v for v in drawn if not any(u < v and u in drawn for u in near[v])]
            for v in won:
                colors[v] = color
                for u in near[v]:
                    near[u].discard(v)
                    barred.add(u)
            for v in won:
                del near[v]
            k += 1
            if not maximal:
                barred.clear()
                color += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(colors), pa.int64()), pa.array(list(colors.values()), pa.int32())], names=["id", "color"])

    tail = rest.coalesce(1).mapInArrow(finish, "id long, color int")
    return state.where("color IS NOT NULL").select("id", "color").union(tail)


def greedy(graph: Graph, blocks: int = 2, max_sweeps: int = 200) -> JobResult:
    """Least colour that no neighbour has, for the ends of conflicting arcs, until there are none.

    Only the larger id of a conflict moves, so that two ends never swap.
    """
    arcs = materialise(graph.arcs.select("src", "dst"), "arcs")
    state = materialise(graph.vertices.select("id", F.lit(0).cast("int").alias("color"), F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("block")), "greedy")
    log, quiet, k = [], 0, 0
    while quiet < blocks and k < max_sweeps * blocks:
        b = k % blocks
        own, other = state.select(F.col("id").alias("src"), F.col("color").alias("cs"), "block"), state.select(F.col("id").alias("dst"), F.col("color").alias("cd"))
        met = arcs.join(own.where(F.col("block") == b), "src").join(other, "dst")
        clash = met.where("cs = cd AND dst < src").select("src").distinct()
        # the colours of a vertex's neighbours are at most its degree + 1 that matter
        used = met.join(clash, "src", "leftsemi").groupBy("src").agg(F.collect_set("cd").alias("u"))
        least = used.select("src", F.array_min(F.array_except(F.sequence(F.lit(0), F.size("u")), "u")).cast("int").alias("new"))
        state = materialise(state.join(least, state["id"] == least["src"], "left").select("id", F.coalesce("new", "color").alias("color"), "block", F.col("new").isNotNull().alias("moved")), f"greedy{k}")
        moved = state.where("moved").count()
        state = state.drop("moved")
        log.append({"step": k, "updates": moved})
        quiet = 0 if moved else quiet + 1
        k += 1
    return JobResult(state.select("id", "color"), log, "halted" if quiet >= blocks else "max_steps")


def conflicts(graph: Graph, colors: DataFrame) -> DataFrame:
    a = colors.select(F.col("id").alias("src"), F.col("color").alias("a"))
    b = colors.select(F.col("id").alias("dst"), F.col("color").alias("b"))
    return graph.arcs.join(a, "src").join(b, "dst").where("a = b OR a IS NULL OR b IS NULL")
