"""Neighbourhood function: how many pairs are within h hops, exactly and by sketches.

Plots go on until N(h) <= (1 + eps) N(h-1).  Where ``max_h`` is given, the first
``max_h`` hops are wanted and the plot may end earlier than it levels out; without
it, ``BOUND`` hops without an end are an error.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.superstep import place
from vertexspark.functions.mixer import mix
from vertexspark.model.graph import Graph

PHI = 0.77351  # bias of the bit-pattern estimate
BOUND = 100_000  # hops


def _hops(max_h: int | None) -> Iterator[int]:
    yield from range(1, (BOUND if max_h is None else max_h) + 1)
    if max_h is None:
        raise RuntimeError(f"the neighbourhood function still grows after {BOUND} hops")


def exact(graph: Graph, eps: float = 0.0, max_h: int | None = None) -> DataFrame:
    """(h, pairs); only pairs found in the last hop are extended.  For small graphs."""
    graph = graph.settled()
    arcs = place(graph.arcs.select("src", "dst"))
    try:
        seen = materialise(graph.vertices.select(F.col("id").alias("v"), F.col("id").alias("u")), "pairs0")
        last, rows = seen, [(0, seen.count())]
        for h in _hops(max_h):
            new = last.join(arcs, last["u"] == arcs["src"]).select("v", F.col("dst").alias("u")).distinct().join(seen, ["v", "u"], "leftanti")
            last = materialise(new, f"new{h}")
            rows.append((h, rows[-1][1] + last.count()))
            if rows[-1][1] <= (1 + eps) * rows[-2][1]:
                break
            seen = materialise(seen.union(last), f"pairs{h}")
        return graph.arcs.sparkSession.createDataFrame(rows, "h int, pairs long")
    finally:
        arcs.unpersist()


def _bit(k: int, bits: int, seed: int) -> Column:
    """One bit at the number of trailing zeros of a draw."""
    x = mix(F.col("id"), seed + k) + F.lit(1 << (bits - 1))
    low = x.bitwiseAND(-x)
    return F.least(low, F.lit(1 << (bits - 1))).cast("long")


def _masks(graph: Graph, k: int, bits: int, seed: int) -> Iterator[DataFrame]:
    """State (id, m0 .. m(k-1)) after 0, 1, 2, ... hops, without end."""
    into = place(graph.settled().transposed().arcs.select("src", "dst"))
    names = [f"m{i}" for i in range(k)]
    try:
        state, h = materialise(graph.vertices.select("id", *[_bit(i, bits, seed).alias(n) for i, n in enumerate(names)]), "masks0"), 0
        while True:
            yield state
            h += 1
            sent = into.join(state, into["src"] == state["id"]).select("dst", *names)
            got = sent.groupBy("dst").agg(*[F.bit_or(n).alias(f"g{n}") for n in names])
            new = state.join(got, state["id"] == got["dst"], "left").select("id", *[F.col(n).bitwiseOR(F.coalesce(f"g{n}", F.lit(0))).alias(n) for n in names])
            state = materialise(new, f"masks{h}")
    finally:
        into.unpersist()


def bit_masks(graph: Graph, k: int = 8, bits: int = 30, seed: int = 3, max_h: int = 6) -> list[DataFrame]:
    """State (id, m0 .. m(k-1)) after each of the first ``max_h`` hops: masks merged by OR along arcs."""
    states = _masks(graph, k, bits, seed)
    try:
        return list(islice(states, max_h + 1))
    finally:
        states.close()


def fm(graph: Graph, k: int = 8, bits: int = 30, seed: int = 3, max_h: int | None = None, eps: float = 0.0) -> DataFrame:
    """(h, est) by bit masks.  With eps 0 until no mask changes: the estimate may pause before."""
    states = _masks(graph, k, bits, seed)
    count = F.sum(sum((F.bit_count(f"m{i}") for i in range(k)), F.lit(0)))

    def measured(state: DataFrame) -> tuple[float, int]:
        row = state.agg(_estimate(k), count.alias("set")).first()
        return float(row["est"] or 0), int(row["set"] or 0)

    try:
        before, set_before = measured(next(states))
        rows = [(0, before)]
        for h in _hops(max_h):
            est, set_now = measured(next(states))
            rows.append((h, est))
            if set_now == set_before or (eps > 0 and est <= (1 + eps) * before):
                break
            before, set_before = est, set_now
        return graph.arcs.sparkSession.createDataFrame(rows, "h int, est double")
    finally:
        states.close()


def _estimate(k: int) -> Column:
    """From the mean position of the lowest zero of the masks."""
    zero = [F.bit_count((F.col(f"m{i}") + 1).bitwiseAND(-(F.col(f"m{i}") + 1)) - 1) for i in range(k)]
    total = zero[0]
    for z in zero[1:]:
        total = total + z
    return F.sum(F.pow(F.lit(2.0), total / k) / PHI).alias("est")


def estimates(states: list[DataFrame], k: int = 8, bits: int = 30) -> DataFrame:
    """(h, est) from the mean position of the lowest zero of the masks."""
    out = None
    for h, s in enumerate(states):
        one = s.agg(_estimate(k)).select(F.lit(h).alias("h"), "est")
        out = one if out is None else out.union(one)
    return out


def hll(graph: Graph, lg_k: int = 10, max_h: int | None = None, eps: float = 0.001) -> DataFrame:
    """(h, est) with HyperLogLog sketches merged along arcs."""
    into = place(graph.settled().transposed().arcs.select("src", "dst"))
    try:
        state = materialise(graph.vertices.groupBy("id").agg(F.hll_sketch_agg("id", F.lit(lg_k)).alias("s")), "hll0")
        rows = [(0, float(state.agg(F.sum(F.hll_sketch_estimate("s"))).first()[0] or 0))]
        for h in _hops(max_h):
            sent = into.join(state, into["src"] == state["id"]).select(F.col("dst").alias("id"), "s").union(state.select("id", "s"))
            last = state
            state = materialise(sent.groupBy("id").agg(F.hll_union_agg("s").alias("s")), f"hll{h}")
            release(last)
            rows.append((h, float(state.agg(F.sum(F.hll_sketch_estimate("s"))).first()[0] or 0)))
            if rows[-1][1] <= (1 + eps) * rows[-2][1]:
                break
        return graph.arcs.sparkSession.createDataFrame(rows, "h int, est double")
    finally:
        into.unpersist()


def effective(plot: DataFrame, q: float = 0.9, value: str = "pairs") -> DataFrame:
    """Last hop, and the interpolated hop within which a share q of all reachable pairs lies."""
    w = Window.orderBy("h")  # a few rows
    top = plot.agg(F.max(value).alias("top"), F.max("h").alias("last"))
    rows = plot.withColumn("before", F.coalesce(F.lag(value).over(w), F.lit(0))).join(F.broadcast(top), F.lit(True))
    at = rows.where((F.col(value) >= q * F.col("top")) & (F.col("before") < q * F.col("top")))
    share = F.when(F.col("h") == 0, F.lit(0.0)).otherwise((q * F.col("top") - F.col("before")) / (F.col(value) - F.col("before")))
    return at.select("last", F.round(F.greatest(F.col("h") - 1, F.lit(0)) + share, 6).alias("effective"))
