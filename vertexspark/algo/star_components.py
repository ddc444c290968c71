"""Connected components by alternating star contraction.

Each round points every neighbour of a vertex at the smallest vertex it knows:
first the larger neighbours, then the smaller ones.  The number of rounds grows
with the logarithm of the component size, not with its diameter, and each round
is a minimum per vertex (combined before the shuffle) and one join.  A vertex that
many edges name takes its minimum by shares (see ``core.skew``).

Edges that are fewer than a given number are finished in one task; contraction
goes on in rounds only while there are more.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release
from vertexspark.core.skew import attach

MAX_ROUNDS = 200  # far above the rounds that any graph can need; reaching it is an error
SERIAL_EDGES = 1_000_000  # 16 MB


def _star(edges: DataFrame, larger: bool, total: int) -> DataFrame:
    """Edges (u, v) with u > v in, edges towards the smallest known vertex out."""
    if larger:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).select("u", F.least("u", "m").alias("m"), "n")
        met = attach(both.where("v > u"), least.select("u", "m"), "u", least.select("u", "n"), total, F.col("v"))
        out = met.select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        least = edges.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        met = attach(edges, least.select("u", "m"), "u", least.select("u", "n"), total, F.col("v"))
        out = met.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
    return out.where("u <> v").distinct()


def labels(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Vertices and the smallest vertex of their components, by hooking and halving in arrays."""
    ids, back = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = back[: len(u)], back[len(u) :]
    up = np.arange(len(ids))
    while len(a):
        low, high = np.minimum(up[a], up[b]), np.maximum(up[a], up[b])
        np.minimum.at(up, high, low)
        while not np.array_equal(up, up[up]):
            up = up[up]
        a, b = up[a], up[b]
        open_ = a != b
        a, b = a[open_], b[open_]
    return ids, ids[up]


def _serial(edges: DataFrame) -> DataFrame:
    import pyarrow as pa

    def run(batches):
        parts = [(x.column(0).to_numpy(), x.column(1).to_numpy()) for x in batches]
        if parts:
            ids, cc = labels(*(np.concatenate(x) for x in zip(*parts, strict=True)))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(cc, pa.int64())], names=["id", "cc"])

    return edges.coalesce(1).mapInArrow(run, "id long, cc long")


def star_components(edges: DataFrame, a: str = "src", b: str = "dst", serial_below: int = 0) -> DataFrame:
    """(id, cc) for every vertex of an edge; cc is the smallest id of its component.

    With ``serial_below`` edges that are fewer are finished in one task; the result is the same.
    """
    now = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    now = materialise(now, "edges", narrow=True)
    seen = None
    for k in range(MAX_ROUNDS):
        total = now.count()
        if total < serial_below:
            out = materialise(_serial(now), "components")
            release(now)
            return out
        last, now = now, materialise(_star(_star(now, True, total), False, total), f"star{k}", narrow=True)
        release(last)
        mark = now.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long")), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen:
            labelled = now.select(F.col("u").alias("id"), F.col("v").alias("cc"))
            roots = now.select(F.col("v").alias("id"), F.col("v").alias("cc")).distinct()
            return labelled.union(roots)
        seen = mark
    raise RuntimeError(f"components did not settle within {MAX_ROUNDS} rounds")
