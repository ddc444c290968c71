"""User functions over packed adjacency, in Arrow batches."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vertexspark.model.graph import Graph


def compute_packed(graph: Graph, compute: Callable[[list, list], list]) -> DataFrame:
    """(id, value): ``compute(ids, neighbour lists)`` gives the values of a batch of vertices."""
    packed = graph.arcs.groupBy("src").agg(F.collect_list("dst").alias("n"))
    v = graph.vertices
    rows = v.join(packed, v["id"] == packed["src"], "left").select("id", F.coalesce("n", F.array().cast("array<long>")).alias("n"))

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(compute(b.column(0).to_pylist(), b.column(1).to_pylist()), pa.int64())], names=["id", "value"])

    return rows.mapInArrow(run, "id long, value long")


def custom_combine(messages: DataFrame, combine: Callable[[int, int], int]) -> DataFrame:
    """(dst, value): messages folded by a commutative, associative function, first within each partition."""

    def fold(batches):
        import pyarrow as pa

        got: dict[int, int] = {}
        for b in batches:
            for d, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                got[d] = combine(got[d], x) if d in got else x
        yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.int64()), pa.array(list(got.values()), pa.int64())], names=["dst", "value"])

    def last(key, table):
        import pyarrow as pa

        return pa.table({"dst": pa.array([key[0].as_py()], pa.int64()), "value": pa.array([reduce(combine, table.column("value").to_pylist())], pa.int64())})

    kind = "dst long, value long"
    return messages.select("dst", "value").mapInArrow(fold, kind).groupBy("dst").applyInArrow(last, kind)


def register(spark: SparkSession) -> None:
    """SQL table functions vs_neighbors(id, text of neighbours) and vs_recursive(from, to, scale, seed)."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="id: bigint, neighbor: bigint")
    class Neighbors:
        def eval(self, id: int, nbrs: str):
            for n in nbrs.split():
                yield id, int(n)

    spark.udtf.register("vs_neighbors", Neighbors)

    @udtf(returnType="src: bigint, dst: bigint")
    class Recursive:
        """Draws of a recursive power-law graph, numbers ``lo`` to ``hi`` of them."""

        def eval(self, lo: int, hi: int, scale: int, seed: int):
            from vertexspark.functions.mixer import mix_int
            from vertexspark.sources.generators import quadrants

            x, y, z = quadrants()
            for k in range(lo, hi):
                a = b = 0
                for level in range(scale):
                    d = mix_int(k, seed * 100 + level)
                    a, b = 2 * a + (d >= y), 2 * b + (x <= d < y or d >= z)
                yield a * 16 + 4, b * 16 + 4

    spark.udtf.register("vs_recursive", Recursive)
