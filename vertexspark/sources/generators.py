"""Random and power-law graphs, the same from any number of partitions and in SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from vertexspark.functions.mixer import P, mix, mix_sql
from vertexspark.model.graph import Graph, tidy

QUADRANTS = (0.57, 0.19, 0.19, 0.05)  # usual shares of the recursive model


def random_graph(spark: SparkSession, n: int, degree: int, seed: int = 1) -> Graph:
    """n * degree draws of two ends; loops and repeats go."""
    k = spark.range(n * degree)
    ends = k.select((F.pmod(mix(F.col("id") * 2, seed), F.lit(n)) * 16 + 4).alias("src"), (F.pmod(mix(F.col("id") * 2 + 1, seed), F.lit(n)) * 16 + 4).alias("dst"))
    return Graph(tidy(ends), directed=True)


def random_sql(n: int, degree: int, seed: int = 1) -> str:
    return f"SELECT DISTINCT src, dst FROM (SELECT {mix_sql('k * 2', str(seed))} % {n} * 16 + 4 AS src, {mix_sql('k * 2 + 1', str(seed))} % {n} * 16 + 4 AS dst FROM (SELECT unnest(range({n * degree}))::BIGINT AS k)) WHERE src <> dst"


def quadrants() -> tuple[int, int, int]:
    a, b, c, _ = QUADRANTS
    return int(a * P), int((a + b) * P), int((a + b + c) * P)


def recursive_graph(spark: SparkSession, scale: int, degree: int, seed: int = 1) -> Graph:
    """2**scale vertices; each bit of both ends comes from one draw over four quadrants."""
    x, y, z = quadrants()
    # a list of draws keeps the plan small whatever the scale
    draws = F.transform(F.sequence(F.lit(0).cast("long"), F.lit(scale - 1).cast("long")), lambda level: mix(F.col("id"), level + F.lit(seed * 100)))
    bits = lambda one: F.aggregate(draws, F.lit(0).cast("long"), lambda a, d: a * 2 + one(d).cast("long"))
    src, dst = bits(lambda d: d >= y), bits(lambda d: ((d >= x) & (d < y)) | (d >= z))
    ends = spark.range((1 << scale) * degree).select((src * 16 + 4).alias("src"), (dst * 16 + 4).alias("dst"))
    return Graph(tidy(ends), directed=True)


def recursive_sql(scale: int, degree: int, seed: int = 1) -> str:
    x, y, z = quadrants()
    draws = ", ".join(f"{mix_sql('k', str(seed * 100 + level))} AS d{level}" for level in range(scale))
    src, dst = "0", "0"
    for level in range(scale):
        d = f"d{level}"
        src = f"({src}) * 2 + ({d} >= {y})::BIGINT"
        dst = f"({dst}) * 2 + (({d} >= {x} AND {d} < {y}) OR {d} >= {z})::BIGINT"
    return f"SELECT DISTINCT src, dst FROM (SELECT (({src}) * 16 + 4)::BIGINT AS src, (({dst}) * 16 + 4)::BIGINT AS dst FROM (SELECT {draws} FROM (SELECT unnest(range({(1 << scale) * degree}))::BIGINT AS k))) WHERE src <> dst"
