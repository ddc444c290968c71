"""Mixing sources to target weights by capped water-filling and seeded repetitions.

The whole size of the table is shared out over the sources by weight.  A source
whose share would exceed ``max_epochs`` times its own size is clamped there and
the excess goes to the others by weight, until none is above.  A source then
takes every document a whole number of times and a seeded fraction once more:
its documents are put in the order of a seeded hash and the fraction is a prefix
of that order, so the last document of it may be taken in part and a source's
words meet its target to within a word.

The prefix is found without sorting a source: sizes are summed by hash bucket,
the bucket in which the prefix ends is split into finer ones, and only the
documents of the last such bucket are ordered.

Defined results: a null text has size 0; a null source is a source of its own;
a source without words has target 0; repeated rows are rows of their own and
rows alike in everything are interchangeable; an empty table gives an empty
result; a null key counts as an empty text in the seeded hash.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.core.lineage import materialise
from vertexspark.core.order import numbered_in_order
from vertexspark.llm.common import fresh, word_count, words

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
SEED = 20
BITS, LEVELS = 10, 2  # hash bits that each narrowing of a source's prefix uses
BROADCAST_SOURCES = 20_000  # rows by source are sent to all workers up to this number
DRIVER_SOURCES = 100_000  # up to so many sources are filled on the driver, more of them by rounds over a table


def water_fill(sizes: Sequence[int], weights: Sequence[int], max_epochs: int = MAX_EPOCHS) -> list[float]:
    """Targets that share ``sum(sizes)`` by weight with no target above its cap.

    Sources are clamped in the order of cap per weight, so each is looked at once.
    """
    budget, weight = sum(sizes), sum(weights)
    targets = [0.0] * len(sizes)
    for k in sorted(range(len(sizes)), key=lambda k: max_epochs * sizes[k] / weights[k]):
        cap = max_epochs * sizes[k]
        targets[k] = float(cap) if budget * weights[k] >= cap * weight else budget * weights[k] / weight
        if targets[k] == cap:
            budget, weight = budget - cap, weight - weights[k]
    return targets


def seeded(key: Column, seed: int) -> Column:
    """60 bits of md5 over the seed and the key, as a long."""
    text = F.concat(F.lit(f"{seed}:"), F.coalesce(key.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


_GOALS = T.StructType([T.StructField("_src", T.StringType()), T.StructField("source_size", T.LongType()), T.StructField("target", T.DoubleType()), T.StructField("whole", T.LongType()), T.StructField("part", T.LongType())])


def targets_of(sized: DataFrame, source: str, size: str, weights: Sequence[int], max_epochs: int, on_driver: int = DRIVER_SOURCES) -> DataFrame:
    """One row per source: its size, target, whole repetitions and words of the fraction."""
    spark = sized.sparkSession
    totals = materialise(sized.groupBy(F.col(source).alias("_src")).agg(F.coalesce(F.sum(size), F.lit(0)).alias("source_size")), "sources")
    if totals.count() > on_driver:
        return _targets_by_rounds(totals, weights, max_epochs)
    found = sorted(totals.collect(), key=lambda r: (r[0] is None, (r[0] or "").encode("utf-32-be")))
    sizes = [int(r[1]) for r in found]
    goals = water_fill(sizes, [weights[k % len(weights)] for k in range(len(found))], max_epochs)
    rows = []
    for r, s, g in zip(found, sizes, goals, strict=True):
        whole = int(g // s) if s else 0
        part = round(g - whole * s)
        rows.append((r[0], s, g, whole + (0 < s == part), part if part < s else 0))
    return spark.createDataFrame(rows, _GOALS)


def _targets_by_rounds(totals: DataFrame, weights: Sequence[int], max_epochs: int) -> DataFrame:
    """The same for any number of sources: what is clamped is taken out until nothing more is, a sum a round."""
    placed = numbered_in_order(totals, F.col("_src").isNull(), F.col("_src"))
    listed = F.array(*[F.lit(w) for w in weights])
    own = placed.withColumn("w", F.element_at(listed, (F.pmod("place", F.lit(len(weights))) + 1).cast("int")).cast("long")).drop("place")
    own = materialise(own.withColumn("cap", F.lit(max_epochs) * F.col("source_size")), "weighed")
    total = own.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("w"), F.lit(0))).first()
    big = lambda c: c.cast("decimal(19,0)")
    budget, weight, clamped = total[0], total[1], -1
    while True:
        over = big(F.lit(budget)) * big(F.col("w")) >= big(F.col("cap")) * big(F.lit(weight))
        taken, lost, n = own.where(over).agg(F.coalesce(F.sum("cap"), F.lit(0)), F.coalesce(F.sum("w"), F.lit(0)), F.count("*")).first()
        if n == clamped or n == 0:
            break
        clamped, budget, weight = n, total[0] - taken, total[1] - lost
    target = F.when(over, F.col("cap").cast("double")).otherwise(F.lit(budget) * F.col("w") / F.lit(max(weight, 1)))
    goals = own.withColumn("target", target).withColumn("_whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0))
    goals = goals.withColumn("_part", F.bround(F.col("target") - F.col("_whole") * F.col("source_size")).cast("long"))
    full = (F.col("source_size") > 0) & (F.col("_part") == F.col("source_size"))
    return goals.select("_src", "source_size", "target", (F.col("_whole") + full.cast("long")).alias("whole"), F.when(F.col("_part") < F.col("source_size"), F.col("_part")).otherwise(0).cast("long").alias("part"))


def _slot(level: int) -> Column:
    return F.shiftright("_h", 60 - BITS * level).cast("long")


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, max_epochs: int = MAX_EPOCHS, seed: int = SEED, source: str = "source", key: str = "doc_id", text: str = "text", seed_by: str | None = None) -> DataFrame:
    """``key``, size, source_size, target, taken, whole and the words of the last, partial taking.

    The order of a source's rows is drawn from ``seed_by``, or else from ``key``, which breaks ties.
    """
    sized = materialise(docs.select(F.col(key), F.col(source).cast("string").alias("_src"), word_count(F.col(text)).alias("size"), seeded(F.col(seed_by or key), seed).alias("_h")), "sizes")
    goals = targets_of(sized, "_src", "size", weights, max_epochs)
    small = F.broadcast if goals.count() <= BROADCAST_SOURCES else (lambda df: df)
    rows = sized.join(small(goals.withColumnRenamed("_src", "_s")), F.col("_src").eqNullSafe(F.col("_s"))).drop("_s")
    # each round keeps, for every source, the one bucket in which its fraction ends
    ends: DataFrame | None = None
    for level in range(1, LEVELS + 1):
        inside = rows if ends is None else _within(rows, small(ends), level - 1)
        before = F.lit(0).cast("long") if ends is None else F.col("_before")
        sums = inside.groupBy("_src", "part", *([] if ends is None else ["_before"]), _slot(level).alias("_slot")).agg(F.sum("size").alias("_n"))
        run = F.sum("_n").over(Window.partitionBy("_src").orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1))
        sums = sums.withColumn("_b", before + F.coalesce(run, F.lit(0)))
        ends = sums.where((F.col("_b") <= F.col("part")) & (F.col("part") < F.col("_b") + F.col("_n"))).select(F.col("_src").alias("_s"), F.col("_slot").alias("_end"), F.col("_b").alias("_before"))
        ends = materialise(ends.coalesce(1), f"ends{level}")
    placed = rows.join(small(ends), F.col("_src").eqNullSafe(F.col("_s")), "left").drop("_s")
    at = _slot(LEVELS)
    split = F.coalesce(at == F.col("_end"), F.lit(False))
    order = Window.partitionBy("_src").orderBy("_h", key, "size").rowsBetween(Window.unboundedPreceding, -1)
    exact = placed.where(split).withColumn("extra", F.greatest(F.lit(0), F.least(F.col("size"), F.col("part") - F.col("_before") - F.coalesce(F.sum("size").over(order), F.lit(0)))))
    rest = placed.where(~split).withColumn("extra", F.when(at < F.coalesce("_end", F.lit(0)), F.col("size")).otherwise(0))
    out = rest.unionByName(exact)
    return out.select(key, "size", "source_size", "target", (F.col("whole") * F.col("size") + F.col("extra")).cast("long").alias("taken"), "whole", F.col("extra").cast("long").alias("extra"))


def _within(rows: DataFrame, ends: DataFrame, level: int) -> DataFrame:
    return rows.join(ends, F.col("_src").eqNullSafe(F.col("_s")) & (_slot(level) == F.col("_end"))).drop("_s", "_end")


def repeat(docs: DataFrame, plan: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The mixed rows: each document as often as planned, a partial taking as its first words.

    ``plan`` is what :func:`mix` returns for rows of distinct keys.
    """
    n, cut, size, k = (fresh(docs, x) for x in ("whole", "extra", "size", "key"))
    again = plan.select(F.col(key).alias(k), F.col("whole").alias(n), F.col("extra").alias(cut), F.col("size").alias(size))
    both = docs.join(again, docs[key].eqNullSafe(F.col(k))).drop(k)
    whole = F.array_repeat(F.lit(None).cast("long"), (F.col(n) + (F.col(cut) == F.col(size)).cast("long")).cast("int"))
    part = F.when((F.col(cut) > 0) & (F.col(cut) < F.col(size)), F.array(F.col(cut))).otherwise(F.array().cast("array<bigint>"))
    out = both.withColumn(cut, F.explode(F.concat(whole, part)))
    head = F.array_join(F.slice(words(F.col(text)), F.lit(1), F.col(cut).cast("int")), " ")
    return out.withColumn(text, F.when(F.col(cut).isNull(), F.col(text)).otherwise(head)).select(*docs.columns)


def op1(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


SQL = rf"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
                  ('0x' || substr(md5('{SEED}:' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS z, row_number() OVER (ORDER BY source COLLATE "C" NULLS LAST) AS k FROM d GROUP BY source),
w AS (SELECT source, z, CASE (k - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM s),
o AS (SELECT *, row_number() OVER (ORDER BY 3.0 * z / w, source) AS r, (sum(z) OVER ())::BIGINT AS b, (sum(w) OVER ())::BIGINT AS wt FROM w),
p AS (SELECT *, coalesce(sum(3 * z) OVER (ORDER BY r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pc,
             coalesce(sum(w) OVER (ORDER BY r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pw FROM o),
f AS (SELECT coalesce(min(r), 1000000000) AS cut FROM p WHERE (b - pc) * w < 3 * z * (wt - pw)),
l AS (SELECT p.*, cut, max(CASE WHEN r < cut THEN pc + 3 * z ELSE 0 END) OVER () AS cc, max(CASE WHEN r < cut THEN pw + w ELSE 0 END) OVER () AS cw FROM p, f),
t AS (SELECT source, z, CASE WHEN r < cut THEN (3 * z)::DOUBLE ELSE ((b - cc) * w)::DOUBLE / (wt - cw)::DOUBLE END AS target FROM l),
g AS (SELECT source, z, target, CASE WHEN z = 0 THEN 0 ELSE floor(target / z)::BIGINT END AS whole FROM t),
e AS (SELECT d.doc_id, d.size, g.z AS source_size, g.target, g.whole,
             CASE WHEN g.z = 0 THEN 0 ELSE round(g.target - g.whole * g.z)::BIGINT END AS part,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
      FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target, (whole * size + greatest(0, least(size, part - before)))::BIGINT AS taken FROM e
"""
