"""Exact counts of the messages that one all-active superstep sends."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertexspark.measure.theory import mirror_threshold
from vertexspark.model.graph import worker


def placed(arcs: DataFrame, workers: int) -> DataFrame:
    return arcs.select("src", "dst", worker("src", workers).alias("a"), worker("dst", workers).alias("b"))


def combined(arcs: DataFrame, workers: int) -> DataFrame:
    """(a, dst): one message per sending worker and target."""
    return placed(arcs, workers).select("a", "dst").distinct()


def hubs_of(arcs: DataFrame, threshold: float) -> DataFrame:
    return arcs.groupBy("src").agg(F.count("*").alias("deg")).where(F.col("deg") >= threshold).select(F.col("src").alias("hub"))


def split_by_hub(arcs: DataFrame, workers: int, threshold: float, combine: bool) -> DataFrame:
    """(a, kind): a row per message; hubs send one to each worker that holds their targets."""
    all_ = placed(arcs, workers)
    hub = hubs_of(arcs, threshold)
    big = all_.join(hub, all_["src"] == hub["hub"], "leftsemi").select("a", "src", "b").distinct().select("a", F.lit("hub").alias("kind"))
    low = all_.join(hub, all_["src"] == hub["hub"], "leftanti")
    low = low.select("a", "dst").distinct() if combine else low
    return big.union(low.select("a", F.lit("low")))


def auto_threshold(arcs: DataFrame, workers: int) -> int:
    n, m = arcs.agg(F.count_distinct("src"), F.count("*")).first()
    return mirror_threshold(m / max(n, 1), workers)


def balance(per_worker: DataFrame) -> DataFrame:
    """Spread of messages over workers: (workers, total, max_over_mean, stddev)."""
    return per_worker.agg(F.count("*").alias("workers"), F.sum("msgs").alias("total"), F.round(F.max("msgs") / F.avg("msgs"), 6).alias("max_over_mean"), F.round(F.stddev_pop("msgs"), 6).alias("stddev"))


def requests(asks: DataFrame, workers: int) -> DataFrame:
    """(naive, merged) for rows (asker, target): two messages per ask, or two per asking worker and target."""
    return asks.select((worker("asker", workers)).alias("a"), "target").agg((2 * F.count("*")).alias("naive"), (2 * F.count_distinct("a", "target")).alias("merged"))
