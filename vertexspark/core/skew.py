"""Joins on keys of which a few hold most rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SHARES = 1000  # a key is hot beyond one part in SHARES of all rows, so there are fewer hot keys than that
LEAST = 64


def attach(left: DataFrame, right: DataFrame, key: str | list[str], sizes: DataFrame, total: int, spread: Column, how: str = "inner") -> DataFrame:
    """``left`` joined with the rows of ``right`` by one or several columns; few rows of ``right`` share a key.

    ``sizes`` (keys, n) tells how many rows of ``left`` a key has, of ``total`` in
    all.  The rows of ``right`` of a hot key are copied, and the key's rows of ``left`` are dealt
    to the copies by ``spread``, so no task gets more than about one part in ``SHARES``.
    """
    keys = [key] if isinstance(key, str) else key
    limit = max(LEAST, total // SHARES)
    names = [f"_hot_{k}" for k in keys]
    hot = sizes.where(F.col("n") > limit).select(*[F.col(k).alias(h) for k, h in zip(keys, names, strict=True)], F.ceil(F.col("n") / limit).alias("_shares"))
    hot = F.broadcast(hot)  # fewer than SHARES rows

    def marked(df: DataFrame) -> DataFrame:
        same = [df[k] == F.col(h) for k, h in zip(keys, names, strict=True)]
        return df.join(hot, same, "left").drop(*names)

    dealt = marked(left)
    dealt = dealt.withColumn("_share", F.when(F.col("_shares").isNull(), F.lit(0).cast("long")).otherwise(F.pmod(F.xxhash64(spread), F.col("_shares")))).drop("_shares")
    copies = marked(right).withColumn("_share", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("_shares", F.lit(1).cast("long")) - 1))).drop("_shares")
    return dealt.join(copies, [*keys, "_share"], how).drop("_share")
