"""Places in a global order, without one task that sees all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise


def numbered_in_order(df: DataFrame, *order: Column, name: str = "place") -> DataFrame:
    """``df`` with the place of each row (from 0) in the given order; rows of equal keys in any order.

    Rows are dealt to ranges of the order and counted there; the driver gets a count a range.
    """
    ranged = materialise(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id()), "ranged")
    sizes = sorted((r["_part"], r["count"]) for r in ranged.groupBy("_part").count().collect())  # a row a partition
    offsets, total = {}, 0
    for part, n in sizes:
        offsets[part] = total
        total += n
    if not offsets:
        return df.limit(0).withColumn(name, F.lit(0).cast("long"))
    base = F.create_map(*[F.lit(x).cast(t) for item in offsets.items() for x, t in zip(item, ("int", "long"), strict=True)])
    own = F.row_number().over(Window.partitionBy("_part").orderBy("_at")) - 1
    return ranged.withColumn(name, base[F.col("_part")] + own).drop("_part", "_at")
