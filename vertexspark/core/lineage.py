"""Cutting lineage through files that every executor can read.

Iterative plans grow without bound unless their state is written out.  All cuts
go to the folder named by ``spark.checkpoint.dir`` (shared on a cluster), never
to executor-local storage, so a lost executor costs a re-read and nothing else.
Tables that a later step has replaced are dropped with :func:`release`, so an
iteration holds two states on disk at most, however many steps it takes.
"""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

LOCAL_FALLBACK = "/tmp/checkpoints"  # only where the session names no folder and runs on one machine, as in tests
FEWER = 4  # tables of a few short columns get so many times fewer files
ROW_GROUP_BYTES = 32 << 20  # a writing task holds one row group of each open file in memory
_RUN = f"vertexspark-{uuid.uuid4().hex}"  # one folder for all scratch tables of this driver
_written: list[tuple[object, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The shared folder of the session; a local one is set only if none is named and the master is local."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = found.get() if found.isDefined() else None
    if not named:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(LOCAL_FALLBACK)
        named = LOCAL_FALLBACK
    return named.rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A fresh path below the shared folder; removed when the driver exits."""
    path = f"{shared_folder(spark)}/{_RUN}/{tag}-{uuid.uuid4().hex[:12]}"
    _written.append((spark, path))
    return path


def materialise(df: DataFrame, tag: str, partition_by: list[str] | None = None, narrow: bool = False) -> DataFrame:
    """Write ``df`` once to the shared folder and return a scan of the written table.

    ``narrow`` tables, of a few short columns, are written by fewer tasks, in proportion to the
    shuffle partitions, as their files would be tiny otherwise.
    """
    if narrow:
        df = df.coalesce(max(8, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) // FEWER))
    path = scratch_path(df.sparkSession, tag)
    writer = df.write.option("parquet.block.size", ROW_GROUP_BYTES).option("compression", "zstd").option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def release(df: DataFrame | None) -> None:
    """Delete the files of a table that :func:`materialise` returned and nothing reads any more."""
    path = getattr(df, "_scratch", None)
    if path:
        discard(path, df.sparkSession)
        _written[:] = [x for x in _written if x[1] != path]


def discard(df_or_path: str | None, spark: SparkSession) -> None:
    """Delete one scratch path early; a missing path is fine."""
    if df_or_path:
        jvm = spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(df_or_path)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


@atexit.register
def _sweep() -> None:
    for spark, folder in {(s, p.rpartition("/")[0]) for s, p in _written}:
        try:
            if spark.sparkContext._jsc is not None:
                discard(folder, spark)
        except Exception:  # the JVM may already be gone at interpreter exit
            return
