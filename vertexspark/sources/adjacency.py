"""Adjacency text: a vertex and its neighbours on each line, as reader, writer and data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "src long, dst long"


def write_text(arcs: DataFrame, path: str) -> None:
    """One line per vertex: id, a tab, neighbours by blanks."""
    packed = arcs.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("n"))
    packed.select(F.concat_ws("\t", F.col("src").cast("string"), F.concat_ws(" ", F.transform("n", lambda x: x.cast("string"))))).write.mode("overwrite").text(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    cut = F.split("value", "\t")
    lines = spark.read.text(path).select(cut[0].cast("long").alias("src"), F.split(cut[1], " ").alias("n"))
    return lines.select("src", F.explode("n").alias("x")).where("x <> ''").select("src", F.col("x").cast("long").alias("dst"))


def read_edges(spark: SparkSession, path: str, kind: str = "csv", sep: str = ",") -> DataFrame:
    """Edge lists in csv, json, orc or parquet with columns src and dst."""
    reader = spark.read.schema(SCHEMA)
    return reader.csv(path, sep=sep) if kind == "csv" else reader.format(kind).load(path)


class RingSource(DataSource):
    """``format("ring")``: arcs of a cycle of ``n`` vertices cut into ``parts``, for tests and demos."""

    @classmethod
    def name(cls) -> str:
        return "ring"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _RingReader(int(self.options.get("n", "100")), int(self.options.get("parts", "4")))


class _RingReader(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self):
        step = -(-self.n // self.parts)
        return [InputPartition((k, min(k + step, self.n))) for k in range(0, self.n, step)]

    def read(self, partition):
        lo, hi = partition.value
        for k in range(lo, hi):
            yield (k, (k + 1) % self.n)


class AdjacencySource(DataSource):
    """``format("adjacency").load(path)``: files of lines "vertex, tab, neighbours between blanks", one file a partition.

    The path is opened through Arrow's file systems, so it may lie in any store that these know.
    """

    @classmethod
    def name(cls) -> str:
        return "adjacency"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _AdjacencyReader(self.options["path"])


class _AdjacencyReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    @staticmethod
    def _at(path: str):
        from pyarrow import fs

        return fs.FileSystem.from_uri(path) if ":" in path else (fs.LocalFileSystem(), path)

    def partitions(self):
        from pyarrow import fs

        store, at = self._at(self.path.replace("file:///", "/") if self.path.startswith("file:///") else self.path)
        files = store.get_file_info(fs.FileSelector(at, recursive=True)) if store.get_file_info(at).type == fs.FileType.Directory else [store.get_file_info(at)]
        return [InputPartition(f.path) for f in files if f.type == fs.FileType.File and not f.base_name.startswith(("_", "."))]

    def read(self, partition):
        import pyarrow as pa
        from pyarrow import fs

        local = self.path.startswith(("/", "file:"))
        store = fs.LocalFileSystem() if local else self._at(self.path)[0]
        with store.open_input_stream(partition.value) as raw:
            src, dst, rest = [], [], b""
            while True:
                block = raw.read(1 << 20)
                *lines, rest = (rest + block).split(b"\n") if block else [rest, b""]
                for line in lines:
                    head, _, tail = line.partition(b"\t")
                    own = [int(x) for x in tail.split()]
                    src += [int(head)] * len(own) if own else []
                    dst += own
                if src:
                    yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])
                    src, dst = [], []
                if not block:
                    return
