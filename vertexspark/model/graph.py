"""Graphs as two lazy tables, their ids, and the rules that their rows obey."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise

#: Fixed tags of the kinds of vertices; an id is key * 16 + tag.
TAGS = {"region": 0, "nation": 1, "customer": 2, "supplier": 3, "part": 4, "order": 5, "event": 7, "document": 8, "page": 9, "host": 10, "path": 11, "turn": 12, "vector": 13, "line": 14}


def vid(key: Column | str, kind: str) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return (key.cast("long") * 16 + TAGS[kind]).cast("long")


def text_id(text: Column | str, kind: str) -> Column:
    """A 56-bit id of a string by md5; see :func:`collisions` for its audit."""
    text = F.col(text) if isinstance(text, str) else text
    return vid(F.conv(F.substring(F.md5(text.cast("binary")), 1, 14), 16, 10), kind)


def worker(column: Column | str, workers: int) -> Column:
    """Logical worker of a vertex, for accounting."""
    column = F.col(column) if isinstance(column, str) else column
    return F.pmod(F.shiftright(column, 4), F.lit(workers).cast("long")).cast("int")


@dataclass(frozen=True)
class Graph:
    """``arcs``: src, dst and perhaps w; an undirected graph holds both directions."""

    arcs: DataFrame
    directed: bool = False
    vertices_: DataFrame | None = None

    @property
    def vertices(self) -> DataFrame:
        """id of every vertex; those of arcs if no table was given."""
        if self.vertices_ is not None:
            return self.vertices_
        ends = self.arcs.select(F.col("src").alias("id"))
        if self.directed:
            ends = ends.union(self.arcs.select(F.col("dst").alias("id")))
        return ends.distinct()

    @property
    def weighted(self) -> bool:
        return "w" in self.arcs.columns

    def settled(self) -> Graph:
        """The same graph with arcs and vertices written once, so that no step derives them again."""
        if getattr(self.arcs, "_scratch", None) and getattr(self.vertices_, "_scratch", None):
            return self
        arcs = materialise(self.arcs, "arcs")
        return Graph(arcs, self.directed, materialise((self if self.vertices_ is not None else Graph(arcs, self.directed)).vertices, "vertices"))

    def transposed(self) -> Graph:
        return replace(self, arcs=flip(self.arcs))

    def symmetric(self) -> Graph:
        return replace(self, arcs=symmetrise(self.arcs), directed=False)

    def subgraph(self, keep: DataFrame) -> Graph:
        """The arcs between the vertices of ``keep`` (id)."""
        arcs = self.arcs.join(keep.select(F.col("id").alias("src")), "src", "leftsemi").join(keep.select(F.col("id").alias("dst")), "dst", "leftsemi")
        return Graph(arcs.select(*self.arcs.columns), self.directed, keep.select("id"))


def flip(arcs: DataFrame) -> DataFrame:
    rest = [c for c in arcs.columns if c not in ("src", "dst")]
    return arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest)


def tidy(arcs: DataFrame) -> DataFrame:
    """No null ends, no loops, one arc per pair (the smallest weight)."""
    clean = arcs.where("src IS NOT NULL AND dst IS NOT NULL AND src <> dst")
    if "w" in arcs.columns:
        return clean.groupBy("src", "dst").agg(F.min("w").alias("w"))
    return clean.select("src", "dst").distinct()


def symmetrise(arcs: DataFrame) -> DataFrame:
    return tidy(arcs.unionByName(flip(arcs)))


def violations(graph: Graph) -> DataFrame:
    """Counts of rows against each rule; all are 0 for a valid graph."""
    arcs = graph.arcs
    pairs = arcs.groupBy("src", "dst").count()
    back = arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    checks = {
        "null_ends": arcs.where("src IS NULL OR dst IS NULL"),
        "repeated": pairs.where("count > 1"),
        "loops": arcs.where("src = dst"),
        "one_way": arcs.join(back, ["src", "dst"], "leftanti") if not graph.directed else arcs.limit(0),
    }
    out = None
    for rule, rows in checks.items():
        one = rows.agg(F.count("*").alias("n")).select(F.lit(rule).alias("rule"), "n")
        out = one if out is None else out.union(one)
    return out


def collisions(strings: DataFrame, column: str, kind: str) -> DataFrame:
    """Ids that two or more strings share."""
    return strings.select(F.col(column).alias("s")).distinct().groupBy(text_id("s", kind).alias("id")).count().where("count > 1")
