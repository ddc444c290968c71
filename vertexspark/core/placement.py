"""Where arcs and vertices live: vertex cuts, dynamic repartitioning, shards, mutation."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise, release, scratch_path
from vertexspark.functions.mixer import mix
from vertexspark.model.graph import Graph, tidy, worker


def vertex_cut(arcs: DataFrame, parts: int, strategy: str = "random") -> DataFrame:
    """``arcs`` with part: by a hash of the arc, on a grid of ends, or by the end of lower degree."""
    if strategy == "random":
        part = F.pmod(mix(F.shiftright("src", 4) * 31 + F.shiftright("dst", 4), 5), F.lit(parts))
        return arcs.withColumn("part", part.cast("int"))
    if strategy == "grid":
        side = int(parts**0.5)
        part = F.pmod(mix(F.col("src"), 1), F.lit(side)) * side + F.pmod(mix(F.col("dst"), 2), F.lit(side))
        return arcs.withColumn("part", part.cast("int"))
    if strategy == "degree":
        deg = arcs.groupBy("src").agg(F.count("*").alias("d"))
        both = arcs.join(deg.withColumnRenamed("d", "ds"), "src").join(deg.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst", "left")
        low = F.when(F.col("ds") <= F.coalesce("dd", F.lit(0)), F.col("src")).otherwise(F.col("dst"))
        return both.withColumn("part", F.pmod(mix(low, 3), F.lit(parts)).cast("int")).select(*arcs.columns, "part")
    raise ValueError(strategy)


def replicas(cut: DataFrame) -> DataFrame:
    """(id, n): parts in which each vertex has a copy."""
    ends = cut.select(F.col("src").alias("id"), "part").union(cut.select("dst", "part")).distinct()
    return ends.groupBy("id").agg(F.count("*").alias("n"))


def crossing(arcs: DataFrame, place: DataFrame) -> DataFrame:
    a, b = place.select(F.col("id").alias("src"), F.col("wrk").alias("a")), place.select(F.col("id").alias("dst"), F.col("wrk").alias("b"))
    return arcs.join(a, "src").join(b, "dst")


def wishes(arcs: DataFrame, place: DataFrame) -> DataFrame:
    """(src, a, b, gain): vertices of worker a that have more neighbours on b than on their own."""
    votes = crossing(arcs, place).groupBy("src", "a", "b").agg(F.count("*").alias("n"))
    own = F.sum(F.when(F.col("a") == F.col("b"), F.col("n")).otherwise(0)).over(Window.partitionBy("src"))
    best = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("n"), "b"))
    want = votes.withColumn("own", own).withColumn("r", best).where("r = 1 AND b <> a AND n > own")
    return want.select("src", "a", "b", (F.col("n") - F.col("own")).alias("gain"))


def move_once(arcs: DataFrame, place: DataFrame, max_moves: int = 100, slack: float = 0.1, workers: int | None = None) -> DataFrame:
    """(id, wrk, moved): vertices follow the worker of most of their neighbours.

    Of two neighbours that both want to move only the one that gains more does (ties to the smaller
    id), so every move lowers the cut by just its gain.  Between any two workers at most
    ``max_moves`` go, those that gain most first, and no more than their target has room
    for: (1 + ``slack``) times the mean number of vertices, shared by the other workers.
    """
    want = materialise(wishes(arcs, place), "wishes")
    a, b = want.select("src", F.col("gain").alias("ga")), want.select(F.col("src").alias("dst"), F.col("gain").alias("gb"))
    beaten = arcs.join(a, "src").join(b, "dst").where((F.col("gb") > F.col("ga")) | ((F.col("gb") == F.col("ga")) & (F.col("dst") < F.col("src")))).select("src").distinct()
    loads = {r["wrk"]: r["count"] for r in place.groupBy("wrk").count().collect()}  # a row per worker
    workers = workers or len(loads)
    cap = int((1 + slack) * sum(loads.values()) / max(1, workers))
    room = {w: min(max_moves, max(0, cap - loads.get(w, 0)) // max(1, workers - 1)) for w in range(workers)}
    quota = F.create_map(*[F.lit(x) for item in room.items() for x in item])[F.col("b")]
    rank = F.row_number().over(Window.partitionBy("a", "b").orderBy(F.desc("gain"), "src"))
    going = want.join(beaten, "src", "leftanti").withColumn("k", rank).where(F.col("k") <= max_moves).where(F.col("k") <= quota)
    going = going.select(F.col("src").alias("_s"), F.col("b").alias("to"))
    return place.join(going, place["id"] == going["_s"], "left").select("id", F.coalesce("to", "wrk").alias("wrk"), F.col("to").isNotNull().alias("moved"))


def repartition_dynamic(graph: Graph, workers: int, rounds: int = 2, max_moves: int = 100, slack: float = 0.1, place: DataFrame | None = None) -> tuple[DataFrame, list[dict]]:
    """The placement after some rounds, and per round the cut before and after, vertices moved, and arcs that moved with them."""
    graph = graph.settled()
    place = place if place is not None else materialise(graph.vertices.select("id", worker("id", workers).alias("wrk")), "place")
    log = []
    before = crossing(graph.arcs, place).where("a <> b").count()
    for k in range(rounds):
        new = materialise(move_once(graph.arcs, place, max_moves, slack, workers), f"moved{k}")
        went = new.where("moved").select("id")
        release(place)
        place = new.select("id", "wrk")
        after = crossing(graph.arcs, place).where("a <> b").count()
        log.append({"step": k, "before": before, "after": after, "moved": went.count(), "arcs_moved": graph.arcs.join(went, graph.arcs["src"] == went["id"], "leftsemi").count()})
        before = after
    return place, log


def pre_partition(graph: Graph, workers: int, rounds: int = 10, slack: float = 0.1) -> DataFrame:
    """(id, wrk) before a job: label propagation with bounded loads, from a placement by hash."""
    place, _ = repartition_dynamic(graph, workers, rounds, 1 << 40, slack)
    return place


def crossing_messages(log_messages: DataFrame, place: DataFrame) -> int:
    """Of (src, dst) messages, those between workers."""
    return crossing(log_messages, place).where("a <> b").count()


def shards(arcs: DataFrame, n: int) -> DataFrame:
    """Arcs cut into n intervals of destinations, each sorted by source, as a written table."""
    spark = arcs.sparkSession
    out = arcs.withColumn("shard", interval(arcs, n)("dst"))
    path = scratch_path(spark, "shards")
    out.repartition(n, "shard").sortWithinPartitions("shard", "src", "dst").write.partitionBy("shard").parquet(path)
    cut = spark.read.parquet(path)
    cut._scratch = path
    return cut


def interval(arcs: DataFrame, n: int):
    """A function from an id's column to the number of its interval of destinations."""
    bounds = arcs.agg(F.min("dst").alias("lo"), F.max("dst").alias("hi")).first()
    lo, width = bounds["lo"] or 0, max(1, -(-((bounds["hi"] or 0) - (bounds["lo"] or 0) + 1) // n))
    return lambda c: F.least(F.greatest(F.floor((F.col(c) - lo) / width), F.lit(0)), F.lit(n - 1)).cast("int")


def unsorted_rows(cut: DataFrame) -> int:
    """Arcs that stand after an arc of a larger source in their file, read back in file order."""
    at = cut.select("src", "dst", F.input_file_name().alias("f"), F.col("_metadata.row_index").alias("k"))
    before = Window.partitionBy("f").orderBy("k")
    last = F.lag(F.struct("src", "dst")).over(before)
    return at.withColumn("last", last).where(F.col("last") > F.struct("src", "dst")).count()


def mutate(graph: Graph, add_v: DataFrame | None = None, del_v: DataFrame | None = None, add_e: DataFrame | None = None, del_e: DataFrame | None = None, allowed: str = "full") -> Graph:
    """Vertices and arcs added and deleted; deletions win.  ``allowed``: full, edges or additions."""
    if (allowed == "edges" and (add_v is not None or del_v is not None)) or (allowed == "additions" and (del_v is not None or del_e is not None)):
        raise ValueError("this engine does not offer the change")
    arcs, vertices = graph.arcs, graph.vertices
    if add_v is not None:
        vertices = vertices.union(add_v.select("id")).distinct()
    if add_e is not None:
        arcs = tidy(arcs.unionByName(add_e.select(*arcs.columns)))
        ends = add_e.select(F.col("src").alias("id")).union(add_e.select("dst"))
        vertices = vertices.union(ends).distinct()
    if del_e is not None:
        arcs = arcs.join(del_e.select("src", "dst"), ["src", "dst"], "leftanti").select(*arcs.columns)
    if del_v is not None:
        gone = del_v.select("id")
        arcs = arcs.join(gone, arcs["src"] == gone["id"], "leftanti").join(gone, F.col("dst") == gone["id"], "leftanti")
        vertices = vertices.join(gone, "id", "leftanti")
    return Graph(arcs, graph.directed, vertices)
