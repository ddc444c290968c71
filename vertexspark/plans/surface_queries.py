"""Queries over streams, sources, sinks and user functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from vertexspark.algo import ranking, traversal
from vertexspark.core import blocks
from vertexspark.core.lineage import materialise, scratch_path
from vertexspark.model.graph import Graph
from vertexspark.operators import user
from vertexspark.plans.graph_queries import cc_sql, checks, dist_sql, graph, with_arcs, zero
from vertexspark.plans.registry import query
from vertexspark.sources import adjacency, generators
from vertexspark.sources.fixtures import SQL as ARCS
from vertexspark.streaming import edges

query("stream_degree", "SELECT user_id, count(*)::BIGINT AS n FROM events GROUP BY user_id")(edges.degrees)


@query("stream_tumbling", "SELECT epoch(time_bucket(INTERVAL 1 DAY, ts))::BIGINT AS begin, count(*)::BIGINT AS n FROM events GROUP BY 1")
def stream_tumbling(spark, sf):
    return edges.windows(spark, sf).select(F.unix_timestamp("begin").alias("begin"), "n")


@query("stream_sliding", "SELECT epoch(b)::BIGINT AS begin, count(*)::BIGINT AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS b FROM events) GROUP BY 1")
def stream_sliding(spark, sf):
    return edges.windows(spark, sf, "sliding").select(F.unix_timestamp("begin").alias("begin"), "n")


@query("stream_session", "SELECT user_id, floor(epoch(min(ts)))::BIGINT AS begin, count(*)::BIGINT AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def stream_session(spark, sf):
    return edges.windows(spark, sf, "session").select("user_id", F.unix_timestamp("begin").alias("begin"), "n")


query("stream_dedup", "SELECT DISTINCT event_id, user_id FROM events")(edges.deduplicated)
query("stream_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")(edges.joined)
query("stream_state", "SELECT user_id, count(*)::BIGINT AS n, max(event_id) AS last FROM events GROUP BY user_id")(edges.last_seen)


@query("stream_cc", cc_sql("g_threads") + " SELECT id, cc FROM c")
def stream_cc(spark, sf):
    arcs = graph("g_threads", spark, sf).arcs
    path = scratch_path(spark, "arcs")
    arcs.repartition(3).write.parquet(path)
    stream = spark.readStream.schema(arcs.schema).option("maxFilesPerTrigger", 1).parquet(path)
    return edges.components(spark, stream)


@query("source_text", f"SELECT * FROM ({ARCS['g_lattice']})")
def source_text(spark, sf):
    path = scratch_path(spark, "adjacency")
    adjacency.write_text(graph("g_lattice", spark, sf).arcs, path)
    return adjacency.read_text(spark, path)


@query("source_csv", f"SELECT * FROM ({ARCS['g_threads']})")
def source_csv(spark, sf):
    path = scratch_path(spark, "csv")
    graph("g_threads", spark, sf).arcs.write.csv(path)
    return adjacency.read_edges(spark, path)


@query("datasource_ring", "SELECT k AS src, (k + 1) % 1000 AS dst FROM (SELECT unnest(range(1000))::BIGINT AS k)")
def datasource_ring(spark, sf):
    spark.dataSource.register(adjacency.RingSource)
    return spark.read.format("ring").option("n", 1000).load()


@query("udf_compute_packed", with_arcs("g_lattice") + " SELECT v.id, (v.id + coalesce(sum(a.dst), 0))::BIGINT AS value FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id")
def udf_compute_packed(spark, sf):
    return user.compute_packed(graph("g_lattice", spark, sf), lambda ids, nbrs: [i + sum(n) for i, n in zip(ids, nbrs, strict=True)])


@query("udaf_custom_combiner", f"SELECT dst, max(src)::BIGINT AS value FROM ({ARCS['g_threads']}) GROUP BY dst")
def udaf_custom_combiner(spark, sf):
    return user.custom_combine(graph("g_threads", spark, sf).arcs.select("dst", F.col("src").alias("value")), max)


@query("udtf_neighbors", f"SELECT src AS id, dst AS neighbor FROM ({ARCS['g_threads']})")
def udtf_neighbors(spark, sf):
    user.register(spark)
    packed = graph("g_threads", spark, sf).arcs.groupBy("src").agg(F.concat_ws(" ", F.collect_list(F.col("dst").cast("string"))).alias("nbrs"))
    packed.createOrReplaceTempView("_packed")
    return spark.sql("SELECT t.id, t.neighbor FROM _packed p, LATERAL vs_neighbors(p.src, p.nbrs) t")


@query("udtf_rmat", generators.recursive_sql(8, 6))
def udtf_rmat(spark, sf):
    """The recursive generator as an SQL table function over ranges of draws."""
    user.register(spark)
    spark.range(6).select((F.col("id") * 256).alias("lo"), (F.col("id") * 256 + 256).alias("hi")).createOrReplaceTempView("_ranges")
    return spark.sql("SELECT DISTINCT t.src, t.dst FROM _ranges r, LATERAL vs_recursive(r.lo, r.hi, 8, 1) t WHERE t.src <> t.dst")


@query("datasource_adjacency", f"SELECT src, dst FROM ({ARCS['g_lattice']})")
def datasource_adjacency(spark, sf):
    path = scratch_path(spark, "lists")
    adjacency.write_text(graph("g_lattice", spark, sf).arcs, path)
    spark.dataSource.register(adjacency.AdjacencySource)
    return spark.read.format("adjacency").load(path)


@query("source_orc_json", f"SELECT kind, src, dst FROM ({ARCS['g_threads']}), (SELECT unnest(['orc', 'json']) AS kind)")
def source_orc_json(spark, sf):
    arcs, out = graph("g_threads", spark, sf).arcs, None
    for kind in ("orc", "json"):
        path = scratch_path(spark, kind)
        arcs.write.format(kind).save(path)
        one = adjacency.read_edges(spark, path, kind).select(F.lit(kind).alias("kind"), "src", "dst")
        out = one if out is None else out.union(one)
    return out


@query("stream_late", "SELECT event_id FROM events WHERE event_id % 2 = 0 OR epoch_ms(ts) > (SELECT max(epoch_ms(ts)) FROM events WHERE event_id % 2 = 0) - 600000")
def stream_late(spark, sf):
    return edges.late_rows(spark, sf)


@query("stream_rank_delta", zero(["differ", "missing"]))
def stream_rank_delta(spark, sf):
    """Ranks kept up with a stream of arcs are those of the whole graph, within the tolerance."""
    g = graph("g_basket", spark, sf)
    path = scratch_path(spark, "arcs")
    g.arcs.select("src", "dst").repartition(3, "src").write.parquet(path)
    warm = materialise(edges.ranks(spark, spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(path)), "warm")
    cold = ranking.pagerank(Graph(g.arcs.select("src", "dst"), directed=True), 40).state.select("id", F.col("rank").alias("r"))
    off = warm.join(cold, "id").where(F.abs(F.col("rank") - F.col("r")) > 0.02 * F.greatest("r", F.lit(1.0)))
    return checks(spark, {"differ": off, "missing": cold.join(warm, "id", "leftanti")})


@query("block_sssp", dist_sql("g_supply", "min(id)", "a.w") + " SELECT id, dist FROM c")
def block_sssp(spark, sf):
    g = graph("g_supply", spark, sf).settled()
    got = blocks.sssp(g, g.vertices.agg(F.min("id")).first()[0], blocks=8).state
    return got.where("value IS NOT NULL").select("id", F.col("value").alias("dist"))


@query("block_hashmin", cc_sql("g_lattice") + " SELECT id, cc FROM c")
def block_hashmin(spark, sf):
    return blocks.components(graph("g_lattice", spark, sf), blocks=8).state.select("id", F.col("value").alias("cc"))


@query("block_rounds", zero(["not_fewer"]))
def block_rounds(spark, sf):
    """On a long path blocks need fewer rounds than vertices need steps."""
    k = spark.range(39)
    g = Graph(k.select((F.col("id") * 16).alias("src"), (F.col("id") * 16 + 16).alias("dst")), directed=True).symmetric().settled()
    steps = len(traversal.bfs(g, 0).log)
    ten = lambda c: F.floor(F.col(c) / 160).cast("long")
    return checks(spark, {"not_fewer": len(blocks.sssp(g, 0, of=ten).log) * 4 > steps})
