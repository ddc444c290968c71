"""Queries over real runs: message logs by technique, comparisons with a technique on and off, sweeps, costs.

Counts come from accounted runs of the engine and are compared with counts that SQL
makes from the same tables; times are reported without a comparison.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from vertexspark.algo import coloring, diameter, forest, matching, ranking, traversal
from vertexspark.algo.star_components import star_components
from vertexspark.core import gas, placement, superstep, windows
from vertexspark.core.lineage import materialise, scratch_path
from vertexspark.core.superstep import Account, Mirror
from vertexspark.functions.mixer import mix_sql
from vertexspark.model.graph import Graph, worker
from vertexspark.operators import profiles
from vertexspark.plans.graph_queries import M, _W, cc_sql, checks, differing, dist_sql, graph, match_sql, rank_sql, with_arcs, zero
from vertexspark.plans.registry import query
from vertexspark.sources import generators

# the message log: whole runs, all techniques at once

RUNS = [("pagerank", "g_web"), ("pagerank", "g_supply"), ("pagerank", "g_threads"), ("bfs", "g_web"), ("bfs", "g_supply"), ("bfs", "g_refs"), ("hashmin", "g_threads")]
RANK_STEPS, FLOOD_STEPS = 3, 12
ENGINES = {"bsp_core": "raw", "bsp_combine": "combined", "bsp_split": "lalp", "bsp_mirror": "mirrored"}
LOG = "algorithm string, graph string, engine string, supersteps int, msgs long"
_kept: dict[tuple[str, str, str], list] = {}  # of this driver: a few rows a log


def once(spark, sf: str, what: str, make) -> list:
    """Rows of bounded number, made once a session and folder."""
    key = (spark.sparkContext.applicationId, sf, what)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def _run(algorithm: str, g: Graph, account: Account):
    if algorithm == "pagerank":
        return ranking.pagerank(g, RANK_STEPS, exact=True, account=account)
    if algorithm == "bfs":
        return traversal.bfs(g, g.vertices.agg(F.min("id")).first()[0], account=account)
    return traversal.hashmin(g, account=account)


def _logged(spark, sf) -> list[tuple]:
    rows = []
    for algorithm, name in RUNS:
        g = graph(name, spark, sf).settled()
        account = Account(g, M)
        log = _run(algorithm, g, account).log
        for engine, kind in ENGINES.items():
            rows.append((algorithm, name, engine, len(log), sum(x[kind] for x in log)))
    return rows


def message_log(spark, sf) -> DataFrame:
    return spark.createDataFrame(once(spark, sf, "messages", lambda: _logged(spark, sf)), LOG)


_AUTO = f"ceil({M} * exp((SELECT sum(deg) / count(*) FROM d) / {M}))"


def _senders_sql(algorithm: str, name: str) -> str:
    """Prelude with f(step, id): who sends in which step."""
    if algorithm == "pagerank":
        return with_arcs(name) + f", f AS (SELECT step, id FROM v, (SELECT unnest(range({RANK_STEPS}))::BIGINT AS step))"
    if algorithm == "bfs":
        return dist_sql(name, "min(id)", "1") + ", f AS (SELECT dist AS step, id FROM c)"
    out = [with_arcs(name), "l0 AS MATERIALIZED (SELECT id, id AS cc, TRUE AS sent FROM v)"]
    for k in range(1, FLOOD_STEPS + 1):
        out.append(f"l{k} AS MATERIALIZED (SELECT l.id, least(l.cc, coalesce(m, l.cc)) AS cc, coalesce(m < l.cc, FALSE) AS sent FROM l{k - 1} l LEFT JOIN (SELECT a.dst, min(x.cc) AS m FROM a JOIN l{k - 1} x ON x.id = a.src AND x.sent GROUP BY a.dst) g ON g.dst = l.id)")
    out.append("f AS (" + " UNION ALL ".join(f"SELECT {k}::BIGINT AS step, id FROM l{k} WHERE sent" for k in range(FLOOD_STEPS + 1)) + ")")
    return ", ".join(out)


def _sent_sql(algorithm: str, name: str) -> str:
    """Prelude with m: a row per raw message."""
    return _senders_sql(algorithm, name) + f""", d AS MATERIALIZED (SELECT src, count(*) AS deg FROM a GROUP BY src),
m AS MATERIALIZED (SELECT f.step, a.src, a.dst, {_W('a.src')} AS wa, {_W('a.dst')} AS wb, d.deg >= 100 AS big, d.deg >= {_AUTO} AS hub FROM a JOIN f ON f.id = a.src JOIN d ON d.src = a.src)"""


_COUNTS = {
    "raw": "count(*)", "combined": "count(DISTINCT (step, wa, dst))",
    "lalp": "count(DISTINCT (step, src, wb)) FILTER (WHERE big) + count(*) FILTER (WHERE NOT big)",
    "mirrored": "count(DISTINCT (step, src, wb)) FILTER (WHERE hub) + count(DISTINCT (step, wa, dst)) FILTER (WHERE NOT hub)",
}


def _log_sql() -> str:
    parts = []
    for algorithm, name in RUNS:
        rows = " UNION ALL ".join(f"SELECT '{algorithm}' AS algorithm, '{name}' AS graph, '{e}' AS engine, (max(step) + 1)::INTEGER AS supersteps, ({_COUNTS[k]})::BIGINT AS msgs FROM m" for e, k in ENGINES.items())
        parts.append(f"SELECT * FROM ({_sent_sql(algorithm, name)} {rows})")
    return " UNION ALL ".join(parts)


_LOG = f"WITH log AS MATERIALIZED ({_log_sql()})"
query("run_messages", f"{_LOG} SELECT * FROM log")(message_log)


@query("run_messages_per_worker", _sent_sql("bfs", "g_supply") + " SELECT step::INTEGER AS step, wa::INTEGER AS wrk, " + ", ".join(f"({_COUNTS[t]})::BIGINT AS {t}" for t in Account.TECHNIQUES) + " FROM m GROUP BY step, wa")
def run_messages_per_worker(spark, sf):
    """Every step and worker of a whole breadth-first search."""
    g = graph("g_supply", spark, sf).settled()
    account = Account(g, M)
    _run("bfs", g, account)
    return spark.createDataFrame([(s["step"], s["wrk"], *[s[t] for t in Account.TECHNIQUES]) for s in account.steps], "step int, wrk int, raw long, combined long, lalp long, mirrored long")


@query("run_balance", _sent_sql("pagerank", "g_supply") + ", w AS (SELECT wa, count(*)::DOUBLE AS n FROM m GROUP BY wa) SELECT count(*)::BIGINT AS workers, round(max(n) / avg(n), 6) AS max_over_mean, round(quantile_cont(n, 0.99) / avg(n), 6) AS p99_over_mean, round(stddev_pop(n), 6) AS stddev FROM w")
def run_balance(spark, sf):
    g = graph("g_supply", spark, sf).settled()
    account = Account(g, M)
    _run("pagerank", g, account)
    per = spark.createDataFrame([(s["wrk"], s["raw"]) for s in account.steps], "wrk int, n long").groupBy("wrk").agg(F.sum("n").cast("double").alias("n"))
    return per.agg(F.count("*").alias("workers"), F.round(F.max("n") / F.avg("n"), 6).alias("max_over_mean"), F.round(F.percentile("n", 0.99) / F.avg("n"), 6).alias("p99_over_mean"), F.round(F.stddev_pop("n"), 6).alias("stddev"))


# reports over the message log

@query("rank_tables", f"{_LOG} SELECT algorithm, graph, engine, dense_rank() OVER (PARTITION BY algorithm, graph ORDER BY msgs)::INTEGER AS place FROM log")
def rank_tables(spark, sf):
    place = F.dense_rank().over(Window.partitionBy("algorithm", "graph").orderBy("msgs"))
    return message_log(spark, sf).select("algorithm", "graph", "engine", place.alias("place"))


@query("speedup", f"{_LOG} SELECT algorithm, graph, engine, round(max(CASE WHEN engine = 'bsp_core' THEN msgs END) OVER (PARTITION BY algorithm, graph) / msgs, 6)::DOUBLE AS gain FROM log")
def speedup(spark, sf):
    """How many times fewer messages than without any technique."""
    base = F.max(F.when(F.col("engine") == "bsp_core", F.col("msgs"))).over(Window.partitionBy("algorithm", "graph"))
    return message_log(spark, sf).select("algorithm", "graph", "engine", F.round(base / F.col("msgs"), 6).alias("gain"))


@query("report_cube", f"{_LOG} SELECT engine, algorithm, sum(msgs)::BIGINT AS msgs, count(*) AS runs FROM log GROUP BY CUBE (engine, algorithm)")
def report_cube(spark, sf):
    return message_log(spark, sf).cube("engine", "algorithm").agg(F.sum("msgs").alias("msgs"), F.count("*").alias("runs"))


@query("report_rollup", f"{_LOG} SELECT algorithm, graph, sum(msgs)::BIGINT AS msgs FROM log GROUP BY ROLLUP (algorithm, graph)")
def report_rollup(spark, sf):
    return message_log(spark, sf).rollup("algorithm", "graph").agg(F.sum("msgs").alias("msgs"))


@query("report_grouping_sets", f"{_LOG} SELECT engine, graph, min(msgs) AS msgs FROM log GROUP BY GROUPING SETS ((engine), (graph), ())")
def report_grouping_sets(spark, sf):
    return message_log(spark, sf).groupingSets([["engine"], ["graph"], []], "engine", "graph").agg(F.min("msgs").alias("msgs"))


@query("report_pivot", f"{_LOG} SELECT engine, " + ", ".join(f"sum(msgs) FILTER (WHERE algorithm = '{a}')::BIGINT AS {a}" for a in ("pagerank", "bfs", "hashmin")) + " FROM log GROUP BY engine")
def report_pivot(spark, sf):
    return message_log(spark, sf).groupBy("engine").pivot("algorithm", ["pagerank", "bfs", "hashmin"]).agg(F.sum("msgs"))


# gather-apply-scatter

@query("gas_pagerank", rank_sql("g_supply", 6) + " SELECT id, rank FROM r6")
def gas_pagerank(spark, sf):
    return gas.pagerank(graph("g_supply", spark, sf), max_steps=6).state.select("id", "rank")


@query("gas_hashmin", cc_sql("g_web") + " SELECT id, cc FROM c")
def gas_hashmin(spark, sf):
    return gas.hashmin(graph("g_web", spark, sf), cut="grid", parts=9).state.select("id", "cc")


@query("gas_hashmin_async", cc_sql("g_threads") + " SELECT id, cc FROM c")
def gas_hashmin_async(spark, sf):
    return gas.hashmin(graph("g_threads", spark, sf), blocks=2, cut="degree").state.select("id", "cc")


@query("gas_sssp", dist_sql("g_supply", "min(id)", "a.w") + " SELECT id, dist FROM c")
def gas_sssp(spark, sf):
    g = graph("g_supply", spark, sf).settled()
    return gas.sssp(g, g.vertices.agg(F.min("id")).first()[0]).state.where("dist IS NOT NULL").select("id", "dist")


_PROPER = ["conflicts", "uncoloured", "above_degree"]


def _proper(g: Graph, colors: DataFrame) -> dict:
    deg = g.arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("d"))
    return {"conflicts": coloring.conflicts(g, colors), "uncoloured": g.vertices.join(colors.where("color IS NOT NULL"), "id", "leftanti"), "above_degree": colors.join(deg, "id").where("color > d")}


@query("gas_coloring", zero(_PROPER))
def gas_coloring(spark, sf):
    g = graph("g_lattice", spark, sf).settled()
    return checks(spark, _proper(g, gas.greedy_coloring(g, blocks=2).state))


@query("gas_updates", zero(["sync_unfinished", "async_unfinished", "async_not_fewer", "differ"]))
def gas_updates(spark, sf):
    """In blocks the ranks need fewer updates than in steps, for ranks within the tolerance's reach of each other."""
    g = graph("g_supply", spark, sf).settled()
    a, b = gas.pagerank(g, exact=False, eps=0.01), gas.pagerank(g, exact=False, eps=0.01, blocks=4)
    n = [sum(x["updates"] for x in j.log) for j in (a, b)]
    off = a.state.select("id", F.col("rank").alias("r")).join(b.state, "id").where(F.abs(F.col("rank") - F.col("r")) > 0.05 * F.greatest("r", F.lit(1.0)))
    return checks(spark, {"sync_unfinished": a.stop != "halted", "async_unfinished": b.stop != "halted", "async_not_fewer": n[1] >= n[0], "differ": off})


# out of core

@query("psw_hashmin", cc_sql("g_web") + " SELECT id, cc FROM c")
def psw_hashmin(spark, sf):
    return windows.hashmin(graph("g_web", spark, sf), 3).state


@query("psw_sssp", dist_sql("g_supply", "min(id)", "a.w") + " SELECT id, dist FROM c")
def psw_sssp(spark, sf):
    g = graph("g_supply", spark, sf).settled()
    return windows.sssp(g, g.vertices.agg(F.min("id")).first()[0], 3).state.where("dist IS NOT NULL")


@query("psw_pagerank", zero(["unfinished", "differ"]))
def psw_pagerank(spark, sf):
    g = graph("g_threads", spark, sf).settled()
    job = windows.pagerank(g, 2, 5e-3)
    full = ranking.pagerank(g, 40).state.select("id", F.col("rank").alias("r"))
    return checks(spark, {"unfinished": job.stop != "halted", "differ": job.state.join(full, "id").where(F.abs(F.col("rank") - F.col("r")) > 0.05)})


# techniques on and off

@query("fcs_on_off", zero(["matching_differs", "matching_no_switch", "matching_not_fewer", "coloring_differs", "coloring_no_switch", "coloring_not_fewer"]))
def fcs_on_off(spark, sf):
    """Serial finishing, switched to midway: equal answers in fewer distributed rounds."""
    rules: dict = {}
    g = graph("g_buys", spark, sf).settled()
    off = matching.match(g)
    m = off.log[0]["arcs"]
    on = matching.match(g, serial_below=m // 8)
    rules |= {"matching_differs": differing(off.state, on.state), "matching_no_switch": not (len(on.log) > 1 and on.log[-1].get("serial")), "matching_not_fewer": len(on.log) >= len(off.log)}
    g = graph("g_threads", spark, sf).settled()
    off = coloring.by_independent_sets(g)
    on = coloring.by_independent_sets(g, serial_below=g.arcs.count() // 2)
    rules |= {"coloring_differs": differing(off.state, on.state), "coloring_no_switch": not (len(on.log) > 1 and on.log[-1].get("serial")), "coloring_not_fewer": len(on.log) >= len(off.log)}
    return checks(spark, rules)


@query("ecod_on_off", zero(["differ", "unfinished"]))
def ecod_on_off(spark, sf):
    """Coloured vertices leave the arcs at once or are skipped when met: the same colours, to the end."""
    g = graph("g_threads", spark, sf).settled()
    eager = coloring.by_independent_sets(g)
    lazy = coloring.by_independent_sets(g, clean="on_demand")
    return checks(spark, {"differ": differing(eager.state, lazy.state), "unfinished": (eager.stop, lazy.stop) != ("halted", "halted")})


@query("sp_on_off", zero(["differ", "not_fewer_messages"]))
def sp_on_off(spark, sf):
    """A pivot from a sample reaches the giant component with one message an arc; flooding sends more."""
    g = graph("g_refs", spark, sf).settled()
    flood = traversal.hashmin(g)
    source = traversal.sampled_pivot(g)
    search = traversal.bfs(g, source)
    sent = [sum(x["msgs"] for x in j.log) for j in (flood, search)]
    return checks(spark, {"differ": differing(flood.state.select("id", "cc"), traversal.single_pivot(g, source)), "not_fewer_messages": sent[1] >= sent[0]})


@query("requests_on_off", zero(["differ", "not_fewer", "above_bound"]))
def requests_on_off(spark, sf):
    """Pulls of a whole hook-and-jump run: merged requests never exceed two per worker and target."""
    g = graph("g_threads", spark, sf).settled()
    merged, naive = forest.hook_and_jump(g), forest.hook_and_jump(g, pull="naive")
    from vertexspark.measure.messages import requests

    asks = merged.state.select(F.col("id").alias("asker"), F.col("parent").alias("target"))
    r = requests(asks, M).first()
    targets = asks.select("target").distinct().count()
    return checks(spark, {"differ": differing(merged.state, naive.state), "not_fewer": r["merged"] > r["naive"], "above_bound": r["merged"] > 2 * M * targets})


_MOVED = ["cut_rises", "cut_not_by_gain", "overloaded", "vertices_lost", "messages_rise"]


@query("dp_on_off", zero([f"{g}_{r}" for g in ("g_refs", "g_threads", "g_web", "g_supply") for r in _MOVED]))
def dp_on_off(spark, sf):
    """Vertices move between workers; what the following run sends between workers never rises."""
    rules: dict = {}
    for name in ("g_refs", "g_threads", "g_web", "g_supply"):
        g = graph(name, spark, sf).settled()
        first = materialise(g.vertices.select("id", worker("id", 4).alias("wrk")), "first")
        before = placement.crossing(g.arcs, first).where("a <> b").count()
        loads0 = max(r["count"] for r in first.groupBy("wrk").count().collect())
        wishes = placement.wishes(g.arcs, first)
        best = wishes.agg(F.coalesce(F.sum("gain"), F.lit(0))).first()[0]
        place, log = placement.repartition_dynamic(g, 4, 2, 100, 0.1, first)
        cuts = [x["before"] for x in log] + [log[-1]["after"]]
        loads = max(r["count"] for r in place.groupBy("wrk").count().collect())
        n = g.vertices.count()
        rules |= {
            f"{name}_cut_rises": sum(b > a for a, b in zip(cuts, cuts[1:], strict=False)), f"{name}_cut_not_by_gain": before - cuts[1] > 2 * best,
            f"{name}_overloaded": loads > max(loads0, 1.1 * n / 4), f"{name}_vertices_lost": differing(g.vertices, place.select("id")), f"{name}_messages_rise": cuts[-1] > before,
        }
    return checks(spark, rules)


@query("pre_partition", zero(["lost", "cut_rises", "overloaded"]))
def pre_partition(spark, sf):
    """Label propagation with bounded loads, before a job."""
    g = graph("g_trail", spark, sf).settled()
    first = g.vertices.select("id", worker("id", 4).alias("wrk"))
    place = materialise(placement.pre_partition(g, 4, 4), "placed")
    cut = [placement.crossing(g.arcs, p).where("a <> b").count() for p in (first, place)]
    n, loads = g.vertices.count(), max(r["count"] for r in place.groupBy("wrk").count().collect())
    return checks(spark, {"lost": differing(g.vertices, place.select("id")), "cut_rises": cut[1] > cut[0], "overloaded": loads > max(1.1 * n / 4, first.groupBy("wrk").count().agg(F.max("count")).first()[0])})


# sweeps on synthetic graphs

SIZES, DEGREES = (500, 1000, 2000, 4000), (5, 10, 20, 40)


def _sweep_sql(rows: list[tuple[str, int, int, str]]) -> str:
    return " UNION ALL ".join(f"SELECT '{kind}' AS kind, {n}::BIGINT AS n, {d} AS degree, count(*)::BIGINT AS raw, count(DISTINCT (src // 16 % {M}, dst))::BIGINT AS combined FROM ({sql})" for kind, n, d, sql in rows)


_N = [(k, n, 10, generators.random_sql(n, 10) if k == "random" else generators.recursive_sql(n.bit_length() - 1, 10)) for k in ("random", "power law") for n in ((SIZES) if k == "random" else (512, 1024, 2048, 4096))]
_D = [(k, 1024, d, generators.random_sql(1024, d) if k == "random" else generators.recursive_sql(10, d)) for k in ("random", "power law") for d in DEGREES]


def _synthetic(spark, kind: str, n: int, d: int) -> Graph:
    return generators.random_graph(spark, n, d) if kind == "random" else generators.recursive_graph(spark, n.bit_length() - 1, d)


def _sweep(spark, rows) -> DataFrame:
    out = []
    for kind, n, d, _ in rows:
        arcs = _synthetic(spark, kind, n, d).arcs
        raw, combined = arcs.agg(F.count("*"), F.count_distinct(worker("src", M), "dst")).first()
        out.append((kind, n, d, raw, combined))
    return spark.createDataFrame(out, "kind string, n long, degree int, raw long, combined long")


query("sweep_vertices", _sweep_sql(_N))(lambda spark, sf: _sweep(spark, _N))
query("sweep_degree", _sweep_sql(_D))(lambda spark, sf: _sweep(spark, _D))


@query("scaling_slope", f"SELECT kind, round(regr_slope(ln(combined), ln(n)), 6) AS slope FROM ({_sweep_sql(_N)}) GROUP BY kind")
def scaling_slope(spark, sf):
    """Power of the number of vertices with which messages grow."""
    return _sweep(spark, _N).groupBy("kind").agg(F.round(F.regr_slope(F.ln("combined"), F.ln("n")), 6).alias("slope"))


@query("sweep_seconds")
def sweep_seconds(spark, sf):
    """Time of three rank steps as vertices and degree grow, on both kinds of graphs."""
    out = []
    for kind in ("random", "power law"):
        for n, d in ((1024, 10), (4096, 10), (16384, 10), (4096, 40)):
            g = _synthetic(spark, kind, n, d).settled()
            began = time.perf_counter()
            ranking.pagerank(g, 3, exact=True)
            out.append((kind, n, d, g.arcs.count(), 1000 * (time.perf_counter() - began)))
    return spark.createDataFrame(out, "kind string, n long, degree int, arcs long, ms double")


@query("sweep_partitions")
def sweep_partitions(spark, sf):
    """Time of three rank steps by the number of partitions, which stand for cores in use."""
    g, out = graph("g_buys", spark, sf).settled(), []
    given = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        for n in (1, 2, 4, 8):
            spark.conf.set("spark.sql.shuffle.partitions", str(n))
            began = time.perf_counter()
            ranking.pagerank(g, 3, exact=True)
            out.append((n, 1000 * (time.perf_counter() - began)))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", given)
    return spark.createDataFrame(out, "partitions int, ms double")


# times of real runs

TIMED = [("pagerank", "g_supply"), ("bfs", "g_supply"), ("hashmin", "g_web")]


@query("run_log")
def run_log(spark, sf):
    """Algorithm by graph by profile: phases, supersteps, updates, messages."""
    def make():
        out, loads = [], {}
        for name in dict.fromkeys(name for _, name in TIMED):  # all profiles load a graph alike, so that is done and timed once
            began = time.perf_counter()
            g = graph(name, spark, sf).settled()
            loads[name] = g, 1000 * (time.perf_counter() - began), Account(g, M)
        for algorithm, name in TIMED:
            g, load_ms, account = loads[name]
            options: dict = {"steps": 3} if algorithm == "pagerank" else {"source": g.vertices.agg(F.min("id")).first()[0]} if algorithm == "bfs" else {}
            for p in ("bsp_core", "bsp_combine", "bsp_split", "bsp_mirror", "gas_cut", "gas_cut_async"):
                report = profiles.run_job(lambda g=g: g, profiles.PROFILES[p], algorithm, name, scratch_path(spark, "dump"), account=account, **options)
                report.load_ms = load_ms
                out.append(report.row())
        return out

    return spark.createDataFrame(once(spark, sf, "times", make), profiles.Report.FIELDS)


@query("time_ranks")
def time_ranks(spark, sf):
    """Places of the profiles by load and compute time, from the timed runs."""
    place = F.dense_rank().over(Window.partitionBy("algorithm", "graph").orderBy("total_ms"))
    return run_log(spark, sf).select("algorithm", "graph", "profile", "total_ms", place.alias("place"))


@query("overhead_ms")
def overhead_ms(spark, sf):
    """What a superstep costs on a path of 32 vertices: nothing but its fixed cost."""
    k = spark.range(31)
    g = Graph(k.select((F.col("id") * 16).alias("src"), (F.col("id") * 16 + 16).alias("dst")), directed=True).symmetric().settled()
    log = traversal.bfs(g, 0).log[5:25]
    ms = sorted(x["ms"] for x in log)
    return spark.createDataFrame([(len(ms), sum(ms) / len(ms), ms[len(ms) // 2], ms[-1])], "steps int, mean_ms double, median_ms double, worst_ms double")


@query("preprocess_ms")
def preprocess_ms(spark, sf):
    """Time to prepare a graph for each kind of engine."""
    rows = []
    g = graph("g_refs", spark, sf).settled()
    for kind, make in {
        "by source": lambda: superstep.place(g.arcs), "random cut": lambda: placement.vertex_cut(g.arcs, 9), "grid cut": lambda: placement.vertex_cut(g.arcs, 9, "grid"),
        "degree cut": lambda: placement.vertex_cut(g.arcs, 9, "degree"), "hubs": lambda: superstep.hubs(g.arcs, 100), "shards": lambda: placement.shards(g.arcs, 4), "one round of moves": lambda: placement.repartition_dynamic(g, 4, 1)[0],
    }.items():
        began = time.perf_counter()
        made = make()
        made.write.format("noop").mode("overwrite").save()
        made.unpersist()
        rows.append((kind, 1000 * (time.perf_counter() - began)))
    return spark.createDataFrame(rows, "kind string, ms double")


ARC_BYTES, STATE_BYTES, MESSAGE_BYTES, MACHINE_BYTES = 24, 32, 16, 1 << 20


@query("minimum_machines", " UNION ALL ".join(f"SELECT '{n}' AS graph, ceil((SELECT count(*) * {ARC_BYTES} + count(DISTINCT src) * {STATE_BYTES} FROM ({rank_sql(n, 0)} SELECT src, dst FROM a)) / {float(MACHINE_BYTES)} + (SELECT count(*) * {MESSAGE_BYTES} FROM (SELECT DISTINCT {_W('src')}, dst FROM ({rank_sql(n, 0)} SELECT src, dst FROM a))) / {float(MACHINE_BYTES)})::BIGINT AS machines" for n in ("g_supply", "g_refs", "g_web", "g_threads")))
def minimum_machines(spark, sf):
    """Machines of a given memory that arcs, state and combined messages of a step need, by their sizes."""
    rows = []
    for name in ("g_supply", "g_refs", "g_web", "g_threads"):
        arcs = graph(name, spark, sf).arcs
        m, n, sent = arcs.agg(F.count("*"), F.count_distinct("src"), F.count_distinct(worker("src", M), "dst")).first()
        rows.append((name, -int(-((m * ARC_BYTES + n * STATE_BYTES) / MACHINE_BYTES + sent * MESSAGE_BYTES / MACHINE_BYTES) // 1)))
    return spark.createDataFrame(rows, "graph string, machines long")


# further methods

@query("bmm_maximal", zero(["not_maximal"]))
def bmm_maximal(spark, sf):
    g = graph("g_buys", spark, sf).settled()
    m = matching.match(g, seed=3).state
    arcs = g.arcs.where("src % 16 = 2")
    return checks(spark, {"not_maximal": arcs.join(m, arcs["src"] == m["left_id"], "leftanti").join(m, F.col("dst") == m["right_id"], "leftanti")})


@query("bmm_rand", zero(["left_twice", "right_twice", "not_maximal"]))
def bmm_rand(spark, sf):
    g = graph("g_supply", spark, sf).settled()
    m = materialise(matching.match(g, "supplier", choose="rand").state, "random")
    arcs = g.arcs.where("src % 16 = 3")
    loose = arcs.join(m, arcs["src"] == m["left_id"], "leftanti").join(m, F.col("dst") == m["right_id"], "leftanti")
    return checks(spark, {"left_twice": m.groupBy("left_id").count().where("count > 1"), "right_twice": m.groupBy("right_id").count().where("count > 1"), "not_maximal": loose})


@query("coloring_valid", zero([f"{k}_{r}" for k in ("sets", "single", "greedy") for r in _PROPER[:2]]))
def coloring_valid(spark, sf):
    g = graph("g_threads", spark, sf).settled()
    rules: dict = {}
    for k, job in {"sets": coloring.by_independent_sets(g), "single": coloring.by_independent_sets(g, maximal=False), "greedy": coloring.greedy(g)}.items():
        found = _proper(g, materialise(job.state, k))
        rules |= {f"{k}_{r}": found[r] for r in _PROPER[:2]}
    return checks(spark, rules)


def mis_sql(name: str, rounds: int, seed: int = 1) -> str:
    """State after some rounds of independent sets: colour, barred and the colour in use."""
    out = [with_arcs(name), "s0 AS MATERIALIZED (SELECT id, NULL::INTEGER AS color, FALSE AS barred FROM v)", "k0 AS (SELECT 0 AS c)"]
    p = 2147483647
    for k in range(rounds):
        out += [
            # a maximal set: the next colour, nobody barred; that takes a round of its own
            f"e{k} AS MATERIALIZED (SELECT count(*) = 0 AS spent FROM s{k} WHERE color IS NULL AND NOT barred)",
            f"o{k} AS MATERIALIZED (SELECT a.src, a.dst FROM a JOIN s{k} x ON x.id = a.src AND x.color IS NULL AND NOT x.barred JOIN s{k} y ON y.id = a.dst AND y.color IS NULL AND NOT y.barred)",
            f"t{k} AS MATERIALIZED (SELECT s.id FROM s{k} s LEFT JOIN (SELECT src, count(*)::BIGINT AS d FROM o{k} GROUP BY src) d ON d.src = s.id WHERE s.color IS NULL AND NOT s.barred AND (d.d IS NULL OR 2 * d.d * {mix_sql('s.id', str(seed * 7919 + k))} < {p}))",
            f"w{k} AS MATERIALIZED (SELECT id FROM t{k} WHERE id NOT IN (SELECT o.src FROM o{k} o JOIN t{k} x ON x.id = o.src JOIN t{k} y ON y.id = o.dst WHERE o.dst < o.src))",
            f"b{k} AS MATERIALIZED (SELECT DISTINCT a.dst AS id FROM a JOIN w{k} ON w{k}.id = a.src)",
            f"s{k + 1} AS MATERIALIZED (SELECT s.id, CASE WHEN w.id IS NOT NULL THEN (SELECT c FROM k{k}) ELSE s.color END AS color, CASE WHEN (SELECT spent FROM e{k}) THEN FALSE ELSE s.barred OR b.id IS NOT NULL END AS barred FROM s{k} s LEFT JOIN w{k} w ON w.id = s.id LEFT JOIN b{k} b ON b.id = s.id)",
            f"k{k + 1} AS MATERIALIZED (SELECT c + (SELECT spent FROM e{k})::INTEGER AS c FROM k{k})",
        ]
    return ", ".join(out)


@query("coloring_rounds", mis_sql("g_threads", 6) + " SELECT id, color FROM s6")
def coloring_rounds(spark, sf):
    """The first rounds of colouring by independent sets, vertex by vertex."""
    return coloring.by_independent_sets(graph("g_threads", spark, sf).settled(), max_rounds=6).state


@query("degree_percentiles", f"SELECT round(quantile_cont(deg, 0.5), 6) AS p50, round(quantile_cont(deg, 0.9), 6) AS p90, round(quantile_cont(deg, 0.99), 6) AS p99, round(corr(deg, src), 6) AS with_id FROM ({with_arcs('g_supply')} SELECT src, count(*)::BIGINT AS deg FROM a GROUP BY src)")
def degree_percentiles(spark, sf):
    deg = graph("g_supply", spark, sf).arcs.groupBy("src").agg(F.count("*").alias("deg"))
    p = lambda q: F.round(F.percentile("deg", q), 6)
    return deg.agg(p(0.5).alias("p50"), p(0.9).alias("p90"), p(0.99).alias("p99"), F.round(F.corr("deg", "src"), 6).alias("with_id"))


@query("sketched_neighbours", zero(["theta_off", "kll_off"]))
def sketched_neighbours(spark, sf):
    """Distinct targets by theta sketches and the median degree by quantile sketches, against exact values."""
    arcs = graph("g_supply", spark, sf).arcs
    per = arcs.groupBy("src").agg(F.theta_sketch_estimate(F.theta_sketch_agg("dst")).alias("e"), F.count_distinct("dst").alias("n"))
    deg = arcs.groupBy("src").agg(F.count("*").alias("deg"))
    # the sketched median lies within two per cent of ranks
    got = deg.agg(F.expr("kll_sketch_get_quantile_bigint(kll_sketch_agg_bigint(deg), 0.5)").alias("q")).first()["q"]
    lo, hi = deg.agg(F.percentile("deg", 0.45), F.percentile("deg", 0.55)).first()
    return checks(spark, {"theta_off": per.where(F.abs(F.col("e") - F.col("n")) > 0.1 * F.col("n")), "kll_off": not (lo <= got <= hi)})


@query("diameter_engines", zero(["combined_differs"]))
def diameter_engines(spark, sf):
    """Masks merged from copies of hubs equal masks merged along all arcs."""
    g = graph("g_threads", spark, sf).settled()
    a = diameter.bit_masks(g, 4, 30, 3, 2)[2]
    b = diameter.bit_masks(Graph(g.arcs.repartition(3, "dst"), vertices_=g.vertices), 4, 30, 3, 2)[2]
    return checks(spark, {"combined_differs": differing(a, b)})


@query("mirror_answers", zero(["automatic", "fixed"]))
def mirror_answers(spark, sf):
    g = graph("g_web", spark, sf).settled()
    want = star_components(g.arcs)
    return checks(spark, {"automatic": differing(want, traversal.hashmin(g, mirror=Mirror("auto")).state.select("id", "cc")), "fixed": differing(want, traversal.hashmin(g, mirror=Mirror(5, False)).state.select("id", "cc"))})


PHASES = 9
query("bmm_denials", match_sql(PHASES).split(" SELECT src AS left_id")[0] + " " + " UNION ALL ".join(f"SELECT {p} AS phase, (SELECT count(*) FROM l{p})::BIGINT AS arcs, (SELECT count(*) FROM p{p})::BIGINT AS matched, ((SELECT count(*) FROM l{p}) - (SELECT count(*) FROM g{p}))::BIGINT AS denied WHERE (SELECT count(*) FROM l{p}) > 0" for p in range(PHASES)))(lambda spark, sf: _denials(spark, sf))


def _denials(spark, sf) -> DataFrame:
    """Requests that get no grant, phase by phase: messages that cannot be combined."""
    log = matching.match(graph("g_buys", spark, sf).settled()).log
    return spark.createDataFrame([(x["step"], x["arcs"], x["matched"], x["denied"]) for x in log], "phase int, arcs long, matched long, denied long")


@query("out_of_core_duel")
def out_of_core_duel(spark, sf):
    """The out-of-core engine against the mirroring one: preprocessing, run time, shards read."""
    rows = []
    for name, algorithm in (("g_web", "hashmin"), ("g_supply", "sssp")):
        g = graph(name, spark, sf).settled()
        options = {"source": g.vertices.agg(F.min("id")).first()[0]} if algorithm == "sssp" else {}
        for p in ("out_of_core", "bsp_mirror"):
            r = profiles.run_job(lambda n=name: graph(n, spark, sf), profiles.PROFILES[p], algorithm, name, **options)
            rows.append((algorithm, name, p, r.compute_ms, r.log[0].get("preprocess_ms", 0.0), sum(x.get("shards", 0) for x in r.log if x["step"] >= 0), r.updates))
    return spark.createDataFrame(rows, "algorithm string, graph string, profile string, compute_ms double, preprocess_ms double, shards_read long, updates long")
