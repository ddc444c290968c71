"""Queries over the engine: construction, algorithms, techniques, accounting."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vertexspark.algo import coloring, diameter, forest, matching, ranking, traversal
from vertexspark.algo.star_components import SERIAL_EDGES, star_components
from vertexspark.core import placement, superstep
from vertexspark.core.order import numbered_in_order
from vertexspark.core.superstep import Mirror
from vertexspark.functions.mixer import mix, mix_sql
from vertexspark.measure import messages, theory
from vertexspark.model.graph import Graph, collisions, flip, symmetrise, tidy, violations, worker
from vertexspark.operators.profiles import PROFILES, Unsupported
from vertexspark.operators.profiles import run as run_profile
from vertexspark.plans.registry import query
from vertexspark.sources import generators
from vertexspark.sources.fixtures import GRAPHS
from vertexspark.sources.fixtures import SQL as ARCS

M = 15  # logical workers of the accounting queries


def graph(name: str, spark: SparkSession, sf: str) -> Graph:
    return GRAPHS[name](spark, sf)


def with_arcs(name: str, directed: bool = False) -> str:
    """SQL prelude: arcs a and vertices v of a graph."""
    ends = "SELECT src AS id FROM a UNION SELECT dst FROM a" if directed else "SELECT DISTINCT src AS id FROM a"
    return f"WITH RECURSIVE a AS MATERIALIZED ({ARCS[name]}), v AS MATERIALIZED ({ends})"


def cc_sql(name: str) -> str:
    return with_arcs(name) + """, c(id, cc) USING KEY (id) AS (SELECT id, id FROM v UNION
SELECT a.dst, min(c.cc) FROM c JOIN a ON a.src = c.id JOIN recurring.c r ON r.id = a.dst WHERE c.cc < r.cc GROUP BY a.dst)"""


def dist_sql(name: str, source: str, weight: str) -> str:
    return with_arcs(name) + f""", s(id) AS (SELECT {source} FROM v), c(id, dist) USING KEY (id) AS (SELECT id, 0::BIGINT FROM s UNION
SELECT a.dst, min(c.dist + {weight}) FROM c JOIN a ON a.src = c.id LEFT JOIN recurring.c r ON r.id = a.dst WHERE r.dist IS NULL OR c.dist + {weight} < r.dist GROUP BY a.dst)"""


def zero(names: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS rule, 0::BIGINT AS n" for n in names)


def checks(spark: SparkSession, rules: dict[str, DataFrame | int]) -> DataFrame:
    """(rule, n): how many rows break each rule."""
    rows = [(k, int(v if isinstance(v, (int, bool)) else v.count())) for k, v in rules.items()]
    return spark.createDataFrame(rows, "rule string, n long")


def differing(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one of two tables of equal columns has."""
    b = b.select(*a.columns)
    return a.exceptAll(b).union(b.exceptAll(a))


# construction and profiles

for _name in GRAPHS:
    query(_name, f"SELECT * FROM ({ARCS[_name]})")(lambda spark, sf, name=_name: GRAPHS[name](spark, sf).arcs)

UNDIRECTED = ["g_buys", "g_supply", "g_refs", "g_trail", "g_lattice", "g_threads", "g_web", "g_dupes"]


@query("graph_profile", " UNION ALL ".join(f"(SELECT '{n}' AS graph, count(*)::BIGINT AS n, sum(d)::BIGINT AS m, round(sum(d) / count(*), 6) AS avg_degree, max(d)::BIGINT AS max_degree FROM (SELECT src, count(*) AS d FROM ({ARCS[n]}) GROUP BY src))" for n in UNDIRECTED))
def graph_profile(spark, sf):
    out = None
    for n in UNDIRECTED:
        deg = graph(n, spark, sf).arcs.groupBy("src").agg(F.count("*").alias("d"))
        one = deg.agg(F.count("*").alias("n"), F.sum("d").alias("m"), F.round(F.sum("d") / F.count("*"), 6).alias("avg_degree"), F.max("d").alias("max_degree")).select(F.lit(n).alias("graph"), "*")
        out = one if out is None else out.union(one)
    return out


_DEG = f"SELECT src AS id, count(*)::BIGINT AS deg FROM ({ARCS['g_supply']}) GROUP BY src"


def _degrees(spark, sf, name="g_supply"):
    return graph(name, spark, sf).arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg"))


@query("degree_stats", f"SELECT (id % 16)::BIGINT AS kind, count(*)::BIGINT AS n, min(deg) AS least, max(deg) AS most, round(avg(deg), 6) AS mean FROM ({_DEG}) GROUP BY id % 16")
def degree_stats(spark, sf):
    return _degrees(spark, sf).groupBy(F.pmod("id", F.lit(16)).cast("long").alias("kind")).agg(F.count("*").alias("n"), F.min("deg").alias("least"), F.max("deg").alias("most"), F.round(F.avg("deg"), 6).alias("mean"))


@query("degree_hist", f"SELECT deg, count(*)::BIGINT AS n FROM ({_DEG}) GROUP BY deg")
def degree_hist(spark, sf):
    return _degrees(spark, sf).groupBy("deg").agg(F.count("*").alias("n"))


@query("degree_ccdf", f"SELECT deg, n, (sum(n) OVER (ORDER BY deg DESC))::BIGINT AS at_least FROM (SELECT deg, count(*)::BIGINT AS n FROM ({_DEG}) GROUP BY deg)")
def degree_ccdf(spark, sf):
    from pyspark.sql import Window

    hist = _degrees(spark, sf).groupBy("deg").agg(F.count("*").alias("n"))
    return hist.withColumn("at_least", F.sum("n").over(Window.orderBy(F.desc("deg"))))


@query("giant_share", cc_sql("g_dupes") + " SELECT count(*)::BIGINT AS components, round(max(n) / sum(n), 6) AS share FROM (SELECT cc, count(*) AS n FROM c GROUP BY cc)")
def giant_share(spark, sf):
    cc = star_components(graph("g_dupes", spark, sf).arcs, serial_below=SERIAL_EDGES)
    return cc.groupBy("cc").agg(F.count("*").alias("n")).agg(F.count("*").alias("components"), F.round(F.max("n") / F.sum("n"), 6).alias("share"))


@query("graph_valid", zero(["null_ends", "repeated", "loops", "one_way"]))
def graph_valid(spark, sf):
    return violations(graph("g_refs", spark, sf))


@query("id_collisions", "SELECT 0::BIGINT AS n")
def id_collisions(spark, sf):
    lines = spark.read.parquet(f"{sf}/documents.parquet").select(F.explode(F.split("text", "\n")).alias("line"))
    return collisions(lines, "line", "line").agg(F.count("*").alias("n"))


_CAP = [
    ("bsp_combine", "sync", "any", "push", "none", True, True, "full"),
    ("bsp_split", "sync", "any", "push", "large adjacency, repartitioning", False, False, "edges"),
    ("gas_cut", "sync or async", "neighbours", "push and pull", "vertex cut", True, False, "additions"),
    ("bsp_mirror", "sync", "any", "push and pull", "mirroring, request-respond", False, True, "full"),
]
_CAP_SQL = "SELECT * FROM (VALUES " + ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else str(x).lower() for x in r) + ")" for r in _CAP) + ") t(engine, mode, reach, direction, skew, threads, combiner, mutation)"


@query("capability_matrix", _CAP_SQL)
def capability_matrix(spark, sf):
    return spark.createDataFrame(_CAP, "engine string, mode string, reach string, direction string, skew string, threads boolean, combiner boolean, mutation string")


_CATEGORY = [("pagerank", "always active"), ("diameter", "always active"), ("pagerank_async", "asynchronous"), ("coloring_greedy", "asynchronous"), ("sssp", "traversal"), ("bfs", "traversal"), ("hashmin", "traversal"), ("hook_and_jump", "multi-phase"), ("matching", "multi-phase"), ("coloring_mis", "mutation")]


@query("alg_category", "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in _CATEGORY) + ") t(algorithm, category)")
def alg_category(spark, sf):
    return spark.createDataFrame(_CATEGORY, "algorithm string, category string")


# shaping

@query("symmetrize", f"SELECT DISTINCT src, dst FROM (WITH p AS ({ARCS['g_basket']}) SELECT src, dst FROM p UNION ALL SELECT dst, src FROM p)")
def symmetrize_(spark, sf):
    return symmetrise(graph("g_basket", spark, sf).arcs)


@query("transpose", f"SELECT dst AS src, src AS dst FROM ({ARCS['g_basket']})")
def transpose(spark, sf):
    return flip(graph("g_basket", spark, sf).arcs)


@query("subgraph", f"WITH a AS ({ARCS['g_lattice']}) SELECT * FROM a WHERE src // 16 % 3 <> 0 AND dst // 16 % 3 <> 0")
def subgraph(spark, sf):
    g = graph("g_lattice", spark, sf)
    return g.subgraph(g.vertices.where(F.pmod(F.shiftright("id", 4), F.lit(3)) != 0)).arcs


@query("degree_filter", f"WITH a AS ({ARCS['g_supply']}), d AS (SELECT src AS id FROM a GROUP BY src HAVING count(*) >= 40) SELECT * FROM a WHERE src IN (SELECT id FROM d) AND dst IN (SELECT id FROM d)")
def degree_filter(spark, sf):
    g = graph("g_supply", spark, sf)
    return g.subgraph(_degrees(spark, sf).where("deg >= 40").select("id")).arcs


@query("dedup_arcs", "SELECT l_suppkey * 16 + 3 AS src, l_partkey * 16 + 4 AS dst, min(round(l_extendedprice * 100)::BIGINT) AS w FROM lineitem GROUP BY l_suppkey, l_partkey")
def dedup_arcs(spark, sf):
    li = spark.read.parquet(f"{sf}/lineitem.parquet")
    return tidy(li.select((F.col("l_suppkey") * 16 + 3).alias("src"), (F.col("l_partkey") * 16 + 4).alias("dst"), F.expr("CAST(round(l_extendedprice * 100) AS BIGINT)").alias("w")))


# ranks

def rank_sql(name: str, steps: int, directed: bool = False, exact: bool = True) -> str:
    out = [with_arcs(name, directed), "d AS MATERIALIZED (SELECT src, count(*)::BIGINT AS deg FROM a GROUP BY src)"]
    out.append(f"r0 AS MATERIALIZED (SELECT id, {'1000000000::BIGINT' if exact else '1.0::DOUBLE'} AS rank FROM v)")
    for k in range(1, steps + 1):
        share, new = ("rank // deg", "(150000000 + (85 * coalesce(m, 0)) // 100)::BIGINT") if exact else ("rank / deg", "0.15 + 0.85 * coalesce(m, 0)")
        kind = "::BIGINT" if exact else ""
        out.append(f"r{k} AS MATERIALIZED (SELECT v.id, {new} AS rank FROM v LEFT JOIN (SELECT a.dst, sum({share}){kind} AS m FROM a JOIN r{k - 1} ON src = id JOIN d USING (src) GROUP BY a.dst) x ON x.dst = v.id)")
    return ", ".join(out)


@query("pagerank_fixed_point", rank_sql("g_buys", 10) + " SELECT id, rank FROM r10")
def pagerank_fixed_point(spark, sf):
    return ranking.pagerank(graph("g_buys", spark, sf), 10, exact=True).state.select("id", "rank")


@query("pagerank_sync", rank_sql("g_web_directed", 8, True, False) + " SELECT id, round(rank, 6) AS rank FROM r8")
def pagerank_sync(spark, sf):
    return ranking.pagerank(graph("g_web_directed", spark, sf), 8).state.select("id", F.round("rank", 6).alias("rank"))


@query("pages_to_rank", rank_sql("g_web_directed", 5, True) + " SELECT id, rank FROM r5")
def pages_to_rank(spark, sf):
    return ranking.pagerank(graph("g_web_directed", spark, sf), 5, exact=True).state.select("id", "rank")


@query("topk_rank", rank_sql("g_buys", 3) + " SELECT id, rank FROM r3 ORDER BY rank DESC, id LIMIT 20")
def topk_rank(spark, sf):
    return ranking.pagerank(graph("g_buys", spark, sf), 3, exact=True).state.select("id", "rank").orderBy(F.desc("rank"), "id").limit(20)


@query("pagerank_tol", zero(["not_converged", "sum_off", "below_base"]))
def pagerank_tol(spark, sf):
    job = ranking.pagerank(graph("g_threads", spark, sf), 200, tol=0.01)
    n, total, low = job.state.agg(F.count("*"), F.sum("rank"), F.min("rank")).first()
    return checks(spark, {"not_converged": job.stop != "converged", "sum_off": abs(total - n) > 1e-6 * n, "below_base": low < 0.15})


def _async_rules(spark, sf, blocks):
    g = graph("g_web", spark, sf)
    job = ranking.pagerank_scheduled(g, 0.02, blocks=blocks)
    full = ranking.pagerank(g, 30).state.select("id", F.col("rank").alias("r"))
    off = job.state.join(full, "id").where(F.abs(F.col("rank") - F.col("r")) > 0.2 * F.greatest("r", F.lit(1.0)))
    return {"unfinished": job.stop != "halted", "off": off, "more_updates": job.log[-1]["updates"] >= 30 * full.count()}


@query("pagerank_async_check", zero(["unfinished", "off", "more_updates"]))
def pagerank_async_check(spark, sf):
    return checks(spark, _async_rules(spark, sf, 2))


@query("pagerank_selective_check", zero(["unfinished", "off", "more_updates"]))
def pagerank_selective_check(spark, sf):
    return checks(spark, _async_rules(spark, sf, 1))


# traversal

@query("bfs_levels", dist_sql("g_refs", "min(id)", "1") + " SELECT id, dist AS level FROM c")
def bfs_levels(spark, sf):
    g = graph("g_refs", spark, sf)
    source = g.vertices.agg(F.min("id")).first()[0]
    return traversal.bfs(g, source).state.where("level IS NOT NULL").select("id", "level")


@query("sssp_dist", dist_sql("g_buys", "min(id)", "a.w") + " SELECT id, dist FROM c")
def sssp_dist(spark, sf):
    g = graph("g_buys", spark, sf)
    return traversal.sssp(g, g.vertices.agg(F.min("id")).first()[0]).state.where("dist IS NOT NULL").select("id", "dist")


@query("sssp_tree", dist_sql("g_supply", "min(id)", "a.w") + " SELECT c.id, c.dist, min(a.src) AS prev FROM c LEFT JOIN (SELECT a.*, p.dist AS pd FROM a JOIN c p ON p.id = a.src) a ON a.dst = c.id AND a.pd + a.w = c.dist AND c.dist > 0 GROUP BY c.id, c.dist")
def sssp_tree(spark, sf):
    g = graph("g_supply", spark, sf)
    source = g.vertices.agg(F.min("id")).first()[0]
    job = traversal.sssp(g, source)
    return traversal.canonical_tree(g, job.state.where("dist IS NOT NULL").select("id", "dist"), source)


@query("sssp_path", zero(["no_path", "not_tight"]))
def sssp_path(spark, sf):
    g = graph("g_supply", spark, sf)
    source = g.vertices.agg(F.min("id")).first()[0]
    dist = superstep.materialise(traversal.sssp(g, source).state.where("dist IS NOT NULL").select("id", "dist"), "dist")
    tree = superstep.materialise(traversal.canonical_tree(g, dist, source), "tree")
    target = dist.orderBy(F.desc("dist"), "id").first()["id"]
    hops = [r["id"] for r in traversal.path(tree, target).orderBy("hop").collect()]
    total = 0
    for a, b in zip(hops[1:], hops, strict=False):
        total += g.arcs.where((F.col("src") == a) & (F.col("dst") == b)).first()["w"]
    want = dist.where(F.col("id") == target).first()["dist"]
    return checks(spark, {"no_path": hops[-1] != source, "not_tight": total != want})


@query("sssp_async", dist_sql("g_threads", "min(id)", "1") + " SELECT id, dist FROM c")
def sssp_async(spark, sf):
    g = graph("g_threads", spark, sf)
    return traversal.sssp_async(g, g.vertices.agg(F.min("id")).first()[0], 2).state.where("dist IS NOT NULL").select("id", "dist")


@query("cc_hashmin", cc_sql("g_dupes") + " SELECT id, cc FROM c")
def cc_hashmin(spark, sf):
    return traversal.hashmin(graph("g_dupes", spark, sf)).state.select("id", "cc")


@query("cc_hashmin_no_frontier", cc_sql("g_threads") + " SELECT id, cc FROM c")
def cc_hashmin_no_frontier(spark, sf):
    return traversal.hashmin(graph("g_threads", spark, sf), frontier=False).state.select("id", "cc")


@query("cc_hashmin_async", cc_sql("g_threads") + " SELECT id, cc FROM c")
def cc_hashmin_async(spark, sf):
    return traversal.hashmin_async(graph("g_threads", spark, sf), 2).state.select("id", "cc")


@query("cc_sv", cc_sql("g_dupes") + " SELECT id, cc FROM c")
def cc_sv(spark, sf):
    return forest.hook_and_jump(graph("g_dupes", spark, sf)).state.select("id", F.col("parent").alias("cc"))


@query("cc_sv_naive_pull", cc_sql("g_threads") + " SELECT id, cc FROM c")
def cc_sv_naive(spark, sf):
    return forest.hook_and_jump(graph("g_threads", spark, sf), pull="naive").state.select("id", F.col("parent").alias("cc"))


@query("cc_star", cc_sql("g_lattice") + " SELECT id, cc FROM c")
def cc_star(spark, sf):
    return star_components(graph("g_lattice", spark, sf).arcs)


@query("cc_block", cc_sql("g_trail") + " SELECT id, cc FROM c")
def cc_block(spark, sf):
    return traversal.block_components(graph("g_trail", spark, sf))


@query("cc_single_pivot", cc_sql("g_dupes") + " SELECT id, cc FROM c")
def cc_single_pivot(spark, sf):
    return traversal.single_pivot(graph("g_dupes", spark, sf))


@query("cc_sizes", cc_sql("g_dupes") + " SELECT cc, count(*)::BIGINT AS n FROM c GROUP BY cc")
def cc_sizes(spark, sf):
    return star_components(graph("g_dupes", spark, sf).arcs, serial_below=SERIAL_EDGES).groupBy("cc").agg(F.count("*").alias("n"))


@query("star_check", "SELECT 0::BIGINT AS deep")
def star_check(spark, sf):
    done = forest.hook_and_jump(graph("g_threads", spark, sf)).state
    return forest.star_flags(done).where("NOT star").agg(F.count("*").alias("deep"))


# neighbourhood function

_THREAD_PAIRS = with_arcs("g_threads") + ", p(v, u, h) USING KEY (v, u) AS (SELECT id, id, 0 FROM v UNION SELECT p.v, a.dst, min(p.h + 1) FROM p JOIN a ON a.src = p.u LEFT JOIN recurring.p r ON r.v = p.v AND r.u = a.dst WHERE r.h IS NULL GROUP BY p.v, a.dst), hp AS (SELECT h, (sum(count(*)) OVER (ORDER BY h))::BIGINT AS pairs FROM p GROUP BY h)"


@query("diameter_exact", _THREAD_PAIRS + " SELECT h, pairs FROM hp")
def diameter_exact(spark, sf):
    plot = diameter.exact(graph("g_threads", spark, sf))
    last = plot.agg(F.max("pairs")).first()[0]
    first = plot.where(F.col("pairs") == last).agg(F.min("h")).first()[0]
    return plot.where(F.col("h") <= first)


@query("hop_growth", _THREAD_PAIRS + " SELECT h, pairs, round(pairs / lag(pairs) OVER (ORDER BY h), 6) AS growth FROM hp")
def hop_growth(spark, sf):
    from pyspark.sql import Window

    return diameter_exact(spark, sf).withColumn("growth", F.round(F.col("pairs") / F.lag("pairs").over(Window.orderBy("h")), 6))


@query("effective_diameter", _THREAD_PAIRS + ", t AS (SELECT max(pairs) AS top, max(h) AS last FROM hp), l AS (SELECT *, coalesce(lag(pairs) OVER (ORDER BY h), 0) AS before FROM hp, t) SELECT last, round(greatest(h - 1, 0) + CASE WHEN h = 0 THEN 0 ELSE (0.9 * top - before) / (pairs - before) END, 6)::DOUBLE AS effective FROM l WHERE pairs >= 0.9 * top AND before < 0.9 * top")
def effective_diameter(spark, sf):
    return diameter.effective(diameter_exact(spark, sf))


def masks_sql(name: str, k: int, hops: int) -> str:
    bit = lambda i: f"(list_transform([{mix_sql('id', str(3 + i))} + 536870912], lambda x: least(x & -x, 536870912))[1])::BIGINT"
    out = [with_arcs(name), "s0 AS MATERIALIZED (SELECT id, " + ", ".join(f"{bit(i)} AS m{i}" for i in range(k)) + " FROM v)"]
    for h in range(1, hops + 1):
        out.append(f"s{h} AS MATERIALIZED (SELECT s.id, " + ", ".join(f"(s.m{i} | coalesce(g.m{i}, 0))::BIGINT AS m{i}" for i in range(k)) + f" FROM s{h - 1} s LEFT JOIN (SELECT a.src AS id, " + ", ".join(f"bit_or(t.m{i}) AS m{i}" for i in range(k)) + f" FROM a JOIN s{h - 1} t ON t.id = a.dst GROUP BY a.src) g ON g.id = s.id)")
    return ", ".join(out)


@query("diameter_fm", masks_sql("g_web", 4, 3) + " SELECT id, m0, m1, m2, m3 FROM s3")
def diameter_fm(spark, sf):
    return diameter.bit_masks(graph("g_web", spark, sf), 4, 30, 3, 3)[3]


@query("diameter_fm_plot")
def diameter_fm_plot(spark, sf):
    return diameter.fm(graph("g_web", spark, sf), 4)


@query("diameter_fm_error", zero(["shrinks", "far_off"]))
def diameter_fm_error(spark, sf):
    g = graph("g_threads", spark, sf)
    est = [r["est"] for r in diameter.estimates(diameter.bit_masks(g, 16, 30, 3, 4), 16).orderBy("h").collect()]
    true = [r["pairs"] for r in diameter.exact(g, max_h=4).orderBy("h").collect()]
    return checks(spark, {"shrinks": sum(b < a for a, b in zip(est, est[1:], strict=False)), "far_off": sum(abs(a / b - 1) > 3 * 0.78 / 4 + 0.4 for a, b in zip(est[2:], true[2:], strict=False))})


@query("diameter_hll")
def diameter_hll(spark, sf):
    return diameter.hll(graph("g_threads", spark, sf))


@query("diameter_class", _THREAD_PAIRS + " SELECT CASE WHEN max(h) > 50 THEN 'large' ELSE 'small' END AS class FROM hp")
def diameter_class(spark, sf):
    return diameter_exact(spark, sf).agg(F.when(F.max("h") > 50, "large").otherwise("small").alias("class"))


# matching and colouring

def match_sql(phases: int = 9, seed: int = 1) -> str:
    out = [with_arcs("g_buys"), "l0 AS MATERIALIZED (SELECT src, dst FROM a WHERE src % 16 = 2)"]
    for p in range(phases):
        s, d = mix_sql("src", str(seed * 1000 + p)), mix_sql("dst", str(seed * 1000 + p))
        out.append(f"g{p} AS MATERIALIZED (SELECT dst, arg_min(src, (h, src)) AS src FROM (SELECT *, {s} AS h FROM l{p}) GROUP BY dst)")
        out.append(f"p{p} AS MATERIALIZED (SELECT src, arg_min(dst, (h, dst)) AS dst FROM (SELECT *, {d} AS h FROM g{p}) GROUP BY src)")
        out.append(f"l{p + 1} AS MATERIALIZED (SELECT * FROM l{p} WHERE src NOT IN (SELECT src FROM p{p}) AND dst NOT IN (SELECT dst FROM p{p}))")
    return ", ".join(out) + " " + " UNION ALL ".join(f"SELECT src AS left_id, dst AS right_id FROM p{p}" for p in range(phases))


@query("bmm", match_sql())
def bmm(spark, sf):
    return matching.match(graph("g_buys", spark, sf)).state


@query("bmm_fcs", match_sql())
def bmm_fcs(spark, sf):
    g = graph("g_buys", spark, sf).settled()
    return matching.match(g, serial_below=g.arcs.count() // 16).state  # starts distributed


@query("bmm_valid", zero(["left_twice", "right_twice", "no_arc", "not_maximal"]))
def bmm_valid(spark, sf):
    g = graph("g_supply", spark, sf)
    m = superstep.materialise(matching.match(g, "supplier", seed=2).state, "match")
    arcs = g.arcs.where("src % 16 = 3")
    loose = arcs.join(m, arcs["src"] == m["left_id"], "leftanti").join(m, F.col("dst") == m["right_id"], "leftanti")
    return checks(spark, {"left_twice": m.groupBy("left_id").count().where("count > 1"), "right_twice": m.groupBy("right_id").count().where("count > 1"), "no_arc": m.join(arcs, (m["left_id"] == arcs["src"]) & (m["right_id"] == arcs["dst"]), "leftanti"), "not_maximal": loose})


_COLOR_RULES = ["conflicts", "uncoloured", "above_degree"]


def _color_rules(g: Graph, colors: DataFrame) -> dict:
    deg = g.arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("d"))
    return {"conflicts": coloring.conflicts(g, colors), "uncoloured": g.vertices.join(colors.where("color IS NOT NULL"), "id", "leftanti"), "above_degree": colors.join(deg, "id").where("color > d")}


@query("coloring_mis", zero([*_COLOR_RULES, "serial_differs"]))
def coloring_mis(spark, sf):
    g = graph("g_threads", spark, sf)
    one = superstep.materialise(coloring.by_independent_sets(g).state, "mis")
    two = coloring.by_independent_sets(g, serial_below=g.arcs.count() // 2).state
    return checks(spark, _color_rules(g, one) | {"serial_differs": differing(one, two)})


@query("coloring_fcs", zero(_COLOR_RULES))
def coloring_fcs(spark, sf):
    g = graph("g_lattice", spark, sf)
    return checks(spark, _color_rules(g, superstep.materialise(coloring.by_independent_sets(g, serial_below=g.arcs.count() // 2).state, "fcs")))


@query("coloring_single_round", zero(_COLOR_RULES[:2]))
def coloring_single_round(spark, sf):
    g = graph("g_web", spark, sf)
    rules = _color_rules(g, superstep.materialise(coloring.by_independent_sets(g, maximal=False, serial_below=g.arcs.count() // 2).state, "single"))
    return checks(spark, {k: rules[k] for k in _COLOR_RULES[:2]})


@query("coloring_ecod", zero([*_COLOR_RULES, "eager_differs"]))
def coloring_ecod(spark, sf):
    g = graph("g_threads", spark, sf)
    lazy = superstep.materialise(coloring.by_independent_sets(g, clean="on_demand", max_rounds=4).state, "lazy")
    eager = coloring.by_independent_sets(g, max_rounds=4).state
    full = superstep.materialise(coloring.by_independent_sets(g, clean="on_demand", serial_below=100).state, "full")
    return checks(spark, _color_rules(g, full) | {"eager_differs": differing(lazy, eager)})


@query("coloring_greedy", zero(_COLOR_RULES))
def coloring_greedy(spark, sf):
    g = graph("g_lattice", spark, sf)
    return checks(spark, _color_rules(g, superstep.materialise(coloring.greedy(g).state, "greedy")))


# message accounting

def _W(col: str, m: int = M) -> str:
    return f"({col} // 16 % {m})"


@query("msg_total", f"SELECT count(*)::BIGINT AS msgs FROM ({ARCS['g_supply']})")
def msg_total(spark, sf):
    return graph("g_supply", spark, sf).arcs.agg(F.count("*").alias("msgs"))


@query("msg_combined", " UNION ALL ".join(f"SELECT {m} AS workers, count(*)::BIGINT AS msgs FROM (SELECT DISTINCT {_W('src', m)}, dst FROM ({ARCS['g_buys']}))" for m in (4, 15, 120)))
def msg_combined(spark, sf):
    arcs = graph("g_buys", spark, sf).settled().arcs
    out = None
    for m in (4, 15, 120):
        one = messages.combined(arcs, m).agg(F.count("*").alias("msgs")).select(F.lit(m).alias("workers"), "msgs")
        out = one if out is None else out.union(one)
    return out


def _split_sql(name: str, m: int, threshold: str, combine: bool) -> str:
    low = f"SELECT DISTINCT {_W('src', m)} AS a, dst FROM a WHERE src NOT IN (SELECT src FROM h)" if combine else f"SELECT {_W('src', m)} AS a, dst FROM a WHERE src NOT IN (SELECT src FROM h)"
    return f"WITH a AS MATERIALIZED ({ARCS[name]}), d AS (SELECT src, count(*) AS deg FROM a GROUP BY src), h AS MATERIALIZED (SELECT src FROM d WHERE deg >= {threshold}), x AS (SELECT {_W('src', m)} AS a, 'hub' AS kind FROM (SELECT DISTINCT src, {_W('dst', m)} FROM a WHERE src IN (SELECT src FROM h)) UNION ALL SELECT a, 'low' FROM ({low}))"


_AUTO = f"ceil({M} * exp((SELECT sum(deg) / count(*) FROM d) / {M}))"


@query("msg_lalp", _split_sql("g_supply", M, "100", False) + " SELECT kind, count(*)::BIGINT AS msgs FROM x GROUP BY kind")
def msg_lalp(spark, sf):
    return messages.split_by_hub(graph("g_supply", spark, sf).arcs, M, 100, False).groupBy("kind").agg(F.count("*").alias("msgs"))


@query("msg_mirrored", _split_sql("g_refs", M, _AUTO, True) + " SELECT kind, count(*)::BIGINT AS msgs FROM x GROUP BY kind")
def msg_mirrored(spark, sf):
    arcs = graph("g_refs", spark, sf).settled().arcs
    return messages.split_by_hub(arcs, M, messages.auto_threshold(arcs, M), True).groupBy("kind").agg(F.count("*").alias("msgs"))


@query("mirror_threshold", _split_sql("g_refs", M, _AUTO, True) + " SELECT src AS hub FROM h")
def mirror_threshold(spark, sf):
    arcs = graph("g_refs", spark, sf).settled().arcs
    return messages.hubs_of(arcs, messages.auto_threshold(arcs, M))


_PER = " SELECT a::INTEGER AS wrk, count(*)::BIGINT AS msgs FROM x GROUP BY a"


@query("msg_per_worker", _split_sql("g_supply", 120, "100", False) + _PER)
def msg_per_worker(spark, sf):
    return messages.split_by_hub(graph("g_supply", spark, sf).arcs, 120, 100, False).groupBy(F.col("a").alias("wrk")).agg(F.count("*").alias("msgs"))


@query("msg_per_worker_raw", f"SELECT {_W('src', 120)}::INTEGER AS wrk, count(*)::BIGINT AS msgs FROM ({ARCS['g_supply']}) GROUP BY ALL")
def msg_per_worker_raw(spark, sf):
    return graph("g_supply", spark, sf).arcs.groupBy(worker("src", 120).alias("wrk")).agg(F.count("*").alias("msgs"))


@query("msg_balance", f"SELECT count(*)::BIGINT AS workers, sum(n)::BIGINT AS total, round(max(n) / avg(n), 6) AS max_over_mean, round(stddev_pop(n), 6) AS stddev FROM (SELECT {_W('src', 120)} AS a, count(*) AS n FROM ({ARCS['g_supply']}) GROUP BY 1)")
def msg_balance(spark, sf):
    return messages.balance(msg_per_worker_raw(spark, sf))


@query("reqresp_saving", "SELECT (2 * count(*))::BIGINT AS naive, (2 * count(DISTINCT (o_orderkey % 120, o_custkey)))::BIGINT AS merged FROM orders")
def reqresp_saving(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet")
    return messages.requests(o.select((F.col("o_orderkey") * 16 + 5).alias("asker"), F.col("o_custkey").alias("target")), 120)


@query("reqresp_root", "SELECT (2 * count(*))::BIGINT AS naive, (2 * count(DISTINCT o_orderkey % 120))::BIGINT AS merged FROM orders")
def reqresp_root(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet")
    return messages.requests(o.select((F.col("o_orderkey") * 16 + 5).alias("asker"), F.lit(1).alias("target")), 120)


_ORDER_NATION = "SELECT o_orderkey * 16 + 5 AS id, c_nationkey::BIGINT * 16 + 1 AS nation FROM orders JOIN customer ON o_custkey = c_custkey"


def _order_state(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet").select((F.col("o_orderkey") * 16 + 5).alias("id"), (F.col("o_custkey") * 16 + 2).alias("parent"), F.lit(None).cast("long").alias("nation"))
    c = spark.read.parquet(f"{sf}/customer.parquet").select((F.col("c_custkey") * 16 + 2).alias("id"), F.lit(None).cast("long").alias("parent"), (F.col("c_nationkey").cast("long") * 16 + 1).alias("nation"))
    return o.union(c)


@query("reqresp_value", _ORDER_NATION)
def reqresp_value(spark, sf):
    got = superstep.request(_order_state(spark, sf), "parent", ["nation"])
    return got.where("parent_nation IS NOT NULL").select("id", F.col("parent_nation").alias("nation"))


@query("reqresp_equiv", zero(["differ"]))
def reqresp_equiv(spark, sf):
    s = _order_state(spark, sf)
    return checks(spark, {"differ": differing(superstep.request(s, "parent", ["nation"]), superstep.request(s, "parent", ["nation"], True))})


@query("combine_theory", " UNION ALL ".join(f"SELECT {m} AS workers, round(1 - exp(-lam), 6) AS predicted_sibling, round(sib, 6) AS measured_sibling, round(1 - (1 - exp(-lam)) / lam, 6) AS predicted_removed, round(rem, 6) AS measured_removed FROM (SELECT (SELECT count(*) / count(DISTINCT src) FROM a) / {m} AS lam, sum(CASE WHEN n > 1 THEN n ELSE 0 END) / sum(n) AS sib, 1 - count(*) / sum(n) AS rem FROM (SELECT {_W('src', m)}, dst, count(*) AS n FROM a GROUP BY ALL))" for m in (4, 15, 120)).join([f"WITH a AS MATERIALIZED ({ARCS['g_buys']}) ", ""]))
def combine_theory(spark, sf):
    arcs = graph("g_buys", spark, sf).settled().arcs
    n, m_ = arcs.agg(F.count_distinct("src"), F.count("*")).first()
    out = None
    for m in (4, 15, 120):
        groups = messages.placed(arcs, m).groupBy("a", "dst").agg(F.count("*").alias("n"))
        deg = m_ / n
        one = groups.agg(
            F.round(F.sum(F.when(F.col("n") > 1, F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("measured_sibling"),
            F.round(1 - F.count("*") / F.sum("n"), 6).alias("measured_removed"),
        ).select(F.lit(m).alias("workers"), F.lit(round(theory.sibling_share(deg, m), 6)).alias("predicted_sibling"), "measured_sibling", F.lit(round(theory.removed_share(deg, m), 6)).alias("predicted_removed"), "measured_removed")
        out = one if out is None else out.union(one)
    return out


# equal answers with techniques on and off

def _same(spark, a: DataFrame, b: DataFrame) -> DataFrame:
    return checks(spark, {"differ": differing(a, b)})


@query("combine_equiv", zero(["differ"]))
def combine_equiv(spark, sf):
    g = graph("g_threads", spark, sf)
    return _same(spark, traversal.hashmin(g).state.select("id", "cc"), traversal.hashmin(g, combine="none").state)


@query("mirror_equiv", zero(["differ"]))
def mirror_equiv(spark, sf):
    g = graph("g_supply", spark, sf)
    return _same(spark, traversal.hashmin(g).state.select("id", "cc"), traversal.hashmin(g, mirror=Mirror("auto")).state)


@query("lalp_equiv", zero(["differ"]))
def lalp_equiv(spark, sf):
    g = graph("g_supply", spark, sf)
    s = g.vertices.agg(F.min("id")).first()[0]
    return _same(spark, traversal.sssp(g, s).state.select("id", "dist"), traversal.sssp(g, s, mirror=Mirror(100, False)).state)


@query("block_equiv", zero(["differ"]))
def block_equiv(spark, sf):
    g = graph("g_web", spark, sf)
    return _same(spark, star_components(g.arcs), traversal.block_components(g, 8))


@query("shard_equiv", zero(["differ", "unsorted"]))
def shard_equiv(spark, sf):
    arcs = graph("g_lattice", spark, sf).arcs
    cut = placement.shards(arcs, 4)
    return checks(spark, {"differ": differing(arcs, cut.select(*arcs.columns)), "unsorted": placement.unsorted_rows(cut)})


@query("shards_layout", f"WITH a AS ({ARCS['g_lattice']}), b AS (SELECT min(dst) AS lo, max(dst) AS hi FROM a) SELECT ((dst - lo) // ((hi - lo + 1 + 3) // 4))::INTEGER AS shard, count(*)::BIGINT AS n FROM a, b GROUP BY 1")
def shards_layout(spark, sf):
    return placement.shards(graph("g_lattice", spark, sf).arcs, 4).groupBy("shard").agg(F.count("*").alias("n"))


@query("dp_equiv", zero(["lost", "same_answer"]))
def dp_equiv(spark, sf):
    """Moves inside a run: the arcs follow their vertices between two halves of a flooding job."""
    g = graph("g_threads", spark, sf).settled()
    place, _ = placement.repartition_dynamic(g, 4, 1, 10_000)
    half = traversal.hashmin(g, max_steps=3).state
    arcs = g.arcs.join(place.select(F.col("id").alias("src"), "wrk"), "src").repartition("wrk").select("src", "dst")
    rest = traversal.hashmin(Graph(arcs, vertices_=g.vertices), start=half).state.select("id", "cc")
    return checks(spark, {"lost": differing(g.vertices, place.select("id")), "same_answer": differing(star_components(g.arcs), rest)})


def moves_sql(name: str, rounds: int, workers: int = 4, most: int = 100) -> str:
    """Placements p0, p1, ... as rounds of moves make them, and the cuts x0, x1, ..."""
    out = [f"WITH a AS MATERIALIZED ({ARCS[name]}), p0 AS MATERIALIZED (SELECT DISTINCT src AS id, {_W('src', workers)} AS wrk, FALSE AS moved FROM a)", "x0 AS (SELECT count(*) AS n FROM a JOIN p0 s ON s.id = src JOIN p0 d ON d.id = dst WHERE s.wrk <> d.wrk)"]
    for k in range(rounds):
        out += [
            f"v{k} AS MATERIALIZED (SELECT src, s.wrk AS a, d.wrk AS b, count(*) AS n FROM a JOIN p{k} s ON s.id = src JOIN p{k} d ON d.id = dst GROUP BY ALL)",
            f"w{k} AS MATERIALIZED (SELECT src, a, b, n - own AS gain FROM (SELECT *, sum(CASE WHEN a = b THEN n ELSE 0 END) OVER (PARTITION BY src) AS own, row_number() OVER (PARTITION BY src ORDER BY n DESC, b) AS r FROM v{k}) WHERE r = 1 AND b <> a AND n > own)",
            f"g{k} AS MATERIALIZED (SELECT * FROM w{k} WHERE src NOT IN (SELECT a.src FROM a JOIN w{k} x ON x.src = a.src JOIN w{k} y ON y.src = a.dst WHERE y.gain > x.gain OR (y.gain = x.gain AND a.dst < a.src)))",
            f"l{k} AS MATERIALIZED (SELECT wrk, greatest(0, floor(1.1 * (SELECT count(*) FROM p{k}) / {workers})::BIGINT - count(*)) // {workers - 1} AS room FROM p{k} GROUP BY wrk)",
            f"m{k} AS MATERIALIZED (SELECT src, b FROM (SELECT *, row_number() OVER (PARTITION BY a, b ORDER BY gain DESC, src) AS k FROM g{k}) JOIN l{k} ON wrk = b WHERE k <= least({most}, room))",
            f"p{k + 1} AS MATERIALIZED (SELECT id, coalesce(b, wrk) AS wrk, b IS NOT NULL AS moved FROM p{k} LEFT JOIN m{k} ON src = id)",
            f"x{k + 1} AS (SELECT count(*) AS n FROM a JOIN p{k + 1} s ON s.id = src JOIN p{k + 1} d ON d.id = dst WHERE s.wrk <> d.wrk)",
        ]
    return ", ".join(out)


@query("dp_gain", moves_sql("g_refs", 3) + " " + " UNION ALL ".join(f"SELECT {k} AS step, (SELECT n FROM x{k})::BIGINT AS before, (SELECT n FROM x{k + 1})::BIGINT AS after, (SELECT count(*) FROM p{k + 1} WHERE moved)::BIGINT AS moved" for k in range(3)))
def dp_gain(spark, sf):
    _, log = placement.repartition_dynamic(graph("g_refs", spark, sf), 4, 3)
    return spark.createDataFrame([(r["step"], r["before"], r["after"], r["moved"]) for r in log], "step int, before long, after long, moved long")


# vertex cuts

_CUTS = {
    "random": lambda: f"SELECT src, dst, ({mix_sql('src // 16 * 31 + dst // 16', '5')} % 9)::INTEGER AS part FROM a",
    "grid": lambda: f"SELECT src, dst, ({mix_sql('src', '1')} % 3 * 3 + {mix_sql('dst', '2')} % 3)::INTEGER AS part FROM a",
    "degree": lambda: f"SELECT src, dst, ({mix_sql('CASE WHEN ds <= dd THEN src ELSE dst END', '3')} % 9)::INTEGER AS part FROM (SELECT a.*, x.d AS ds, coalesce(y.d, 0) AS dd FROM a JOIN d x ON x.src = a.src LEFT JOIN d y ON y.src = a.dst)",
}
_CUT_PRE = f"WITH a AS MATERIALIZED (SELECT src, dst FROM ({ARCS['g_supply']})), d AS (SELECT src, count(*) AS d FROM a GROUP BY src)"
for _s, _f in _CUTS.items():
    query(f"vertex_cut_{_s}", f"{_CUT_PRE} SELECT part, count(*)::BIGINT AS arcs FROM ({_f()}) GROUP BY part")(lambda spark, sf, s=_s: placement.vertex_cut(graph("g_supply", spark, sf).arcs.select("src", "dst"), 9, s).groupBy("part").agg(F.count("*").alias("arcs")))


@query("replication_factor", _CUT_PRE + ", " + "r AS (SELECT id, count(*) AS n FROM (SELECT src AS id, part FROM c UNION SELECT dst, part FROM c) GROUP BY id) SELECT round(avg(n), 6) AS factor, max(n)::BIGINT AS most FROM r".join([f"c AS MATERIALIZED ({_CUTS['random']()}), ", ""]))
def replication_factor(spark, sf):
    cut = placement.vertex_cut(graph("g_supply", spark, sf).arcs.select("src", "dst"), 9)
    return placement.replicas(cut).agg(F.round(F.avg("n"), 6).alias("factor"), F.max("n").alias("most"))


# mutation

_T = f"WITH a AS MATERIALIZED ({ARCS['g_threads']}), v AS (SELECT DISTINCT src AS id FROM a)"


def _mutated(spark, sf, **kw):
    return placement.mutate(graph("g_threads", spark, sf), **kw)


@query("mutate_add_edges", _T + ", n AS (SELECT id AS src, lead(id, 5) OVER (ORDER BY id) AS dst FROM v) SELECT DISTINCT src, dst FROM (SELECT * FROM a UNION ALL SELECT * FROM n WHERE dst IS NOT NULL)")
def mutate_add_edges(spark, sf):
    v = numbered_in_order(graph("g_threads", spark, sf).vertices, F.col("id"))
    new = v.select(F.col("id").alias("src"), (F.col("place") + 5).alias("place")).join(v.withColumnRenamed("id", "dst"), "place").select("src", "dst")
    return _mutated(spark, sf, add_e=new).arcs


@query("mutate_del_edges", _T + " SELECT * FROM a WHERE (src + dst) // 16 % 3 <> 0")
def mutate_del_edges(spark, sf):
    arcs = graph("g_threads", spark, sf).arcs
    return _mutated(spark, sf, del_e=arcs.where(F.pmod(F.shiftright(F.col("src") + F.col("dst"), 4), F.lit(3)) == 0), allowed="edges").arcs


@query("mutate_del_vertices", _T + " SELECT * FROM a WHERE src // 16 % 5 <> 0 AND dst // 16 % 5 <> 0")
def mutate_del_vertices(spark, sf):
    v = graph("g_threads", spark, sf).vertices
    return _mutated(spark, sf, del_v=v.where(F.pmod(F.shiftright("id", 4), F.lit(5)) == 0)).arcs


@query("mutate_add_vertices", _T + " SELECT id FROM v UNION SELECT id + 1600000 FROM v")
def mutate_add_vertices(spark, sf):
    v = graph("g_threads", spark, sf).vertices
    return _mutated(spark, sf, add_v=v.select((F.col("id") + 1600000).alias("id"))).vertices


@query("mutation_equiv", zero(["differ"]))
def mutation_equiv(spark, sf):
    g = graph("g_threads", spark, sf)
    some = g.arcs.where(F.pmod(F.shiftright("src", 4), F.lit(2)) == 0)
    there = placement.mutate(placement.mutate(g, del_e=some), add_e=some)
    return _same(spark, g.arcs, there.arcs)


# aggregators and the master

def _countdown(limit: int):
    """Flooding that the master stops once fewer than ``limit`` vertices changed."""
    start = lambda v: v.select("id", F.col("id").alias("cc"), F.lit(True).alias("active"))
    fields = {"cc": F.least("cc", "m"), "active": F.coalesce(F.col("m") < F.col("cc"), F.lit(False))}
    return superstep.VertexProgram(start, lambda s, k: {"m": F.col("cc")}, superstep.Combiner({"m": F.min}), lambda s, k: fields, {"total": F.sum("cc")}, lambda step, seen: None if seen["active"] < limit else seen)


@query("aggregator_sum", with_arcs("g_threads") + ", r AS (SELECT v.id, least(v.id, min(a.src)) AS cc FROM v JOIN a ON a.dst = v.id GROUP BY v.id) SELECT sum(cc)::BIGINT AS total FROM r")
def aggregator_sum(spark, sf):
    job = superstep.run(graph("g_threads", spark, sf), _countdown(0), max_steps=1)
    return spark.createDataFrame([(job.log[0]["total"],)], "total long")


@query("master_threshold", zero(["not_stopped", "too_early"]))
def master_threshold(spark, sf):
    job = superstep.run(graph("g_threads", spark, sf), _countdown(100))
    sent = [r["senders"] for r in job.log[1:]]
    return checks(spark, {"not_stopped": job.stop != "converged", "too_early": sum(x < 100 for x in sent)})


# generators

@query("gen_er", generators.random_sql(2000, 10))
def gen_er(spark, sf):
    return generators.random_graph(spark, 2000, 10).arcs


@query("gen_rmat", generators.recursive_sql(10, 10))
def gen_rmat(spark, sf):
    return generators.recursive_graph(spark, 10, 10).arcs


@query("gen_degree_contrast", zero(["not_skewed"]))
def gen_degree_contrast(spark, sf):
    top = lambda g: g.arcs.groupBy("src").count().agg(F.max("count")).first()[0]
    return checks(spark, {"not_skewed": top(generators.recursive_graph(spark, 11, 10)) < 3 * top(generators.random_graph(spark, 2048, 10))})


@query("mixer", "SELECT k, " + mix_sql("k * 1234567", "7") + " AS draw FROM (SELECT unnest(range(1000))::BIGINT AS k)")
def mixer(spark, sf):
    return spark.range(1000).select(F.col("id").alias("k"), mix(F.col("id") * 1234567, 7).alias("draw"))


# sweeps over workers, and profiles

SWEEP = [(g, m) for g in ("g_buys", "g_supply", "g_refs", "g_web") for m in (4, 15, 120)]


def _sweep_sql(name: str, m: int) -> str:
    auto = f"ceil({m} * exp((SELECT sum(deg) / count(*) FROM d) / {m}))"
    return f"SELECT '{name}' AS graph, {m} AS workers, (SELECT count(*) FROM ({ARCS[name]}))::BIGINT AS raw, (SELECT count(*) FROM (SELECT DISTINCT {_W('src', m)}, dst FROM ({ARCS[name]})))::BIGINT AS combined, (SELECT count(*) FROM ({_split_sql(name, m, '100', False)} SELECT * FROM x))::BIGINT AS lalp, (SELECT count(*) FROM ({_split_sql(name, m, auto, True)} SELECT * FROM x))::BIGINT AS mirrored"


@query("msg_sweep", " UNION ALL ".join(_sweep_sql(g, m) for g, m in SWEEP))
def msg_sweep(spark, sf):
    """Messages of one all-active superstep, by technique, as the number of workers grows."""
    rows = []
    for name in dict.fromkeys(g for g, _ in SWEEP):
        arcs = graph(name, spark, sf).settled().arcs.select("src", "dst")
        for m in (4, 15, 120):
            kinds = [arcs, messages.combined(arcs, m), messages.split_by_hub(arcs, m, 100, False), messages.split_by_hub(arcs, m, messages.auto_threshold(arcs, m), True)]
            rows.append((name, m, *[k.count() for k in kinds]))
    return spark.createDataFrame(rows, "graph string, workers int, raw long, combined long, lalp long, mirrored long")


@query("sv_requests", f"WITH a AS ({ARCS['g_trail']}), p AS (SELECT src AS id, least(src, min(dst)) AS parent FROM a GROUP BY src) SELECT (2 * count(*))::BIGINT AS naive, (2 * count(DISTINCT ({_W('id', 120)}, parent)))::BIGINT AS merged FROM p")
def sv_requests(spark, sf):
    """Parent pulls after the first hooking."""
    arcs = graph("g_trail", spark, sf).arcs
    parent = arcs.groupBy(F.col("src").alias("asker")).agg(F.min("dst").alias("m")).select("asker", F.least("asker", "m").alias("target"))
    return messages.requests(parent, 120)


@query("profile_answers", zero([*PROFILES, "bsp_mirror without mirroring", "refused"]))
def profile_answers(spark, sf):
    """All profiles give the same components; what a profile lacks is refused."""
    g = graph("g_threads", spark, sf).settled()
    want = superstep.materialise(star_components(g.arcs), "want")
    rules: dict = {}
    for p in [*PROFILES.values(), PROFILES["bsp_mirror"].without("mirroring")]:
        rules[p.name] = differing(want, run_profile(p, "hashmin", g).state.select("id", "cc"))
    try:
        run_profile(PROFILES["gas_cut"], "coloring", g)
        rules["refused"] = 1
    except Unsupported:
        rules["refused"] = 0
    return checks(spark, rules)
