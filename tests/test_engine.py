"""Algorithms on hand-made graphs, against plain Python."""

import itertools
import random

import pytest

from vertexspark.algo import coloring, diameter, forest, matching, ranking, traversal
from vertexspark.algo.star_components import star_components
from vertexspark.core import placement, superstep
from vertexspark.core.superstep import Mirror
from vertexspark.functions.mixer import mix, mix_int
from vertexspark.measure import messages, theory
from vertexspark.model.graph import Graph, symmetrise, violations


def make(spark, edges, vertices=(), directed=False):
    kind = "src long, dst long, w long" if edges and len(edges[0]) == 3 else "src long, dst long"
    arcs = spark.createDataFrame(edges, kind)
    ids = sorted({x for e in edges for x in e[:2]} | set(vertices))
    return Graph(arcs if directed else symmetrise(arcs), directed, spark.createDataFrame([(i,) for i in ids], "id long"))


def labels(edges, vertices):
    up = {v: v for v in vertices}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {v: root(v) for v in vertices}


SHAPES = {
    "pair": ([(16, 32)], [16, 32]),
    "path": ([(16 * i, 16 * (i + 1)) for i in range(1, 12)], [16 * i for i in range(1, 13)]),
    "star": ([(16, 16 * i) for i in range(2, 30)], [16 * i for i in range(1, 30)]),
    "apart": ([(16, 32), (48, 64), (64, 80)], [16, 32, 48, 64, 80, 96]),
}


@pytest.mark.parametrize("shape", SHAPES)
def test_components_agree(spark, shape):
    edges, ids = SHAPES[shape]
    g, want = make(spark, edges, ids), labels(edges, ids)
    got = lambda df: {r[0]: r[1] for r in df.collect()}
    assert got(traversal.hashmin(g).state.select("id", "cc")) == want
    assert got(forest.hook_and_jump(g).state) == want
    assert got(traversal.block_components(g, 2)) == want
    alone = set(ids) - {x for e in edges for x in e}
    assert {k: v for k, v in want.items() if k not in alone} == got(star_components(g.arcs))
    assert got(traversal.single_pivot(g)) == want


def test_weighted_paths_with_and_without_mirrors(spark):
    r = random.Random(4)
    edges = [(16 * a, 16 * b, r.randint(1, 9)) for a, b in itertools.combinations(range(1, 15), 2) if r.random() < 0.3]
    g = make(spark, edges)
    dist = {16 * 1: 0}
    near = {}
    for row in g.arcs.collect():
        near.setdefault(row.src, []).append((row.dst, row.w))
    todo = [16]
    while todo:
        x = todo.pop()
        for y, w in near.get(x, []):
            if dist[x] + w < dist.get(y, 1 << 60):
                dist[y] = dist[x] + w
                todo.append(y)
    for mirror in (None, Mirror(3, True), Mirror(3, False)):
        got = {r.id: r.dist for r in traversal.sssp(g, 16, mirror=mirror).state.collect()}
        assert {k: v for k, v in got.items() if v is not None} == dist


def test_rank_of_a_cycle_is_one(spark):
    g = make(spark, [(16, 32), (32, 48), (48, 16)], directed=True)
    assert all(abs(r.rank - 1) < 1e-9 for r in ranking.pagerank(g, 5).state.collect())
    assert {r.rank for r in ranking.pagerank(g, 5, exact=True).state.collect()} == {10**9}


def test_combiner_modes_send_alike(spark):
    g = make(spark, *SHAPES["star"])
    logs = [traversal.hashmin(g, combine=c) for c in ("partial", "none", "receiver")]
    assert len({tuple(sorted((r.id, r.cc) for r in j.state.collect())) for j in logs}) == 1
    assert len({tuple(x["msgs"] for x in j.log) for j in logs}) == 1
    assert logs[0].stop == "halted"


def test_matching_is_maximal_and_serial_finish_agrees(spark):
    r = random.Random(9)
    edges = [(16 * a + 2, 16 * b + 4) for a in range(8) for b in range(8) if r.random() < 0.3]
    g = make(spark, edges)
    one = {tuple(x) for x in matching.match(g).state.collect()}
    two = {tuple(x) for x in matching.match(g, serial_below=10**6).state.collect()}
    assert one == two
    left, right = {a for a, _ in one}, {b for _, b in one}
    assert len(left) == len(right) == len(one)
    assert all(a in left or b in right for a, b in edges)


@pytest.mark.parametrize("serial", [0, 10**6])
def test_coloring_is_proper(spark, serial):
    g = make(spark, SHAPES["path"][0] + [(16, 48)])
    for maximal in (True, False):
        got = coloring.by_independent_sets(g, serial_below=serial, maximal=maximal).state
        assert coloring.conflicts(g, got).count() == 0
    assert coloring.conflicts(g, coloring.greedy(g).state).count() == 0


def test_neighbourhood_function_of_a_path(spark):
    g = make(spark, *SHAPES["path"])
    plot = {r.h: r.pairs for r in diameter.exact(g).collect()}
    assert plot[0] == 12 and plot[1] == 12 + 22 and plot[11] == 144


def test_requests_are_merged(spark):
    asks = spark.createDataFrame([(16 * 4 * k, 1) for k in range(4)], "asker long, target int")  # all on one of four workers
    assert tuple(messages.requests(asks, 4).first()) == (8, 2)
    s = spark.createDataFrame([(1, 5, 7), (2, 5, 8), (5, 5, 9)], "id long, parent long, x int")
    want = {(1, 9), (2, 9), (5, 9)}
    for naive in (False, True):
        assert {(r.id, r.parent_x) for r in superstep.request(s, "parent", ["x"], naive).collect()} == want


def test_closed_forms():
    assert abs(theory.sibling_share(10, 1000) - 0.00995) < 1e-5
    assert 0 < theory.removed_share(10, 1000) < theory.sibling_share(10, 1000)
    assert theory.mirror_threshold(34, 15) > 100
    assert 1 <= theory.replication(5, 9) <= 5


def test_cuts_moves_shards_and_changes(spark):
    g = make(spark, *SHAPES["star"])
    for s in ("random", "grid", "degree"):
        cut = placement.vertex_cut(g.arcs, 9, s)
        assert cut.count() == g.arcs.count() and cut.select("src", "dst").exceptAll(g.arcs).count() == 0
    place, log = placement.repartition_dynamic(g, 3, 1)
    assert place.count() == 29 and log[0]["after"] <= log[0]["before"]
    assert placement.shards(g.arcs, 3).select("src", "dst").exceptAll(g.arcs).count() == 0
    less = placement.mutate(g, del_v=spark.createDataFrame([(16,)], "id long"))
    assert less.arcs.count() == 0 and less.vertices.count() == 28
    with pytest.raises(ValueError):
        placement.mutate(g, del_v=g.vertices, allowed="edges")


def test_validation_and_mixer(spark):
    bad = Graph(spark.createDataFrame([(1, 2), (1, 2), (3, 3)], "src long, dst long"))
    assert {r.rule: r.n for r in violations(bad).collect()} == {"null_ends": 0, "repeated": 1, "loops": 1, "one_way": 2}
    got = [r[0] for r in spark.range(50).select(mix(__import__("pyspark").sql.functions.col("id") * 999983, 3)).collect()]
    assert got == [mix_int(k * 999983, 3) for k in range(50)]
    assert (mix_int(1234567890123, 7), mix_int(5, 1)) == (415829720, 1466212073)


def test_empty_graph(spark):
    g = make(spark, [], [])
    g = Graph(spark.createDataFrame([], "src long, dst long"), False, spark.createDataFrame([], "id long"))
    assert traversal.hashmin(g).state.count() == 0
    assert star_components(g.arcs).count() == 0
    assert matching.match(g).state.count() == 0


def test_sketched_plots_run_until_they_level_out(spark, monkeypatch):
    path = make(spark, *SHAPES["path"])
    exact = [r.pairs for r in diameter.exact(path).orderBy("h").collect()]
    assert exact[11] == exact[12] == 144 and len(exact) == 13
    plot = [r.est for r in diameter.hll(path).orderBy("h").collect()]
    assert [round(x) for x in plot] == exact
    masks = diameter.fm(path, 4).orderBy("h").collect()
    assert [r.h for r in masks] == list(range(len(masks))) and len(masks) > 7 and masks[-1].est == masks[-2].est
    assert [r.h for r in diameter.hll(path, max_h=2).orderBy("h").collect()] == [0, 1, 2]
    monkeypatch.setattr(diameter, "BOUND", 3)
    for run in (diameter.exact, diameter.hll, diameter.fm):
        with pytest.raises(RuntimeError):
            run(path)
