"""Engines and techniques against each other and against plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from test_engine import SHAPES, labels, make
from vertexspark.algo import forest, matching, star_components as stars, traversal
from vertexspark.core import blocks, gas, placement, skew, superstep, windows
from vertexspark.core.lineage import materialise, release
from vertexspark.core.order import numbered_in_order
from vertexspark.core.superstep import Account, Mirror
from vertexspark.operators import profiles, user


def mesh(spark, n=60, seed=3):
    r = random.Random(seed)
    edges = sorted({(16 * min(a, b), 16 * max(a, b)) for a, b in ((r.randrange(1, n), r.randrange(1, n)) for _ in range(n)) if a != b})
    return make(spark, edges), labels(edges, sorted({x for e in edges for x in e}))


def answer(df):
    return {r[0]: r[1] for r in df.collect()}


def test_overlaid_states_give_the_same_answers(spark, monkeypatch):
    g, want = mesh(spark, 200)
    path = make(spark, *SHAPES["path"])
    plain = traversal.bfs(path, 16)
    monkeypatch.setattr(superstep, "OVERLAY_ROWS", 0)
    job = traversal.hashmin(g)
    assert answer(job.state.select("id", "cc")) == want and job.stop == "halted"
    over = traversal.bfs(path, 16)
    assert answer(over.state.select("id", "level")) == answer(plain.state.select("id", "level"))
    assert [x["msgs"] for x in over.log] == [x["msgs"] for x in plain.log]
    monkeypatch.setattr(superstep, "BROADCAST_ROWS", 0)  # and where nothing may be sent to all workers
    assert answer(traversal.hashmin(g, mirror=Mirror(3, True)).state.select("id", "cc")) == want


@pytest.mark.parametrize("options", [{}, {"blocks": 3}, {"cut": "grid", "parts": 9}, {"cut": "degree", "blocks": 2}])
def test_gather_apply_scatter(spark, options):
    g, want = mesh(spark)
    job = gas.hashmin(g, **options)
    assert answer(job.state) == want and job.stop == "halted"
    colors = answer(gas.greedy_coloring(g, **options).state)
    assert all(colors[r.src] != colors[r.dst] for r in g.arcs.collect())


def test_out_of_core_and_blocks(spark):
    g, want = mesh(spark)
    assert answer(windows.hashmin(g, 3).state) == want
    assert answer(blocks.components(g, blocks=4).state) == want
    path = make(spark, *SHAPES["path"])
    hops = answer(traversal.bfs(path, 16).state.select("id", "level"))
    assert answer(windows.sssp(path, 16, 3).state) == answer(blocks.sssp(path, 16, blocks=3).state) == hops
    inside = blocks.sssp(path, 16, of=lambda c: F.lit(0).cast("long"))
    assert len(inside.log) <= 1 and answer(inside.state) == hops
    cut = placement.shards(g.arcs, 3)
    assert placement.unsorted_rows(cut) == 0
    assert placement.unsorted_rows(materialise(g.arcs.coalesce(1).sort(F.desc("src")), "unsorted")) > 0


def test_blocks_of_a_long_grid_meet_in_few_rounds(spark):
    n, wide = 2400, 16  # with blocks of scattered strips of keys, rounds grow with the rows of the grid
    edges = [(16 * i + 4, 16 * j + 4) for i in range(n) for j in (i + 1, i + wide) if j < n and (j > i + 1 or j % wide)]
    job = blocks.components(make(spark, edges), blocks=8, max_rounds=12)
    assert job.stop == "halted" and set(answer(job.state).values()) == {4}
    apart = [e for e in edges if e[0] // 16 // 200 == e[1] // 16 // 200]  # components within and across blocks
    assert answer(blocks.components(make(spark, apart), blocks=5).state) == labels(apart, {x for e in apart for x in e})


def test_moves_lower_the_cut_and_keep_the_load(spark):
    g, _ = mesh(spark, 300, 8)
    place, log = placement.repartition_dynamic(g, 3, 4, 20)
    cuts = [log[0]["before"], *[x["after"] for x in log]]
    assert all(b <= a for a, b in zip(cuts, cuts[1:], strict=False)) and cuts[-1] < cuts[0] and log[0]["moved"] > 0
    n = g.vertices.count()
    assert place.count() == n and max(r["count"] for r in place.groupBy("wrk").count().collect()) <= 1.1 * n / 3 + 1


def test_accounts_against_plain_counts(spark):
    g, _ = mesh(spark, 80, 5)
    account = Account(g, 4, 3)
    log = traversal.bfs(g, g.vertices.agg(F.min("id")).first()[0], account=account).log
    arcs, level = [(r.src, r.dst) for r in g.arcs.collect()], answer(traversal.bfs(g, g.vertices.agg(F.min("id")).first()[0]).state.select("id", "level"))
    deg = {s: sum(a == s for a, _ in arcs) for s, _ in arcs}
    for step, x in enumerate(log):
        sent = [(s, d) for s, d in arcs if level.get(s) == step]
        work = lambda v: v // 16 % 4
        assert x["raw"] == x["msgs"] == len(sent) and x["combined"] == len({(work(s), d) for s, d in sent})
        assert x["lalp"] == len({(s, work(d)) for s, d in sent if deg[s] >= 3}) + sum(deg[s] < 3 for s, _ in sent)
        assert sum(s["raw"] for s in account.steps if s["step"] == step) == len(sent)


def test_one_root_does_not_meet_in_one_task(spark):
    n = 4000
    state = materialise(spark.range(n).select("id", F.lit(0).cast("long").alias("parent"), (F.col("id") * 2).alias("x")), "asking")
    sizes = state.groupBy("parent").agg(F.count("*").alias("n"))
    table = state.select(F.col("id").alias("parent"), F.col("x").alias("parent_x"))
    kept = spark.conf.get("spark.sql.adaptive.enabled"), spark.conf.get("spark.sql.shuffle.partitions"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        for name, value in (("spark.sql.adaptive.enabled", "false"), ("spark.sql.shuffle.partitions", "16"), ("spark.sql.autoBroadcastJoinThreshold", "-1")):
            spark.conf.set(name, value)
        got = skew.attach(state, table, "parent", sizes, n, F.col("id"), "left").withColumn("part", F.spark_partition_id())
        per = [r["count"] for r in got.groupBy("part").count().collect()]
        assert sum(per) == n and max(per) < n / 4
        assert got.where("parent_x <> 0").count() == 0
        naive = state.join(table, "parent", "left").withColumn("part", F.spark_partition_id())
        assert max(r["count"] for r in naive.groupBy("part").count().collect()) == n
    finally:
        for name, value in zip(("spark.sql.adaptive.enabled", "spark.sql.shuffle.partitions", "spark.sql.autoBroadcastJoinThreshold"), kept, strict=True):
            spark.conf.set(name, value)


def test_requests_beyond_broadcast(spark, monkeypatch):
    monkeypatch.setattr(superstep, "BROADCAST_ROWS", 0)
    g, want = mesh(spark)
    assert answer(forest.hook_and_jump(g).state) == want


def test_serial_and_distributed_contraction(spark):
    g, want = mesh(spark, 120, 9)
    assert answer(stars.star_components(g.arcs)) == answer(stars.star_components(g.arcs, serial_below=10**6)) == want
    assert stars.star_components(g.arcs.limit(0), serial_below=10**6).count() == 0


def test_places_in_a_global_order(spark):
    rows = [(k * 37 % 101, f"s{k % 7}" if k % 9 else None) for k in range(300)]
    df = spark.createDataFrame(rows, "a long, b string").repartition(5)
    got = sorted((r.place, r.a) for r in numbered_in_order(df, F.col("a"), F.col("b")).collect())
    assert [p for p, _ in got] == list(range(300)) and [a for _, a in got] == sorted(a for a, _ in rows)
    assert numbered_in_order(df.limit(0), F.col("a")).count() == 0


def test_released_tables_are_gone(spark):
    t = materialise(spark.range(5), "t")
    release(t)
    with pytest.raises(Exception):
        spark.read.parquet(t._scratch)
    release(None)


def test_jobs_are_reported_by_phase(spark, tmp_path):
    g, want = mesh(spark)
    for name, p in profiles.PROFILES.items():
        r = profiles.run_job(lambda: g, p, "hashmin", "mesh", str(tmp_path / name.replace(" ", "")), 4)
        assert r.stop == "halted" and r.supersteps and r.compute_ms > 0 and r.dump_ms > 0
        assert answer(spark.read.parquet(str(tmp_path / name)).select("id", "cc")) == want
    with pytest.raises(profiles.Unsupported):
        profiles.run(profiles.PROFILES["gas_cut"], "matching", g)


def test_random_choice_is_maximal(spark):
    edges = [(16 * a + 2, 16 * b + 4) for a in range(6) for b in range(6) if (a * b) % 4 != 1]
    m = {tuple(x) for x in matching.match(make(spark, edges), choose="rand").state.collect()}
    left, right = {a for a, _ in m}, {b for _, b in m}
    assert len(left) == len(right) == len(m) and all(a in left or b in right for a, b in edges)


def test_combiners_must_not_see_the_order(spark):
    r = random.Random(1)
    rows = [(r.randrange(5), r.randrange(100)) for _ in range(200)]
    want = {}
    for d, x in rows:
        want[d] = max(want.get(d, 0), x)
    for _ in range(3):
        r.shuffle(rows)
        df = spark.createDataFrame(rows, "dst long, value long").repartition(r.randrange(1, 5))
        assert {x.dst: x.value for x in user.custom_combine(df, max).collect()} == want


def test_jobs_that_share_an_account_count_each_step_once(spark, monkeypatch):
    g, names = make(spark, *SHAPES["star"]).settled(), ("bsp_core", "bsp_combine")
    cost = lambda name, **how: profiles.run_job(lambda: g, profiles.PROFILES[name], "hashmin", "mesh", **how)
    own = [(r.supersteps, r.updates, r.messages) for r in (cost(name, workers=4) for name in names)]
    calls, count = [], Account._count
    monkeypatch.setattr(Account, "_count", lambda *a: calls.append(1) or count(*a))
    shared = Account(g, 4)
    assert [(r.supersteps, r.updates, r.messages) for r in (cost(name, account=shared) for name in names)] == own
    assert len(calls) == own[0][0] and len({s["step"] for s in shared.steps}) == own[0][0]
