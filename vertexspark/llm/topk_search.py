"""Exact top-k inner products by best-first search in a metric tree.

The tree has four levels.  Routing objects are chosen from a bounded sample, more of them
as there are more vectors; every vector goes to its nearest one.  The vectors of a
routing object are dealt into groups of bounded size, and a group is cut into leaf pages, each
with a centre, a covering radius, the distance of its centre to the routing object, and the
distance of every vector to the centre.  By the Cauchy-Schwarz and triangle inequalities a
query's product with anything below a node is at most its product with the node's
object plus its own length times a stored distance, so groups and pages are left out by
what is known of their routing object, and vectors by what is known of their page, before any
product with them is computed.

Queries are rows and are never gathered.  Best first means two rounds: a query visits the
routing object of the highest bound, which with the sample gives it a k-th best product; then
it visits those whose bounds still reach that.  In a round queries are dealt to the groups that they
visit, in blocks of bounded size, and each block searches the group's pages in the order of
their bounds until these fall below its k-th best product.

Of equal vectors only the rows of the k + 1 smallest ids can be answers, so others are put aside
first; very common vectors cost no more than rare ones.

Defined results: vectors that are null or hold null or non-finite components,
and rows without id, take no part; shorter vectors count as filled with zeros;
rows that repeat an id are vectors of their own, but never answers to a query of
that id; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise

SAMPLE = 16_384  # bound of the sample that routing objects come from
FLOORS = 4096  # bound of the part of it that gives queries a first k-th best product
ROUTERS = 4096  # bound of the routing objects, which every worker knows
ROUTER_ROWS = 256  # vectors a routing object, while there are fewer of these
GROUP_ROWS = 4096  # vectors of a group
PAGE = 64
QUERY_BLOCK = 4096  # queries that search a group in one go
SLACK = 1e-6
UNITS = 256


def quantised(rows: DataFrame, units: int = UNITS, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(vec_id, v): floor(units * x) of every component of the vectors that take part."""
    x = F.transform(F.col(vector), lambda c: c.cast("double"))
    bad = F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    whole = rows.where(F.col(key).isNotNull() & F.col(vector).isNotNull() & ~F.coalesce(bad, F.lit(True)))
    return whole.select(F.col(key).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(units * c).cast("long")).alias("v"))


def _matrix(lists: list, dims: int) -> np.ndarray:
    out = np.zeros((len(lists), dims), np.int64)
    for k, v in enumerate(lists):
        out[k, : len(v)] = v
    return out


def spread(points: np.ndarray, n: int) -> np.ndarray:
    """Up to n points, each far from those before it."""
    if not len(points):
        return points
    picked = [0]
    gap = ((points - points[0]) ** 2).sum(axis=1)
    while len(picked) < n and gap.max() > 0:
        picked.append(int(gap.argmax()))
        gap = np.minimum(gap, ((points - points[picked[-1]]) ** 2).sum(axis=1))
    return points[picked]


def pages_of(ids: np.ndarray, vectors: np.ndarray, router: np.ndarray, size: int = PAGE) -> list[dict]:
    """Cut vectors into leaf pages by halving at their distance to a far point."""
    todo, out = [np.arange(len(ids))], []
    while todo:
        at = todo.pop()
        if len(at) > size:
            own = vectors[at].astype(float)
            far = own[((own - own.mean(axis=0)) ** 2).sum(axis=1).argmax()]
            order = at[np.argsort(((own - far) ** 2).sum(axis=1), kind="stable")]
            todo += [order[: len(order) // 2], order[len(order) // 2 :]]
            continue
        own = vectors[at].astype(float)
        centre = np.rint(own.mean(axis=0))
        reach = np.sqrt(((own - centre) ** 2).sum(axis=1))
        order = np.argsort(reach, kind="stable")
        out.append({"centre": centre.astype(np.int64).tobytes(), "radius": float(reach.max()), "parent": float(np.sqrt(((centre - router) ** 2).sum())), "ids": ids[at][order].tobytes(), "vectors": vectors[at][order].tobytes(), "reach": reach[order].tobytes()})
    return out


class Tree:
    """Pages below routing objects, as one task holds them."""

    def __init__(self, routers: np.ndarray, pages: list[dict]):
        dims = routers.shape[1]
        self.routers = routers.astype(float)
        self.pages = []
        self.below: dict[int, list[int]] = {}
        for p in pages:
            self.below.setdefault(p["router"], []).append(len(self.pages))
            self.pages.append((np.frombuffer(p["ids"], np.int64), np.frombuffer(p["vectors"], np.int64).reshape(-1, dims), np.frombuffer(p["reach"], float)))
        self.centres = np.array([np.frombuffer(p["centre"], np.int64) for p in pages], float).reshape(-1, dims)
        self.radius = np.array([p["radius"] for p in pages])
        self.parent = np.array([p["parent"] for p in pages])
        self.cover = {r: float((self.parent[at] + self.radius[at]).max()) for r, at in self.below.items()}
        self.below = {r: np.array(at) for r, at in self.below.items()}
        self.computed = 0  # products with page centres and vectors

    def search(self, query: np.ndarray, own: int, k: int, floor: float) -> list[tuple[int, int]]:
        """Best (score, id) pairs of score at least ``floor``; the best first, ties to the smaller id."""
        length = float(np.sqrt((query.astype(float) ** 2).sum()))
        to_router = self.routers @ query
        queue = [(-(to_router[r] + length * c) - SLACK, 0, r, 0.0) for r, c in self.cover.items()]
        heapq.heapify(queue)
        best: list[tuple[int, int]] = []  # heap of (score, -id): the worst first
        while queue:
            bound, level, node, product = heapq.heappop(queue)
            if -bound < floor:
                break
            if level == 0:
                at = self.below[node]
                high = to_router[node] + length * (self.parent[at] + self.radius[at]) + SLACK
                at, high = at[high >= floor], high[high >= floor]
                dots = self.centres[at] @ query
                self.computed += len(at)
                high = np.minimum(high, dots + length * self.radius[at] + SLACK)
                for h, p, d in zip(high.tolist(), at.tolist(), dots.tolist(), strict=True):
                    if h >= floor:
                        heapq.heappush(queue, (-h, 1, p, d))
                continue
            ids, vectors, reach = self.pages[node]
            # vectors are sorted by their distance to the centre: those too near it cannot reach the floor
            first = int(np.searchsorted(reach, (floor - product - SLACK) / length)) if length and floor > -np.inf else 0
            if first == len(ids):
                continue
            scores = vectors[first:] @ query
            self.computed += len(scores)
            for j in np.flatnonzero(scores >= floor).tolist():
                item = (int(scores[j]), -int(ids[first + j]))
                if -item[1] == own:
                    continue
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
            if len(best) == k:
                floor = max(floor, best[0][0])
        return [(s, -i) for s, i in sorted(best, reverse=True)]


def possible(rows: DataFrame, k: int) -> DataFrame:
    """Rows that can be among the k best of a query: of equal vectors those of the k + 1 smallest ids, k of an id."""
    of_id = Window.partitionBy("v", "vec_id").orderBy(F.lit(0))
    some = rows.withColumn("r", F.row_number().over(of_id)).where(F.col("r") <= k).drop("r")
    smallest = Window.partitionBy("v").orderBy("vec_id")
    return some.withColumn("r", F.dense_rank().over(smallest)).where(F.col("r") <= k + 1).drop("r")


def build(vectors: DataFrame, n: int, dims: int, sample: np.ndarray) -> tuple[np.ndarray, np.ndarray, DataFrame, DataFrame]:
    """Routing objects, their covering radii, the table of leaf pages, and (router, groups)."""
    import pyarrow as pa

    routers = spread(sample, int(min(ROUTERS, max(1, n // ROUTER_ROWS))))
    sent = vectors.sparkSession.sparkContext.broadcast(routers)  # at most ROUTERS vectors

    def route(batches):
        r = sent.value.astype(float)
        for batch in batches:
            v = _matrix(batch.column(1).to_pylist(), dims)
            near = np.concatenate([((r**2).sum(axis=1) - 2 * v[i : i + 1024].astype(float) @ r.T).argmin(axis=1) for i in range(0, max(1, len(v)), 1024)])
            yield pa.RecordBatch.from_arrays([pa.array(near, pa.int64()), batch.column(0), pa.array([x.tobytes() for x in v], pa.binary())], names=["router", "vec_id", "v"])

    placed = materialise(vectors.select("vec_id", "v").mapInArrow(route, "router long, vec_id long, v binary"), "routed")
    sizes = materialise(placed.groupBy("router").agg(F.ceil(F.count("*") / GROUP_ROWS).alias("groups")), "groups")  # a row per router
    parts = placed.join(F.broadcast(sizes), "router").withColumn("group", F.pmod(F.xxhash64("vec_id", "v"), F.col("groups"))).drop("groups")

    def make(key, table):
        ids = table.column("vec_id").to_numpy()
        v = np.frombuffer(b"".join(table.column("v").to_pylist()), np.int64).reshape(-1, dims)
        router = key[0].as_py()
        pages = pages_of(ids, v, sent.value[router].astype(float))
        kinds = {"centre": pa.binary(), "radius": pa.float64(), "parent": pa.float64(), "ids": pa.binary(), "vectors": pa.binary(), "reach": pa.binary()}
        own = [pa.array([key[i].as_py()] * len(pages), pa.int64()) for i in range(2)]
        return pa.table({"router": own[0], "group": own[1], **{c: pa.array([p[c] for p in pages], t) for c, t in kinds.items()}})

    pages = parts.groupBy("router", "group").applyInArrow(make, "router long, group long, centre binary, radius double, parent double, ids binary, vectors binary, reach binary")
    pages = materialise(pages, "pages")
    cover = np.full(len(routers), -np.inf)  # of routing objects without vectors
    for r in pages.groupBy("router").agg(F.max(F.col("parent") + F.col("radius")).alias("c")).collect():  # at most ROUTERS rows
        cover[r["router"]] = r["c"]
    return routers, cover, pages, sizes


def _visits(asking: DataFrame, routers: np.ndarray, cover: np.ndarray, first: bool, dims: int) -> DataFrame:
    """(router, q, own, v, floor): the first visit of each query, or all others that its floor allows."""
    import pyarrow as pa

    sent = asking.sparkSession.sparkContext.broadcast((routers, cover))

    def bound(batches):
        objects, reach = sent.value
        full = np.flatnonzero(np.isfinite(reach))
        for batch in batches:
            if not batch.num_rows or not len(full):
                continue
            v = np.frombuffer(b"".join(batch.column("v").to_pylist()), np.int64).reshape(-1, dims)
            floor = batch.column("floor").to_numpy(zero_copy_only=False)
            for i in range(0, len(v), 1024):
                q = v[i : i + 1024].astype(float)
                high = q @ objects[full].astype(float).T + np.sqrt((q**2).sum(axis=1))[:, None] * reach[full] + SLACK
                best = high.argmax(axis=1)
                if first:
                    row, at = np.arange(len(q)), best
                else:
                    open_ = high >= floor[i : i + 1024, None]
                    open_[np.arange(len(q)), best] = False
                    row, at = np.nonzero(open_)
                # row by row of the block, so that what is sent on at once stays small
                for j in range(0, len(row), 8192):
                    take = pa.array(row[j : j + 8192] + i)
                    yield pa.RecordBatch.from_arrays([pa.array(full[at[j : j + 8192]], pa.int64()), *[batch.column(c).take(take) for c in ("q", "own", "v", "floor")]], names=["router", "q", "own", "v", "floor"])

    return asking.select("q", "own", "v", "floor").mapInArrow(bound, "router long, q long, own long, v binary, floor double")


def _searched(visits: DataFrame, routers: np.ndarray, pages: DataFrame, sizes: DataFrame, k: int, blocks: int, dims: int) -> DataFrame:
    """(q, query_id, vec_id, score, computed): what the queries find in the groups that they visit."""
    import pyarrow as pa

    sent = visits.sparkSession.sparkContext.broadcast(routers)

    def look(asked: pa.Table, held: pa.Table) -> pa.Table:
        out: list[tuple] = []
        done = 0
        if len(asked) and len(held):
            tree = Tree(sent.value, held.to_pylist())
            v = np.frombuffer(b"".join(asked.column("v").to_pylist()), np.int64).reshape(-1, dims)
            for j, (q, own, floor) in enumerate(zip(asked.column("q").to_pylist(), asked.column("own").to_pylist(), asked.column("floor").to_pylist(), strict=True)):
                out += [(q, own, i, s, 0) for s, i in tree.search(v[j], own, k, floor)]
            done = tree.computed
            out.append((-1, -1, -1, 0, done))
        return pa.table({n: pa.array([x[c] for x in out], pa.int64()) for c, n in enumerate(("q", "query_id", "vec_id", "score", "computed"))})

    block = F.pmod(F.xxhash64("q"), F.lit(blocks)).alias("block")
    asked = visits.join(F.broadcast(sizes), "router").select("router", F.explode(F.sequence(F.lit(0).cast("long"), F.col("groups") - 1)).alias("group"), block, "q", "own", "v", "floor")
    held = pages.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    key = ["router", "group", "block"]
    return asked.groupBy(*key).cogroup(held.groupBy(*key)).applyInArrow(look, "q long, query_id long, vec_id long, score long, computed long")


def search(rows: DataFrame, queries: DataFrame, k: int = 5, tally: list[int] | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: for each (vec_id, v) of ``queries`` the k best of ``rows``.

    ``tally`` gets the products computed and those that comparing all would take.
    """
    import pyarrow as pa

    spark = rows.sparkSession
    n_all = rows.count() if tally is not None else 0
    rows = materialise(possible(rows, k), "vectors")
    queries = materialise(queries.select(F.monotonically_increasing_id().alias("q"), F.col("vec_id").alias("own"), "v"), "queries")
    dims = max(1, max((d.agg(F.max(F.size("v"))).first()[0] or 0) for d in (rows, queries)))
    n, n_queries = rows.count(), queries.count()
    picked = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_000)) < min(1_000_000, SAMPLE * 900_000 // max(n, 1))) if n > SAMPLE else rows
    drawn = picked.orderBy("vec_id").limit(SAMPLE).collect()
    sample = _matrix([r["v"] for r in drawn], dims)
    routers, cover, pages, sizes = build(rows, n, dims, sample) if n else (np.zeros((0, dims)), np.zeros(0), None, None)
    step = max(1, -(-len(drawn) // FLOORS))
    known = spark.sparkContext.broadcast((sample[::step], np.array([r["vec_id"] for r in drawn], np.int64)[::step]))

    def start(batches):
        points, ids = known.value
        for batch in batches:
            own, v = batch.column("own").to_numpy(), _matrix(batch.column("v").to_pylist(), dims)
            floor = np.full(len(own), -np.inf)
            if len(points) > k:
                for i in range(0, len(own), 512):
                    scores = (v[i : i + 512] @ points.T).astype(float)
                    scores[own[i : i + 512, None] == ids[None, :]] = -np.inf
                    floor[i : i + 512] = np.partition(scores, len(points) - k, axis=1)[:, len(points) - k]
            yield pa.RecordBatch.from_arrays([batch.column("q"), batch.column("own"), pa.array([x.tobytes() for x in v], pa.binary()), pa.array(floor)], names=["q", "own", "v", "floor"])

    asking = materialise(queries.mapInArrow(start, "q long, own long, v binary, floor double"), "asking")
    if not n:
        return asking.limit(0).select(F.col("own").alias("query_id"), F.lit(0).alias("rank"), F.col("own").alias("vec_id"), F.col("own").alias("score"))
    blocks = max(1, -(-n_queries // (QUERY_BLOCK * 3 // 4)))
    found = materialise(_searched(_visits(asking, routers, cover, True, dims), routers, pages, sizes, k, blocks, dims), "first")
    # the k-th best product so far, where k were found
    best = Window.partitionBy("q").orderBy(F.desc("score"), "vec_id")
    top = lambda df: df.where("q >= 0").withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    kth = top(found).where(F.col("rank") == k).select(F.col("q").alias("_q"), F.col("score").cast("double").alias("kth"))
    asking = materialise(asking.join(kth, asking["q"] == F.col("_q"), "left").withColumn("floor", F.greatest("floor", F.coalesce("kth", "floor"))).drop("_q", "kth"), "asking")
    rest = materialise(_searched(_visits(asking, routers, cover, False, dims), routers, pages, sizes, k, blocks, dims), "rest")
    both = found.union(rest)
    if tally is not None:
        tally += [both.agg(F.sum("computed")).first()[0] or 0, n_all * n_queries]
    return top(both).select("query_id", "rank", "vec_id", "score")


def op5(spark, sf_dir: str) -> DataFrame:
    rows = quantised(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return search(rows, rows.where(F.col("vec_id") % 50 == 0))


SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
           WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda z: z[1] * z[2]))::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
