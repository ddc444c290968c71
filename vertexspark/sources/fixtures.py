"""Graphs derived from the given tables, each with the SQL that gives the same arcs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vertexspark.core.order import numbered_in_order
from vertexspark.model.graph import Graph, flip, symmetrise, text_id, tidy, vid

CENTS = "CAST(round({c} * 100) AS BIGINT)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _both(arcs: DataFrame) -> Graph:
    return Graph(tidy(arcs.unionByName(flip(arcs))))


def buys(spark: SparkSession, sf: str) -> Graph:
    """Customer - part; weight: lowest price of the pair in cents."""
    o = table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice")
    rows = o.join(li, F.col("o_orderkey") == F.col("l_orderkey"))
    return _both(rows.select(vid("o_custkey", "customer").alias("src"), vid("l_partkey", "part").alias("dst"), F.expr(CENTS.format(c="l_extendedprice")).alias("w")))


def supply(spark: SparkSession, sf: str) -> Graph:
    """Supplier - part, with hubs; weight as in :func:`buys`."""
    li = table(spark, sf, "lineitem")
    return _both(li.select(vid("l_suppkey", "supplier").alias("src"), vid("l_partkey", "part").alias("dst"), F.expr(CENTS.format(c="l_extendedprice")).alias("w")))


def copurchase(spark: SparkSession, sf: str) -> Graph:
    """Parts that share an order."""
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey").distinct()
    a, b = li.withColumnRenamed("l_partkey", "a"), li.withColumnRenamed("l_partkey", "b")
    pairs = a.join(b, "l_orderkey").where("a <> b").select("a", "b").distinct()
    return Graph(pairs.select(vid("a", "part").alias("src"), vid("b", "part").alias("dst"), (1 + F.pmod(7 * F.col("a") + 7 * F.col("b"), F.lit(13))).cast("long").alias("w")))


def basket(spark: SparkSession, sf: str) -> Graph:
    """Each part of an order to the next one; directed."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey")
    rows = table(spark, sf, "lineitem").select("l_partkey", F.lead("l_partkey").over(w).alias("next"))
    return Graph(tidy(rows.where("next IS NOT NULL").select(vid("l_partkey", "part").alias("src"), vid("next", "part").alias("dst"))), directed=True)


def refs_directed(spark: SparkSession, sf: str) -> Graph:
    """Foreign keys as written."""
    t = {n: table(spark, sf, n) for n in ("nation", "customer", "supplier", "orders", "lineitem")}
    link = lambda df, a, ka, b, kb: df.select(vid(a, ka).alias("src"), vid(b, kb).alias("dst"))
    parts = [
        link(t["nation"], "n_nationkey", "nation", "n_regionkey", "region"),
        link(t["customer"], "c_custkey", "customer", "c_nationkey", "nation"),
        link(t["supplier"], "s_suppkey", "supplier", "s_nationkey", "nation"),
        link(t["orders"], "o_orderkey", "order", "o_custkey", "customer"),
        link(t["lineitem"], "l_orderkey", "order", "l_partkey", "part"),
        link(t["lineitem"], "l_orderkey", "order", "l_suppkey", "supplier"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return Graph(tidy(out), directed=True)


def refs(spark: SparkSession, sf: str) -> Graph:
    return refs_directed(spark, sf).symmetric()


def trail(spark: SparkSession, sf: str) -> Graph:
    """Each event to its user's next one, and the users' first events in a chain."""
    e = table(spark, sf, "events").select("event_id", "ts", "user_id")
    nxt = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    steps = e.select("event_id", nxt.alias("next")).where("next IS NOT NULL")
    first = numbered_in_order(e.groupBy("user_id").agg(F.min("event_id").alias("event_id")), F.col("user_id"))
    after = first.select(F.col("event_id").alias("next"), (F.col("place") - 1).alias("place"))
    rungs = first.join(after, "place").select("event_id", "next")
    rows = steps.union(rungs)
    return _both(rows.select(vid("event_id", "event").alias("src"), vid("next", "event").alias("dst")))


def lattice(spark: SparkSession, sf: str) -> Graph:
    """Part keys on a grid, right and down neighbours."""
    p = table(spark, sf, "part").select("p_partkey")
    size = p.agg(F.count("*").alias("n")).select("n", F.floor(F.floor(F.sqrt("n")) / 2).cast("long").alias("width"))
    i = F.col("p_partkey")  # keys count from 0
    rows = p.join(F.broadcast(size), F.lit(True))  # one row
    right = rows.where((F.pmod(i, F.col("width")) < F.col("width") - 1) & (i + 1 < F.col("n"))).select("p_partkey", (F.col("p_partkey") + 1).alias("to"))
    down = rows.where(i + F.col("width") < F.col("n")).select("p_partkey", (F.col("p_partkey") + F.col("width")).alias("to"))
    both = right.union(down)
    return _both(both.select(vid("p_partkey", "part").alias("src"), vid("to", "part").alias("dst")))


def threads(spark: SparkSession, sf: str) -> Graph:
    """Consecutive turns of conversations: many small components."""
    c = table(spark, sf, "conversations").select("conv_id", "turn").distinct()
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    rows = c.select("conv_id", "turn", nxt.alias("next")).where("next IS NOT NULL")
    at = lambda turn: vid(F.col("conv_id") * 64 + F.col(turn), "turn")
    return _both(rows.select(at("turn").alias("src"), at("next").alias("dst")))


HREF = 'href="([^"]*)"'


def web_directed(spark: SparkSession, sf: str) -> Graph:
    """Page to linked path, host to page."""
    p = table(spark, sf, "pages")
    links = p.select("url", F.explode(F.regexp_extract_all("html", F.lit(HREF), 1)).alias("path")).where("path <> ''")
    a = links.select(text_id("url", "page").alias("src"), text_id("path", "path").alias("dst"))
    host = F.regexp_extract("url", "^[a-z]+://([^/]*)", 1)
    b = p.select(text_id(host, "host").alias("src"), text_id("url", "page").alias("dst"))
    return Graph(tidy(a.union(b)), directed=True)


def web(spark: SparkSession, sf: str) -> Graph:
    return web_directed(spark, sf).symmetric()


def dupes(spark: SparkSession, sf: str) -> Graph:
    """Document - line of more than 20 characters."""
    d = table(spark, sf, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") > 20)
    return _both(d.select(vid("doc_id", "document").alias("src"), text_id("line", "line").alias("dst")))


GRAPHS: dict[str, Callable[[SparkSession, str], Graph]] = {
    "g_buys": buys, "g_supply": supply, "g_copurchase": copurchase, "g_basket": basket, "g_refs": refs, "g_refs_directed": refs_directed,
    "g_trail": trail, "g_lattice": lattice, "g_threads": threads, "g_web": web, "g_web_directed": web_directed, "g_dupes": dupes,
}


def _two(pairs: str, w: bool = False) -> str:
    extra, out = (", w", ", min(w)::BIGINT AS w") if w else ("", "")
    return f"SELECT src, dst{out} FROM (WITH _p AS ({pairs}) SELECT src, dst{extra} FROM _p UNION ALL SELECT dst, src{extra} FROM _p) WHERE src <> dst GROUP BY src, dst"


def _sid(text: str, tag: int) -> str:
    return f"(('0x' || substr(md5({text}), 1, 14))::BIGINT * 16 + {tag})"


_REFS = """SELECT (n_nationkey::BIGINT * 16 + 1) AS src, (n_regionkey::BIGINT * 16) AS dst FROM nation
UNION SELECT c_custkey * 16 + 2, c_nationkey::BIGINT * 16 + 1 FROM customer
UNION SELECT s_suppkey * 16 + 3, s_nationkey::BIGINT * 16 + 1 FROM supplier
UNION SELECT o_orderkey * 16 + 5, o_custkey * 16 + 2 FROM orders
UNION SELECT l_orderkey * 16 + 5, l_partkey * 16 + 4 FROM lineitem
UNION SELECT l_orderkey * 16 + 5, l_suppkey * 16 + 3 FROM lineitem"""
_WEB = f"""SELECT DISTINCT src, dst FROM (SELECT {_sid('url', 9)} AS src, {_sid('path', 11)} AS dst FROM (SELECT url, unnest(regexp_extract_all(html, '{HREF}', 1)) AS path FROM pages) WHERE path <> ''
UNION ALL SELECT {_sid("regexp_extract(url, '^[a-z]+://([^/]*)', 1)", 10)}, {_sid('url', 9)} FROM pages) WHERE src <> dst"""
_PRICE = "round(l_extendedprice * 100)::BIGINT"

#: The arcs of each graph in SQL.
SQL: dict[str, str] = {
    "g_buys": _two(f"SELECT o_custkey * 16 + 2 AS src, l_partkey * 16 + 4 AS dst, {_PRICE} AS w FROM orders JOIN lineitem ON o_orderkey = l_orderkey", True),
    "g_supply": _two(f"SELECT l_suppkey * 16 + 3 AS src, l_partkey * 16 + 4 AS dst, {_PRICE} AS w FROM lineitem", True),
    "g_copurchase": "SELECT DISTINCT a.l_partkey * 16 + 4 AS src, b.l_partkey * 16 + 4 AS dst, (1 + (7 * a.l_partkey + 7 * b.l_partkey) % 13)::BIGINT AS w FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey",
    "g_basket": "SELECT DISTINCT l_partkey * 16 + 4 AS src, nx * 16 + 4 AS dst FROM (SELECT l_partkey, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) AS nx FROM lineitem) WHERE nx <> l_partkey",
    "g_refs_directed": _REFS,
    "g_refs": _two(_REFS),
    "g_trail": _two("SELECT event_id * 16 + 7 AS src, nx * 16 + 7 AS dst FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nx FROM events UNION ALL SELECT e, lead(e) OVER (ORDER BY user_id) FROM (SELECT user_id, min(event_id) AS e FROM events GROUP BY user_id)) WHERE nx IS NOT NULL"),
    "g_lattice": _two("SELECT p_partkey * 16 + 4 AS src, (p_partkey + s) * 16 + 4 AS dst FROM part, (SELECT count(*) AS n, floor(floor(sqrt(count(*))) / 2)::BIGINT AS width FROM part) z, (SELECT unnest([0, 1]) AS k), LATERAL (SELECT CASE k WHEN 0 THEN 1 ELSE width END AS s) WHERE p_partkey + s < n AND (k = 1 OR p_partkey % width < width - 1)"),
    "g_threads": _two("SELECT (conv_id * 64 + turn) * 16 + 12 AS src, (conv_id * 64 + nx) * 16 + 12 AS dst FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nx FROM (SELECT DISTINCT conv_id, turn FROM conversations)) WHERE nx IS NOT NULL"),
    "g_web_directed": _WEB,
    "g_web": _two(_WEB),
    "g_dupes": _two(f"SELECT doc_id * 16 + 8 AS src, {_sid('line', 14)} AS dst FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 20"),
}
