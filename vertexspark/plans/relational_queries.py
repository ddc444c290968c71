"""Queries over the relational surface that users of the methods need: joins, reports, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from vertexspark.core.order import numbered_in_order
from vertexspark.plans.registry import query, views


def _t(spark, sf, name):
    return spark.read.parquet(f"{sf}/{name}.parquet")


# joins

@query("join_inner", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
def join_inner(spark, sf):
    return _t(spark, sf, "orders").join(_t(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")


@query("join_left", "SELECT c_custkey, count(o_orderkey)::BIGINT AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def join_left(spark, sf):
    # counted before the join, so that only one row a customer is shuffled
    n = _t(spark, sf, "orders").groupBy("o_custkey").agg(F.count("o_orderkey").alias("n"))
    return _t(spark, sf, "customer").join(n, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("long").alias("orders"))


@query("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS small, b.n AS large FROM (SELECT p_size AS k, count(*)::BIGINT AS n FROM part WHERE p_size < 30 GROUP BY 1) a FULL JOIN (SELECT p_size AS k, count(*)::BIGINT AS n FROM part WHERE p_size > 20 GROUP BY 1) b ON a.k = b.k")
def join_full(spark, sf):
    p = _t(spark, sf, "part")
    a = p.where("p_size < 30").groupBy(F.col("p_size").alias("k")).agg(F.count("*").alias("small"))
    b = p.where("p_size > 20").groupBy(F.col("p_size").alias("k")).agg(F.count("*").alias("large"))
    return a.join(b, "k", "full")


@query("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def join_semi(spark, sf):
    return _t(spark, sf, "customer").join(_t(spark, sf, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "leftsemi").select("c_custkey")


@query("join_anti", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def join_anti(spark, sf):
    return _t(spark, sf, "orders").join(_t(spark, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "leftanti").select("o_orderkey")


@query("join_cross_global", "SELECT s_suppkey, s_nationkey FROM supplier WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier)")
def join_cross_global(spark, sf):
    s = _t(spark, sf, "supplier")
    mean = s.agg(F.avg("s_acctbal").alias("mean"))  # one row for all workers
    return s.join(F.broadcast(mean), F.col("s_acctbal") > F.col("mean")).select("s_suppkey", "s_nationkey")


@query("join_range_shard", "SELECT lo, count(*)::BIGINT AS n FROM (SELECT unnest(range(0, 500000, 50000))::BIGINT AS lo) r JOIN orders ON o_totalprice >= lo AND o_totalprice < lo + 50000 GROUP BY lo")
def join_range_shard(spark, sf):
    # an interval per bin makes the range join an equality on the bin
    r = spark.range(10).select((F.col("id") * 50000).alias("lo"), F.col("id").alias("bin"))
    o = _t(spark, sf, "orders").select(F.floor(F.col("o_totalprice") / 50000).alias("bin"))
    return o.join(F.broadcast(r), "bin").groupBy("lo").agg(F.count("*").alias("n"))


_ASOF = """SELECT o_orderkey, max(event_id) AS event_id FROM (SELECT o_orderkey, o_custkey, o_orderdate FROM orders) o
JOIN (SELECT event_id, user_id, ts FROM events) e ON user_id = o_custkey AND ts <= o_orderdate GROUP BY o_orderkey"""


@query("join_asof_event", """WITH u AS (SELECT o_custkey AS k, o_orderdate AS t, 1 AS side, o_orderkey AS o, NULL::BIGINT AS e FROM orders UNION ALL SELECT user_id, ts, 0, NULL, event_id FROM events),
w AS (SELECT o, last_value(e IGNORE NULLS) OVER (PARTITION BY k ORDER BY t, side, coalesce(e, o) ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS event_id FROM u) SELECT o AS o_orderkey, event_id FROM w WHERE o IS NOT NULL""")
def join_asof_event(spark, sf):
    o = _t(spark, sf, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(1).alias("side"), F.col("o_orderkey").alias("o"), F.lit(None).cast("long").alias("e"))
    e = _t(spark, sf, "events").select("user_id", "ts", F.lit(0), F.lit(None).cast("long"), "event_id")
    w = Window.partitionBy("k").orderBy("t", "side", F.coalesce("e", "o")).rowsBetween(Window.unboundedPreceding, 0)
    return o.union(e).withColumn("event_id", F.last("e", True).over(w)).where("o IS NOT NULL").select(F.col("o").alias("o_orderkey"), "event_id")


@query("join_interval_event", "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval_event(spark, sf):
    e = _t(spark, sf, "events").select("event_id", "user_id", "ts")
    hour = F.date_trunc("hour", "ts")
    a = e.select(F.col("event_id").alias("first"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(hour, hour + F.expr("INTERVAL 1 HOUR"))).alias("slot"))
    b = e.select(F.col("event_id").alias("second"), "user_id", F.col("ts").alias("t2"), hour.alias("slot"))
    return a.join(b, ["user_id", "slot"]).where("t2 > t1 AND t2 <= t1 + INTERVAL 1 HOUR").select("first", "second")


@query("join_self_grandparent", "SELECT c.c_custkey, n.n_regionkey FROM customer c JOIN nation n ON c.c_nationkey = n.n_nationkey")
def join_self_grandparent(spark, sf):
    from vertexspark.core.superstep import request

    n = _t(spark, sf, "nation").select((F.col("n_nationkey").cast("long") * 16 + 1).alias("id"), F.col("n_regionkey").alias("parent"))
    c = _t(spark, sf, "customer").select((F.col("c_custkey") * 16 + 2).alias("id"), (F.col("c_nationkey").cast("long") * 16 + 1).alias("parent"))
    got = request(c.union(n.select("id", F.col("parent").cast("long"))), "parent", ["parent"])
    return got.where("id % 16 = 2").select(F.shiftright("id", 4).alias("c_custkey"), F.col("parent_parent").cast("int").alias("n_regionkey"))


@query("join_lateral_topk", "SELECT l_suppkey, l_partkey, r FROM (SELECT l_suppkey, l_partkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY q DESC, l_partkey)::INTEGER AS r FROM (SELECT l_suppkey, l_partkey, sum(l_quantity) AS q FROM lineitem GROUP BY ALL)) WHERE r <= 3")
def join_lateral_topk(spark, sf):
    q = _t(spark, sf, "lineitem").groupBy("l_suppkey", "l_partkey").agg(F.sum("l_quantity").alias("q"))
    w = Window.partitionBy("l_suppkey").orderBy(F.desc("q"), "l_partkey")
    return q.withColumn("r", F.row_number().over(w)).where("r <= 3").select("l_suppkey", "l_partkey", "r")


# aggregates, windows, sets

def surface(name: str, tables: tuple[str, ...], spark_sql: str, sql: str | None = None) -> None:
    query(name, sql or spark_sql)(lambda spark, sf, text=spark_sql, t=tables: views(spark, sf, *t).sql(text))


surface("msg_distinct", ("lineitem",), "SELECT count(DISTINCT l_suppkey % 15, l_partkey) AS n FROM lineitem", "SELECT count(DISTINCT (l_suppkey % 15, l_partkey)) AS n FROM lineitem")
surface("topk_per_class", ("part",), "SELECT p_type, p_partkey FROM (SELECT p_type, p_partkey, row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) t WHERE r <= 2")
surface("running_msgs", ("events",), "SELECT day, n, sum(n) OVER (ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS total FROM (SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY CAST(ts AS DATE)) t", "SELECT day, n, (sum(n) OVER (ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::BIGINT AS total FROM (SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY CAST(ts AS DATE)) t")
@query("degree_deciles", "SELECT tile::INTEGER AS tile, count(*) AS n, min(d) AS least, max(d) AS most FROM (SELECT d, ntile(10) OVER (ORDER BY d, o_custkey) AS tile FROM (SELECT o_custkey, count(*) AS d FROM orders GROUP BY o_custkey) a) b GROUP BY tile")
def degree_deciles(spark, sf):
    deg = numbered_in_order(_t(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("d")), F.col("d"), F.col("o_custkey"))
    n = deg.agg(F.count("*").alias("n"))
    q, r, at = F.expr("n div 10"), F.expr("n % 10"), F.col("place")
    long = r * (q + 1)  # places in the tiles that have one row more
    tile = F.when(at < long, F.floor(at / (q + 1))).otherwise(r + F.floor((at - long) / F.greatest(q, F.lit(1)))) + 1
    return deg.join(F.broadcast(n), F.lit(True)).groupBy(tile.cast("int").alias("tile")).agg(F.count("*").alias("n"), F.min("d").alias("least"), F.max("d").alias("most"))


surface("arcs_union", ("customer", "supplier"), "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
surface("arcs_intersect", ("customer", "supplier"), "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
surface("arcs_except", ("orders", "lineitem"), "SELECT o_orderkey AS k FROM orders EXCEPT SELECT l_orderkey FROM lineitem")
surface("fn_string", ("customer",), "SELECT c_custkey, lower(c_mktsegment) AS seg, length(c_name) AS n, substr(c_name, 1, 4) AS head, concat_ws('-', c_name, c_mktsegment) AS both, md5(c_name) AS h FROM customer", "SELECT c_custkey, lower(c_mktsegment) AS seg, length(c_name)::INTEGER AS n, substr(c_name, 1, 4) AS head, concat_ws('-', c_name, c_mktsegment) AS both, md5(c_name) AS h FROM customer")
surface("fn_url", ("pages",), "SELECT page_id, parse_url(url, 'HOST') AS host, parse_url(url, 'PATH') AS path FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/]*([^?#]*)', 1) AS path FROM pages")
surface("fn_date", ("orders",), "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, datediff(CAST(o_orderdate AS DATE), DATE'1992-01-01') AS days, year(o_orderdate) AS y FROM orders", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))::INTEGER AS days, year(o_orderdate)::INTEGER AS y FROM orders")
surface("fn_math", ("part",), "SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(exp(p_size / 50.0D), 6) AS e, floor(p_retailprice / 7) AS f, greatest(p_size, 25) AS g, round(pow(p_size, 1.5D), 6) AS p FROM part", "SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(exp(p_size / 50.0::DOUBLE), 6) AS e, floor(p_retailprice / 7)::BIGINT AS f, greatest(p_size, 25) AS g, round(pow(p_size, 1.5::DOUBLE), 6) AS p FROM part")
surface("fn_bits", ("part",), "SELECT p_partkey, p_partkey & 255 AS a, p_partkey | 16 AS o, p_partkey ^ 7 AS x, bit_count(p_partkey) AS c, shiftleft(p_partkey, 3) AS s FROM part", "SELECT p_partkey, p_partkey & 255 AS a, p_partkey | 16 AS o, xor(p_partkey, 7) AS x, bit_count(p_partkey)::INTEGER AS c, p_partkey << 3 AS s FROM part")
surface("fn_array", ("lineitem",), "SELECT l_orderkey, array_max(s) AS most, cardinality(s) AS n, aggregate(s, 0L, (a, x) -> a + x) AS total, filter(s, x -> x % 2 = 0) AS even FROM (SELECT l_orderkey, sort_array(collect_set(l_partkey)) AS s FROM lineitem GROUP BY l_orderkey) t", "SELECT l_orderkey, list_max(s) AS most, len(s)::INTEGER AS n, list_sum(s)::BIGINT AS total, list_filter(s, lambda x: x % 2 = 0) AS even FROM (SELECT l_orderkey, list_sort(list_distinct(list(l_partkey))) AS s FROM lineitem GROUP BY l_orderkey) t")
surface("fn_json", ("events",), "SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")


@query("fn_map", "SELECT l_orderkey, count(*)::BIGINT AS parts, sum(n)::BIGINT AS lines FROM (SELECT l_orderkey, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL HAVING count(*) >= 1) GROUP BY l_orderkey")
def fn_map(spark, sf):
    per = _t(spark, sf, "lineitem").groupBy("l_orderkey", "l_partkey").agg(F.count("*").alias("n"))
    m = per.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_partkey", "n"))).alias("m"))
    kept = F.map_filter("m", lambda k, v: v >= 1)
    return m.select("l_orderkey", F.size(kept).cast("long").alias("parts"), F.aggregate(F.map_values(F.transform_values(kept, lambda k, v: v)), F.lit(0).cast("long"), lambda a, x: a + x).alias("lines"))


@query("approx_distinct_nbrs", "SELECT 0::BIGINT AS off")
def approx_distinct_nbrs(spark, sf):
    """Suppliers whose estimated number of parts is off by over a fifth."""
    both = _t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("e"))
    return both.where(F.abs(F.col("a") - F.col("e")) > 0.2 * F.col("e")).agg(F.count("*").alias("off"))
