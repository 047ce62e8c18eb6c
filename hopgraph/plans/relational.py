"""Registered queries for the operators around the methods: joins, windows, grouping sets, sets, strings, dates, JSON,
arrays, as-of and interval joins, functions of the engine, and batch forms of its streaming queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.functions.registry import khop_function, register, z_order
from hopgraph.session import new_path
from hopgraph.sources.graphs import table
from hopgraph.streaming.queries import arrivals_per_window, sessions_per_user

QUERIES = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None):
    def keep(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return keep


@query("SELECT n_name, count(*) AS n, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS cents FROM customer JOIN nation ON n_nationkey = c_nationkey WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') GROUP BY n_name")
def rel_broadcast_join(spark, sf):
    """A dimension of 25 rows is sent to the facts."""
    c, n = table(spark, sf, "customer"), table(spark, sf, "nation")
    rows = c.where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.groupBy("n_name").agg(F.count("*").alias("n"), F.sum(F.round(F.col("c_acctbal") * 100).cast("long")).alias("cents"))


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def rel_anti_join(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND contains(o_orderpriority, 'URGENT'))")
def rel_semi_join(spark, sf):
    urgent = table(spark, sf, "orders").where(F.col("o_orderpriority").contains("URGENT"))
    return table(spark, sf, "customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS n_customers, coalesce(b.n, 0) AS n_suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def rel_full_outer_join(spark, sf):
    a = table(spark, sf, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("a"))
    b = table(spark, sf, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("b"))
    return a.join(b, "k", "full_outer").select("k", F.coalesce("a", F.lit(0)).alias("n_customers"), F.coalesce("b", F.lit(0)).alias("n_suppliers"))


@query("SELECT coalesce(event_type, 'all') AS event_type, coalesce(user_id, -1) AS user_id, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id)")
def rel_cube(spark, sf):
    cube = table(spark, sf, "events").cube("event_type", "user_id").agg(F.count("*").alias("n"))
    return cube.select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("user_id", F.lit(-1)).alias("user_id"), "n")


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def rel_rollup(spark, sf):
    return table(spark, sf, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def rel_grouping_sets(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("__orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM __orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query("SELECT p_brand, p_partkey, place FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS place FROM part) WHERE place <= 3")
def rel_top_k_per_group(spark, sf):
    """The limit is the feature; each task keeps its own top rows before the shuffle."""
    place = F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))
    return table(spark, sf, "part").select("p_brand", "p_partkey", place.cast("long").alias("place")).where("place <= 3")


@query("SELECT o_custkey AS k FROM orders EXCEPT SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")
def rel_except(spark, sf):
    return table(spark, sf, "orders").select(F.col("o_custkey").alias("k")).subtract(table(spark, sf, "customer").where("c_mktsegment = 'BUILDING'").select("c_custkey"))


@query("SELECT l_suppkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_suppkey FROM lineitem WHERE l_returnflag = 'A'")
def rel_intersect(spark, sf):
    lines = table(spark, sf, "lineitem")
    return lines.where("l_returnflag = 'R'").select(F.col("l_suppkey").alias("k")).intersect(lines.where("l_returnflag = 'A'").select("l_suppkey"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def rel_json_key(spark, sf):
    return table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def rel_url_hosts(spark, sf):
    return table(spark, sf, "pages").groupBy(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).agg(F.count("*").alias("n"))


@query("SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def rel_events_by_day(spark, sf):
    return table(spark, sf, "events").groupBy(F.to_date("ts").alias("day"), "event_type").agg(F.count("*").alias("n"))


@query("""SELECT e.event_id, coalesce((SELECT max(o.event_id) FROM events o WHERE o.user_id = e.user_id AND o.event_type = 'purchase' AND o.ts = (
  SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts <= e.ts)), -1) AS last_purchase FROM events e""")
def rel_as_of(spark, sf):
    """For each event the user's latest purchase up to then: one window instead of a join."""
    over = Window.partitionBy("user_id").orderBy("ts", "event_id")
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return table(spark, sf, "events").select("event_id", F.coalesce(F.last(bought, ignorenulls=True).over(over), F.lit(-1)).alias("last_purchase"))


@query("SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def rel_interval_join(spark, sf):
    """Pairs within an hour, a range join keyed by user."""
    e = table(spark, sf, "events").select("user_id", "ts")
    a, b = e.alias("a"), e.alias("b")
    near = (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 1 HOUR"))
    return a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & near).agg(F.count("*").alias("n"))


@query("SELECT user_id, event_id, value, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving FROM events")
def rel_moving_sum(spark, sf):
    over = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return table(spark, sf, "events").select("user_id", "event_id", "value", F.round(F.sum("value").over(over), 6).alias("moving"))


@query("SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling_counts(spark, sf):
    """The batch form of the arrivals query; tests run the same function on a stream."""
    return arrivals_per_window(table(spark, sf, "events"), "1 hour")


@query("""WITH d AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM d)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_sessions(spark, sf):
    return sessions_per_user(table(spark, sf, "events"), "30 minutes")


@query("""WITH RECURSIVE g AS MATERIALIZED (SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem) WHERE dst IS NOT NULL AND src <> dst),
r(v, depth) AS (SELECT CAST(0 AS BIGINT), 0 UNION SELECT g.dst, r.depth + 1 FROM r JOIN g ON g.src = r.v WHERE r.depth < 2)
SELECT v, min(depth) AS depth FROM r GROUP BY v""")
def udtf_khop(spark, sf):
    """khop(source, k) from SQL: a function of Python where the graph can be sent to each worker, of SQL beyond."""
    from hopgraph.plans.workloads import g1

    khop_function(spark, g1(spark, sf), "khop")
    return spark.sql("SELECT v, depth FROM khop(0L, 2)")


@query("SELECT l_partkey AS v, CAST(bit_count(bit_or(CAST(1 AS BIGINT) << CAST(l_suppkey % 60 AS INTEGER))) AS BIGINT) AS n FROM lineitem GROUP BY 1")
def fn_lane_bits(spark, sf):
    """The engine's bit functions from SQL."""
    register(spark)
    table(spark, sf, "lineitem").createOrReplaceTempView("__lines")
    return spark.sql("SELECT l_partkey AS v, CAST(bit_count(bit_or(lane_bit(l_suppkey % 60))) AS BIGINT) AS n FROM __lines GROUP BY 1")


@query("SELECT n_name, c_custkey, c_acctbal FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t")
def rel_lateral_join(spark, sf):
    """The three customers of most balance of each nation; the limit is the feature."""
    table(spark, sf, "nation").createOrReplaceTempView("__nation")
    table(spark, sf, "customer").createOrReplaceTempView("__customer")
    return spark.sql("SELECT n_name, c_custkey, c_acctbal FROM __nation, LATERAL (SELECT c_custkey, c_acctbal FROM __customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t")


@query("SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b WHERE a.r_regionkey <> b.r_regionkey")
def rel_small_cross_join(spark, sf):
    """Pairs of regions: a table of five rows on both sides, whatever the scale."""
    r = table(spark, sf, "region")
    a, b = r.select(F.col("r_name").alias("a"), F.col("r_regionkey").alias("ka")), r.select(F.col("r_name").alias("b"), F.col("r_regionkey").alias("kb"))
    return a.crossJoin(F.broadcast(b)).where("ka <> kb").select("a", "b")


@query("SELECT f AS format, n_nationkey, n_name FROM nation, (SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS f)")
def scan_formats(spark, sf):
    """A table written and read again in each format that edge lists and tables may have."""
    nation, out = table(spark, sf, "nation").select("n_nationkey", "n_name"), None
    for kind in ("csv", "json", "orc", "parquet"):
        path = new_path(spark, f"scan-{kind}")
        nation.write.format(kind).save(path)
        one = spark.read.schema(nation.schema).format(kind).load(path).select(F.lit(kind).alias("format"), "n_nationkey", "n_name")
        out = one if out is None else out.union(one)
    return out


@query("SELECT l_orderkey, l_linenumber, l_partkey, CAST(list_sum(list_transform(range(0, 16), lambda i: ((l_linenumber >> i) & 1) * (1 << (2 * i)) + (((l_partkey % 65536) >> i) & 1) * (1 << (2 * i + 1)))) AS BIGINT) AS z FROM lineitem")
def fn_z_order(spark, sf):
    """A scalar function that Spark lacks: the bits of two numbers in turn, by which tiles near each other are stored."""
    z = z_order()
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", z(F.col("l_linenumber").cast("long"), F.col("l_partkey") % 65536).alias("z"))
