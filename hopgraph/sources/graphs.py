"""Graphs derived from relational tables, edge lists in files, and the rule that picks query sources."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.model import PropertyGraph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _follow(rows: DataFrame, group: list[str], order: list[str], key: str, weight: Column) -> DataFrame:
    """Edges from each row's key to the next row's, within a group."""
    after = F.lead(key).over(Window.partitionBy(*group).orderBy(*order))
    pairs = rows.select(F.col(key).alias("src"), after.alias("dst"), weight.alias("w"))
    return pairs.where("dst IS NOT NULL AND src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w"))


def part_next(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Parts that follow one another within an order; the weight is the least quantity."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    return PropertyGraph(_follow(lines, ["l_orderkey"], ["l_linenumber", "l_partkey", "l_suppkey"], "l_partkey", F.col("l_quantity")))


def _follow_in_time(rows: DataFrame, order: list[str], key: str) -> DataFrame:
    """Edges along one global order, without a single task: ranges are sorted apart and joined at their ends.

    Each range's last row meets the first row of the next range that has one; the ends are one row a range.
    """
    keyed = rows.select(*order, key).repartitionByRange(*order)
    part = F.spark_partition_id()
    ranged = keyed.withColumn("__part", part)
    from hopgraph.session import stage

    held = stage(ranged, "ordered")  # the ranges are fixed before they are used twice
    within = held.select(F.col("__part"), *order, F.col(key).alias("src"), F.lead(key).over(Window.partitionBy("__part").orderBy(*order)).alias("dst"))
    first = held.groupBy("__part").agg(F.min(F.struct(*order, key)).alias("head"))
    ends = first.select("__part", F.col(f"head.{key}").alias("key")).withColumn("before", F.lag("__part").over(Window.orderBy("__part")))
    bridged = within.join(F.broadcast(ends.select(F.col("before").alias("__part"), F.col("key").alias("next"))), "__part", "left")
    return bridged.select("src", F.coalesce("dst", "next").alias("dst")).where("dst IS NOT NULL AND src <> dst").distinct().withColumn("w", F.lit(1.0))


def cust_next(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Customers of urgent orders, each to the next in time: sparse, with long paths."""
    urgent = table(spark, sf_dir, "orders").where(F.col("o_orderpriority").contains("URGENT"))
    return PropertyGraph(_follow_in_time(urgent, ["o_orderdate", "o_orderkey"], "o_custkey"))


def user_next(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Users in the order of their events."""
    return PropertyGraph(_follow_in_time(table(spark, sf_dir, "events"), ["ts", "event_id"], "user_id"))


#: Offsets that keep the keys of several tables apart in one id space.
CUSTOMER, ORDER, PART, SUPPLIER, NATION, REGION = (k * 10**12 for k in range(6))


def cust_order_part(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Customers, orders and parts, both ways."""
    orders = table(spark, sf_dir, "orders").select((F.col("o_custkey") + CUSTOMER).alias("src"), (F.col("o_orderkey") + ORDER).alias("dst"))
    lines = table(spark, sf_dir, "lineitem").select((F.col("l_orderkey") + ORDER).alias("src"), (F.col("l_partkey") + PART).alias("dst"))
    one = orders.union(lines).distinct()
    return PropertyGraph(one.union(one.select("dst", "src")).withColumn("w", F.lit(1.0)))


def part_supp(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Parts to their suppliers, with summed quantities; suppliers have no edge out."""
    lines = table(spark, sf_dir, "lineitem")
    edges = lines.groupBy(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + SUPPLIER).alias("dst")).agg(F.sum("l_quantity").alias("w"))
    return PropertyGraph(edges)


def geo(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """The tree of regions, nations, customers and suppliers, edges downwards."""
    t = lambda name: table(spark, sf_dir, name)
    parts = [
        t("nation").select((F.col("n_regionkey") + REGION).alias("src"), (F.col("n_nationkey") + NATION).alias("dst")),
        t("customer").select((F.col("c_nationkey") + NATION).alias("src"), (F.col("c_custkey") + CUSTOMER).alias("dst")),
        t("supplier").select((F.col("s_nationkey") + NATION).alias("src"), (F.col("s_suppkey") + SUPPLIER).alias("dst")),
    ]
    edges = parts[0].union(parts[1]).union(parts[2]).select(F.col("src").cast("long"), F.col("dst").cast("long"))
    return PropertyGraph(edges.withColumn("w", F.lit(1.0)))


def nearest_vectors(spark: SparkSession, sf_dir: str, k: int = 5) -> PropertyGraph:
    """Each vector to its `k` nearest; the weight is the cosine distance."""
    from hopgraph.operators.nearest import knn

    return PropertyGraph(knn(table(spark, sf_dir, "embeddings"), k).select("src", "dst", "w"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst) as strings: each page's host to the host and path that its links name."""
    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.regexp_extract_all("html", F.lit('href="(/[^"]*)"'), F.lit(1)).alias("paths"))
    return pages.select("host", F.explode("paths").alias("path")).select(F.col("host").alias("src"), F.concat("host", "path").alias("dst")).distinct()


def edge_list(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t", comment: str = "#") -> PropertyGraph:
    """Edges from text with two or three columns, or from any columnar format with src and dst, whose other columns are
    kept as properties. Weights are doubles; a missing one is 1."""
    if fmt in ("csv", "text"):
        rows = spark.read.csv(path, sep=sep, comment=comment, schema="src long, dst long, w double")
    else:
        rows = spark.read.format(fmt).load(path)
    weight = F.coalesce(F.col("w").cast("double"), F.lit(1.0)) if "w" in rows.columns else F.lit(1.0)
    rest = [c for c in rows.columns if c not in ("src", "dst", "w")]
    return PropertyGraph(rows.where("src IS NOT NULL AND dst IS NOT NULL").select("src", "dst", weight.alias("w"), *rest))


def pick_sources(graph: PropertyGraph, n: int) -> DataFrame:
    """(tid, v): the first `n` vertices with out-edges in an order that any engine can compute."""
    ids = graph.edges.select(F.col("src").alias("v")).distinct()
    key = (F.col("v") * 7919) % 10007
    first = ids.orderBy(key, "v").limit(n)  # each task sends its own first n
    return first.select((F.row_number().over(Window.orderBy(key, "v")) - 1).cast("long").alias("tid"), "v")
