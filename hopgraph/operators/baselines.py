"""What the engine is compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.model import PropertyGraph
from hopgraph.operators import concurrent, traverse
from hopgraph.operators.ingest import degrees
from hopgraph.operators.layout import by_source


def record_lookup(spark: SparkSession, graph: PropertyGraph, queries: DataFrame, k: int, threads: int = 4) -> DataFrame:
    """Timings of independent record lookups, as a graph database answers concurrent queries."""
    return concurrent.timed(spark, graph, queries, k, "lookup", threads=threads)


def serialized(spark: SparkSession, graph: PropertyGraph, queries: DataFrame, k: int) -> DataFrame:
    """Timings of a fast single-query engine with a queue: a response waits for all before it."""
    return concurrent.timed(spark, graph, queries, k, "serialized")


#: In-edges that the client of `pagerank_lookup` asks for at once; a vertex of more is a request of its own.
LOOKUP_EDGES = 1_000_000


def pagerank_lookup(graph: PropertyGraph, iters: int = 10, damping: float = 0.85) -> DataFrame:
    """(v, rank) as a client of a record store works it out: ranks are kept by the client, which fetches the in-edges of
    each vertex by key in every iteration, a range of keys at a time. What the engine is compared with; the client's memory
    grows with the vertices, not with the edges, which the store keeps by destination."""
    spark = graph.edges.sparkSession
    store = by_source(PropertyGraph(graph.edges.select("src", "dst")), key="dst").edges
    found = degrees(store).join(graph.vertex_ids().withColumnRenamed("id", "v"), "v", "full").na.fill(0).orderBy("v").toArrow()
    keys, out, into = (found[c].to_numpy() for c in ("v", "out_deg", "in_deg"))
    rank, before = np.ones(keys.size), np.cumsum(into) - into
    cuts = np.flatnonzero(np.diff(before // LOOKUP_EDGES, prepend=-1)) if keys.size else np.array([], np.int64)
    for _ in range(iters):
        sums = np.zeros(keys.size)
        for lo, hi in zip(cuts, np.append(cuts[1:], keys.size), strict=True):
            got = store.where(F.col("dst").between(int(keys[lo]), int(keys[hi - 1]))).toArrow()
            src, dst = (np.searchsorted(keys, got[c].to_numpy()) for c in ("src", "dst"))
            sums[lo:hi] = np.bincount(dst - lo, rank[src] / out[src], hi - lo)
        rank = 1 - damping + damping * sums
    return spark.createDataFrame(pa.table({"v": pa.array(keys, pa.int64()), "rank": pa.array(rank)}))


def wait_model(costs: DataFrame) -> DataFrame:
    """(tid, exec_cost, wait_cost, response_cost) of a queue, for costs (tid, exec_cost); a row a query."""
    before = F.coalesce(F.sum("exec_cost").over(Window.orderBy("tid").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return costs.select("tid", "exec_cost", before.alias("wait_cost"), (before + F.col("exec_cost")).alias("response_cost"))


def merged_sources(graph: PropertyGraph, queries: DataFrame, k: int) -> DataFrame:
    """All traversals as one search from all sources: fast, but its answer can't be parted by query."""
    return traverse.khop(graph, queries.select(F.lit(0).cast("long").alias("tid"), "v").distinct(), k)


def recursive_sql(spark: SparkSession, graph: PropertyGraph, queries: DataFrame, k: int) -> DataFrame:
    """(tid, v, depth) by a recursive query that walks every path: an exact oracle for tiny graphs."""
    graph.edges.createOrReplaceTempView("__edges")
    queries.createOrReplaceTempView("__queries")
    return spark.sql(f"""
        WITH RECURSIVE r(tid, v, depth) AS (
          SELECT tid, v, 0 FROM __queries
          UNION ALL SELECT r.tid, e.dst, r.depth + 1 FROM r JOIN __edges e ON e.src = r.v WHERE r.depth < {int(k)})
        SELECT tid, v, min(depth) AS depth FROM r GROUP BY tid, v""")
