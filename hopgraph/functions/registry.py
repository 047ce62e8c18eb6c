"""Functions of the engine for SQL: lane arithmetic as SQL functions, and a table function for k-hop queries."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from hopgraph.model import PropertyGraph

#: Edges up to which a graph may be sent to each worker; beyond it, `khop_sql_function` joins them.
MAX_SENT_EDGES = 2_000_000


def register(spark: SparkSession) -> None:
    """Temporary SQL functions lane_of(tid), lane_bit(tid) and lane_has(mask, tid); they are inlined into plans."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lane_of(tid BIGINT) RETURNS INT RETURN CAST(tid DIV 64 AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lane_bit(tid BIGINT) RETURNS BIGINT RETURN shiftleft(1L, CAST(tid % 64 AS INT))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lane_has(mask BIGINT, tid BIGINT) RETURNS BOOLEAN RETURN getbit(mask, CAST(tid % 64 AS INT)) = 1")


def z_order():
    """A function (a, b) of two integers below 65,536: their bits in turn, a's first; Arrow batches, as no built-in has it."""

    @F.pandas_udf("long")
    def interleave(a: pd.Series, b: pd.Series) -> pd.Series:
        out = np.zeros(len(a), dtype=np.int64)
        for shift, side in enumerate((a, b)):
            x = side.to_numpy(dtype=np.int64)
            for bit in range(16):
                out |= (x >> bit & 1) << (2 * bit + shift)
        return pd.Series(out)

    return interleave


def khop_table_function(spark: SparkSession, graph: PropertyGraph, name: str = "khop", max_edges: int = MAX_SENT_EDGES) -> None:
    """Register name(source, k) as a table function (v, depth); raises ValueError for a graph too large to send."""
    n = graph.edges.count()
    if n > max_edges:
        raise ValueError(f"{n} edges are too many to send to each worker; use operators.bits")
    near: dict[int, list[int]] = {}
    for r in graph.edges.groupBy("src").agg(F.collect_list("dst").alias("d")).collect():
        near[r.src] = r.d

    class Khop:
        def eval(self, source: int, k: int):
            seen, frontier = {source}, [source]
            yield source, 0
            for depth in range(1, k + 1):
                fresh = {t for v in frontier for t in near.get(v, ()) if t not in seen}
                seen |= fresh
                frontier = sorted(fresh)
                for v in frontier:
                    yield v, depth

    spark.udtf.register(name, udtf(Khop, returnType="v: bigint, depth: int"))


def khop_sql_function(spark: SparkSession, graph: PropertyGraph, name: str = "khop") -> None:
    """Register the same name(source, k) as a SQL table function, which is inlined into plans: each level is a join with the
    edges, of distinct vertices, so that a graph of any size can be asked. `k` is bounded by Spark's limit on recursion,
    spark.sql.cteRecursionLevelLimit, beyond which a query fails."""
    edges = f"khop_edges_{uuid.uuid4().hex}"
    graph.edges.select("src", "dst").createOrReplaceTempView(edges)
    step = f"SELECT DISTINCT e.dst, r.depth + 1 FROM r JOIN {edges} e ON e.src = r.v WHERE r.depth < k"
    spark.sql(f"DROP TEMPORARY FUNCTION IF EXISTS {name}")
    spark.sql(f"""CREATE TEMPORARY FUNCTION {name}(source BIGINT, k INT) RETURNS TABLE (v BIGINT, depth INT) RETURN
        WITH RECURSIVE r(v, depth) AS (SELECT source, 0 UNION ALL {step})
        SELECT v, min(depth) AS depth FROM (SELECT v, depth FROM r LIMIT ALL) GROUP BY v""")


def khop_function(spark: SparkSession, graph: PropertyGraph, name: str = "khop", max_edges: int = MAX_SENT_EDGES) -> None:
    """Register name(source, k) in the form that fits the graph's size."""
    if graph.edges.count() > max_edges:
        khop_sql_function(spark, graph, name)
    else:
        khop_table_function(spark, graph, name, max_edges)
