"""Semi-synthetic graphs of any size, made where they are used."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.model import PropertyGraph


def scale(graph: PropertyGraph, m: int, seed: int = 7, ratio: float | None = None, rewire: float = 0.2) -> PropertyGraph:
    """`m` copies of a graph with ids v * m + copy; a part `rewire` of edges ends in another copy, so that the copies
    hang together. Edges to a vertex stay as they are, or are thinned or repeated, with other ends, towards `ratio`."""
    edges = graph.edges.select("src", "dst", "w").withColumn("c", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))
    h = lambda *x: F.pmod(F.xxhash64(F.lit(seed), *x), F.lit(1_000_000))
    other = F.when(h(F.lit("rewire"), "src", "dst", "c") < rewire * 1_000_000, F.pmod(F.xxhash64(F.lit(seed), "dst", "src", "c"), F.lit(m))).otherwise(F.col("c"))
    rows = edges
    if ratio is not None:
        n, e = graph.vertex_ids().count(), graph.edges.count()
        times = ratio * n / max(e, 1)
        copies = F.floor(F.lit(times) + h(F.lit("ratio"), "src", "dst", "c") / 1_000_000).cast("int")
        rows = edges.withColumn("r", F.explode(F.when(copies > 0, F.sequence(F.lit(1), copies)).otherwise(F.array().cast("array<int>"))))
        other = F.when(F.col("r") == 1, other).otherwise(F.pmod(F.xxhash64(F.lit(seed), "dst", "r", "c", "src"), F.lit(m)))
    made = rows.select((F.col("src") * m + F.col("c")).alias("src"), (F.col("dst") * m + other).alias("dst"), "w")
    return PropertyGraph(made.where("src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w")))


def rmat(spark: SparkSession, scale: int, edge_factor: int = 16, a: float = 0.57, b: float = 0.19, c: float = 0.19, seed: int = 1) -> PropertyGraph:
    """A recursive-matrix graph of 2^scale vertices: each edge picks a quadrant for each bit of its ends."""
    return rmat_of(spark.range(edge_factor << scale), ["id"], scale, a, b, c, seed)


def rmat_of(rows: DataFrame, keys: list[str], scale: int, a: float = 0.57, b: float = 0.19, c: float = 0.19, seed: int = 1) -> PropertyGraph:
    """The same with an edge for each row of a table, which picks its quadrants by a hash of its keys."""
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for bit in range(scale):
        x = F.pmod(F.xxhash64(F.lit(seed), F.lit(bit), *keys), F.lit(1_000_000)) / 1_000_000
        src = src + F.when(x >= a + b, F.lit(1 << bit)).otherwise(F.lit(0))
        dst = dst + F.when((x >= a) & (x < a + b) | (x >= a + b + c), F.lit(1 << bit)).otherwise(F.lit(0))
    edges = rows.select(src.alias("src"), dst.alias("dst")).where("src <> dst").distinct()
    return PropertyGraph(edges.withColumn("w", F.lit(1.0)))


def profile(graph: PropertyGraph, name: str) -> DataFrame:
    """(graph, n_vertices, n_edges, avg_out_degree)."""
    e = graph.edges.agg(F.count("*").alias("n_edges"))
    v = graph.vertex_ids().agg(F.count("*").alias("n_vertices"))
    return v.join(F.broadcast(e)).select(F.lit(name).alias("graph"), "n_vertices", "n_edges", F.round(F.col("n_edges") / F.col("n_vertices"), 6).alias("avg_out_degree"))
