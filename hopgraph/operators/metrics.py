"""Measures of cost: response times and their distribution, memory, sharing, balance, scaling."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.model import PropertyGraph


def response_times(timings: DataFrame) -> DataFrame:
    """(qid, response_ms): the mean over a query's traversals."""
    return timings.groupBy("qid").agg(F.avg("response_ms").alias("response_ms"))


def load_time(build: Callable[[], PropertyGraph]) -> tuple[PropertyGraph, float]:
    """The graph that `build` makes and stores, and the milliseconds until its edges can be counted."""
    start = time.perf_counter()
    graph = build()
    graph.edges.count()
    return graph, (time.perf_counter() - start) * 1000


def sorted_curve(times: DataFrame, value: str = "response_ms", key: str = "qid") -> DataFrame:
    """(place, value) in ascending order."""
    return times.select(F.row_number().over(Window.orderBy(value, key)).alias("place"), value)


def cdf(times: DataFrame, value: str = "response_ms") -> DataFrame:
    """(value, share): the share of traversals that are done by then. One row for each distinct value is summed, so the
    window sees no more rows than there are values."""
    per = times.groupBy(value).agg(F.count("*").alias("n"))
    total = F.sum("n").over(Window.partitionBy())
    return per.select(value, (F.sum("n").over(Window.orderBy(value)) / total).alias("share"))


def histogram(times: DataFrame, width: float, value: str = "response_ms") -> DataFrame:
    """(bucket, n) of buckets of `width`, numbered from 0."""
    return times.groupBy(F.floor(F.col(value) / width).cast("long").alias("bucket")).agg(F.count("*").alias("n"))


def summary(times: DataFrame, value: str = "response_ms") -> DataFrame:
    """One row: count, mean, stddev, percentiles 40 to 90, interquartile range and max."""
    at = [0.25, 0.4, 0.5, 0.6, 0.75, 0.8, 0.85, 0.9]
    p = F.percentile(value, at)
    named = [F.element_at("p", i + 1).alias(f"p{round(a * 100)}") for i, a in enumerate(at)]
    one = times.agg(F.count("*").alias("n"), F.avg(value).alias("mean"), F.stddev(value).alias("stddev"), F.max(value).alias("max"), p.alias("p"))
    return one.select("n", "mean", "stddev", *named, (F.element_at("p", 5) - F.element_at("p", 1)).alias("iqr"), "max")


def thresholds(times: DataFrame, limits: tuple[float, ...] = (200, 2000, 5000, 10000), value: str = "response_ms") -> DataFrame:
    """(threshold, share) of answers within each limit of what a user notices."""
    one = times.agg(*(F.avg((F.col(value) <= x).cast("double")).alias(f"t{i}") for i, x in enumerate(limits)))
    return one.select(F.explode(F.array(*(F.struct(F.lit(x).cast("long").alias("threshold"), F.col(f"t{i}").alias("share")) for i, x in enumerate(limits)))).alias("r")).select("r.*")


def speedup(baseline: DataFrame, ours: DataFrame, key: str = "qid", value: str = "response_ms") -> DataFrame:
    """(key, ratio) of the baseline's time to ours."""
    other = baseline.select(key, F.col(value).alias("base"))
    return ours.join(other, key).select(key, (F.col("base") / F.col(value)).alias("ratio"))


def scaling(totals: DataFrame, by: str = "p", value: str = "ms") -> DataFrame:
    """(by, speed): the time at the least `by` over the time at each."""
    first = F.first(value).over(Window.orderBy(by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return totals.select(by, (first / F.col(value)).alias("speed"))


def query_scaling(totals: DataFrame, by: str = "q", value: str = "ms") -> DataFrame:
    """(q, ratio, exponent): time against the least batch, and the power of the query count that it follows."""
    whole = Window.orderBy(by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    ratio, times = F.col(value) / F.first(value).over(whole), F.col(by) / F.first(by).over(whole)
    return totals.select(by, ratio.alias("ratio"), F.when(times > 1, F.ln(ratio) / F.ln(times)).alias("exponent"))


def bytes_of(state: str, q: int, n_vertices: int, frontier: tuple[int, int] = (0, 0), value_bytes: int = 8) -> int:
    """Logical bytes of the vertex state of `q` traversals: a value for each vertex, values of two levels, or 3 bits."""
    return {"full": q * n_vertices * value_bytes, "window": sum(frontier) * value_bytes, "bits": -(-3 * n_vertices * q // 8)}[state]


def memory_model(sizes: DataFrame, n_vertices: int, value_bytes: int = 8) -> DataFrame:
    """(q, state, bytes) for sizes (q, widest: most rows of two levels in a row)."""
    kinds = [("full", F.col("q") * n_vertices * value_bytes), ("window", F.col("widest") * value_bytes), ("bits", F.ceil(F.col("q") * n_vertices * 3 / 8))]
    rows = F.array(*(F.struct(F.lit(name).alias("state"), b.cast("long").alias("bytes")) for name, b in kinds))
    return sizes.select("q", F.explode(rows).alias("r")).select("q", "r.state", "r.bytes")


def sharing(graph: PropertyGraph, result: DataFrame, k: int) -> DataFrame:
    """(level, frontier_rows, distinct_vertices, edges_per_query, edges_shared): what one scan for all saves."""
    degree = graph.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    per = result.where(F.col("depth") < k).groupBy("depth", "v").agg(F.count("*").alias("m"))
    joined = per.join(degree, "v", "left").withColumn("d", F.coalesce("d", F.lit(0)))
    return joined.groupBy(F.col("depth").alias("level")).agg(F.sum("m").alias("frontier_rows"), F.count("*").alias("distinct_vertices"), F.sum(F.col("m") * F.col("d")).alias("edges_per_query"), F.sum("d").alias("edges_shared"))


def tile_stats(tiles: DataFrame, grid: int, tiny: int = 4) -> DataFrame:
    """One row: tiles that hold edges, empty ones of the grid, tiny ones, mean and most edges."""
    return tiles.agg(F.count("*").alias("tiles"), (F.lit(grid) - F.count("*")).alias("empty"), F.sum((F.col("n_edges") < tiny).cast("long")).alias("tiny"), F.avg("n_edges").alias("mean_edges"), F.max("n_edges").alias("most_edges"))


def root_degree(graph: PropertyGraph, queries: DataFrame) -> DataFrame:
    """(avg_degree): the mean out-degree of the sources."""
    degree = graph.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    return queries.join(degree, "v", "left").agg(F.round(F.avg(F.coalesce("d", F.lit(0))), 6).alias("avg_degree"))
