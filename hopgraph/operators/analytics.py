"""Analyses made of k-hop queries: triangles, hop plots and diameters, influence, neighbourhood sums."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.model import NO_LIMIT, PropertyGraph
from hopgraph.operators import bits, held
from hopgraph.operators.ingest import degrees, normalize, reindex
from hopgraph.operators.layout import by_source
from hopgraph.session import discard, stage


def _corners(graph: PropertyGraph) -> DataFrame:
    """(a, b, c): each triangle once. Edges point to the end of larger (degree, id), so that a hub has few out-edges
    and the wedges number no more than E to the power 1.5."""
    both = normalize(graph.edges, symmetrize=True)
    deg = degrees(both).select("v", F.col("out_deg").alias("d"))
    ends = both.join(deg.toDF("src", "ds"), "src").join(deg.toDF("dst", "dd"), "dst")
    aimed = stage(ends.where((F.col("ds") < F.col("dd")) | (F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst"))).select("src", "dst"), "aimed")
    first = aimed.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    second = aimed.select(F.col("src").alias("a"), F.col("dst").alias("c"))
    wedge = first.join(second, "a").where("b < c")
    closed = aimed.select(F.least("src", "dst").alias("b"), F.greatest("src", "dst").alias("c"))
    return wedge.join(closed, ["b", "c"]).select("a", "b", "c")


def triangles(graph: PropertyGraph) -> DataFrame:
    """(n): vertices that are on walks of one and of two edges from one vertex, counted as triangles, each once."""
    return _corners(graph).agg(F.count("*").alias("n"))


def local_triangles(graph: PropertyGraph) -> DataFrame:
    """(v, n) of every vertex in a triangle."""
    return _corners(graph).select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("n"))


def clustering(graph: PropertyGraph) -> DataFrame:
    """(v, coefficient): the share of a vertex's neighbour pairs that are joined."""
    deg = degrees(normalize(graph.edges, symmetrize=True)).select("v", F.col("out_deg").alias("d"))
    closed = deg.join(local_triangles(graph), "v", "left")
    return closed.select("v", F.when(F.col("d") > 1, 2 * F.coalesce("n", F.lit(0)) / (F.col("d") * (F.col("d") - 1))).otherwise(F.lit(0.0)).alias("coefficient"))


def _all_sources(graph: PropertyGraph) -> DataFrame:
    return reindex(graph.vertex_ids().withColumnRenamed("id", "ext_id")).select(F.col("id").alias("tid"), F.col("ext_id").alias("v"))


def hop_plot(graph: PropertyGraph, sources: DataFrame | None = None) -> DataFrame:
    """(depth, n_pairs, cum_share): pairs by distance, from bit counts alone; pairs at distance 0 included.

    sources (tid, v) are a sample of the vertices, tid dense from 0; without them, all vertices. Pairs number the square of
    the vertices, so where tasks can hold the edges, searches stay within a task and only counts leave it.
    """
    if sources is None and graph.vertices is not None:
        sources = _all_sources(graph)
    found = held.level_totals(graph, sources)
    if found is None:
        sources = _all_sources(graph) if sources is None else sources
        found = bits.totals(bits.khop_bits(by_source(graph), sources, NO_LIMIT))
    per = stage(found, "plot")
    whole = Window.orderBy("depth")  # a row a level
    total = F.sum("n").over(Window.partitionBy())
    return per.select("depth", F.col("n").alias("n_pairs"), (F.sum("n").over(whole) / total).alias("cum_share"))


def effective_diameter(plot: DataFrame, shares: tuple[float, ...] = (0.5, 0.9)) -> DataFrame:
    """(diameter, eff50, eff90): the longest distance, and those within which a share of pairs lies, interpolated
    between whole hops."""
    over = Window.orderBy("depth")
    cum = F.sum("n_pairs").over(over)
    rows = plot.select("depth", cum.alias("c"), F.coalesce(F.lag("depth").over(over), F.lit(-1)).alias("before"), F.sum("n_pairs").over(Window.partitionBy()).alias("total")).withColumn("b", F.coalesce(F.lag("c").over(over), F.lit(0)))
    found = [F.min(F.when(F.col("c") >= a * F.col("total"), F.struct("depth", ((F.col("depth") - 1) + (a * F.col("total") - F.col("b")) / (F.col("c") - F.col("b"))).alias("x"))))["x"].alias(f"eff{round(a * 100)}") for a in shares]
    return rows.agg(F.max("depth").alias("diameter"), *found)


def hop_plot_approx(graph: PropertyGraph, hops: int | None = None, lg_k: int = 12) -> DataFrame:
    """(depth, n_pairs) with a sketch of the vertices within each number of hops, one to a vertex: the form for graphs
    on which breadth-first searches from all vertices can't run. Sketches of a vertex and its out-neighbours merge.

    Without `hops` it runs until the estimates' sum stands still: sketches that a hop leaves as they are never change
    again. The last row is then the last depth at which something was added.
    """
    spark = graph.edges.sparkSession
    ids = graph.vertex_ids().select(F.col("id").alias("v"))
    now = stage(ids.groupBy("v").agg(F.hll_sketch_agg("v", F.lit(lg_k)).alias("s")), "sketch")
    pairs = lambda: now.agg(F.sum(F.hll_sketch_estimate("s"))).first()[0]
    found = [(0, pairs())]
    # edges are what a task hashes: sketches stream past them, and are never sent whole to every task
    edges = by_source(PropertyGraph(graph.edges.select("src", "dst")), key="dst").edges.hint("shuffle_hash")
    while len(found) <= hops if hops is not None else len(found) < 2 or found[-1][1] != found[-2][1]:
        come = edges.join(now.toDF("dst", "s"), "dst").select(F.col("src").alias("v"), "s")
        before, now = now, stage(come.union(now).groupBy("v").agg(F.hll_union_agg("s").alias("s")), "sketch")
        discard(spark, before)
        found.append((len(found), pairs()))
    if hops is None:
        found.pop()
    return spark.createDataFrame(found, "depth int, n_pairs long")


def hop_plot_error(approx: DataFrame, plot: DataFrame) -> DataFrame:
    """(depth, n_pairs, exact_pairs, relative_error) of `approx` against the pairs of `plot` within each depth."""
    a, p = approx.toDF("depth", "n_pairs"), plot.select(F.col("depth").alias("d"), F.col("n_pairs").alias("exact"))
    within = a.join(p, F.col("d") <= F.col("depth"), "left").groupBy("depth", "n_pairs").agg(F.sum("exact").alias("exact_pairs"))
    return within.withColumn("relative_error", F.round((F.col("n_pairs") - F.col("exact_pairs")) / F.col("exact_pairs"), 6))


def influence(result: DataFrame, decay: float = 0.5) -> DataFrame:
    """(tid, score): what a source's neighbourhood weighs when influence falls by `decay` a hop."""
    return result.groupBy("tid").agg(F.round(F.sum(F.pow(F.lit(decay), F.col("depth"))), 6).alias("score"))


def neighborhood_agg(result: DataFrame, properties: DataFrame, key: str, by: list[str], aggs: list[Column]) -> DataFrame:
    """Sums over what each traversal reached, joined with vertex properties: the base of a recommendation."""
    return result.join(properties, result.v == properties[key]).groupBy("tid", *by).agg(*aggs)
