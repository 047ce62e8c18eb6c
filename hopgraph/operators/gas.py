"""Iterative computation in gather, apply and scatter steps."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopgraph.model import PropertyGraph
from hopgraph.operators.components import star_components
from hopgraph.operators.ingest import normalize
from hopgraph.operators.layout import by_source
from hopgraph.session import stage

_GATHER = {"sum": F.sum, "min": F.min, "max": F.max}


def prepare(graph: PropertyGraph) -> DataFrame:
    """(src, dst, w, out_deg), laid out by source once: iterations shuffle values and messages, not edges."""
    counts = graph.edges.groupBy("src").agg(F.count("*").alias("out_deg"))
    return by_source(PropertyGraph(graph.edges.join(counts, "src"))).edges


def run(graph: PropertyGraph, init: Column, scatter: Column, gather: str | Callable, apply: Column, iters: int, tol: float | None = None, every: int = 5) -> DataFrame:
    """(v, value) after `iters` turns, or once no value moves by more than `tol`.

    `init` sees v. `scatter` sees value, w and out_deg of an edge's source; `gather` combines what arrives; `apply` sees
    v, value and gathered (null where nothing arrived), and gives the next value. Lineage is cut every few turns.
    """
    edges = prepare(graph)
    ids = stage(graph.vertex_ids().select(F.col("id").alias("v")), "gas-ids")
    now = ids.withColumn("value", init)
    combine = _GATHER[gather] if isinstance(gather, str) else gather
    for turn in range(1, iters + 1):
        sent = edges.join(now.withColumnRenamed("v", "src"), "src").select(F.col("dst").alias("v"), scatter.alias("message"))
        got = sent.groupBy("v").agg(combine("message").alias("gathered"))
        after = now.join(got, "v", "left").select("v", apply.alias("value"), F.col("value").alias("was"))
        if tol is not None or turn % every == 0:
            after = stage(after, "gas")
        if tol is not None and (after.agg(F.max(F.abs(F.col("value") - F.col("was")))).first()[0] or 0) <= tol:
            return after.select("v", "value")
        now = after.select("v", "value")
    return now


def pagerank(graph: PropertyGraph, iters: int = 10, normalized: bool = False, dangling: str = "drop", tol: float | None = None, damping: float = 0.85) -> DataFrame:
    """(v, rank). Ranks start at 1 and sum to the number of vertices where none dangles; `normalized` divides by that
    number. dangling='redistribute' shares the rank of vertices without out-edges among all."""
    if dangling == "drop":
        found = run(graph, F.lit(1.0), F.col("value") / F.col("out_deg"), "sum", F.lit(1 - damping) + damping * F.coalesce("gathered", F.lit(0.0)), iters, tol)
    else:
        found = _redistributed(graph, iters, tol, damping)
    if normalized:
        n = graph.vertex_ids().count()
        found = found.withColumn("value", F.col("value") / n)
    return found.select("v", F.col("value").alias("rank"))


def _redistributed(graph: PropertyGraph, iters: int, tol: float | None, damping: float) -> DataFrame:
    edges = prepare(graph)
    outs = graph.edges.select(F.col("src").alias("v")).distinct().withColumn("has_out", F.lit(True))
    ids = stage(graph.vertex_ids().select(F.col("id").alias("v")).join(outs, "v", "left"), "gas-ids")
    n = ids.count()
    now = ids.withColumn("value", F.lit(1.0))
    for _ in range(iters):
        lost = now.where("has_out IS NULL").agg(F.sum("value")).first()[0] or 0.0
        sent = edges.join(now.withColumnRenamed("v", "src"), "src").select(F.col("dst").alias("v"), (F.col("value") / F.col("out_deg")).alias("m"))
        got = sent.groupBy("v").agg(F.sum("m").alias("gathered"))
        after = stage(now.join(got, "v", "left").select("v", "has_out", (F.lit(1 - damping) + damping * (F.coalesce("gathered", F.lit(0.0)) + F.lit(lost / n))).alias("value"), F.col("value").alias("was")), "gas")
        moved = after.agg(F.max(F.abs(F.col("value") - F.col("was")))).first()[0] if tol is not None else None
        now = after.drop("was")
        if moved is not None and moved <= tol:
            break
    return now.select("v", "value")


def pagerank_pull(graph: PropertyGraph, iters: int = 10, p: int = 3, damping: float = 0.85) -> DataFrame:
    """(v, rank) with in-edges held by their destination's range: only ranks of boundary vertices move.

    Each range gets the ranks of the remote sources it reads, once each, and sums locally.
    """
    from hopgraph.operators.ingest import degrees
    from hopgraph.operators.partition import collect_cuts, owner, range_cut

    found = degrees(graph.edges)
    cuts = collect_cuts(range_cut(found, p, "in"))
    edges = stage(prepare(graph).withColumn("pid", owner(F.col("dst"), cuts)).repartition("pid", "src"), "pull-edges")
    readers = stage(edges.select("pid", "src").distinct(), "pull-readers")
    now = stage(found.select("v", F.lit(1.0).alias("value")), "pull")
    for turn in range(iters):
        shipped = readers.join(now.withColumnRenamed("v", "src"), "src")
        got = edges.join(shipped, ["pid", "src"]).groupBy(F.col("dst").alias("v")).agg(F.sum(F.col("value") / F.col("out_deg")).alias("gathered"))
        after = found.select("v").join(got, "v", "left").select("v", (F.lit(1 - damping) + damping * F.coalesce("gathered", F.lit(0.0))).alias("value"))
        if turn % 5 == 4:
            after = stage(after, "pull")
        now = after
    return now.select("v", F.col("value").alias("rank"))


def pagerank_blocks(graph: PropertyGraph, p: int = 3, tol: float = 1e-9, max_turns: int = 200, damping: float = 0.85) -> DataFrame:
    """(v, rank) at the fixed point, ranges being updated in turn from the newest values (block Gauss-Seidel): what an
    asynchronous update converges to, in fewer turns; a value after a given number of turns is not comparable."""
    from hopgraph.operators.ingest import degrees
    from hopgraph.operators.partition import collect_cuts, owner, range_cut

    found = degrees(graph.edges)
    cuts = collect_cuts(range_cut(found, p, "in"))
    edges = prepare(graph)
    now = stage(found.select("v", F.lit(1.0).alias("value"), owner(F.col("v"), cuts).alias("pid")), "blocks")
    for _ in range(max_turns):
        moved = 0.0
        for pid, lo, hi in cuts:
            into = edges.where(F.col("dst").between(lo, hi))
            got = into.join(now.select(F.col("v").alias("src"), "value"), "src").groupBy(F.col("dst").alias("v")).agg(F.sum(F.col("value") / F.col("out_deg")).alias("g"))
            fresh = F.when(F.col("pid") == pid, F.lit(1 - damping) + damping * F.coalesce("g", F.lit(0.0))).otherwise(F.col("value"))
            after = stage(now.join(got, "v", "left").select("v", fresh.alias("value"), "pid", F.abs(fresh - F.col("value")).alias("d")), "blocks")
            moved = max(moved, after.agg(F.max("d")).first()[0] or 0.0)
            now = after.drop("d")
        if moved <= tol:
            break
    return now.select("v", F.col("value").alias("rank"))


def personalized(graph: PropertyGraph, sources: list[int], iters: int = 10, damping: float = 0.85) -> DataFrame:
    """(v, rank) with jumps to the given vertices only; ranks sum to one but for what dangles."""
    start = F.when(F.col("v").isin(sources), F.lit(1.0 / len(sources))).otherwise(F.lit(0.0))
    found = run(graph, start, F.col("value") / F.col("out_deg"), "sum", (1 - damping) * start + damping * F.coalesce("gathered", F.lit(0.0)), iters)
    return found.select("v", F.col("value").alias("rank"))


def components(graph: PropertyGraph) -> DataFrame:
    """(v, component): weakly connected, named by the least vertex; a vertex without edges is its own."""
    found = star_components(graph.edges, "src", "dst").toDF("v", "component")
    return graph.vertex_ids().select(F.col("id").alias("v")).join(found, "v", "left").select("v", F.coalesce("component", "v").alias("component"))


def components_by_labels(graph: PropertyGraph, iters: int) -> DataFrame:
    """The same by passing least labels `iters` hops, through the general step."""
    both = PropertyGraph(normalize(graph.edges, symmetrize=True), graph.vertices)
    return run(both, F.col("v"), F.col("value"), "min", F.least(F.col("value"), F.coalesce("gathered", F.col("value"))), iters).select("v", F.col("value").alias("component"))
