"""Level-by-level traversals with row state: k-hop, breadth first, paths, constraints and weighted distances.

One level is one job: the frontier meets the edges, results are combined per (traversal, vertex), what is already
visited is taken out, and the level is stored before the next begins. Where edges are laid out by source
(`layout.by_source`) they are never shuffled: a small frontier is sent to them, a large one is dealt as they are.
Otherwise each level with a large frontier shuffles the edges too.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopgraph.model import NO_LIMIT, PropertyGraph
from hopgraph.operators import held
from hopgraph.session import discard, stage

#: Frontier rows up to which the frontier is sent to the edges rather than shuffled; the real count is known.
BROADCAST_FRONTIER = 200_000


def _edges(graph: PropertyGraph, direction: str, edge_pred: Column | None, vertex_pred: Column | None, keep: tuple[str, ...] = ()) -> DataFrame:
    rows = graph.edges if edge_pred is None else graph.edges.where(edge_pred)
    out = rows.select("src", "dst", *keep)
    into = rows.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *keep)
    chosen = {"out": out, "in": into, "both": out.union(into)}[direction]
    if vertex_pred is not None:
        allowed = graph.vertices.where(vertex_pred).select(F.col("id").alias("dst"))
        chosen = chosen.join(allowed, "dst", "left_semi").select("src", "dst", *keep)
    return chosen


def _sized(frontier: DataFrame, n: int) -> DataFrame:
    # beyond the bound the frontier is dealt by source and hashed there, so that edges needn't be sorted
    return F.broadcast(frontier) if n <= BROADCAST_FRONTIER else frontier.hint("shuffle_hash")


def unseen(came: DataFrame, visited: DataFrame, *combined: Column) -> DataFrame:
    """(tid, v, ...) of the arrivals at what isn't visited, combined. Arrivals and visited rows meet in the one shuffle
    that combines arrivals, instead of in a join of their own behind it."""
    known = visited.select("tid", "v", F.lit(True).alias("old"))
    rows = came.withColumn("old", F.lit(False)).unionByName(known, allowMissingColumns=True)
    return rows.groupBy("tid", "v").agg(F.max("old").alias("old"), *combined).where("NOT old").drop("old")


#: Levels after which what is visited is put into one table.
MERGE_LEVELS = 6


def is_symmetric(edges: DataFrame) -> bool:
    """Whether every edge has its reverse."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return edges.select("src", "dst").join(back, ["src", "dst"], "left_anti").isEmpty()


def khop(graph: PropertyGraph, queries: DataFrame, k: int = NO_LIMIT, direction: str = "out", edge_pred: Column | None = None, vertex_pred: Column | None = None, include_source: bool = True, state: str = "full", mode: str = "push") -> DataFrame:
    """(tid, v, depth, parent) of all vertices within `k` hops of each traversal's sources.

    queries: (tid, v), several rows for a traversal with several sources. parent is the least neighbour of the level
    before, null for sources. state='window' looks for earlier visits in the last two levels alone, which is exact
    where every edge has its reverse; this is checked, and all levels are kept where it isn't so ('window-unchecked' shows
    what goes wrong). mode='pull' asks unvisited vertices for a parent in the frontier instead,
    'auto' does so once a frontier covers a tenth of what is left.
    """
    edges = _edges(graph, direction, edge_pred, vertex_pred)
    window = state == "window-unchecked" or state == "window" and is_symmetric(edges)
    seeds = queries.select("tid", "v").distinct().select("tid", "v", F.lit(0).alias("depth"), F.lit(None).cast("long").alias("parent"))
    levels = [stage(seeds, "hop")]
    seen = levels[0].select("tid", "v")  # all levels, as one table from time to time
    n = levels[0].count()
    ids = graph.vertex_ids() if mode != "push" else None
    total = ids.count() * queries.select("tid").distinct().count() if ids is not None else 0
    while n and len(levels) <= k:
        depth = len(levels)
        last = levels[-1].select("tid", F.col("v").alias("src"))
        visited = seen
        if window:
            visited = levels[-1].select("tid", "v")
            for one in levels[-2:-1]:
                visited = visited.union(one.select("tid", "v"))
        if mode == "pull" or mode == "auto" and 10 * n > total:
            # unvisited (tid, vertex) rows look along their in-edges for a member of the frontier
            unvisited = F.broadcast(queries.select("tid").distinct()).join(ids.withColumnRenamed("id", "v")).join(visited, ["tid", "v"], "left_anti")
            asked = unvisited.join(edges.withColumnRenamed("dst", "v"), "v").join(last, ["tid", "src"], "left_semi")
            found = asked.groupBy("tid", "v").agg(F.min("src").alias("parent"))
        else:
            came = edges.join(_sized(last, n), "src").select("tid", F.col("dst").alias("v"), F.col("src").alias("parent"))
            found = unseen(came, visited, F.min("parent").alias("parent"))
        level = stage(found.select("tid", "v", F.lit(depth).alias("depth"), "parent"), "hop")
        n = level.count()
        levels.append(level)
        if not window:
            seen = seen.union(level.select("tid", "v"))
            if depth % MERGE_LEVELS == 0 and len(levels) <= k:
                seen = stage(seen, "seen")
    out = levels[0]
    for one in levels[1:]:
        out = out.union(one)
    return out if include_source else out.where("depth > 0")


def bfs(graph: PropertyGraph, queries: DataFrame, **how) -> DataFrame:
    """Breadth first to the end: k-hop without a limit."""
    return khop(graph, queries, NO_LIMIT, **how)


def khop_one(graph: PropertyGraph, src: int, k: int, spark) -> DataFrame:
    """One source, as (v, depth, parent)."""
    return khop(graph, spark.range(1).select(F.lit(0).cast("long").alias("tid"), F.lit(src).cast("long").alias("v")), k).drop("tid")


def khop_once(graph: PropertyGraph, queries: DataFrame, k: int) -> DataFrame:
    """(tid, v, depth) in one plan without stored levels: the fastest form of a few small queries with a small `k`."""
    edges = graph.edges.select("src", "dst")
    level = queries.select("tid", "v").distinct().withColumn("depth", F.lit(0))
    out = level
    for depth in range(1, k + 1):
        last = F.broadcast(level.select("tid", F.col("v").alias("src"))) if depth == 1 else level.select("tid", F.col("v").alias("src"))
        level = edges.join(last, "src").select("tid", F.col("dst").alias("v")).distinct().withColumn("depth", F.lit(depth))
        out = out.union(level)
    return out.groupBy("tid", "v").agg(F.min("depth").alias("depth"))


def levels(result: DataFrame) -> DataFrame:
    """(tid, depth, n)."""
    return result.groupBy("tid", "depth").agg(F.count("*").alias("n"))


def reachable(graph: PropertyGraph, pairs: DataFrame, k: int = NO_LIMIT, bidirectional: bool = False) -> DataFrame:
    """(src, dst, hops) of pairs (tid, src, dst); hops is null where dst isn't reached.

    A pair leaves the frontier once it is answered. Two-sided search grows both ends in turn and meets between: the
    first common vertex of levels i and j, over all i + j of that round, gives the least sum.
    """
    if bidirectional:
        return _reachable_both(graph, pairs, k)
    edges = graph.edges.select("src", "dst")
    open_pairs = pairs.select("tid", F.col("dst").alias("goal"))
    level = visited = stage(pairs.select("tid", F.col("src").alias("v"), F.lit(0).alias("depth")), "reach")
    depth = 0
    while True:
        # what earlier levels answered has left already, so that the last level alone can answer
        hit = level.join(open_pairs, (level.tid == open_pairs.tid) & (level.v == open_pairs.goal), "left_semi").select("tid")
        frontier = level.select("tid", "v").join(hit, "tid", "left_anti")
        n = frontier.count()
        if not n or depth >= k:
            break
        depth += 1
        came = edges.join(_sized(frontier.withColumnRenamed("v", "src"), n), "src").select("tid", F.col("dst").alias("v"))
        level = stage(unseen(came, visited).withColumn("depth", F.lit(depth)), "reach")
        visited = visited.union(level)
    found = visited.withColumnRenamed("v", "dst")
    return pairs.join(found, ["tid", "dst"], "left").select("src", "dst", F.col("depth").alias("hops"))


def _reachable_both(graph: PropertyGraph, pairs: DataFrame, k: int) -> DataFrame:
    forth, back = graph, graph.reversed()
    sides = {name: stage(pairs.select("tid", F.col(c).alias("v"), F.lit(0).alias("depth")), "meet") for name, c in (("f", "src"), ("b", "dst"))}
    heads = {name: s.select("tid", "v") for name, s in sides.items()}
    done, depth = None, 0
    while True:
        met = sides["f"].join(sides["b"].select("tid", "v", F.col("depth").alias("other")), ["tid", "v"]).groupBy("tid").agg(F.min(F.col("depth") + F.col("other")).alias("hops"))
        done = stage(met, "met")
        heads = {name: h.join(done.select("tid"), "tid", "left_anti") for name, h in heads.items()}
        name = "f" if depth % 2 == 0 else "b"
        # a side that has run out ends its pairs
        other = heads["b" if name == "f" else "f"]
        n = heads[name].count()
        if depth >= k or not n and not other.count():
            break
        depth += 1
        edges = (forth if name == "f" else back).edges.select("src", "dst")
        came = edges.join(_sized(heads[name].withColumnRenamed("v", "src"), n), "src").select("tid", F.col("dst").alias("v"))
        level = stage(unseen(came, sides[name]).withColumn("depth", F.lit((depth + 1) // 2 if name == "f" else depth // 2)), "meet")
        sides[name], heads[name] = sides[name].union(level), level.select("tid", "v")
    return pairs.join(done.where(F.col("hops") <= k), "tid", "left").select("src", "dst", "hops")


def paths(result: DataFrame, max_depth: int) -> DataFrame:
    """(tid, v, path): the shortest path of each vertex along least parents, as an array of vertices."""
    level = result.where("depth = 0").select("tid", "v", F.array("v").alias("path"))
    out = level
    for depth in range(1, max_depth + 1):
        here = result.where(F.col("depth") == depth).select("tid", "v", "parent")
        before = level.select("tid", F.col("v").alias("parent"), F.col("path").alias("p"))
        level = stage(here.join(before, ["tid", "parent"]).select("tid", "v", F.concat("p", F.array("v")).alias("path")), "paths")
        out = out.union(level)
    return out


def khop_through(graph: PropertyGraph, queries: DataFrame, k: int, must_vertices: list[Column] | None = None, must_edges: list[Column] | None = None) -> DataFrame:
    """(tid, v, depth): the fewest edges, at most `k`, of a walk from the source that meets every condition.

    A condition is a predicate on `v`, a vertex of the walk, or on `src`, `dst` and `w`, an edge of it; each has a bit
    in the state (tid, v, mask), at most 63 of them. Walks may repeat vertices, as simple paths would be NP-hard.
    """
    vertex, edge = must_vertices or [], must_edges or []
    full = (1 << (len(vertex) + len(edge))) - 1
    if len(vertex) + len(edge) > 63:
        raise ValueError("at most 63 conditions")
    bits = lambda preds, first: sum((F.when(p, F.lit(1 << (first + i))).otherwise(F.lit(0)) for i, p in enumerate(preds)), F.lit(0)).cast("long")
    edges = graph.edges.select("src", "dst", bits(edge, len(vertex)).alias("gain")).groupBy("src", "dst", "gain").agg(F.lit(1).alias("one")).drop("one")
    frontier = stage(queries.select("tid", "v", bits(vertex, 0).alias("mask"), F.lit(0).alias("depth")), "through")
    seen = frontier
    for depth in range(1, k + 1):
        n = frontier.count()
        step = edges.join(_sized(frontier.select("tid", F.col("v").alias("src"), "mask"), n), "src").select("tid", F.col("dst").alias("v"), F.col("mask").bitwiseOR(F.col("gain")).alias("mask"))
        step = step.select("tid", "v", F.col("mask").bitwiseOR(bits(vertex, 0)).alias("mask")).distinct()
        frontier = stage(step.join(seen.select("tid", "v", "mask"), ["tid", "v", "mask"], "left_anti").withColumn("depth", F.lit(depth)), "through")
        seen = seen.union(frontier)
    return seen.where(F.col("mask") == full).groupBy("tid", "v").agg(F.min("depth").alias("depth"))


def sssp(graph: PropertyGraph, queries: DataFrame, k: int = NO_LIMIT, dmax: float | None = None) -> DataFrame:
    """(tid, v, dist, parent) by rounds of improvement; `k` bounds the edges and `dmax` the length of a path.

    Weights must not be negative. A round extends only what the last one improved, from its own distances, so after
    r rounds distances are least over paths of at most r edges. Ties take the least parent. Where tasks can hold the
    edges, all rounds of a traversal run in one task; beyond that bound a round is a job.
    """
    if (found := held.shortest(graph, queries, k, dmax)) is not None:
        return stage(found, "sssp")
    edges = graph.edges.select("src", "dst", "w")
    best = stage(queries.select("tid", "v", F.lit(0.0).alias("dist"), F.lit(None).cast("long").alias("parent")).distinct(), "sssp")
    changed, n, rounds = best, best.count(), 0
    while n and rounds < k:
        rounds += 1
        step = edges.join(_sized(changed.select("tid", F.col("v").alias("src"), "dist"), n), "src").select("tid", F.col("dst").alias("v"), (F.col("dist") + F.col("w")).alias("d"), "src")
        if dmax is not None:
            step = step.where(F.col("d") <= dmax)
        near = step.groupBy("tid", "v").agg(F.min(F.struct("d", "src")).alias("m"))
        better = near.join(best.select("tid", "v", F.col("dist").alias("old")), ["tid", "v"], "left").where("old IS NULL OR m.d < old")
        changed = stage(better.select("tid", "v", F.col("m.d").alias("dist"), F.col("m.src").alias("parent")), "sssp")
        n = changed.count()
        after = stage(best.join(changed.select("tid", "v"), ["tid", "v"], "left_anti").unionByName(changed), "sssp")
        discard(after.sparkSession, best)
        best = after
    return best


def within_distance(graph: PropertyGraph, queries: DataFrame, dmax: float, k: int = NO_LIMIT) -> DataFrame:
    """(tid, v, dist) of vertices no farther than `dmax`; farther paths are cut in every round."""
    return sssp(graph, queries, k, dmax).select("tid", "v", "dist")


def dfs(graph: PropertyGraph, src: int, spark) -> DataFrame:
    """(v, preorder, parent) of a depth-first walk, least neighbours first.

    The order is sequential by nature, so the reached part is walked in one task; for graphs that fit one.
    """
    import pandas as pd

    reached = khop_one(graph, src, NO_LIMIT, spark).select(F.col("v").alias("src"))
    part = graph.edges.select("src", "dst").join(reached, "src", "left_semi").withColumn("one", F.lit(1))

    def walk(edges: pd.DataFrame) -> pd.DataFrame:
        after = {a: iter(sorted(set(g))) for a, g in edges.groupby("src")["dst"]}
        seen, rows, stack = {src}, [(src, 0, None)], [src]
        while stack:
            for t in after.get(stack[-1], iter(())):
                if t not in seen:
                    seen.add(t)
                    rows.append((t, len(rows), stack[-1]))
                    stack.append(t)
                    break
            else:
                stack.pop()
        return pd.DataFrame(rows, columns=["v", "preorder", "parent"]).astype({"parent": "Int64"})

    return part.groupBy("one").applyInPandas(walk, "v long, preorder long, parent long")
