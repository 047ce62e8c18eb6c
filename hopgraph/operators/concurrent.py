"""Concurrent queries: batches that share a scan, queues, admission by memory, and their timings."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.model import NO_LIMIT, PropertyGraph
from hopgraph.operators import bits, programs, traverse
from hopgraph.operators.layout import pack, tile
from hopgraph.operators.ingest import degrees

TIMINGS = "run string, mode string, p int, q int, qid long, tid long, n long, queued_ms double, exec_ms double, response_ms double"


#: Keys that a client of the record-lookup baseline asks for at once.
LOOKUP_KEYS = 2000


def expand_sources(queries: DataFrame, semantics: str = "per_source") -> DataFrame:
    """(qid, tid, v) of queries (qid, sources): a traversal for each source, or one for all of a query's."""
    rows = queries.select("qid", F.posexplode("sources").alias("i", "v"))
    width = queries.agg(F.max(F.size("sources"))).first()[0] or 1
    tid = F.col("qid") * width + F.col("i") if semantics == "per_source" else F.col("qid")
    return rows.select("qid", tid.cast("long").alias("tid"), "v")


def khop_shared(graph: PropertyGraph, queries: DataFrame, k: int) -> DataFrame:
    """(tid, v, depth): a frontier vertex meets its edges once, with the list of traversals that stand on it."""
    from hopgraph.session import stage

    edges = graph.edges.select("src", "dst")
    level = stage(queries.select("tid", "v").distinct().withColumn("depth", F.lit(0)), "shared")
    visited = level
    for depth in range(1, k + 1):
        grouped = level.groupBy(F.col("v").alias("src")).agg(F.collect_list("tid").alias("tids"))  # no more than the batch
        came = edges.join(grouped, "src").select("dst", "tids").select(F.col("dst").alias("v"), F.explode("tids").alias("tid"))
        level = stage(traverse.unseen(came, visited).select("tid", "v", F.lit(depth).alias("depth")), "shared")
        visited = visited.union(level)
        if level.isEmpty():
            break
    return visited


def run(graph: PropertyGraph, queries: DataFrame, k: int, mode: str = "batch", state: str = "bits", model: str = "vertex", layout: str = "rows", batch_size: int | None = None, p: int = 3, dedupe: bool = True, memory_bytes: int | None = None) -> DataFrame:
    """(tid, v, depth) by any combination of the variants.

    mode 'fifo' runs one traversal after another; 'batch' runs `batch_size` at once. state is 'rows', 'shared', 'bits',
    'window' or 'full'; model 'vertex' or 'partition'; layout 'rows' or 'tiles' (tiles go with bits). With `dedupe`,
    traversals of one source are run once and their answer is given to each. `batch_size` is by default the lane width of
    the hardware; with `memory_bytes` no more run at once than `admit` lets into that memory.
    """
    batch_size = batch_size or bits.lane_width()
    asked = queries.select("tid", "v").distinct()
    lead = asked
    if dedupe:
        # only traversals of a single source can be alike
        single = asked.groupBy("tid").agg(F.min("v").alias("v"), F.count("*").alias("n"))
        first = single.where("n = 1").groupBy("v").agg(F.min("tid").alias("lead"))
        alias = single.join(first, "v", "left").select("tid", F.coalesce(F.when(F.col("n") == 1, F.col("lead")), "tid").alias("lead"))
        lead = asked.join(alias, "tid").where("tid = lead").select("tid", "v")
    width = 1 if mode == "fifo" else batch_size
    ids = [r.tid for r in lead.select("tid").distinct().orderBy("tid").collect()]  # queries, not vertices
    if memory_bytes is not None:
        width = admit(width, graph.vertex_ids().count(), memory_bytes, "bits" if layout == "tiles" or state == "bits" and model == "vertex" else "full")
    packed = None
    if layout == "tiles":
        packed = pack(tile(graph.edges, degrees(graph.edges), p, 2, 4)).cache()
    out = None
    for at in range(0, len(ids), width):
        low, high = ids[at], ids[min(at + width, len(ids)) - 1]
        some = lead.where(F.col("tid").between(low, high))
        if layout == "tiles":
            found = bits.emit_levels(bits.khop_tiles(packed, _dense(some), k))
            found = found.join(_names(some), "tid").select(F.col("name").alias("tid"), "v", "depth")
        elif model == "partition":
            found = programs.khop_partitioned(graph, some, k, p).state
        elif state == "bits":
            found = bits.emit_levels(bits.khop_bits(graph, _dense(some), k))
            found = found.join(_names(some), "tid").select(F.col("name").alias("tid"), "v", "depth")
        elif state == "shared":
            found = khop_shared(graph, some, k)
        else:
            found = traverse.khop(graph, some, k, state="window" if state == "window" else "full").select("tid", "v", "depth")
        out = found if out is None else out.union(found)
    if out is None:
        return asked.select("tid", "v", F.lit(0).alias("depth")).limit(0)
    if dedupe:
        out = out.withColumnRenamed("tid", "lead").join(alias, "lead").select("tid", "v", "depth")
    return out


def _names(queries: DataFrame) -> DataFrame:
    """Lane bits 0, 1, ... of the traversals of one batch; a batch is bounded by its lanes."""
    from pyspark.sql.window import Window

    each = queries.select("tid").distinct()
    return each.select((F.row_number().over(Window.orderBy("tid")) - 1).cast("long").alias("bit"), F.col("tid").alias("name")).withColumnRenamed("bit", "tid")


def _dense(queries: DataFrame) -> DataFrame:
    names = _names(queries).withColumnRenamed("tid", "bit")
    return queries.join(names, queries.tid == names.name).select(F.col("bit").alias("tid"), "v")


def admit(n_queries: int, n_vertices: int, memory_bytes: int, state: str = "bits") -> int:
    """How many traversals to run at once within a memory budget; at least one."""
    from hopgraph.operators.metrics import bytes_of

    size = n_queries
    while size > 1 and bytes_of(state, size, n_vertices) > memory_bytes:
        size //= 2
    return max(size, 1)


def timed(spark: SparkSession, graph: PropertyGraph, queries: DataFrame, k: int, mode: str, batch_size: int = 512, p: int = 1, threads: int = 4, run_name: str = "run") -> DataFrame:
    """Timings of a workload, a row a traversal with `n`, how many vertices it reached. mode: 'batch' (bits), 'serialized' (one after the other, waiting times
    added) or 'lookup' (independent record lookups from a pool of threads)."""
    asked = [(r.tid, r.v) for r in queries.select("tid", "v").orderBy("tid").collect()]
    one = lambda t, v: spark.createDataFrame([(t, v)], "tid long, v long")
    rows, q = [], len(asked)
    if mode == "batch":
        began = 0.0
        for at in range(0, q, batch_size):
            some = spark.createDataFrame([(i, v) for i, (_, v) in enumerate(asked[at : at + batch_size])], "tid long, v long")
            start = time.perf_counter()
            found = {r.tid: r.n for r in bits.counts(bits.khop_bits(graph, some, k)).collect()}
            took = (time.perf_counter() - start) * 1000
            rows += [(run_name, mode, p, q, t, t, found[i], began, took, began + took) for i, (t, _) in enumerate(asked[at : at + batch_size])]
            began += took
    elif mode == "serialized":
        waited = 0.0
        for t, v in asked:
            start = time.perf_counter()
            n = (traverse.khop_once if k <= 4 else traverse.khop)(graph, one(t, v), k).count()
            took = (time.perf_counter() - start) * 1000
            rows.append((run_name, mode, p, q, t, t, n, waited, took, waited + took))
            waited += took
    elif mode == "lookup":
        began = time.perf_counter()

        def work(item):
            start = time.perf_counter()
            n = lookup_khop(graph, one(*item), k)
            end = time.perf_counter()
            return (run_name, mode, p, q, item[0], item[0], n, (start - began) * 1000, (end - start) * 1000, (end - began) * 1000)

        with ThreadPoolExecutor(threads) as pool:
            rows = list(pool.map(work, asked))
    else:
        raise ValueError(mode)
    return spark.createDataFrame(rows, TIMINGS)


def lookup_khop(graph: PropertyGraph, query: DataFrame, k: int) -> int:
    """The record-at-a-time baseline: for each level, the adjacency of each frontier vertex is fetched by key, nothing
    is shared between queries, and the visited set is kept by the client. Returns how many vertices are reached."""
    (_, v), *_ = [tuple(r) for r in query.collect()]
    seen, frontier = {v}, [v]
    for _ in range(min(k, NO_LIMIT)):
        found: set[int] = set()
        for at in range(0, len(frontier), LOOKUP_KEYS):
            rows = graph.edges.where(F.col("src").isin(frontier[at : at + LOOKUP_KEYS])).select("dst").collect()
            found.update(r.dst for r in rows)
        frontier = sorted(found - seen)
        seen |= found
        if not frontier:
            break
    return len(seen)
