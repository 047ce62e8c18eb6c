"""The registered queries of the graph engine: each method, variant, baseline and measure on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.model import NO_LIMIT, PropertyGraph
from hopgraph.operators import analytics, baselines, bits, concurrent, gas, generate, ingest, layout, metrics, partition, programs, traverse
from hopgraph.session import stage
from hopgraph.sources import graphs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(fn: Query) -> Query:
    QUERIES[fn.__name__] = fn
    return fn


def g1(spark: SparkSession, sf: str) -> PropertyGraph:
    """The main graph, laid out by source so that levels neither build nor shuffle it anew."""
    return layout.by_source(graphs.part_next(spark, sf))


def g2(spark: SparkSession, sf: str) -> PropertyGraph:
    return layout.by_source(graphs.cust_next(spark, sf))


def _khop(spark: SparkSession, sf: str, k: int, n: int = 100, **how) -> DataFrame:
    g = g1(spark, sf)
    return traverse.khop(g, graphs.pick_sources(g, n), k, **how)


@query
def khop_k3(spark, sf):
    """Three hops from 100 sources, level by level with row state."""
    return _khop(spark, sf, 3).select("tid", "v", "depth")


@query
def khop_k1(spark, sf):
    return _khop(spark, sf, 1).select("tid", "v", "depth")


@query
def khop_k2(spark, sf):
    return _khop(spark, sf, 2).select("tid", "v", "depth")


@query
def khop_without_sources_k2(spark, sf):
    return _khop(spark, sf, 2, include_source=False).select("tid", "v", "depth")


@query
def khop_pull_k2(spark, sf):
    """The same as khop_k2, unvisited vertices asking along their in-edges."""
    return _khop(spark, sf, 2, mode="pull").select("tid", "v", "depth")


@query
def khop_auto_k3(spark, sf):
    return _khop(spark, sf, 3, mode="auto").select("tid", "v", "depth")


@query
def khop_bits_k3(spark, sf):
    g = g1(spark, sf)
    return bits.emit_levels(bits.khop_bits(g, graphs.pick_sources(g, 100), 3))


@query
def khop_batch_shared_k3(spark, sf):
    g = g1(spark, sf)
    return concurrent.khop_shared(g, graphs.pick_sources(g, 100), 3)


@query
def khop_async_k3(spark, sf):
    g = g1(spark, sf)
    return programs.khop_partitioned(g, graphs.pick_sources(g, 100), 3, 3, "async").state


@query
def khop_sync_k3(spark, sf):
    g = g1(spark, sf)
    return programs.khop_partitioned(g, graphs.pick_sources(g, 100), 3, 3, "sync").state


@query
def khop_tiles_k3(spark, sf):
    """Bits over packed tiles, partition by partition: the whole system."""
    g = g1(spark, sf)
    packed = stage(layout.pack(layout.tile(g.edges, ingest.degrees(g.edges), 3, 2, 4)), "packed")
    return bits.emit_levels(bits.khop_tiles(packed, graphs.pick_sources(g, 100), 3))


@query
def khop_fifo_k2(spark, sf):
    """Ten traversals one after another, in the order of their arrival."""
    g = g1(spark, sf)
    return concurrent.run(g, graphs.pick_sources(g, 10), 2, mode="fifo", state="rows")


@query
def khop_dedupe_k2(spark, sf):
    """Each of 100 sources asked twice: run once, answered twice."""
    g = g1(spark, sf)
    q = graphs.pick_sources(g, 100)
    return concurrent.run(g, q.union(q.select(F.col("tid") + 100, "v")), 2)


@query
def khop_window_sym_k3(spark, sf):
    """Two levels of state on a graph whose edges all have their reverse."""
    g = PropertyGraph(stage(graphs.cust_order_part(spark, sf).edges, "g3"))
    return traverse.khop(g, graphs.pick_sources(g, 20), 3, state="window").select("tid", "v", "depth")


@query
def khop_in_direction_k2(spark, sf):
    return _khop(spark, sf, 2, direction="in").select("tid", "v", "depth")


@query
def khop_filtered_k3(spark, sf):
    return _khop(spark, sf, 3, edge_pred=F.col("w") >= 25).select("tid", "v", "depth")


@query
def khop_vertex_filtered_k2(spark, sf):
    """Through parts of size 10 and more only."""
    g = g1(spark, sf)
    parts = graphs.table(spark, sf, "part").select(F.col("p_partkey").alias("id"), "p_size")
    return traverse.khop(PropertyGraph(g.edges, parts), graphs.pick_sources(g, 100), 2, vertex_pred=F.col("p_size") >= 10).select("tid", "v", "depth")


@query
def khop_union_sources(spark, sf):
    """Ten queries of ten sources each, a query being one search."""
    g = g1(spark, sf)
    q = graphs.pick_sources(g, 100).select(F.expr("tid div 10").alias("tid"), "v")
    return traverse.khop(g, q, 2).select(F.col("tid").alias("qid"), "v", "depth")


@query
def merged_sources_k2(spark, sf):
    """The shortcut that loses which query an answer belongs to."""
    g = g1(spark, sf)
    return baselines.merged_sources(g, graphs.pick_sources(g, 100), 2).select("v", "depth")


@query
def khop3_level_sizes(spark, sf):
    g = g1(spark, sf)
    return bits.counts(bits.khop_bits(g, graphs.pick_sources(g, 100), 3), ("tid", "depth"))


@query
def khop3_1000_traversals(spark, sf):
    """100 queries of 10 sources: the mean number of vertices that a query's traversals reach."""
    g = g1(spark, sf)
    n = bits.counts(bits.khop_bits(g, graphs.pick_sources(g, 1000), 3))
    return n.groupBy(F.expr("tid div 10").alias("qid")).agg(F.round(F.avg("n"), 6).alias("avg_reached"))


@query
def khop3_q350_counts(spark, sf):
    g = g1(spark, sf)
    return bits.counts(bits.khop_bits(g, graphs.pick_sources(g, 350), 3))


@query
def bfs_depth(spark, sf):
    g = g2(spark, sf)
    return traverse.bfs(g, graphs.pick_sources(g, 100)).select("tid", "v", "depth")


@query
def bfs_parent(spark, sf):
    g = g2(spark, sf)
    return traverse.bfs(g, graphs.pick_sources(g, 100)).where("depth > 0").select("tid", "v", "parent")


@query
def bfs256_bits_counts(spark, sf):
    """256 searches to the end, in four lanes."""
    g = g2(spark, sf)
    return bits.counts(bits.khop_bits(g, graphs.pick_sources(g, 256)))


def _pairs(g: PropertyGraph) -> DataFrame:
    q = graphs.pick_sources(g, 101)
    return q.where("tid < 100").select("tid", F.col("v").alias("src")).join(q.select((F.col("tid") - 1).alias("tid"), F.col("v").alias("dst")), "tid")


@query
def reachable_pairs(spark, sf):
    g = g2(spark, sf)
    return traverse.reachable(g, _pairs(g))


@query
def reachable_pairs_two_sided(spark, sf):
    g = g2(spark, sf)
    return traverse.reachable(g, _pairs(g), bidirectional=True)


@query
def paths_k3(spark, sf):
    g = g1(spark, sf)
    found = stage(traverse.khop(g, graphs.pick_sources(g, 100), 3), "hops")
    return traverse.paths(found, 3).select("tid", "v", F.array_join(F.transform("path", lambda x: x.cast("string")), ">").alias("path"))


@query
def must_visit(spark, sf):
    g = g1(spark, sf)
    return traverse.khop_through(g, graphs.pick_sources(g, 100), 4, must_vertices=[F.col("v") % 50 == 0])


@query
def must_edge(spark, sf):
    g = g1(spark, sf)
    return traverse.khop_through(g, graphs.pick_sources(g, 100), 3, must_edges=[F.col("w") == 50])


@query
def sssp(spark, sf):
    g = g1(spark, sf)
    return traverse.sssp(g, graphs.pick_sources(g, 100)).select("tid", "v", "dist")


@query
def sssp_knn(spark, sf):
    """Shortest paths over real weights: the graph of nearest vectors, from 20 sources."""
    g = layout.by_source(graphs.nearest_vectors(spark, sf))
    return traverse.sssp(g, graphs.pick_sources(g, 20)).select("tid", "v", F.round("dist", 6).alias("dist"))


@query
def sssp_k4(spark, sf):
    g = g1(spark, sf)
    return traverse.sssp(g, graphs.pick_sources(g, 100), k=4).select("tid", "v", "dist")


@query
def distance_bound(spark, sf):
    g = g1(spark, sf)
    return traverse.within_distance(g, graphs.pick_sources(g, 100), 12)


@query
def dfs_preorder(spark, sf):
    """Depth first from the first source; its order is sequential, so it has no SQL."""
    g = g2(spark, sf)
    first = graphs.pick_sources(g, 1).first().v
    return traverse.dfs(g, first, spark)


def _ranks(found: DataFrame) -> DataFrame:
    return found.select("v", F.round("rank", 6).alias("rank"))


@query
def pagerank10(spark, sf):
    return _ranks(gas.pagerank(g1(spark, sf)))


@query
def pagerank_pull10(spark, sf):
    return _ranks(gas.pagerank_pull(g1(spark, sf), 10, 3))


@query
def pagerank_normalized(spark, sf):
    return _ranks(gas.pagerank(g1(spark, sf), normalized=True))


@query
def pagerank_dangling(spark, sf):
    return _ranks(gas.pagerank(PropertyGraph(stage(graphs.part_supp(spark, sf).edges, "g4"))))


@query
def pagerank_redistributed(spark, sf):
    return _ranks(gas.pagerank(PropertyGraph(stage(graphs.part_supp(spark, sf).edges, "g4")), dangling="redistribute"))


@query
def personalized_rank(spark, sf):
    g = g1(spark, sf)
    return _ranks(gas.personalized(g, [graphs.pick_sources(g, 1).first().v]))


@query
def components(spark, sf):
    return gas.components(PropertyGraph(stage(graphs.geo(spark, sf).edges, "g6")))


@query
def components_by_labels(spark, sf):
    return gas.components_by_labels(PropertyGraph(stage(graphs.geo(spark, sf).edges, "g6")), 6)


@query
def triangles(spark, sf):
    return analytics.triangles(g1(spark, sf))


@query
def local_triangles(spark, sf):
    return analytics.local_triangles(g1(spark, sf))


@query
def clustering(spark, sf):
    return analytics.clustering(g1(spark, sf)).select("v", F.round("coefficient", 6).alias("coefficient"))


def _plot(spark, sf):
    return analytics.hop_plot(PropertyGraph(stage(graphs.cust_next(spark, sf).edges, "g2")))


@query
def hop_plot(spark, sf):
    return _plot(spark, sf).select("depth", "n_pairs", F.round("cum_share", 6).alias("cum_share"))


@query
def effective_diameter(spark, sf):
    found = analytics.effective_diameter(_plot(spark, sf))
    return found.select("diameter", F.round("eff50", 6).alias("eff50"), F.round("eff90", 6).alias("eff90"))


@query
def hop_plot_approx(spark, sf):
    """Pairs within each number of hops from sketches, to the last level, and their error against the exact plot; an
    estimate, so it has no SQL."""
    return analytics.hop_plot_error(analytics.hop_plot_approx(g2(spark, sf)), _plot(spark, sf))


@query
def influence(spark, sf):
    return analytics.influence(_khop(spark, sf, 3))


@query
def neighborhood_agg(spark, sf):
    found = _khop(spark, sf, 2)
    parts = graphs.table(spark, sf, "part").select("p_partkey", F.col("p_brand").alias("brand"), "p_retailprice")
    cents = F.sum(F.round(F.col("p_retailprice") * 100).cast("long"))
    return analytics.neighborhood_agg(found, parts, "p_partkey", ["brand"], [F.count("*").alias("n"), cents.alias("price_cents")])


@query
def root_degree(spark, sf):
    g = g1(spark, sf)
    return metrics.root_degree(g, graphs.pick_sources(g, 100))


@query
def sharing_factor(spark, sf):
    g = g1(spark, sf)
    return metrics.sharing(g, traverse.khop(g, graphs.pick_sources(g, 100), 3), 3)


@query
def memory_model(spark, sf):
    """Logical bytes for 10, 100 and 350 traversals whose two widest levels hold all vertices."""
    n = g1(spark, sf).vertex_ids().count()
    sizes = spark.sql("SELECT CAST(q AS BIGINT) AS q FROM VALUES (10), (100), (350) AS t(q)").withColumn("widest", F.col("q") * n)
    return metrics.memory_model(sizes, n)


@query
def dataset_profile(spark, sf):
    out = None
    for name in ("part_next", "cust_next", "cust_order_part", "part_supp", "user_next", "geo"):
        g = getattr(graphs, name)(spark, sf)
        one = generate.profile(PropertyGraph(stage(g.edges, "profile")), name)
        out = one if out is None else out.union(one)
    return out


@query
def degree_profile(spark, sf):
    return ingest.degrees(g1(spark, sf).edges)


@query
def reindex(spark, sf):
    """Dense ids for the keys of the symmetric graph, in their order."""
    g = graphs.cust_order_part(spark, sf)
    return ingest.reindex(g.vertex_ids().withColumnRenamed("id", "ext_id"))


@query
def normalize_symmetric(spark, sf):
    return ingest.normalize(g1(spark, sf).edges, symmetrize=True)


@query
def range_cut(spark, sf):
    return partition.range_cut(ingest.degrees(g1(spark, sf).edges), 6).select("pid", "lo", "hi", "n_out")


@query
def range_cut_by_vertices(spark, sf):
    return partition.range_cut(ingest.degrees(g1(spark, sf).edges), 6, "vertices").select("pid", F.col("n_out").alias("n_edges"))


@query
def hash_cut_balance(spark, sf):
    placed = g1(spark, sf).edges.withColumn("pid", partition.hash_pid(F.col("src"), 6, mixed=False))
    return partition.balance(placed)


@query
def boundary_growth(spark, sf):
    g = g1(spark, sf)
    return partition.boundary_growth(g.edges, stage(ingest.degrees(g.edges), "degrees"))


def _tiles(spark, sf):
    g = g1(spark, sf)
    return layout.tile_counts(layout.tile(g.edges, stage(ingest.degrees(g.edges), "degrees"), 2, 2, 4))


@query
def edge_tiles(spark, sf):
    return _tiles(spark, sf)


def _merged(spark, sf, axis):
    g = g1(spark, sf)
    least = g.edges.count() // 8
    merged = layout.consolidate(_tiles(spark, sf), axis, least)
    return merged


@query
def tile_consolidation_h(spark, sf):
    return _merged(spark, sf, "h").select("pid", F.col("trow_lo").alias("trow"), "tcol_lo", "tcol_hi", "n_edges")


@query
def tile_consolidation_v(spark, sf):
    return _merged(spark, sf, "v").select("pid", "trow_lo", "trow_hi", F.col("tcol_lo").alias("tcol"), "n_edges")


@query
def tile_consolidation_hv(spark, sf):
    return _merged(spark, sf, "hv")


@query
def csr_rows(spark, sf):
    g = g1(spark, sf)
    return layout.local_rows(g.edges, stage(ingest.degrees(g.edges), "degrees"), 3, "csr")


@query
def csc_rows(spark, sf):
    g = g1(spark, sf)
    return layout.local_rows(g.edges, stage(ingest.degrees(g.edges), "degrees"), 3, "csc")


def _round_trip_tiles(g: PropertyGraph) -> DataFrame:
    return layout.tile(g.edges, stage(ingest.degrees(g.edges), "degrees"), 3, *layout.grid(g.edges.count(), 3))


@query
def packed_round_trip(spark, sf):
    """The edges again, after tiling, packing as CSR and unpacking."""
    return layout.unpack(layout.pack(_round_trip_tiles(g1(spark, sf))))


def _cost(spark, sf) -> DataFrame:
    """(tid, exec_cost): edges that a 3-hop traversal scans, a cost that any engine computes alike."""
    g = g1(spark, sf)
    found = traverse.khop(g, graphs.pick_sources(g, 100), 3).where("depth < 3")
    degree = g.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    return found.join(degree, "v").groupBy("tid").agg(F.sum("d").alias("exec_cost"))


@query
def serialized_wait_model(spark, sf):
    return baselines.wait_model(_cost(spark, sf))


@query
def response_cdf(spark, sf):
    return metrics.cdf(_cost(spark, sf), "exec_cost").select("exec_cost", F.round("share", 6).alias("share"))


@query
def response_curve(spark, sf):
    return metrics.sorted_curve(_cost(spark, sf), "exec_cost", "tid").select(F.col("place").cast("long"), "exec_cost")


@query
def response_histogram(spark, sf):
    return metrics.histogram(_cost(spark, sf), 1000, "exec_cost")


@query
def response_summary(spark, sf):
    one = metrics.summary(_cost(spark, sf), "exec_cost")
    return one.select("n", *(F.round(c, 4).alias(c) for c in ("mean", "stddev", "p40", "p50", "p80", "p90", "iqr")), "max")


@query
def threshold_share(spark, sf):
    return metrics.thresholds(_cost(spark, sf), (5000, 10000, 15000, 20000), "exec_cost").select("threshold", F.round("share", 6).alias("share"))


@query
def visited_distinct_by_p(spark, sf):
    """What 100 queries of three hops visit doesn't depend on how many partitions visit it."""
    g = g1(spark, sf)
    q = stage(graphs.pick_sources(g, 100), "sources")
    out = None
    for p in (1, 3, 6, 9):
        one = programs.khop_partitioned(g, q, 3, p).state.agg(F.count_distinct("v").alias("n_distinct")).select(F.lit(p).alias("p"), "n_distinct")
        out = one if out is None else out.union(one)
    return out


@query
def supersteps_by_model(spark, sf):
    """Supersteps and messages of the two models on the sparse graph, a search from the first source."""
    g = g2(spark, sf)
    q = graphs.pick_sources(g, 1)
    rows = []
    for model in ("sync", "async"):
        run = programs.khop_partitioned(g, q, 40, 3, model)
        rows.append((model, run.supersteps, sum(run.messages), sum(run.changed)))
    return spark.createDataFrame(rows, "model string, supersteps int, messages long, changed long")


@query
def scaled_profile(spark, sf):
    """The generated graph of factor 3; it is made by hashes, so it has no SQL."""
    return generate.profile(generate.scale(g1(spark, sf), 3), "scaled")


@query
def page_links(spark, sf):
    return graphs.page_link(spark, sf)


@query
def dataset_knn(spark, sf):
    """Five nearest vectors of each vector by cosine: edges of a real-weighted graph."""
    from hopgraph.operators.nearest import knn

    return knn(graphs.table(spark, sf, "embeddings"), 5).select("src", "dst", "place")


def _asked(spark, sf, n: int = 100) -> tuple[PropertyGraph, DataFrame]:
    g = g1(spark, sf)
    return g, stage(graphs.pick_sources(g, n), "sources")


@query
def graphdb_baseline_answers(spark, sf):
    """What 100 queries of three hops reach, by record lookups from a pool of clients."""
    g, q = _asked(spark, sf)
    return baselines.record_lookup(spark, g, q, 3, threads=8).select("tid", "n")


@query
def graphdb_baseline_timings(spark, sf):
    """The response times of the same, by query; times aren't SQL."""
    g, q = _asked(spark, sf)
    return metrics.response_times(baselines.record_lookup(spark, g, q, 3, threads=8))


@query
def serialized_answers(spark, sf):
    """What 100 queries of three hops reach, one after another."""
    g, q = _asked(spark, sf)
    return baselines.serialized(spark, g, q, 3).select("tid", "n")


@query
def serialized_timings(spark, sf):
    g, q = _asked(spark, sf, 25)
    return baselines.serialized(spark, g, q, 3)


@query
def batch_timings(spark, sf):
    g, q = _asked(spark, sf)
    return concurrent.timed(spark, g, q, 3, "batch")


@query
def batch_answers(spark, sf):
    """What the same 100 queries reach, in one batch of bits."""
    g, q = _asked(spark, sf)
    return concurrent.timed(spark, g, q, 3, "batch").select("tid", "n")


#: Query counts of the sweep of concurrent queries, and searches of the sweep of concurrent searches.
SWEEP, SEARCHES = (10, 25, 50, 100, 150, 200, 250, 300, 350), (1, 64, 128, 256)


def _sweep(spark, g: PropertyGraph, counts: tuple[int, ...], k: int) -> DataFrame:
    out = None
    for n in counts:
        found = bits.totals(bits.khop_bits(g, graphs.pick_sources(g, n), k)).agg(F.sum("n").alias("n_answers"))
        one = found.select(F.lit(n).alias("q"), "n_answers")
        out = one if out is None else out.union(one)
    return out


@query
def khop3_sweep(spark, sf):
    """(q, n_answers) of batches of ten to 350 queries of three hops."""
    return _sweep(spark, g1(spark, sf), SWEEP, 3)


@query
def bfs_sweep(spark, sf):
    """(q, n_answers) of batches of one to 256 searches to the end."""
    return _sweep(spark, g2(spark, sf), SEARCHES, NO_LIMIT)


@query
def khop3_by_scale(spark, sf):
    """100 queries of three hops on the graph and on generated ones of two and four times its size; made by hashes, so
    without SQL."""
    out = None
    for m in (1, 2, 4):
        g = g1(spark, sf) if m == 1 else layout.by_source(generate.scale(g1(spark, sf), m))
        found = bits.totals(bits.khop_bits(g, graphs.pick_sources(g, 100), 3)).agg(F.sum("n").alias("n_answers"))
        one = found.select(F.lit(m).alias("m"), F.lit(g.edges.count()).alias("n_edges"), "n_answers")
        out = one if out is None else out.union(one)
    return out


@query
def pagerank_by_p(spark, sf):
    """(p, v, rank) of ten iterations on one to nine ranges: the ranks don't depend on them."""
    g, out = g1(spark, sf), None
    for p in (1, 3, 6, 9):
        one = gas.pagerank_pull(g, 10, p).select(F.lit(p).alias("p"), "v", F.round("rank", 6).alias("rank"))
        out = one if out is None else out.union(one)
    return out


@query
def pagerank_lookup3(spark, sf):
    """Three iterations as a client of a record store works them out."""
    return _ranks(baselines.pagerank_lookup(g1(spark, sf), 3))


@query
def load_times(spark, sf):
    """(graph, n_edges, ms) of building each graph and laying it out; times aren't SQL."""
    rows = []
    for name in ("part_next", "cust_next", "cust_order_part", "part_supp"):
        g, ms = metrics.load_time(lambda make=getattr(graphs, name): layout.by_source(make(spark, sf)))
        rows.append((name, g.edges.count(), ms))
    return spark.createDataFrame(rows, "graph string, n_edges long, ms double")


@query
def rmat_profile(spark, sf):
    """A recursive-matrix graph with an edge for each line of an order, eight lines to a vertex; it is made by hashes of the
    lines' keys, so it has no SQL."""
    lines = graphs.table(spark, sf, "lineitem")
    scale = max(1, (lines.count() // 8 - 1).bit_length())
    return generate.profile(generate.rmat_of(lines, ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"], scale), "rmat")


@query
def packed_csc_round_trip(spark, sf):
    """The edges again, after tiling, packing as CSC and unpacking."""
    return layout.unpack(layout.pack(_round_trip_tiles(g1(spark, sf)), "csc"), "csc")


def _cuts(g: PropertyGraph, p: int = 3) -> list[tuple[int, int, int]]:
    return partition.collect_cuts(partition.range_cut(ingest.degrees(g.edges), p))


@query
def placed_edges(spark, sf):
    """Edges with their source's range and again with their destination's."""
    g = g1(spark, sf)
    return partition.place(g.edges, _cuts(g), "both").select("side", "pid", "src", "dst")


@query
def boundary_values(spark, sf):
    """The out-degrees of remote vertices, for each range that reads them."""
    g = g1(spark, sf)
    values = g.edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("value"))
    return programs.pull_boundary(values, partition.boundary(g.edges, _cuts(g))).select("pid", "v", "value")


@query
def boundary_messages(spark, sf):
    """A message from each source along each edge, the least for each vertex, addressed to its owner."""
    g = g1(spark, sf)
    return programs.push_boundary(g.edges.select(F.col("dst").alias("v"), F.col("src").alias("value")), _cuts(g)).select("pid", "v", "value")


@query
def tile_statistics(spark, sf):
    found = metrics.tile_stats(_tiles(spark, sf), 16)
    return found.select("tiles", "empty", "tiny", F.round("mean_edges", 6).alias("mean_edges"), "most_edges")


@query
def range_imbalance(spark, sf):
    """How far the fullest of six ranges lies above their mean."""
    loads = partition.range_cut(ingest.degrees(g1(spark, sf).edges), 6).select("pid", F.col("n_out").alias("n_edges"))
    return partition.imbalance(loads).select("most", F.round("mean", 6).alias("mean"), F.round("imbalance", 6).alias("imbalance"))


@query
def edge_degrees_by_tile(spark, sf):
    """A function over each packed tile's edges: how many edges a source has there."""
    g = g1(spark, sf)
    packed = layout.pack(layout.tile(g.edges, stage(ingest.degrees(g.edges), "degrees"), 3, 2, 4))

    def count(src, dst, w):
        import pandas as pd

        return pd.Series(dst).groupby(src).size().rename_axis("v").rename("n").reset_index()

    return programs.edge_map(packed, count, "v long, n long").groupBy("v").agg(F.sum("n").alias("n"))


@query
def greatest_in_two_hops(spark, sf):
    """The greatest id that reaches a vertex in two hops or fewer, with a gather function of the caller's."""
    found = gas.run(g1(spark, sf), F.col("v"), F.col("value"), lambda c: F.max(c), F.greatest("value", F.coalesce("gathered", F.col("value"))), 2)
    return found


@query
def mean_response(spark, sf):
    """The mean cost of a query's ten traversals."""
    costs = _cost(spark, sf).select(F.expr("tid div 10").alias("qid"), F.col("exec_cost").alias("response_ms"))
    return metrics.response_times(costs).select("qid", F.round("response_ms", 6).alias("response_ms"))


@query
def queue_speedup(spark, sf):
    """What a query gains when it need not wait in the queue."""
    costs = baselines.wait_model(_cost(spark, sf))
    found = metrics.speedup(costs.select("tid", "response_cost"), costs.select("tid", F.col("exec_cost").alias("response_cost")), "tid", "response_cost")
    return found.select("tid", F.round("ratio", 6).alias("ratio"))


def _totals(spark, sf) -> DataFrame:
    costs = _cost(spark, sf)
    sums = costs.agg(*(F.sum(F.when(F.col("tid") < q, F.col("exec_cost"))).alias(f"q{q}") for q in (10, 25, 50, 100)))
    return sums.select(F.explode(F.array(*(F.struct(F.lit(q).alias("q"), F.col(f"q{q}").cast("double").alias("ms")) for q in (10, 25, 50, 100)))).alias("r")).select("r.*")


@query
def cost_scaling(spark, sf):
    return metrics.scaling(_totals(spark, sf), "q").select("q", F.round("speed", 6).alias("speed"))


@query
def cost_exponent(spark, sf):
    """How the cost of queries one after another grows with their number."""
    found = metrics.query_scaling(_totals(spark, sf))
    return found.select("q", F.round("ratio", 6).alias("ratio"), F.round("exponent", 6).alias("exponent"))
