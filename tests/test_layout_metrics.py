import numpy as np
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from hopgraph.operators import analytics, baselines, bits, concurrent, gas, generate, ingest, layout, metrics, partition, traverse
from hopgraph.plans.checks import exchanges, plan_text, read_columns
from hopgraph.plans.workloads import g1
from hopgraph.sources import graphs
from tests.worked import W10, graph, queries, rows


def test_ranges_cover_and_balance(spark, sf):
    g = g1(spark, sf)
    deg = ingest.degrees(g.edges)
    for p in (1, 3, 6):
        cuts = partition.range_cut(deg, p).orderBy("pid").collect()
        assert sum(c.n_out for c in cuts) == g.edges.count() and all(a.hi < b.lo for a, b in zip(cuts, cuts[1:]))
        top = deg.agg(F.max("out_deg")).first()[0]
        assert max(c.n_out for c in cuts) <= g.edges.count() / p + top
    cuts = partition.collect_cuts(partition.range_cut(deg, 6))
    owned = deg.withColumn("pid", partition.owner(F.col("v"), cuts))
    bounds = {pid: (lo, hi) for pid, lo, hi in cuts}
    assert all(bounds[r.pid][0] <= r.v <= bounds[r.pid][1] for r in owned.collect())
    assert partition.place(g.edges, cuts, "both").count() == 2 * g.edges.count()
    same, moved = partition.rebalance(partition.range_cut(deg, 6), deg, 6)
    assert not moved and same.count() == 6
    skewed = deg.withColumn("out_deg", F.when(F.col("v") < 20, F.lit(1000)).otherwise(F.col("out_deg")))
    assert partition.rebalance(partition.range_cut(deg, 6), skewed, 6)[1]


def test_tiles_hold_each_edge_once(spark, sf):
    g = g1(spark, sf)
    deg = ingest.degrees(g.edges)
    tiled = layout.tile(g.edges, deg, 2, 2, 4)
    counts = layout.tile_counts(tiled)
    assert counts.count() <= 16 and counts.agg(F.sum("n_edges")).first()[0] == g.edges.count()
    for fmt in ("csr", "csc"):
        assert rows(layout.unpack(layout.pack(tiled, fmt), fmt), "src", "dst", "w") == rows(g.edges, "src", "dst", "w")
    for axis in ("h", "v", "hv"):
        merged = layout.consolidate(counts, axis, 800)
        assert merged.agg(F.sum("n_edges")).first()[0] == g.edges.count() and merged.count() <= counts.count()
    stats = metrics.tile_stats(counts, 16).first()
    assert stats.tiles + stats.empty == 16


def test_unpacking_is_linear_in_a_tile(spark, monkeypatch):
    """One tile of 200,000 edges: rows that each carried the tile's arrays would move hundreds of GB."""
    edges = spark.range(200_000).select((F.col("id") % 20_000).alias("src"), (F.col("id") * 7 % 199_999).alias("dst"), (F.col("id") % 9).cast("double").alias("w"))
    tiled = edges.select("*", *(F.lit(0).alias(c) for c in ("pid", "trow", "tcol")))
    for fmt in ("csr", "csc"):
        back = layout.unpack(layout.pack(tiled, fmt), fmt)
        assert back.count() == 200_000 and back.exceptAll(edges).isEmpty()
    monkeypatch.setattr(layout, "TILE_BYTES", 16 * 1000)
    assert layout.grid(30, 3) == (2, 4) and np.prod(layout.grid(300_000, 3)) >= 100


def test_layout_survives_storage(spark, tmp_path):
    g = graph(spark, W10)
    packed = layout.pack(layout.tile(g.edges, ingest.degrees(g.edges), 2, 1, 2))
    layout.write(packed, f"{tmp_path}/tiles")
    assert rows(layout.unpack(layout.read(spark, f"{tmp_path}/tiles")), "src", "dst") == set(W10)
    part = rows(layout.unpack(layout.read(spark, f"{tmp_path}/tiles", [0])), "src", "dst")
    assert part and part < set(W10)


@settings(max_examples=8, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(edges=st.sets(st.tuples(st.integers(0, 12), st.integers(0, 12)).filter(lambda e: e[0] != e[1]), min_size=1, max_size=30), p=st.integers(1, 4))
def test_any_graph_decodes(spark, edges, p):
    g = graph(spark, sorted(edges))
    packed = layout.pack(layout.tile(g.edges, ingest.degrees(g.edges), p, 2, 2))
    assert rows(layout.unpack(packed), "src", "dst") == edges


def test_reindex_orders(spark):
    keys = spark.createDataFrame([("b", 5), ("a", 1), ("c", 9), ("d", 5)], "ext_id string, degree int")
    assert {r.ext_id: r.id for r in ingest.reindex(keys).collect()} == {"a": 0, "b": 1, "c": 2, "d": 3}
    assert {r.ext_id: r.id for r in ingest.reindex(keys, how="degree").collect()} == {"c": 0, "b": 1, "d": 2, "a": 3}
    assert sorted(r.id for r in ingest.reindex(keys, how="hash").collect()) == [0, 1, 2, 3]


def test_memory_and_admission():
    assert concurrent.bits.lane_width(512, 8) == 512 and concurrent.bits.lane_width(64, 8) == 64
    assert metrics.bytes_of("bits", 350, 10**9) == 3 * 350 * 10**9 // 8
    assert concurrent.admit(350, 10**9, 50 << 30) == 87 and concurrent.admit(10, 10, 1 << 30) == 10


def test_measures_of_a_timing_table(spark):
    times = spark.createDataFrame([(i, float(x)) for i, x in enumerate([100, 100, 300, 4000])], "qid long, response_ms double")
    assert rows(metrics.cdf(times), "response_ms", "share") == {(100.0, 0.5), (300.0, 0.75), (4000.0, 1.0)}
    assert rows(metrics.thresholds(times), "threshold", "share") == {(200, 0.5), (2000, 0.75), (5000, 1.0), (10000, 1.0)}
    assert rows(metrics.histogram(times, 200), "bucket", "n") == {(0, 2), (1, 1), (20, 1)}
    base = times.withColumn("response_ms", F.col("response_ms") * 3)
    assert {r.ratio for r in metrics.speedup(base, times).collect()} == {3.0}
    totals = spark.createDataFrame([(1, 10.0), (64, 160.0)], "q int, ms double")
    found = {r.q: r for r in metrics.query_scaling(totals).collect()}
    assert found[1].exponent is None and abs(found[64].exponent - 2 / 3) < 1e-9
    assert {r.q: r.speed for r in metrics.scaling(totals, "q").collect()}[64] == 10 / 160
    waits = baselines.wait_model(spark.createDataFrame([(0, 5), (1, 7), (2, 1)], "tid long, exec_cost long"))
    assert rows(waits, "tid", "wait_cost", "response_cost") == {(0, 0, 5), (1, 5, 12), (2, 12, 13)}


def test_sharing_and_serial_order(spark, sf):
    g = g1(spark, sf)
    timed = baselines.serialized(spark, g, graphs.pick_sources(g, 2), 2).orderBy("tid").collect()
    assert [r.n for r in timed] == [traverse_count(spark, g, r.v, 2) for r in graphs.pick_sources(g, 2).orderBy("tid").collect()]
    assert timed[0].queued_ms == 0 and abs(timed[1].queued_ms - timed[0].exec_ms) < 1e-6
    assert concurrent.lookup_khop(g, queries(spark, [0]), 2) == traverse_count(spark, g, 0, 2)


def traverse_count(spark, g, v, k):
    from hopgraph.operators import traverse

    return traverse.khop_one(g, v, k, spark).count()


def test_sketched_plot_is_near_the_exact_one(spark):
    g = graph(spark, W10)
    ids = g.vertex_ids().select(F.col("id").alias("tid"), F.col("id").alias("v"))
    exact, total = {}, 0
    for r in analytics.hop_plot(g, ids).orderBy("depth").collect():
        total += r.n_pairs
        exact[r.depth] = total
    rough = {r.depth: r.n_pairs for r in analytics.hop_plot_approx(g, 4).collect()}
    assert all(abs(rough[d] - exact[d]) <= 0.03 * exact[d] + 1 for d in rough)


def test_sketched_plot_runs_to_the_last_level(spark):
    g = graph(spark, [(i, i + 1) for i in range(1, 12)])  # a path: eleven hops
    ids = g.vertex_ids().select(F.col("id").alias("tid"), F.col("id").alias("v"))
    exact = analytics.hop_plot(g, ids)
    got = analytics.hop_plot_error(analytics.hop_plot_approx(g), exact).orderBy("depth").collect()
    assert [r.depth for r in got] == [r.depth for r in exact.orderBy("depth").collect()] == list(range(12))
    assert got[-1].exact_pairs == 78 and all(abs(r.relative_error) <= 0.03 for r in got)


def test_generators_keep_their_ratio(spark, sf):
    g = g1(spark, sf)
    big = generate.scale(g, 4)
    assert abs(big.edges.count() / (4 * g.edges.count()) - 1) < 0.05 and big.vertex_ids().count() == 4 * g.vertex_ids().count()
    assert rows(big.edges, "src", "dst") == rows(generate.scale(g, 4).edges, "src", "dst")
    r = generate.rmat(spark, 8, 8)
    assert r.edges.count() > 800 and r.vertex_ids().agg(F.max("id")).first()[0] < 256


def test_recursive_matrix_of_a_tables_rows(spark, sf):
    from hopgraph.plans.workloads import QUERIES

    lines = graphs.table(spark, sf, "lineitem")
    made = generate.rmat_of(lines, ["l_orderkey", "l_linenumber"], 9)
    assert made.edges.inputFiles() == lines.inputFiles() and 0 < made.edges.count() <= lines.count()
    assert made.vertex_ids().agg(F.max("id")).first()[0] < 512
    found = QUERIES["rmat_profile"](spark, sf)
    assert found.inputFiles() and found.first().n_edges <= lines.count()


def test_lookup_ranks_fetch_keys_in_ranges(spark, sf, monkeypatch):
    """A client that asks for few edges at once, and one that asks for a few ranges, rank as the engine does."""
    g = g1(spark, sf)
    want = {r.v: round(r.rank, 9) for r in gas.pagerank(g, 2).collect()}
    for most in (700, 10**6):
        monkeypatch.setattr(baselines, "LOOKUP_EDGES", most)
        asked = []
        monkeypatch.setattr(np, "bincount", lambda *x, f=np.bincount: asked.append(x[0].size) or f(*x))
        assert {r.v: round(r.rank, 9) for r in baselines.pagerank_lookup(g, 2).collect()} == want
        monkeypatch.undo()
        assert sum(asked) == 2 * g.edges.count() and max(asked) <= most + 200 and len(asked) == (2 if most > 10**5 else len(asked))


def test_sketches_are_never_broadcast(spark, monkeypatch):
    """The join of a level keeps its sketches in place, whatever size Spark thinks they have."""
    seen = []
    monkeypatch.setattr(analytics, "stage", lambda df, tag, f=analytics.stage: (seen.append(plan_text(df)) if tag == "sketch" else None) or f(df, tag))
    assert analytics.hop_plot_approx(graph(spark, W10), 1).count() == 2
    assert len(seen) == 2 and "Join" in seen[1] and "Broadcast" not in seen[1]


def test_plans_prune_and_don_t_shuffle_placed_edges(spark, sf):
    made = graphs.part_next(spark, sf)
    assert "l_extendedprice" not in read_columns(made.edges)[0]
    auto = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    adaptive = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        g = g1(spark, sf)
        frontier = spark.createDataFrame([(v, 0, 1) for v in range(50)], "v long, lane int, mask long")
        # a level of the engine: a large frontier alone goes to the edges, and what arrives to its vertices
        held = frontier.select("v", "lane", "mask")
        level = bits.fresh_bits(bits.arrivals(g.edges, frontier, traverse.BROADCAST_FRONTIER + 1), [held, held])
        assert [x.split("(")[1].split("#")[0] for x in exchanges(level)] == ["v", "src"], exchanges(level)
        # what is visited meets the arrivals in their shuffle: there is no join of its own
        level = bits.fresh_bits(bits.arrivals(g.edges, frontier, 50), [held, held])
        assert [x.split("(")[1].split("#")[0] for x in exchanges(level)] == ["v"], exchanges(level)
        seen = frontier.select(F.col("mask").alias("tid"), "v")
        assert len(exchanges(traverse.unseen(seen, seen))) == 1
        ranks = spark.range(200).select(F.col("id").alias("src"), F.lit(1.0).alias("value"))
        assert len(exchanges(gas.prepare(made).join(ranks, "src"))) == 1
        kept = g.edges.cache()
        assert len(exchanges(kept.join(frontier.withColumnRenamed("v", "src").hint("shuffle_hash"), "src"))) <= 2
        kept.unpersist()
        assert not any("SinglePartition" in x for x in exchanges(ingest.normalize(g.edges, symmetrize=True)))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", auto)
        spark.conf.set("spark.sql.adaptive.enabled", adaptive)
