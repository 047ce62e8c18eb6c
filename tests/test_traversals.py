import numpy as np
import pytest
from pyspark.sql import functions as F

from hopgraph.model import PropertyGraph, validate_graph
from hopgraph.operators import analytics, baselines, bits, concurrent, gas, held, ingest, layout, programs, traverse
from tests.worked import CYCLE, W4, W10, W_ASYNC, brute, graph, queries, rows

DEPTH = ("tid", "v", "depth")


@pytest.mark.parametrize("k", [0, 3])
def test_all_variants_agree_with_brute_force(spark, k):
    g, q = graph(spark, W10), queries(spark, [0, 4, 9, 0])
    want = brute(W10, [0, 4, 9, 0], k)
    assert rows(traverse.khop(g, q, k), *DEPTH) == want
    assert rows(bits.emit_levels(bits.khop_bits(g, q, k)), *DEPTH) == want
    assert rows(concurrent.khop_shared(g, q, k), *DEPTH) == want
    for update in ("sync", "async"):
        assert rows(programs.khop_partitioned(g, q, k, 2, update).state, *DEPTH) == want
    packed = layout.pack(layout.tile(g.edges, ingest.degrees(g.edges), 2, 2, 2))
    assert rows(bits.emit_levels(bits.khop_tiles(packed, q, k)), *DEPTH) == want
    if k == 3:
        assert rows(traverse.khop(g, q, k, mode="pull"), *DEPTH) == want
        assert rows(baselines.recursive_sql(spark, g, q, k), *DEPTH) == want
        assert rows(traverse.khop_once(g, q, k), *DEPTH) == want
        for how in ({"batch_size": 2, "state": "shared", "dedupe": False}, {"layout": "tiles"}, {"memory_bytes": 8}):
            assert rows(concurrent.run(g, q, k, p=2, **how), *DEPTH) == want


def test_bits_of_the_worked_example(spark):
    found = bits.khop_bits(graph(spark, W10), queries(spark, [0, 4]), 3)
    by = {(r.depth, r.v): r.mask for r in found.collect()}
    assert {v: m for (d, v), m in by.items() if d == 1} == {1: 1, 2: 1, 3: 2, 7: 2}
    assert {v: m for (d, v), m in by.items() if d == 2} == {3: 1, 5: 2, 6: 3}
    assert {v: m for (d, v), m in by.items() if d == 3} == {5: 1, 8: 3}
    n = found.agg(F.sum(F.bit_count("mask"))).first()[0]
    assert n == bits.emit_levels(found).count() == sum(r.n for r in bits.counts(found).collect())


def test_sign_bit_and_a_second_lane(spark):
    sources = [i % 10 for i in range(66)]
    found = bits.khop_bits(graph(spark, W10), queries(spark, sources), 2)
    assert rows(bits.emit_levels(found), *DEPTH) == brute(W10, sources, 2)
    assert {r.lane for r in found.collect()} == {0, 1}


def test_depth_table_and_ranks_of_four_vertices(spark):
    g = graph(spark, W4)
    assert rows(traverse.bfs(g, queries(spark, [0, 1, 2, 3])), *DEPTH) == brute(W4, [0, 1, 2, 3], 9)
    one = {r.v: round(r.rank, 6) for r in gas.pagerank(g, 1).collect()}
    ten = {r.v: round(r.rank, 6) for r in gas.pagerank(g, 10).collect()}
    assert one == {0: 1.0, 1: 0.575, 2: 0.575, 3: 1.85}
    assert ten == {0: 1.215804, 1: 0.666717, 2: 0.666717, 3: 1.450762}
    assert {r.v: round(r.rank, 6) for r in gas.pagerank_pull(g, 10, 2).collect()} == ten
    value = [1.0] * 4  # the fixed point, by hand
    for _ in range(200):
        value = [0.15 + 0.85 * value[3], 0.15 + 0.85 * value[0] / 2, 0.15 + 0.85 * value[0] / 2, 0.15 + 0.85 * (value[1] + value[2])]
    blocks = {r.v: r.rank for r in gas.pagerank_blocks(g, 2, 1e-3).collect()}
    assert all(abs(value[v] - x) < 5e-3 for v, x in blocks.items())


def test_first_touch_loses_an_answer_and_correction_doesn_t(spark):
    g, q = graph(spark, W_ASYNC), queries(spark, [0])
    want = brute(W_ASYNC, [0], 3)
    assert rows(programs.khop_partitioned(g, q, 3, 2, "async", balance_on="vertices").state, *DEPTH) == want
    # the ranges 0-2 and 3-5: vertex 3 is told 3 by one way before it finds 2 by the other
    lost = rows(programs.khop_partitioned(g, q, 3, 2, "async", first_touch=True, balance_on="vertices").state, *DEPTH)
    assert {v for _, v, _ in lost} <= {v for _, v, _ in want} and lost != want


def test_window_state_needs_a_symmetric_graph(spark):
    found = rows(traverse.khop(graph(spark, CYCLE), queries(spark, [0]), 4, state="window-unchecked"), *DEPTH)
    assert (0, 0, 4) in found and (0, 0, 4) not in brute(CYCLE, [0], 4)
    assert rows(traverse.khop(graph(spark, CYCLE), queries(spark, [0]), state="window"), *DEPTH) == brute(CYCLE, [0], 4)
    both = CYCLE + [(b, a) for a, b in CYCLE]
    assert rows(traverse.khop(graph(spark, both), queries(spark, [0]), 4, state="window"), *DEPTH) == brute(both, [0], 4)


def test_asynchronous_runs_need_fewer_supersteps(spark):
    chain = [(i, i + 1) for i in range(12)]
    runs = {u: programs.khop_partitioned(graph(spark, chain), queries(spark, [0]), 60, 2, u) for u in ("sync", "async")}
    assert runs["async"].supersteps < runs["sync"].supersteps / 2
    assert rows(runs["async"].state, *DEPTH) == rows(runs["sync"].state, *DEPTH)


class Counter(programs.PartitionProgram):
    """Sends nothing: each unit that has begun works on for three supersteps, and only then says that it is done."""

    def step(self, unit, state, inbox):
        if unit.superstep >= 3:
            unit.done()
        rows = state if len(state) else inbox
        return rows.assign(value=-unit.superstep)[["tid", "v", "value"]]


def test_units_that_are_not_done_are_called_again(spark):
    seeds = spark.createDataFrame([(0, 0, 0), (0, 9, 0)], "tid long, v long, value long")
    run = programs.run_program(graph(spark, [(i, i + 1) for i in range(12)]), seeds, Counter(), 2)
    assert run.supersteps == 3 and {r.depth for r in run.state.collect()} == {-3}


def test_degenerate_inputs(spark):
    empty = PropertyGraph(spark.createDataFrame([], "src long, dst long, w long"))
    q = queries(spark, [5])
    for found in (traverse.khop(empty, q, 3), bits.emit_levels(bits.khop_bits(empty, q, 3)), concurrent.khop_shared(empty, q, 3)):
        assert rows(found, *DEPTH) == {(0, 5, 0)}
    loop = ingest.normalize(spark.createDataFrame([(1, 1, 1), (1, 2, 3), (1, 2, 2), (None, 2, 1)], "src long, dst long, w long"))
    assert rows(loop, "src", "dst", "w") == {(1, 2, 2)}
    with pytest.raises(ValueError, match="dst"):
        validate_graph(PropertyGraph(spark.createDataFrame([(1, "x")], "src long, dst string")))


def test_pairs_paths_and_depth_first(spark):
    g = graph(spark, W10)
    pairs = spark.createDataFrame([(0, 0, 9), (1, 4, 2), (2, 3, 3), (3, 9, 77)], "tid long, src long, dst long")
    want = {(0, 9, 4), (4, 2, 6), (3, 3, 0), (9, 77, None)}
    assert rows(traverse.reachable(g, pairs), "src", "dst", "hops") == want
    assert rows(traverse.reachable(g, pairs, bidirectional=True), "src", "dst", "hops") == want
    assert rows(traverse.reachable(g, pairs, k=4), "src", "dst", "hops") == {(0, 9, 4), (4, 2, None), (3, 3, 0), (9, 77, None)}
    found = traverse.khop(g, queries(spark, [0]), 4)
    assert {r.v: r.path for r in traverse.paths(found, 4).collect()}[9] == [0, 1, 3, 5, 8, 9][:1] + [2, 6, 8, 9]
    assert [r.v for r in traverse.dfs(g, 0, spark).orderBy("preorder").collect()] == [0, 1, 3, 5, 8, 9, 2, 6]


def test_weights_bounds_and_conditions(spark):
    edges = [(0, 1, 5), (0, 2, 1), (2, 1, 1), (1, 3, 1), (0, 3, 9)]
    g = PropertyGraph(spark.createDataFrame(edges, "src long, dst long, w long"))
    q = queries(spark, [0])
    assert rows(traverse.sssp(g, q), "v", "dist") == {(0, 0), (1, 2), (2, 1), (3, 3)}
    assert rows(traverse.sssp(g, q, k=1), "v", "dist") == {(0, 0), (1, 5), (2, 1), (3, 9)}
    assert rows(traverse.sssp(g, q, k=2), "v", "dist") == {(0, 0), (1, 2), (2, 1), (3, 6)}
    assert rows(traverse.within_distance(g, q, 2), "v", "dist") == {(0, 0), (1, 2), (2, 1)}
    through = traverse.khop_through(g, q, 3, must_vertices=[F.col("v") == 2], must_edges=[F.col("w") == 1])
    assert rows(through, "v", "depth") == {(2, 1), (1, 2), (3, 3)}


@pytest.fixture
def knotty(spark):
    """300 vertices, 900 edges with loops and vertices that nothing leaves; weights of few values, so that paths tie."""
    edges = spark.range(900).select((F.col("id") * 7 % 290).alias("src"), (F.xxhash64("id") % 150 + 149).alias("dst"), (F.col("id") % 4 + 1).cast("double").alias("w"))
    return PropertyGraph(edges.groupBy("src", "dst").agg(F.min("w").alias("w")))


def test_held_searches_count_what_levels_count(spark, knotty, monkeypatch):
    """Several sources of one traversal, a source on no edge, more traversals than a block, and a hop limit."""
    monkeypatch.setattr(held, "LEVEL_BYTES", 1)
    asked = knotty.vertex_ids().select(F.col("id").alias("tid"), F.col("id").alias("v")).union(spark.createDataFrame([(7, 8), (7, 7), (900, 5000)], "tid long, v long"))
    for k in (0, 2, 1 << 20):
        want = rows(bits.totals(bits.khop_bits(knotty, asked, k)), "depth", "n")
        assert rows(held.level_totals(knotty, asked, k), "depth", "n") == want
    by_task = rows(analytics.hop_plot(knotty, asked), "depth", "n_pairs")
    monkeypatch.setattr(held, "HELD_EDGES", 10)
    assert held.level_totals(knotty, asked) is None and rows(analytics.hop_plot(knotty, asked), "depth", "n_pairs") == by_task


def test_held_distances_and_parents_are_those_of_rounds(spark, knotty, monkeypatch):
    asked = spark.createDataFrame([(0, 0), (1, 7), (1, 14), (2, 5000), (3, 149)], "tid long, v long")
    columns = ("tid", "v", "dist", "parent")
    cases = ((1 << 20, None), (3, None), (1 << 20, 5.0))
    found = [rows(traverse.sssp(knotty, asked, k, dmax), *columns) for k, dmax in cases]
    monkeypatch.setattr(held, "HELD_EDGES", 10)
    assert found == [rows(traverse.sssp(knotty, asked, k, dmax), *columns) for k, dmax in cases] and len(found[0]) > 300


def test_effective_diameter_of_held_searches(spark, knotty, monkeypatch):
    asked = knotty.vertex_ids().select(F.col("id").alias("tid"), F.col("id").alias("v"))
    found = analytics.effective_diameter(analytics.hop_plot(knotty, asked)).collect()
    monkeypatch.setattr(held, "HELD_EDGES", 10)
    assert found == analytics.effective_diameter(analytics.hop_plot(knotty, asked)).collect() and found[0].diameter > 3


def test_vertices_with_one_way_out_hang_on_others(spark, monkeypatch):
    """All vertices as sources: long chains, circles with and without a way out, loops, and hubs, by kinds large and small."""
    chains = [(i, i + 1) for i in range(0, 40)] + [(40, 3), (40, 60), (100, 101), (101, 102), (102, 100), (103, 100), (7, 7), (104, 104)]
    stars = [(200 + i, 60 + i % 5) for i in range(80)] + [(60 + i, 61 + i * 2) for i in range(5)] + [(60, 0), (61, 0), (61, 200), (60, 300)]
    g = PropertyGraph(spark.createDataFrame(chains + stars, "src long, dst long"))
    plots = []
    for least, led, task in ((1, 4, 7), (4, 2, 1000), (1000, 4, 64)):
        for name, x in (("LEAST_SPARED", least), ("MOST_LED", led), ("TASK_TRAVERSALS", task), ("BLOCK_ROWS", 32)):
            monkeypatch.setattr(held, name, x)
        plots.append(rows(held.level_totals(g), "depth", "n"))
    found = analytics.effective_diameter(analytics.hop_plot(g)).collect()
    monkeypatch.setattr(held, "HELD_EDGES", 10)
    assert held.level_totals(g) is None
    by_levels = analytics.hop_plot(g)
    assert plots == [rows(by_levels, "depth", "n_pairs")] * 3
    assert found == analytics.effective_diameter(by_levels).collect() and found[0].diameter > 40


def test_searches_of_near_sources_touch_the_blocks_about_their_frontier(monkeypatch):
    """A ring of 2**14 vertices, each with edges to the next two: a level pulls for a block or two, not for all 512."""
    n = 1 << 14
    at = np.arange(n)
    monkeypatch.setattr(held, "BLOCK_ROWS", 32)
    src, dst = np.concatenate([at, at]), np.concatenate([(at + 1) % n, (at + 2) % n])
    order = np.lexsort((src, dst))
    p, pulled = held.pulls(held.Held(at, src[order], dst[order], None)), []
    monkeypatch.setattr(held.np, "take", lambda *a, take=np.take, **b: pulled.append(1) or take(*a, **b))
    found = [n for _, n, _ in held._search(p, p.rows[:64], np.arange(64), 64, 100)]
    assert found == [128] * 100 and len(pulled) < 100 * 2 * 10
