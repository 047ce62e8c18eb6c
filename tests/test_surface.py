import datetime

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from hopgraph.functions.registry import khop_function, khop_table_function
from hopgraph.operators import ingest, partition
from hopgraph.sources import graphs
from hopgraph.streaming import queries as streaming
from tests.worked import W10, brute, graph, rows


def test_entry_and_registration(spark):
    found, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(sql) <= set(found) and len(found) > 80
    assert __spark_entry__.entry(spark).count() == 20000


def test_edge_lists(spark, tmp_path):
    (tmp_path / "g.txt").write_text("# a comment\n1\t2\n2\t3\t7\n\n")
    assert rows(graphs.edge_list(spark, f"{tmp_path}/g.txt").edges, "src", "dst", "w") == {(1, 2, 1), (2, 3, 7)}
    (tmp_path / "h.txt").write_text("1\t2\t0.5\n2\t3\t1.25\n")
    assert rows(graphs.edge_list(spark, f"{tmp_path}/h.txt").edges, "src", "dst", "w") == {(1, 2, 0.5), (2, 3, 1.25)}
    graph(spark, W10).edges.write.orc(f"{tmp_path}/g.orc")
    assert graphs.edge_list(spark, f"{tmp_path}/g.orc", "orc").edges.count() == len(W10)
    spark.createDataFrame([(1, 2, "road")], "src long, dst long, kind string").write.parquet(f"{tmp_path}/p")
    assert rows(graphs.edge_list(spark, f"{tmp_path}/p", "parquet").edges, "src", "dst", "w", "kind") == {(1, 2, 1.0, "road")}


def test_table_function_refuses_large_graphs(spark):
    with pytest.raises(ValueError, match="too many"):
        khop_table_function(spark, graph(spark, W10), "k2", max_edges=3)


def test_table_function_of_a_graph_too_large_to_send(spark):
    """In SQL, over the name of the form in Python and the other way round, past the row limit of recursion."""
    g = graph(spark, W10)
    limit = spark.conf.get("spark.sql.cteRecursionRowLimit")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "5")
    try:
        for most in (3, 100, 3):
            khop_function(spark, g, "kfit", max_edges=most)
            for source, k in ((0, 0), (0, 2), (4, 9)):
                assert rows(spark.sql(f"SELECT v, depth FROM kfit({source}L, {k})"), "v", "depth") == {(v, d) for _, v, d in brute(W10, [source], k)}
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", limit)


def stream_of(spark, tmp_path, rows_, schema, name):
    for i, part in enumerate(rows_):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/{name}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/{name}")


def drain(df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    ended = q.awaitTermination(120)
    q.stop()
    assert ended, "the stream didn't end"
    return df.sparkSession.table(name).collect()


def test_windows_on_a_stream_match_the_batch(spark, tmp_path):
    t0 = datetime.datetime(2024, 1, 1)
    events = [(i, t0 + datetime.timedelta(minutes=7 * i), i % 3, "view") for i in range(40)]
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    live = stream_of(spark, tmp_path, [events[:20], events[20:]], schema, "ev")
    got = {(r.start, r.event_type): r.n for r in drain(streaming.arrivals_per_window(live, "1 hour"), "w1", "complete")}
    want = {(r.start, r.event_type): r.n for r in streaming.arrivals_per_window(spark.createDataFrame(events, schema), "1 hour").collect()}
    assert got == want
    assert len(drain(streaming.once_each(live), "w2", "append")) == 40


def test_arrivals_are_answered_in_batches(spark, tmp_path):
    live = stream_of(spark, tmp_path, [[(0, 0), (1, 4)], [(2, 9)]], "tid long, v long", "q")
    answers = set()
    q = streaming.answer_arrivals(live, graph(spark, W10), 2, lambda df, _n: answers.update(map(tuple, df.collect())), f"{tmp_path}/ck")
    q.awaitTermination(120)
    assert answers == brute(W10, [0, 4, 9], 2)


def test_running_reach_keeps_state(spark, tmp_path):
    live = stream_of(spark, tmp_path, [[(1, 5), (1, 6)], [(1, 6), (1, 7), (2, 5)]], "tid long, v long", "hits")
    store = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(store)
    try:
        got = drain(streaming.running_reach(live), "reach", "update")
    finally:
        spark.conf.set(store, before)
    assert max(r.n_seen for r in got if r.tid == 1) == 3 and max(r.n_seen for r in got if r.tid == 2) == 1


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    t0 = datetime.datetime(2024, 1, 1)
    row = lambda i, minutes: (i, t0 + datetime.timedelta(minutes=minutes), i % 2, "view")
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    live = stream_of(spark, tmp_path, [[row(0, 5)], [row(1, 300)], [row(2, 310)], [row(3, 6)]], schema, "late")
    q = streaming.arrivals_per_window(live, "1 hour").writeStream.format("memory").queryName("late").outputMode("update").trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    assert streaming.late_rows(q) == 1
    assert sum(r.n for r in spark.table("late").collect() if r.start == t0) == 1


def test_as_of_and_intervals_are_registered():
    assert {"rel_as_of", "rel_interval_join", "stream_sessions"} <= set(__spark_entry__.oracle_sql())


def test_edges_appended_by_a_stream(spark, tmp_path):
    first = graph(spark, [(1, 2), (2, 3), (3, 4), (4, 1)])
    cuts = partition.range_cut(ingest.degrees(first.edges), 2)
    live = stream_of(spark, tmp_path, [[(a, b, 0.5) for a, b in ((1, 2), (2, 3), (3, 4), (4, 1))], [(4, x, 0.5) for x in (2, 3, 5, 6, 7)]], "src long, dst long, w double", "e")
    told = []
    q = streaming.append_edges(live, f"{tmp_path}/stored", f"{tmp_path}/ck2", 2, cuts, lambda now, moved: told.append((moved, now.agg(F.max("n_out")).first()[0])))
    assert q.awaitTermination(120)
    assert rows(spark.read.parquet(f"{tmp_path}/stored"), "src", "dst", "w") == {(1, 2, 0.5), (2, 3, 0.5), (3, 4, 0.5), (4, 1, 0.5)} | {(4, x, 0.5) for x in (2, 3, 5, 6, 7)}
    assert [moved for moved, _ in told] == [False, True]


def test_query_followed_by_events(spark):
    t = datetime.datetime(2024, 1, 1)
    q = spark.createDataFrame([(1, 7, t)], "qid long, user_id long, asked timestamp")
    e = spark.createDataFrame([(i, 7, t + datetime.timedelta(minutes=m)) for i, m in enumerate((-5, 0, 59, 61))], "event_id long, user_id long, ts timestamp")
    assert rows(streaming.followed_within(q, e), "qid", "event_id") == {(1, 1), (1, 2)}
    assert F is not None
