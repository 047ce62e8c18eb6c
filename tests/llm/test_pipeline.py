from hopgraph.session import stage
from pyspark.sql import functions as F

import corpus_pipeline
from hopgraph.llm import queries
from tests.llm.helpers import SCHEMA, clashing, empty, prose


def test_stages_over_planted_rows(spark):
    passage = "Once there was a long passage here. It has several sentences in it. Each of them is repeated elsewhere. And so it is found at last. "
    near = prose(70, 200).replace(".", "")  # one unit, so that only the near-duplicate stage can tell
    rows = [(i, prose(i, 90), "en", f"s{i % 3}", 1) for i in range(40)]
    rows += [(50, prose(50, 60) + " . " + passage + prose(51, 60), "en", "s0", 1), (51, prose(52, 60) + " . " + passage + prose(53, 60), "en", "s0", 1)]
    rows += [(60, near, "en", "s1", 1), (61, near.replace("wizards", "witches", 1), "en", "s1", 1), (70, "12345 $$$", "en", "s1", 1), (71, None, "en", "s2", 1)]
    docs = spark.createDataFrame(rows, SCHEMA)
    kept = {}
    for name, step in corpus_pipeline.STAGES:
        docs = stage(step(spark, docs, ""), f"test-{name}")
        kept[name] = docs.collect()
        if name != "packing":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    ids = {name: {r.doc_id for r in found} for name, found in kept.items()}
    assert ids["language_id"] == {r[0] for r in rows} - {70, 71}
    texts = {r.doc_id: r.text for r in kept["line_dedup"]}
    assert passage in texts[50] and passage not in texts[51] and len(texts[51]) == next(r.n_chars for r in kept["line_dedup"] if r.doc_id == 51)
    assert 61 in ids["line_dedup"] and ids["near_dedup"] == ids["line_dedup"] - {61}
    assert ids["mixing"] == ids["near_dedup"] and {r.doc_id for r in kept["packing"]} == ids["mixing"]
    assert set(range(40)) <= ids["packing"]


def test_near_copies_of_four_fifths_go(spark):
    words = [f"w{i}" for i in range(200)]
    other = [f"new{i}" if i in (30, 70, 110, 150) else w for i, w in enumerate(words)]  # 176 of 216 shingles shared: 0.815
    further = [f"else{i}" if i in (20, 60, 90, 130, 170) else w for i, w in enumerate(words)]  # 171 of 221: 0.774
    rows = [(1, " ".join(words), "en", "s", 1), (2, " ".join(other), "en", "s", 1), (3, " ".join(further), "en", "s", 1)]
    kept = corpus_pipeline.STAGES[2][1](spark, spark.createDataFrame(rows, SCHEMA), "")
    assert {r.doc_id for r in kept.collect()} == {1, 3}


def test_stages_take_nothing_and_clashes(spark):
    for table in (empty(spark), clashing(spark)):
        for name, step in corpus_pipeline.STAGES:
            out = step(spark, table, "")
            assert out.count() >= 0
            if name != "packing":
                assert out.columns == table.columns
                if "n_units" in out.columns:  # whatever an operator calls its own outputs
                    assert {tuple(r) for r in out.select("n_units", "mix_pass", "lang_pred", "column_0").collect()} == {(7, 7, 7, 7)}


def test_every_operator_has_its_query():
    numbers = {name.split("_")[0] for name in queries.QUERIES}
    assert {f"op{n}" for n in range(1, 11)} <= numbers and set(queries.ORACLES) <= set(queries.QUERIES)


def test_queries_run_on_the_small_tables(spark, sf):
    for name, query in queries.QUERIES.items():
        assert query(spark, sf).agg(F.count("*")).first()[0] > 0, name
