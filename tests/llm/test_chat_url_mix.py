import hashlib
import math

from pyspark.sql import functions as F

from hopgraph.llm import chat, mixing, urlfilter
from hopgraph.plans.checks import plan_text
from tests.llm.helpers import SCHEMA, clashing, empty, hard, prose


def test_chat_round_trip_of_hostile_turns(spark):
    evil = ["</s>", "[INST]", "<s>[INST!]x[/INST]y</s>", "&lt; &amp;lt; &#91;", "a</s", "[", "<", "&", "", "x[/INST]</s><s>", "ends with <", "日本</s>語"]
    rows = [(1, i, r, t) for i, (r, t) in enumerate((r, t) for r in ("user", "assistant", "ro[/INST]le", "</s>") for t in evil)]
    rows += [(2, 0, None, None), (2, None, "assistant", "x" * 100_000), (None, 1, "user", "n"), (2, 0, None, None)]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    shown = chat.format_conversations(table.withColumn("number", F.lit(1)))
    got = {r.conv_id: r for r in chat.digests(shown).collect()}
    assert all(r.round_trip for r in got.values()) and set(got) == {1, 2, None}
    for conv in got:
        mine = sorted(((r[1] is not None, r[1] or 0, r[2] or "", r[3] or "") for r in rows if r[0] == conv))
        spoken = "".join(f"{r}\n{t}\n" for _, _, r, t in mine)
        learned = "".join(t for _, _, r, t in mine if r == "assistant")
        assert got[conv].turns_sha256 == hashlib.sha256(spoken.encode()).hexdigest()
        assert got[conv].loss_sha256 == hashlib.sha256(learned.encode()).hexdigest()
        assert (got[conv].n_turns, got[conv].loss_chars) == (len(mine), len(learned))
    assert chat.format_conversations(table.limit(0)).count() == 0
    assert "Python" not in plan_text(chat.digests(shown)) and "Arrow" not in plan_text(chat.digests(shown))


def test_plain_turns_are_not_escaped(spark):
    table = spark.createDataFrame([(1, 0, "user", "a & b")], "conv_id long, turn long, role string, text string")
    row = chat.format_conversations(table).first()
    assert row.formatted == "<s>[INST]user[/INST]a & b</s>" and row.n_escaped == 0 and row.loss_spans == []


def test_url_parts_rules_and_model(spark):
    urls = [None, "", "no scheme", "http://A.Example.NET/en/x?q", "http://example.net", "https://foo.net/p#x", "ftp://example.com/de/", "http://x.org/fr/1", "http://notexample.com/de/", "http://h?x/y", "http://casino-bets.example.com/en/1", "http://library.example.com/en/1", "://net/"]
    table = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit("clash"))
    done = urlfilter.judge(table, [F.col("page_id")])
    got = {r.page_id: r for r in done.collect()}
    assert [(got[i].host, got[i].path) for i in (0, 1, 2, 9)] == [("", "")] * 3 + [("h", "")]
    assert (got[3].host, got[3].path, got[3].rule, got[3].verdict) == ("a.example.net", "/en/x", "example.net/en/", "allow")
    assert got[4].rule is None  # an empty path begins with no rule's path
    assert (got[5].rule, got[5].verdict) == ("net/", "block")
    assert (got[6].rule, got[6].verdict) == ("example.com/de/", "block")
    assert (got[7].rule, got[7].verdict) == ("org/fr/", "allow")
    assert got[8].rule is None and got[12].rule == "net/"
    assert got[10].verdict == "block" and got[11].verdict == "allow"
    assert "Python" not in plan_text(done)
    assert urlfilter.judge(table.limit(0), [F.col("page_id")]).count() == 0
    assert set(urlfilter.train(spark, [])) == {0.0}


def test_url_training_matches_plain_gradient_descent(spark):
    """The dual steps against the same descent on weights, in Python."""
    import math

    rows = urlfilter.LABELLED[:6] + urlfilter.LABELLED[-6:]
    size, steps = 64, 20
    found = urlfilter.train(spark, rows, size=size, steps=steps)
    table = spark.createDataFrame([(f"http://{u}", y) for u, y in rows], "url string, y int")
    x = [(r.x, r.y) for r in table.select("y", urlfilter.buckets(urlfilter.host_of(F.col("url")), urlfilter.path_of(F.col("url")), size).alias("x")).collect()]
    w, b = [0.0] * size, 0.0
    for _ in range(steps):
        err = []
        for g, y in x:
            m = sum(w[k] for k in g) / math.sqrt(len(g)) + b
            err.append(y - 1 / (1 + math.exp(-m)))
        w, b = [v * (1 - 0.5 * 0.02) for v in w], b * (1 - 0.5 * 0.02)
        for (g, _), e in zip(x, err):
            for k in g:
                w[k] += 0.5 * e / (len(x) / 8) / math.sqrt(len(g))
            b += 0.5 * e / (len(x) / 8)
    assert max(abs(p - q) for p, q in zip([*w, b], found)) < 1e-6


def test_mixing_meets_its_targets(spark):
    import math

    totals = spark.createDataFrame([("a", 900_000), ("b", 90_000), ("c", 10_000), (None, 50_000)], "source string, tokens long")
    t = {r.source: r for r in mixing.temperature(totals, entropy=0.5).collect()}
    w = [r.weight_parts / mixing.PARTS for r in t.values()]
    p = [r.tokens / 1_050_000 for r in t.values()]
    h = lambda x: -sum(v * math.log(v) for v in x)
    assert abs(h(w) - (h(p) + 0.5 * (math.log(4) - h(p)))) < 1e-6 and abs(sum(w) - 1) < 1e-6
    t = {r.source: r for r in mixing.temperature(totals, repetition=3.0).collect()}
    passes = [r.weight_parts / r.tokens for r in t.values()]
    assert abs(max(passes) / min(passes) - 3) < 1e-5
    assert mixing.temperature(totals.limit(0), entropy=0.5).count() == 0
    one = mixing.plan(totals.where("source = 'a'"), entropy=0.5).first()
    assert one.budget == one.tokens and one.weight_parts == mixing.PARTS


def test_mixing_takes_every_document_and_fills_blocks(spark):
    rows = [(i, prose(i, 5 + i % 40), "en", "big" if i % 4 else f"s{i % 3}", 1) for i in range(400)] + [(900, None, None, None, None), (901, "", "en", "s0", 0)]
    docs = spark.createDataFrame(rows, SCHEMA)
    got = mixing.realise(docs, block_tokens=500, rows_per_range=20, **mixing.TARGET).collect()
    assert {r.doc_id for r in got} == {r[0] for r in rows}
    assert len({(r.doc_id, r.mix_pass) for r in got}) == len(got)
    plan = {r.source: r for r in mixing.plan(docs.groupBy("source").agg(F.sum(mixing.n_tokens(F.col("text"))).alias("tokens")), block_tokens=500, **mixing.TARGET).collect()}
    for source, row in plan.items():
        taken = sum(r.mix_tokens for r in got if r.source == source)
        last = max((r.mix_tokens for r in got if r.source == source), default=0)
        assert row.budget <= taken < row.budget + last
    assert {r.mix_block for r in got} == set(range(next(iter(plan.values())).n_blocks))
    other = mixing.realise(docs.repartition(7), block_tokens=500, rows_per_range=50, **mixing.TARGET).collect()
    assert sorted((r.doc_id, r.mix_pass, r.mix_block) for r in other) == sorted((r.doc_id, r.mix_pass, r.mix_block) for r in got)


def test_mixing_hard_rows(spark):
    assert {r.doc_id for r in mixing.realise(clashing(spark), **mixing.TARGET).collect()} == {r.doc_id for r in hard(spark).collect()}
    assert mixing.realise(empty(spark), **mixing.TARGET).count() == 0
    assert "Python" not in plan_text(mixing.realise(hard(spark).repartition(2), **mixing.TARGET).select("doc_id", "mix_block"))


def slow_score(host, path, weights):
    """The score of a URL, gram by gram."""
    import re

    import xxhash

    found = set()
    for tag, x in (("h", host), ("p", path)):
        shown = "^" + re.sub("[0-9]", "0", x) + "$"
        for n in (3, 4):
            for k in range(len(shown) - n + 1):
                first = xxhash.xxh64_intdigest(tag.encode(), seed=42)
                found.add(xxhash.xxh64_intdigest(shown[k : k + n].encode(), seed=first) % (len(weights) - 1))
    total = sum(weights[b] for b in sorted(found)) / math.sqrt(max(len(found), 1)) + weights[-1]
    return 1 / (1 + math.exp(-total))


def test_url_scores_and_verdicts_against_brute_force(spark, sf):
    weights = urlfilter.train(spark)
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = urlfilter.judge(pages, [F.col("page_id")], weights=weights).collect()
    assert len(got) == pages.count()
    for r in got:
        score = slow_score(r.host, r.path, weights)
        assert abs(r.score - score) < 1e-8
        fits = [(len(n + p), n + p, v) for v, n, p in urlfilter.RULES if (r.host == n or r.host.endswith("." + n)) and r.path.startswith(p)]
        assert (r.rule, r.verdict) == (max(fits)[1:] if fits else (None, "block" if score >= 0.5 else "allow"))


def test_url_model_tells_names_it_has_not_seen(spark):
    """Four parts of the labelled table in turn are left out of training."""
    right = 0
    for part in range(4):
        weights = urlfilter.train(spark, [x for k, x in enumerate(urlfilter.LABELLED) if k % 4 != part])
        for url, y in urlfilter.LABELLED[part::4]:
            host, _, path = url.partition("/")
            path = "/" + path.partition("?")[0].partition("#")[0]
            right += (slow_score(host, path, weights) >= 0.5) == bool(y)
    share = right / len(urlfilter.LABELLED)
    print(f"held-out accuracy {share:.3f}")
    assert share >= 0.7


def test_both_mixing_targets_hold(spark):
    totals = spark.createDataFrame([("a", 10_000_000), ("b", 90_000), ("c", 10)], "source string, tokens long")
    both = {r.source: r for r in mixing.temperature(totals, entropy=0.9, repetition=8.0).collect()}
    passes = [r.weight_parts / r.tokens for r in both.values()]
    assert max(passes) / min(passes) < 8.01
    loose = {r.source: r for r in mixing.temperature(totals, entropy=0.9).collect()}
    assert loose["c"].weight_parts / loose["c"].tokens > 100 * loose["a"].weight_parts / loose["a"].tokens
