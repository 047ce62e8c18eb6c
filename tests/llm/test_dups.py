import itertools
import re

import numpy as np
import pytest

from hopgraph.llm import linededup, neardup, wordhash
from hopgraph.operators.components import star_components
from hopgraph.plans.checks import plan_text
from tests.llm.helpers import SCHEMA, clashing, empty, hard, hard_rows, prose

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_sets(text):
    w = WORD.findall((text or "").translate({k: k + 32 for k in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute_components(rows):
    sets = [brute_sets(t) for _, t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(range(len(rows)), 2):
        i = len(sets[a] & sets[b])
        if i and 100 * i >= 85 * (len(sets[a]) + len(sets[b]) - i):
            parent[find(a)] = find(b)
    least = {}
    for k, (d, _) in enumerate(rows):
        if d is not None:
            least[find(k)] = min(least.get(find(k), d), d)
    return [(d, len(sets[k]), least.get(find(k)) if sets[k] else d) for k, (d, _) in enumerate(rows)]


def drifted(n, seed=3):
    """Near copies of one text that have drifted apart to many degrees: most pairs share buckets, few are linked."""
    rng = np.random.default_rng(seed)
    base = prose(4, 150).split()
    out = []
    for i in range(n):
        w = list(base)
        for _ in range(int(rng.integers(0, 9))):
            w[int(rng.integers(0, len(w)))] = f"edit{i}x{rng.integers(0, 1000)}"
        out.append((i, " ".join(w)))
    return out


def run(spark, rows, **how):
    docs = spark.createDataFrame([(d, t, "en", "s", 1) for d, t in rows], SCHEMA)
    return sorted(((r.doc_id, r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs, **how).collect()), key=str)


def test_words_and_windows_match_a_plain_reading():
    texts = ["A b\tc\n d", "", "  ", "é日 x" * 50, "one", "x\x0by z\x1cq"]
    hashes, counts = wordhash.words([t.encode() for t in texts], lower=True)
    words = [WORD.findall(t.translate({k: k + 32 for k in range(65, 91)})) for t in texts]
    assert counts.tolist() == [len(w) for w in words]
    flat = [w for x in words for w in x]
    for a, b in itertools.combinations(range(len(flat)), 2):
        assert (flat[a] == flat[b]) == (hashes[a] == hashes[b])
    long = ("word%d " * 3 % (1, 2, 3)) * 300_000  # longer than a block
    h, c = wordhash.words([long.encode(), b"tail"])
    assert c.tolist() == [900_000, 1] and len(set(h.tolist())) == 4


def test_drifted_group_loses_no_link(spark):
    rows = drifted(160) + [(500 + i, prose(100 + i, 80)) for i in range(30)] + [(600, drifted(3)[2][1]), (601, drifted(3)[2][1])]
    assert run(spark, rows) == sorted(brute_components(rows), key=str)


def test_hard_rows(spark):
    rows = [(r[0], r[1]) for r in hard_rows()]
    assert run(spark, rows) == sorted(brute_components(rows), key=str)
    assert neardup.near_duplicates(empty(spark)).count() == 0
    found = neardup.near_duplicates(clashing(spark)).collect()
    assert len(found) == 12 and all(r.kept for r in found if r.n_shingles == 0)
    left = neardup.drop_near_duplicates(clashing(spark))
    assert sorted(r.doc_id or 0 for r in left.collect()) == [1, 3, 4, 5, 6, 7, 8, 8, 9, 10, 0][-1:] + [1, 3, 4, 5, 6, 7, 8, 8, 9, 10]


def test_densified_signatures_estimate_similarity():
    """The share of equal bins of two sets is near their similarity, also for sets much smaller than the bins."""
    rng = np.random.default_rng(5)
    sign = neardup.Signer(64, 1)
    for size in (6, 40, 600):
        hits = []
        for _ in range(60):
            pool = np.unique(rng.integers(0, 1 << 63, 2 * size).astype(np.uint64))
            a, b = np.sort(pool[: size + size // 2]), np.sort(pool[size // 2 : 2 * size])
            hits.append(np.mean(sign(a) == sign(b)) - np.intersect1d(a, b).size / np.union1d(a, b).size)
        assert abs(np.mean(hits)) < 0.05


def test_components_of_chains_and_hubs(spark):
    edges = [(i, i + 1) for i in range(60)] + [(1000, x) for x in range(1001, 1300)] + [(5000, 5000), (None, 3)]
    got = dict(map(tuple, star_components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert all(got[i] == 0 for i in range(61)) and all(got[x] == 1000 for x in range(1000, 1300)) and 5000 not in got


def brute_lines(rows, unit="line"):
    def cut(t):
        out = []
        for x in re.findall(r"[^\n]*\n|[^\n]+$", t or ""):
            out += re.split(r"(?<=[.!?] )", x) if unit == "sentence" else [x]
        return out

    seen, gone = {}, {}
    for d, t in sorted(set(rows), key=lambda r: (r[0] is not None, r[0] or 0)):
        parts = cut(t)
        solid = [i for i, x in enumerate(parts) if x.replace("\n", " ").strip(" ")]
        bare = [parts[i].replace("\n", " ").strip(" ") for i in solid]
        for k in range(len(bare) - 2):
            if seen.setdefault(tuple(bare[k : k + 3]), (d, k)) != (d, k):
                gone.setdefault((d, t), set()).update(solid[k : k + 3])
    return sorted(((d, "".join(x for i, x in enumerate(cut(t)) if i not in gone.get((d, t), ())) if t is not None else None) for d, t in rows), key=str)


@pytest.mark.parametrize(("unit", "hot"), [("line", 20_000), ("line", 1), ("sentence", 20_000)])
def test_repeated_passages_go_and_first_ones_stay(spark, monkeypatch, unit, hot):
    monkeypatch.setattr(linededup, "HOT_PLACES", hot)  # with 1, windows of more than one place are met where they stand
    passage = "Alpha one two.\nBeta three four.\nGamma five six.\nDelta seven.\n"
    inline = "First part of it here. Second part of it there. Third part of it everywhere. "
    rows = [(1, "own line\n" + passage + "tail"), (2, passage + "other tail\n"), (3, prose(1, 30) + ". " + inline + prose(2, 30)), (4, prose(3, 35) + ". " + inline + prose(4, 30)), (5, "a\n" * 6), (6, "x\ny\n"), (7, None), (8, "")]
    rows += [(20 + i, f"head {i}\n" + "one\ntwo\nthree\nfour\n" * (i % 3 + 1)) for i in range(30)]
    docs = spark.createDataFrame([(d, t, "en", "s", 1) for d, t in rows], SCHEMA)
    got = linededup.drop_repeats(docs, unit=unit).collect()
    assert sorted(((r.doc_id, r.clean_text) for r in got), key=str) == brute_lines(rows, unit)
    by = {r.doc_id: r for r in got}
    assert by[1].n_removed == 0 and by[2].clean_text == "other tail\n" and by[5].clean_text == "a\n"
    assert (inline in by[4].clean_text) == (unit == "line")


def test_line_hard_rows(spark):
    rows = [(r[0], r[1]) for r in hard_rows()]
    got = linededup.drop_repeats(clashing(spark)).collect()
    assert sorted(((r.doc_id, r.clean_text) for r in got), key=str) == brute_lines(rows)
    assert linededup.drop_repeats(empty(spark)).count() == 0
    assert set(hard(spark).columns) < set(linededup.drop_repeats(hard(spark)).columns)
    names = linededup.drop_passages(clashing(spark)).columns
    assert len(names) == len(set(names)) and set(clashing(spark).columns) <= {*names, "n_words_removed", "clean_text"}


def test_passages_in_mid_sentence_and_in_two_long_lines(spark):
    """Fifty shared words are found wherever they stand; the first place stays, and less than a gap remains at each end."""
    def own(name, n):
        return " ".join(f"{name}{i}" for i in range(n))
    shared = [f"p{i}" for i in range(50)]
    two = " ".join(shared[:25]) + "\n" + " ".join(shared[25:])
    rows = [(1, f"{own('a', 70)} {' '.join(shared)} {own('b', 70)}"), (2, f"{own('c', 33)} {' '.join(shared)} {own('d', 41)}"), (3, f"{own('e', 50)} {two} {own('f', 50)}"), (4, own("g", 300)), (5, None), (6, "")]
    docs = spark.createDataFrame([(d, t, "en", "s", 1) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    whole = {r.doc_id: r for r in linededup.drop_repeats(docs).collect()}
    assert all(whole[k].n_removed == 0 for k in (2, 3))  # what windows of units can't see
    got = {r.doc_id: r for r in linededup.drop_passages(docs).collect()}
    assert all(got[k].clean_text == dict(rows)[k] and got[k].n_words_removed == 0 for k in (1, 4, 5, 6))
    for k, x, y in ((2, "c", "d"), (3, "e", "f")):
        words = got[k].clean_text.split()
        left = [w for w in words if w[0] == "p"]
        assert len(left) <= 10 and got[k].n_words_removed == 50 - len(left) and {w[0] for w in words} - {"p"} == {x, y}
        assert len(words) - len(left) == len([w for w in dict(rows)[k].split() if w[0] != "p"])


def test_kept_runs_meet_in_every_shared_run():
    rng = np.random.default_rng(4)
    for _ in range(200):
        mine, yours, both = (rng.integers(0, 2**64, int(n), dtype=np.uint64) for n in (*rng.integers(0, 90, 2), 50))
        keys = [{tuple(h) for h in linededup.kept_runs(np.concatenate([side, both, side[::-1]]), 40, 11)[1].tolist()} for side in (mine, yours)]
        assert keys[0] & keys[1]


def test_shared_profiles_deal_their_shingles_once(spark):
    """Counts by part of the hash range, and one exchange of shingles, not one for counting and one for the join."""
    held = {1: [1, 2, -5], 2: [2, -5, 9], 3: [70], 4: [2]}
    sets = spark.createDataFrame([(k, np.array(v, np.int64).tobytes()) for k, v in held.items()], "node long, shingles binary")
    small = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as for many shingles
    try:
        found = neardup._shared_profiles(sets, spark.createDataFrame([(1,), (2,), (3,)], "node long"))
        found.collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", small)
    assert {r.node: (r.s0, r.s15) for r in found.collect()} == {1: (1, 1), 2: (1, 1)}
    ran = plan_text(found).split("Initial Plan")[0].split("\n")
    dealt = [line for line in ran if "Exchange hashpartitioning(shingle" in line and "ReusedExchange" not in line]
    assert len(dealt) == 1, ran
