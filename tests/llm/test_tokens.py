import zlib
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hopgraph.llm import encoding, packing, tokenio
from hopgraph.session import new_path
from tests.llm.helpers import clashing, empty, hard, prose

CODER = encoding.encoder(encoding.default_tokenizer())


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from([*"ab é日\n\t .,!'’1²Ġ\u3000\x1c\r-#", " ", " ", "'s", "<|endoftext|>"]), max_size=60).map("".join))
def test_pieces_encode_as_the_whole(text):
    assert CODER.encode([text]) == CODER.plain([text])


def test_memory_is_bounded():
    small = encoding.PieceEncoder(encoding.default_tokenizer(), cache_pieces=10)
    texts = [prose(i, 50) for i in range(20)]
    for t in texts:
        assert small.encode([t]) == small.plain([t])
        assert len(small.spaced) + len(small.heads) < 200


def ids_of(text):
    return np.append(np.frombuffer(CODER.plain([text or ""])[0], "<u4"), 0).astype("<u4")


def test_id_files_hold_every_document_in_order(spark, tmp_path):
    docs = hard(spark)
    manifest = tokenio.write_ids(docs, f"file://{tmp_path}/ids", docs_per_file=4, dictionary_sample=8)
    got = tokenio.read_ids(spark, manifest, with_ids=True).collect()
    want = sorted(((r.doc_id is not None, r.doc_id or 0, r.text or "") for r in docs.collect()), key=lambda x: x[:2])
    got.sort(key=lambda r: r.start)
    assert [r.doc_id or 0 for r in got] == [w[1] for w in want]
    at = 0
    for r in got:
        assert r.start == at and r.n_tokens == len(r.ids)
        at += r.n_tokens
    assert sorted((r.doc_id or 0, r.ids_crc32) for r in got) == sorted((w[1], zlib.crc32(ids_of(w[2]).tobytes())) for w in want)
    assert len(list((tmp_path / "ids").glob("part-*.zids"))) > 1 and not list((tmp_path / "ids").glob(".*"))
    raw = (tmp_path / "ids" / "dictionary.zdict").read_bytes()
    for f in sorted((tmp_path / "ids").glob("part-*.zids")):
        file = tokenio.IdsFile(f"file://{f}", raw)
        if (file.index["doc_id"] == 9).any():
            assert file.find(9).tolist() == ids_of("one two").tolist()
        assert file.find(77777) is None
        with pytest.raises(ValueError, match="another dictionary"):
            tokenio.IdsFile(f"file://{f}", raw + b"x")


def test_id_files_of_nothing(spark):
    assert tokenio.read_ids(spark, tokenio.write_ids(empty(spark), new_path(spark, "none"))).count() == 0
    assert tokenio.read_ids(spark, tokenio.write_ids(clashing(spark), new_path(spark, "clash"))).count() == 12


def check_pieces(rows, docs, window):
    texts = defaultdict(list)
    for d, t in docs:
        texts[d].append(ids_of(t))
    by = defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
    assert set(by) == set(texts)
    for d, pieces in by.items():
        # each id of each document once; repeated rows repeat their pieces
        assert sum(r.length for r in pieces) == sum(x.size for x in texts[d])
        for r in pieces:
            assert any(x.size == r.doc_tokens and zlib.crc32(x[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for x in texts[d])
    seq = defaultdict(list)
    for r in rows:
        seq[r.sequence_id].append(r)
    for pieces in seq.values():
        pieces.sort(key=lambda r: r.offset)
        at = 0
        for r in pieces:
            assert r.offset == at and r.length > 0
            at += r.length
        assert at <= window and at & (at - 1) == 0


def test_packing_places_every_id_once(spark):
    docs = hard(spark)
    rows = packing.pack_documents(docs, shard_tokens=3000).collect()
    check_pieces(rows, [(r.doc_id, r.text) for r in docs.collect()], 1024)
    small = packing.pack_documents(docs, window=64, shard_tokens=500).collect()
    check_pieces(small, [(r.doc_id, r.text) for r in docs.collect()], 64)
    assert packing.pack_documents(empty(spark)).count() == 0
    assert packing.pack_documents(clashing(spark)).count() == packing.pack_documents(docs).count()


def test_neighbours_share_windows():
    """Pieces of two topics: a seed's window fills with its own topic, as the index's scores say."""
    rng = np.random.default_rng(1)
    pieces = [rng.integers(0, 50, 30).astype("<u4") + np.uint32(100 * (i % 2)) for i in range(40)]
    df = np.bincount(np.concatenate([np.unique(p) for p in pieces]), minlength=200)
    idf = np.log1p((40 - df + 0.5) / (df + 0.5))
    sequences = packing.pack_pieces(pieces, idf, 30, 128, 16, 8)
    whole = [s for s in sequences if sum(n for _, _, n in s) == 128]
    mixed = sum(len({p % 2 for p, _, _ in s}) > 1 for s in whole)
    assert len(whole) == 9 and mixed <= 1


def test_a_window_takes_neighbours_past_the_nearest():
    """Short pieces of a seed's topic fill its window, though more of them are needed than are ranked at first."""
    rng = np.random.default_rng(2)
    topic = [np.append(rng.integers(0, 40, 8), 40).astype("<u4") for _ in range(60)]
    seed = rng.integers(0, 40, 60).astype("<u4")
    other = [rng.integers(100, 140, 50).astype("<u4") for _ in range(30)]
    pieces = [seed, *topic, *other]
    df = np.bincount(np.concatenate([np.unique(p) for p in pieces]), minlength=200)
    first = packing.pack_pieces(pieces, np.log1p((91 - df + 0.5) / (df + 0.5)), 20, 512, 16)[0]
    assert first[0][0] == 0 and {p for p, _, _ in first} <= set(range(61)) and sum(n for _, _, n in first) == 512


def test_every_term_of_a_seed_scores():
    pieces = [np.arange(60, dtype="<u4"), np.array([59, 70], "<u4"), np.array([71, 72], "<u4")]
    scores = packing.ShardIndex(pieces, np.linspace(3, 1, 80), 20.0).scores(0)
    assert scores[1] > 0 and scores[2] == 0


def test_shards_hold_neighbours(spark):
    """Pieces of one topic stay together in few shards; a large group of copies divides among several."""
    rng = np.random.default_rng(5)
    pieces = [rng.integers(0, 60, 40).astype("<u4") + np.uint32(60 * (i % 8)) for i in range(800)]
    idf = np.full(480, 2.0, dtype=np.float32)
    vectors, apart = packing.sketches(pieces, idf, 40.0), rng.random(800).astype(np.float32)
    tree = packing.fit_tree(vectors[:400], apart[:400], np.full(400, 40), 4)
    dealt = packing.shards_of(tree, vectors, apart)
    most = [np.bincount(dealt[k::8]).max() / 100 for k in range(8)]
    assert set(dealt) == {0, 1, 2, 3} and np.bincount(dealt).max() < 300 and np.mean(most) > 0.7
    copies = spark.createDataFrame([(i, prose(1, 200)) for i in range(400)], "doc_id long, text string")
    found = packing.pack_documents(copies, shard_tokens=20_000).collect()
    sizes = defaultdict(int)
    for r in found:
        sizes[r.sequence_id >> 32] += r.length
    assert len(sizes) >= 3 and max(sizes.values()) < 2 * sum(sizes.values()) / len(sizes)


def test_bm25_against_the_formula():
    pieces = [np.array(x, dtype="<u4") for x in ([1, 1, 2], [1, 3, 3, 3], [4, 4])]
    idf = np.array([0, 0.5, 1.0, 1.5, 2.0])
    index = packing.ShardIndex(pieces, idf, 3.0, 10)
    def weight(t, tf, n):
        return idf[t] * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * n / 3))
    want = [weight(1, 2, 3) + weight(2, 1, 3), weight(1, 1, 4), 0]
    assert np.allclose(index.scores(0), want)


def test_passes_of_a_document_keep_to_different_windows():
    """Rows that repeat are each other's nearest, and yet share no window while there is anything else."""
    rng = np.random.default_rng(9)
    base = [rng.integers(0, 60, int(n)).astype("<u4") + np.uint32(60 * (k % 4)) for k, n in enumerate(rng.integers(20, 60, 60))]
    pieces, alike = base + base[:30] + base[:10], np.array([*range(60), *range(30), *range(10)])
    df = np.bincount(np.concatenate([np.unique(p) for p in pieces]), minlength=240)
    sequences = packing.pack_pieces(pieces, np.log1p((100 - df + 0.5) / (df + 0.5)), 40.0, 128, 16, None, alike)
    whole = [s for s in sequences if sum(n for _, _, n in s) == 128]
    assert sum(sum(n for _, _, n in s) for s in sequences) == sum(p.size for p in pieces) and len(whole) > 20
    assert all(len({alike[p] for p, _, _ in s}) == len(s) for s in whole)
    only = packing.pack_pieces([base[0]] * 12, np.ones(240), 40.0, 64, 16, None, np.zeros(12, dtype=int))
    assert sum(n for s in only for _, _, n in s) == 12 * base[0].size  # nothing but copies


def test_the_index_finds_what_brute_force_finds():
    rng = np.random.default_rng(11)
    pieces = [np.minimum(rng.zipf(1.4, int(n)), 900).astype("<u4") for n in rng.integers(5, 120, 300)]
    idf = np.linspace(0.1, 4, 901)
    index, lengths = packing.ShardIndex(pieces, idf, 60.0), np.array([p.size for p in pieces])
    index.prepare(list(range(0, 300, 10)))
    for seed in range(0, 300, 10):
        want = np.zeros(300)
        for t in np.unique(pieces[seed]):
            tf = np.array([(p == t).sum() for p in pieces])
            want += idf[t] * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * lengths / 60.0))
        got = index.scores(seed)
        assert np.allclose(got, want, rtol=1e-4, atol=1e-5)
        near = set(np.argsort(-want, kind="stable")[:20].tolist())
        assert len(near & set(np.argsort(-got, kind="stable")[:20].tolist())) >= 18  # as ties may differ
