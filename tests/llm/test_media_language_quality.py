import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from hopgraph.llm import fertility, jpeg, langid
from hopgraph.session import stage
from tests.llm.helpers import SCHEMA, clashing, empty, hard, prose


def test_jpeg_carries_any_bytes():
    rng = np.random.default_rng(2)
    payloads = [rng.integers(0, 256, 64 * n, dtype=np.uint8).tobytes() for n in (1, 2, 9, 40)]
    payloads += [b"\0" * 64, b"\xff" * 640, bytes(range(256)) * 2, (b"\0\xff" * 32) * 5, rng.integers(0, 256, 64 * 8200, dtype=np.uint8).tobytes()]
    media = jpeg.encode(payloads)
    for data, payload, images in zip(media, payloads, jpeg.thumbnails(media)):
        assert data[:2] == b"\xff\xd8" and data[-2:] == b"\xff\xd9"
        assert b"".join(t.tobytes() for _, _, t in images) == payload
        assert all(w == 512 and h == 8 * t.shape[0] for w, h, t in images)
    assert len(jpeg.thumbnails(media)[-1]) == 2  # one image holds 8191 rows of blocks


def bits_of(table, symbol):
    """The code of a symbol under a (counts, values) table, as text."""
    counts, values = table
    code, k = 0, 0
    for length, n in enumerate(counts, 1):
        for _ in range(n):
            if values[k] == symbol:
                return f"{code:0{length}b}"
            code, k = code + 1, k + 1
        code <<= 1
    raise KeyError(symbol)


def amplitude(v):
    size = abs(v).bit_length()
    return size, f"{v if v > 0 else v + (1 << size) - 1:0{size}b}" if size else ""


def colour_image(levels, interval):
    """A 4:2:0 image with AC coefficients, written symbol by symbol: the slow way, to hold the reader against."""
    dc, ac = (bytes([0, 2, 3, 1, 1, 1, 1, 1, 1, 1] + [0] * 6), bytes(range(12))), (bytes([0, 2, 2] + [0] * 13), bytes([0x00, 0x01, 0x12, 0xF0]))
    rows, columns = levels.shape
    text, scans, last, unit = "", [], [0, 0, 0], 0
    def block(component, value, busy):
        nonlocal text
        size, extra = amplitude(value - last[component])
        last[component] = value
        text += bits_of(dc, size) + extra
        if busy:  # a coefficient, a run of 16 zeros, another after a run of one
            text += bits_of(ac, 0x01) + "1" + bits_of(ac, 0xF0) + bits_of(ac, 0x12) + "10"
        text += bits_of(ac, 0x00)
    for r in range(0, rows, 2):
        for c in range(0, columns, 2):
            if interval and unit and unit % interval == 0:
                scans.append(text)
                text, last = "", [0, 0, 0]
            for i, j in ((0, 0), (0, 1), (1, 0), (1, 1)):
                block(0, int(levels[r + i, c + j]), (r + c + i) % 3 == 0)
            block(1, r - 3, True)
            block(2, c + 5, False)
            unit += 1
    scans.append(text)
    packed = []
    for s in scans:
        s += "1" * (-len(s) % 8)
        packed.append(int(s, 2).to_bytes(len(s) // 8, "big").replace(b"\xff", b"\xff\0"))
    body = packed[0] + b"".join(bytes([0xFF, 0xD0 + k % 8]) + p for k, p in enumerate(packed[1:]))
    head = jpeg._marker(0xD8) + jpeg._marker(0xE0, b"JFIF\0") + jpeg._marker(0xDB, bytes([0]) + bytes([16] * 64))
    head += jpeg._marker(0xC0, bytes([8]) + (rows * 8 - 3).to_bytes(2, "big") + (columns * 8 - 5).to_bytes(2, "big") + bytes([3, 1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0]))
    head += jpeg._marker(0xC4, bytes([0x00]) + dc[0] + dc[1] + bytes([0x10]) + ac[0] + ac[1])
    if interval:
        head += jpeg._marker(0xDD, interval.to_bytes(2, "big"))
    return head + jpeg._marker(0xDA, bytes([3, 1, 0x00, 2, 0x00, 3, 0x00, 0, 63, 0])) + body + jpeg._marker(0xD9)


@pytest.mark.parametrize("interval", [0, 1, 3])
def test_reader_takes_colour_subsampling_ac_and_restarts(interval):
    levels = np.random.default_rng(interval).integers(-60, 60, (6, 8))
    ((width, height, got),), _ = jpeg.thumbnails([colour_image(levels, interval), jpeg.encode([b"z" * 64])[0]])
    assert (width, height) == (59, 45)
    assert (got == np.clip(np.rint(levels * 2.0) + 128, 0, 255)).all()


def test_media_columns(spark):
    docs = clashing(spark)
    stored = jpeg.store_media(docs, [F.col("doc_id"), F.col("h")])
    got = jpeg.media_features(stored, [F.col("doc_id"), F.col("n_bytes")]).collect()
    texts = {}
    for r in docs.collect():
        texts.setdefault(r.doc_id, []).append((r.text or "").encode())
    for r in got:
        raw = texts[r.doc_id][0]
        payload = raw + b"\0" * ((-len(raw) % 64) or (64 if not raw else 0))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    assert len({r.feature for r in got if r.doc_id in (1, 2)}) == 1
    bad = spark.createDataFrame([(1, None), (2, bytearray(b"not an image")), (3, bytearray(jpeg.encode([b"a" * 64])[0][:-9])), (4, bytearray(b""))], "doc_id long, media binary")
    rows = {r.doc_id: r for r in jpeg.media_features(bad, [F.col("doc_id")]).collect()}
    assert rows[1].media_bytes is None and rows[2].media_bytes == 12 and all(rows[k].payload_sha256 is None for k in rows)
    assert jpeg.media_features(jpeg.store_media(empty(spark), [F.col("doc_id")]), [F.col("doc_id")]).count() == 0


def test_kernel_values_against_sets():
    texts = ["abc abd", "xyz", "abc", "Abc  ABD", "a"]
    def slow(t):
        b = f" {' '.join(t.lower().split())} ".encode()
        return {b[i : i + n] for n in (1, 2, 3) for i in range(len(b) - n + 1)}
    model = langid.fit(texts[:3] * 2, ["p", "q", "p"] * 2, landmarks=6)
    values = model.kernel([langid.grams(t) for t in texts])
    chosen = ["abc abd", "xyz", "abc", "xyz", "abc abd", "abc"]
    for i, t in enumerate(texts):
        for j, mark in enumerate(chosen):
            a, b = slow(t), slow(mark)
            assert abs(values[i, j] - len(a & b) / np.sqrt(len(a) * len(b))) < 1e-5


def test_languages_of_held_out_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = langid.language_of(docs, [F.col("lang"), langid.held_out().alias("held_out")]).where("held_out").collect()
    assert len(got) > 40 and np.mean([r.lang == r.lang_pred for r in got]) >= 0.97
    shuffled = langid.language_of(docs.withColumn("doc_id", F.col("doc_id")).repartition(5), [F.col("doc_id")]).collect()
    plain = langid.language_of(docs, [F.col("doc_id")]).collect()
    assert sorted(map(tuple, shuffled)) == sorted(map(tuple, plain))


def test_language_hard_rows(spark):
    got = langid.language_of(clashing(spark), [F.col("doc_id"), F.col("text")]).collect()
    assert len(got) == 12
    for r in got:
        assert (r.lang_pred == "und") == (not any(map(str.isalpha, r.text or ""))) and 0 <= r.score <= 1
    assert langid.language_of(empty(spark), [F.col("doc_id")]).count() == 0
    unlabelled = hard(spark).withColumn("lang", F.lit(None).cast("string"))
    assert {r.lang_pred for r in langid.language_of(unlabelled, [F.col("doc_id")]).collect()} == {"und"}


def test_fertility_measures_and_bands(spark):
    clean = [(i, prose(i, 80), "en", "s", 1) for i in range(80)]
    odd = [(900, " ".join("ጀማሪ" for _ in range(12)) + " " + " ".join(f"ጁ{chr(0x1200 + k)}" for k in range(60)), "en", "s", 1), (901, " ".join(f"q{k}z{k * 7}x" for k in range(80)), "en", "s", 1), (902, "spam " * 200, "en", "s", 1)]
    rows = {r.doc_id: r for r in fertility.judge(stage(fertility.measure(spark.createDataFrame(clean + odd, SCHEMA), [F.col("doc_id"), F.col("lang")]), "t")).collect()}
    assert all(rows[i].kept for i in range(80)) and not any(rows[i].kept for i in (900, 901, 902))
    assert rows[900].byte_share > 0.5 and rows[902].base_failed and rows[900].script == "none"
    model = fertility.word_pieces(fertility.default_vocabulary()).model
    for i in range(5):
        assert rows[i].n_tokens == len(model.encode(clean[i][1]))


def test_fertility_hard_rows(spark):
    got = {r.doc_id: r for r in fertility.judge(stage(fertility.measure(clashing(spark), [F.col("doc_id"), F.col("lang")]), "t")).collect()}
    assert got[3].n_words == got[4].n_words == 0 and got[3].base_failed and not got[3].kept
    assert got[10].script == "latin" and got[6].n_dup_lines == 0
    assert fertility.judge(stage(fertility.measure(empty(spark), [F.col("doc_id"), F.col("lang")]), "t")).count() == 0


def test_fertility_bands_decide(spark):
    """Noise, short noise and poor long texts go by the bands of their own length class; plain texts of any length stay."""
    plain = [(1000 * n + i, prose(1000 * n + i, n), "en", "s", 1) for n in (14, 80, 400) for i in range(80)]
    mixed = prose(7, 80).split()
    odd = [(900001, " ".join(f"{w} ###" for w in mixed[:40]), "en", "s", 1), (900002, " ".join(f"&&&{w}q" for w in mixed[:12]), "en", "s", 1)]
    rng = np.random.default_rng(3)
    odd.append((900003, " ".join(["the", "fox"][k] for k in rng.integers(0, 2, 12)) + " " + " ".join(["dog", "old"][k] for k in rng.integers(0, 2, 3)), "en", "s", 1))
    got = fertility.judge(stage(fertility.measure(spark.createDataFrame(plain + odd, SCHEMA), [F.col("doc_id"), F.col("lang")]), "t")).collect()
    rows = {r.doc_id: r for r in got}
    assert not any(rows[k].kept for k in (900001, 900002, 900003))
    assert "base" not in {rows[k].reason for k in (900001, 900002)} and rows[900002].n_tokens < 64
    judged = [rows[p[0]] for p in plain if not rows[p[0]].base_failed]
    assert len(judged) > 150 and sum(r.kept for r in judged) >= 0.97 * len(judged)
    assert {r.band.split(" from ")[0] for r in judged} == {"lang:en"} and len({r.band for r in judged}) >= 3
    assert all(r.n_byte_tokens > 0 and r.chars_per_byte_token > 0 for r in judged)


def test_scripts():
    assert [fertility.script_of(t) for t in ("Ünë", "Привет", "日本語", "שלום", "12 !", "", "ไทย", "aб", "한국")] == ["latin", "cyrillic", "han", "hebrew", "none", "none", "thai", "latin", "hangul"]


def slow_counts(text):
    """(words, characters, symbols, repeated lines, words in repeated windows) as the contract says them."""
    words = re.findall("[^\x20\x09-\x0d]+", text)
    seen, again = set(), 0
    for line in text.split("\n"):
        if re.search("[^\x20\x09-\x0d]", line):
            again += line in seen
            seen.add(line)
    windows = Counter(tuple(words[k : k + 5]) for k in range(len(words) - 4))
    covered = {k + j for k in range(len(words) - 4) if windows[tuple(words[k : k + 5])] > 1 for j in range(5)}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), again, len(covered)


def test_fertility_counts_and_measures_against_brute_force(spark):
    rng = np.random.default_rng(8)
    bits = ["a", "bb", "#x", "é%", "日本", "  ", "\t", "\n", "line\n", "\n\n", "one two three four five ", "&", "<b>", "\x0b", "\x1c", "don't", "12"]
    texts = ["", " ", "x" * 50, "a b c d e a b c d e", "same\nsame\n same\nsame", *(" ".join(bits[k] for k in rng.integers(0, len(bits), int(n))) for n in rng.integers(1, 90, 60))]
    texts += [prose(3, 200) + "\n" + prose(3, 120), "go " * 300, *(r[1] or "" for r in [(0, prose(i, 20 * i)) for i in range(1, 8)])]
    table = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(texts)], SCHEMA)
    got = {r.doc_id: r for r in fertility.judge(stage(fertility.measure(table, [F.col("doc_id"), F.col("lang")]), "t")).collect()}
    pieces = fertility.word_pieces(fertility.default_vocabulary())
    for i, t in enumerate(texts):
        n, chars, symbols, lines, repeats = slow_counts(t)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, lines, repeats), t[:200]
        assert r.base_failed == (n < 10 or 100 * repeats > 20 * n) and (not r.base_failed or not r.kept)
        words = re.findall("[^\x20\x09-\x0d]+", t)
        ids = [k for w in words for k in pieces.model.encode(w)]
        byte_ids = [k for w in words for k in pieces.byte_level.tokenizer.encode(" " + w, add_special_tokens=False).ids]
        counts = Counter(ids)
        entropy = -sum(c / len(ids) * math.log2(c / len(ids)) for c in counts.values()) if len(ids) > 1 else 0.0
        share = sum(pieces.model.is_byte(k) or pieces.model.is_unknown(k) for k in ids) / len(ids) if ids else 0.0
        assert (r.n_tokens, r.n_byte_tokens) == (len(ids), len(byte_ids))
        assert abs(r.entropy - entropy) < 1e-9 and abs(r.byte_share - share) < 1e-12
        assert abs(r.chars_per_token - (chars / len(ids) if ids else 0.0)) < 1e-12


def test_one_line_of_fifty_megabytes(spark, tmp_path):
    """Every operator on texts takes a document of 50 MB on one line beside short ones."""
    from hopgraph.llm import linededup, neardup, packing, tokenio
    from hopgraph.session import new_path

    long = (prose(1, 997) + " ") * (50_000_000 // len(prose(1, 997) + " ") + 1)
    spark.createDataFrame([(1, long, "en", "a", 1), (2, prose(2, 60), "en", "a", 1), (3, prose(2, 60), "fr", "b", 1), *((10 + i, prose(10 + i, 60), ("en", "fr")[i % 2], "b", 1) for i in range(12))], SCHEMA).coalesce(1).write.parquet(f"{tmp_path}/docs")
    docs = spark.read.parquet(f"{tmp_path}/docs")
    n = len(long.split())
    measured = {r.doc_id: r for r in fertility.measure(docs, [F.col("doc_id")]).select("doc_id", "n_words", "n_repeat_words").collect()}
    assert measured[1].n_words == measured[1].n_repeat_words == n
    judged = langid.language_of(docs, [F.col("doc_id")]).collect()
    assert len(judged) == 15 and all(r.lang_pred in ("en", "fr") for r in judged)
    classes = {r.doc_id: r for r in neardup.near_duplicates(docs).collect()}
    assert classes[1].kept and not classes[3].kept and classes[1].n_shingles <= 1001
    assert {r.doc_id: r.n for r in linededup.drop_repeats(docs).select("doc_id", F.length("clean_text").alias("n")).collect()}[1] == len(long)
    ids = {r.doc_id: r for r in tokenio.read_ids(spark, tokenio.write_ids(docs, new_path(spark, "long"))).collect()}
    packed = packing.pack_documents(docs).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r.doc_id: r.n for r in packed} == {k: r.n_tokens for k, r in ids.items()} and ids[1].n_tokens > n
    media = jpeg.media_features(jpeg.store_media(docs.where("doc_id = 1").withColumn("text", F.substring("text", 1, 6_400_000)), [F.col("doc_id")]), [F.col("doc_id")]).first()
    assert media.payload_bytes == 6_400_000 and media.n_images > 1
