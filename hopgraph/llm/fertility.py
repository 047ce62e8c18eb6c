"""Quality by tokenizer fertility, beside a plain base check.

Public vocabularies measure a text: a sentencepiece file with byte fallback gives the characters a token covers,
the share of tokens that are fallback bytes, and the entropy of the text's tokens in bits; a byte-level file of another
corpus gives the characters a token covers once more. What is usual differs between languages and with length, so bands
are taken from all documents of a language and length class, or of a script where there is no label: the quartiles,
widened by a multiple of their distance. Beyond its band a text is rejected: too few or too many characters a token of
either vocabulary (noise, or one string repeated), too much fallback, too little entropy for its length.

A length class is a power of two of tokens (the first under 16, the last from 2048). Entropy grows with length, so it
is held against the most that the number of tokens allows: the measure is entropy over log2 of the token count. In a
band of all lengths that measure falls with length and entropy rises, so there a text must be under both bounds.

Words are encoded one by one and remembered: no piece of such a vocabulary crosses a word's beginning.

Defined cases: a null or empty text has no word, zero measures, and fails the base check; where documents are few (under
`min_documents`), the band is that of the script in the length class, of all in the class, then of the language, the
script and all in any class; repeated rows are judged alike; a text of any length is measured whole; an empty table
gives no row; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from hopgraph.llm.batches import bounded, trimmed
from hopgraph.llm import wordhash
from hopgraph.llm.encoding import PieceEncoder, default_tokenizer
from hopgraph.session import stage

CACHE_WORDS = 700_000
_SYMBOL = re.compile(r"[#*$%&|<>]")

# The first and last code points of the letters of each script, by Unicode block.
SCRIPTS = (("latin", 0x41, 0x24F), ("latin", 0x1E00, 0x1EFF), ("greek", 0x370, 0x3FF), ("cyrillic", 0x400, 0x52F), ("hebrew", 0x590, 0x5FF), ("arabic", 0x600, 0x6FF), ("devanagari", 0x900, 0x97F), ("thai", 0xE00, 0xE7F), ("kana", 0x3040, 0x30FF), ("han", 0x4E00, 0x9FFF), ("hangul", 0xAC00, 0xD7AF))


def script_of(text: str) -> str:
    """The script of most letters; `none` without a letter of a listed script. Ties go to the first listed."""
    codes = np.frombuffer(text.encode("utf-32-le"), dtype="<u4")
    letters = codes[(codes >= 0x41) & ~((codes > 0x5A) & (codes < 0x61)) & ~((codes > 0x7A) & (codes < 0xC0))]
    counts: dict[str, int] = {}
    for name, low, high in SCRIPTS:
        counts[name] = counts.get(name, 0) + int(np.count_nonzero((letters >= low) & (letters <= high)))
        if name == "latin" and counts[name] > letters.size / 2:
            return name
    best = max(counts, key=counts.__getitem__)
    return best if counts[best] else "none"


class WordPieces:
    """Ids of words with a sentencepiece file and token counts with a byte-level one, remembered; fallback bytes are
    known by their type."""

    def __init__(self, path: str, byte_path: str):
        import sentencepiece

        self.byte_level = PieceEncoder(byte_path)
        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.n_ids = self.model.vocab_size()
        self.is_byte = np.array([self.model.is_byte(k) or self.model.is_unknown(k) for k in range(self.n_ids)])
        self.cache: dict[str, bytes] = {}
        self.byte_counts: dict[str, int] = {}

    def ids(self, words: list[str]) -> tuple[np.ndarray, int]:
        """The ids of the words, and how many tokens the byte-level file makes of them, each with a space before it."""
        cache = self.cache
        unseen = list({w for w in words if w not in cache})
        if unseen:
            if len(cache) > CACHE_WORDS:
                cache.clear()
                self.byte_counts.clear()
                unseen = list(set(words))
            for word, found in zip(unseen, self.model.encode(unseen, num_threads=1), strict=True):
                cache[word] = np.array(found, dtype=np.uint32).tobytes()
            for word, raw in zip(unseen, self.byte_level.plain([" " + w for w in unseen]), strict=True):
                self.byte_counts[word] = len(raw) // 4
        return np.frombuffer(b"".join(map(cache.__getitem__, words)), dtype=np.uint32), sum(map(self.byte_counts.__getitem__, words))


_held: dict[tuple[str, str], WordPieces] = {}


def word_pieces(path: str, byte_path: str | None = None) -> WordPieces:
    key = path, byte_path or default_tokenizer()
    if key not in _held:
        _held[key] = WordPieces(*key)
    return _held[key]


def default_vocabulary() -> str:
    from hopgraph import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _entropy(ids: np.ndarray) -> float:
    if ids.size < 2:
        return 0.0
    counts = np.bincount(ids)
    share = counts[counts > 0] / ids.size
    return float(-(share * np.log2(share)).sum())


def _repeats(hashes: np.ndarray, window: int = 5) -> int:
    """Words inside windows of five words that the text holds twice or more, first ones included."""
    found = wordhash.windows(hashes, window)
    if not found.size:
        return 0
    _, back, counts = np.unique(found, return_inverse=True, return_counts=True)
    twice = np.concatenate([counts[back] > 1, np.zeros(window - 1, dtype=bool)])
    covered = twice.copy()
    for k in range(1, window):
        covered[k:] |= twice[:-k]
    return int(np.count_nonzero(covered))


def _duplicate_lines(text: str) -> int:
    """Lines with a word that equal an earlier line."""
    seen, n = set(), 0
    for line in text.split("\n"):
        if line in seen:
            n += 1
        elif line.strip(" \t\n\v\f\r"):
            seen.add(line)
    return n


def measure(docs: DataFrame, keep: list[Column], text: str = "text", vocabulary: str | None = None, byte_vocabulary: str | None = None) -> DataFrame:
    """`keep`, then the base counts, script, n_tokens, chars_per_token, byte_share and entropy of every text, and
    n_byte_tokens and chars_per_byte_token by the byte-level vocabulary."""
    path, byte_path = vocabulary or default_vocabulary(), byte_vocabulary or default_tokenizer()
    chosen = docs.select(*keep, F.col(text).alias("__text"))
    added = [("n_words", "long"), ("word_chars", "long"), ("n_symbols", "long"), ("n_dup_lines", "long"), ("n_repeat_words", "long"), ("script", "string"), ("n_tokens", "long"), ("chars_per_token", "double"), ("byte_share", "double"), ("entropy", "double"), ("n_byte_tokens", "long"), ("chars_per_byte_token", "double")]
    kinds = {"long": pa.int64(), "string": pa.string(), "double": pa.float64()}
    spaces = re.compile("[\x20\x09-\x0d]+")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = word_pieces(path, byte_path)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                texts = [t or "" for t in batch.column(batch.num_columns - 1).to_pylist()]
                hashes, counts = wordhash.words([t.encode() for t in texts])
                ends = np.cumsum(counts)
                rows = []
                for t, n, end in zip(texts, counts.tolist(), ends.tolist(), strict=True):
                    words = [w for w in spaces.split(t) if w]
                    chars = sum(map(len, words))
                    ids, n_byte = pieces.ids(words)
                    byte_share = float(np.count_nonzero(pieces.is_byte[ids]) / ids.size) if ids.size else 0.0
                    rows.append((n, chars, len(_SYMBOL.findall(t)), _duplicate_lines(t), _repeats(hashes[end - n : end]), script_of(t), ids.size, chars / ids.size if ids.size else 0.0, byte_share, _entropy(ids), n_byte, chars / n_byte if n_byte else 0.0))
                columns = [pa.array(v, kinds[k]) for v, (_, k) in zip(zip(*rows, strict=True), added, strict=True)]
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *columns], [*batch.schema.names[:-1], *(n for n, _ in added)])

    schema = StructType(chosen.schema.fields[:-1])
    for name, kind in added:
        schema = schema.add(name, kind)
    return bounded(chosen).mapInArrow(trimmed(run), schema)


#: The measures that have bands. The widening has a floor, so that a band of equal documents lets small differences pass.
MEASURES = {"chars_per_token": 0.1, "chars_per_byte_token": 0.1, "byte_share": 0.02, "evenness": 0.01, "entropy": 0.1}


def judge(measured: DataFrame, label: str = "lang", spread: float = 1.5, min_documents: int = 50) -> DataFrame:
    """`measured` with base_failed, evenness, band (whose), reason and kept.

    Bands come from all documents that pass the base check, in one aggregation with a row for each language and
    script, in each length class and in all; `measured` is read twice, so it should be a stored table.
    """
    base = (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)
    even = F.when(F.col("n_tokens") > 1, F.col("entropy") / F.log2("n_tokens"))
    ready = measured.withColumn("base_failed", base).withColumn("evenness", even)
    size = F.lit(8)
    for least in (16, 32, 64, 128, 256, 512, 1024, 2048):
        size = F.when(F.col("n_tokens") >= least, least).otherwise(size)
    whose = [F.concat(F.lit("lang:"), F.col(label)), F.concat(F.lit("script:"), F.col("script")), F.lit("all")]
    keys = [F.concat(k, F.lit(" from "), size.cast("string")) for k in whose] + whose
    each = ready.where(~F.col("base_failed")).select(F.explode(F.array(*keys)).alias("key"), *MEASURES).where(F.col("key").isNotNull())
    quartiles = [F.percentile_approx(n, [0.25, 0.75], 1000).alias(n) for n in MEASURES]
    found = each.groupBy("key").agg(F.count("*").alias("n"), *quartiles).where((F.col("n") >= min_documents) | (F.col("key") == "all"))
    rows = []
    for r in found.collect():  # some ten rows for each language and script
        ends = [(None, None) if r[n] is None else (r[n][0] - spread * (r[n][1] - r[n][0]) - floor, r[n][1] + spread * (r[n][1] - r[n][0]) + floor) for n, floor in MEASURES.items()]
        rows.append((r.key, *(x for pair in ends for x in pair)))
    schema = "band string, " + ", ".join(f"{n}_low double, {n}_high double" for n in MEASURES)
    table = F.broadcast(ready.sparkSession.createDataFrame(rows, schema))
    known = F.array(*(F.lit(r[0]) for r in rows)) if rows else F.array().cast("array<string>")
    own = keys[-1]
    for k in keys[-2::-1]:
        own = F.when(F.array_contains(known, k), k).otherwise(own)
    in_class = F.coalesce(F.array_contains(known, keys[0]), F.lit(False)) | F.coalesce(F.array_contains(known, keys[1]), F.lit(False)) | F.array_contains(known, keys[2])
    joined = ready.withColumn("band", own).withColumn("__in_class", in_class).join(table, "band", "left")
    low = lambda n: F.col(n) < F.col(f"{n}_low")
    high = lambda n: F.col(n) > F.col(f"{n}_high")
    reason = F.when(F.col("base_failed"), "base").when(low("chars_per_token") | low("chars_per_byte_token"), "few characters a token").when(high("chars_per_token") | high("chars_per_byte_token"), "many characters a token")
    reason = reason.when(high("byte_share"), "fallback bytes").when(low("evenness") & (F.col("__in_class") | low("entropy")), "low entropy")
    return joined.withColumn("reason", reason).withColumn("kept", F.col("reason").isNull()).drop("__in_class", *(f"{n}_{x}" for n in MEASURES for x in ("low", "high")))


def op10_tokenizer_fertility(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base counts, measures and verdict of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    measured = stage(measure(docs, [F.col("doc_id").cast("long").alias("doc_id"), F.col("lang")]), "fertility")
    rounded = [F.round(c, 9).alias(c) for c in ("chars_per_token", "chars_per_byte_token", "byte_share", "entropy", "evenness")]
    return judge(measured).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_tokens", "n_byte_tokens", *rounded, "script", "band", "base_failed", "reason", "kept")
