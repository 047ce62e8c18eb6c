"""Removal of repeated passages by overlapping windows of three lines.

A text is cut into its lines, which keep their ends. Lines that aren't blank are numbered; each three in a row are a
window, hashed to 128 bits. A window found more than once in the corpus stays where it is first, in the order of
document id, text hash and place; all its later places are removed: the covered lines of a document are merged, and
what remains is put together again, line by line. With `unit="sentence"` every line is cut at its sentence ends too.

A removed line always remains in an earlier place: each removed window has its first occurrence before it.

A window that holds more than a millionth of all places (and 20,000) is met by its first place where it stands, which
is a list of a million entries at most; only the others are brought together by their hashes. So no task gets more.

Defined cases: a null text stays null and has no line; texts of fewer than three lines that aren't blank never change;
rows of one id and text share their places, so that neither is later than the other; null ids come first; a line of any
length is one line; an empty table gives no row; extra columns pass through unchanged, but for those named like an
output, whose place the output takes.

`drop_passages` finds what these windows can't: a repeated run of words whose ends are no ends of lines. Each run
of `least` words is hashed, and of each `gap` runs in a row the one of the least hash is kept, so that two texts
that share `least + gap - 1` words in a row, wherever these stand, keep a run in common. Kept runs are then treated
as the windows are: the first in the corpus stays, later ones lose their words.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from hopgraph.llm import wordhash
from hopgraph.llm.batches import bounded, slices, trimmed
from hopgraph.session import discard, stage

#: Bytes of removals up to which they are sent to every executor; beyond, both sides are shuffled.
BROADCAST_BYTES = 64 << 20
#: A window of more places than this, and more than this part of all, is not brought together in one task.
HOT_PLACES, HOT_PART = 20_000, 1_000_000

_WORD = re.compile("[^\x20\x09-\x0d]+")
_SENTENCE = re.compile(r"(?<=[.!?] )")


def units(text: str, unit: str = "line") -> list[str]:
    """The lines of a text, or its sentences, whose concatenation is the text."""
    lines = text.split("\n")
    ended = [x + "\n" for x in lines[:-1]] + lines[-1:]
    return ended if unit == "line" else [x for line in ended for x in _SENTENCE.split(line)]


def solid_units(parts: list[str]) -> tuple[list[int], list[str]]:
    """Places and contents of the units that aren't blank."""
    bare = [x.replace("\n", " ").strip(" ") for x in parts]
    places = [i for i, x in enumerate(bare) if x]
    return places, [bare[i] for i in places]


def window_hashes(bare: list[str]) -> np.ndarray:
    """128 bits, as two integers, for each three units in a row."""
    import xxhash

    raw = b"".join(xxhash.xxh3_128_digest("\n".join(three)) for three in zip(bare, bare[1:], bare[2:]))  # noqa: B905
    return np.frombuffer(raw, dtype=">i8").astype(np.int64).reshape(-1, 2)


def _with_later_windows(docs: DataFrame, find: Callable, doc_id: str, text: str, keep: list[str]) -> DataFrame:
    """The columns `keep`, the text, and the places of windows that stand earlier in the corpus, as columns 0, 1, ...;
    `find` gives places and hashes."""
    keyed = docs.select(F.col(doc_id).cast("long").alias("d"), F.xxhash64(text).alias("t"), F.col(text).alias("x"))
    found = stage(bounded(keyed).mapInArrow(trimmed(find), "d long, t long, k int, h long, g long"), "line-windows")
    place = F.struct("d", "t", "k")
    first = found.groupBy("h", "g").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1")
    first = stage(first, "line-firsts")
    often = F.col("n") > max(HOT_PLACES, found.count() // HOT_PART)
    hot = first.where(often).select("h", "g", "first")
    later = found.join(first.where(~often).select("h", "g", "first"), ["h", "g"])
    if not hot.isEmpty():  # fewer than HOT_PART rows
        rest = found.join(F.broadcast(hot.select("h", "g")), ["h", "g"], "left_anti")
        later = rest.join(first.where(~often).select("h", "g", "first"), ["h", "g"]).unionByName(found.join(F.broadcast(hot), ["h", "g"]))
    later = later.where(~place.eqNullSafe(F.col("first")))
    removals = later.groupBy("d", "t").agg(F.collect_set("k").alias("windows"))  # no more than a text has lines
    removals = stage(removals, "line-removals")
    discard(docs.sparkSession, found, first)
    size = removals.agg(F.coalesce(F.sum(F.size("windows") * 4 + 64), F.lit(0))).first()[0]
    few = F.broadcast(removals) if size <= BROADCAST_BYTES else removals
    # numbers for names, whatever the table's columns are called
    plain = docs.select(*(docs[c].alias(str(i)) for i, c in enumerate(keep)), docs[text].alias("x"), docs[doc_id].cast("long").alias("i"))
    same = F.col("i").eqNullSafe(F.col("d")) & (F.xxhash64("x") == F.col("t"))
    return plain.join(few, same, "left").select(*(F.col(str(i)) for i in range(len(keep))), "x", "windows")


def _cleaned(docs: DataFrame, find: Callable, clean: Callable, doc_id: str, text: str, out: str, counts: tuple[str, ...]) -> DataFrame:
    """`docs` with `out` and the counts that `clean(text, windows)` gives."""
    keep = [c for c in docs.columns if c not in (out, *counts)]
    joined = _with_later_windows(docs, find, doc_id, text, keep)

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 256):
                done = [clean(t, windows or ()) for t, windows in zip(batch.column(len(keep)).to_pylist(), batch.column(len(keep) + 1).to_pylist(), strict=True)]
                added = [pa.array(v, pa.int64() if k else pa.string()) for k, v in enumerate(zip(*done, strict=True))]
                yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *added], schema.names)

    fields = [StructField(c, docs.schema[c].dataType) for c in keep]
    schema = StructType([*fields, StructField(out, StringType()), *(StructField(c, LongType()) for c in counts)])
    return bounded(joined).mapInArrow(trimmed(remove), schema)


def drop_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", unit: str = "line", out: str = "clean_text") -> DataFrame:
    """`docs` with its columns, and `out`, n_units, n_removed. `unit` is "line" or "sentence"."""
    if unit not in ("line", "sentence"):
        raise ValueError(f"a unit is a line or a sentence, not {unit}")

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 256):
                hashes = [window_hashes(solid_units(units(t or "", unit))[1]) for t in batch.column(2).to_pylist()]
                counts = np.array([len(h) for h in hashes])
                if not counts.sum():
                    continue
                rows = pa.array(np.repeat(np.arange(len(hashes)), counts))
                k = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
                both = np.concatenate(hashes)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(k.astype(np.int32)), pa.array(both[:, 0]), pa.array(both[:, 1])], ["d", "t", "k", "h", "g"])

    def clean(t: str | None, windows: list[int]) -> tuple[str | None, int, int]:
        parts = units(t or "", unit)
        places = solid_units(parts)[0]
        # the covered places of all removed windows, merged
        covered = {places[k + j] for k in windows for j in range(3)}
        return "".join(x for i, x in enumerate(parts) if i not in covered) if covered else t, len(places), len(covered)

    return _cleaned(docs, find, clean, doc_id, text, out, ("n_units", "n_removed"))


def kept_runs(hashes: np.ndarray, least: int, gap: int) -> tuple[np.ndarray, np.ndarray]:
    """Places, and hashes of 128 bits as two integers, of the runs of `least` words that a text's word hashes keep."""
    one = wordhash.windows(hashes, least)
    if not one.size:
        return np.empty(0, dtype=np.int64), np.empty((0, 2), dtype=np.int64)
    spans = np.lib.stride_tricks.sliding_window_view(one, min(gap, one.size))
    at = np.unique(spans.argmin(axis=1) + np.arange(len(spans)))
    # the second hash is of other word hashes, as the first is one polynomial
    two = wordhash.windows(wordhash.mix(hashes ^ np.uint64(0x5851F42D4C957F2D)), least)
    return at, np.stack([one[at], two[at]], axis=1).view(np.int64)


def without_words(text: str, places: list[int], least: int) -> tuple[str, int]:
    """`text` without the words that runs at `places` cover, each with the white space after it; and their number."""
    starts = [m.start() for m in _WORD.finditer(text)]
    covered = np.zeros(len(starts) + 1, dtype=np.int64)
    np.add.at(covered, places, 1)
    np.add.at(covered, np.asarray(places) + least, -1)
    gone = np.cumsum(covered[:-1]) > 0
    ends = [*starts[1:], len(text)]
    return text[: starts[0]] + "".join(text[a:b] for a, b, x in zip(starts, ends, gone.tolist(), strict=True) if not x), int(gone.sum())


def drop_passages(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least: int = 40, gap: int = 11, out: str = "clean_text") -> DataFrame:
    """`docs` with its columns, and `out` and n_words_removed: without passages of `least + gap - 1` words or more that
    stand earlier in the corpus, but for less than `gap` words at each end; of shorter ones, some from `least` words."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, 256):
                hashes, counts = wordhash.words([(t or "").encode() for t in batch.column(2).to_pylist()])
                found = [kept_runs(hashes[end - n : end], least, gap) for n, end in zip(counts.tolist(), np.cumsum(counts).tolist(), strict=True)]
                rows = pa.array(np.repeat(np.arange(len(found)), [len(k) for k, _ in found]))
                both = np.concatenate([h for _, h in found])
                k = np.concatenate([k for k, _ in found]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(k), pa.array(np.ascontiguousarray(both[:, 0])), pa.array(np.ascontiguousarray(both[:, 1]))], ["d", "t", "k", "h", "g"])

    def clean(t: str | None, places: list[int]) -> tuple[str | None, int]:
        return without_words(t, places, least) if places else (t, 0)

    return _cleaned(docs, find, clean, doc_id, text, out, ("n_words_removed",))


def op6_line_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_units, n_removed, clean_chars, clean_sha256 of every document; units are lines."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    done = drop_repeats(docs)
    return done.select("doc_id", F.col("n_units").cast("long"), F.col("n_removed").cast("long"), F.char_length("clean_text").cast("long").alias("clean_chars"), F.sha2("clean_text", 256).alias("clean_sha256"))


def op6b_passage_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_words_removed, clean_chars, clean_sha256 of every document, without repeated runs of 50 words or more."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return drop_passages(docs).select("doc_id", "n_words_removed", F.char_length("clean_text").cast("long").alias("clean_chars"), F.sha2("clean_text", 256).alias("clean_sha256"))


OP6_SQL = r"""
WITH e AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS ln, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS place,
    len(string_split(coalesce(text, ''), chr(10))) AS nl FROM documents),
u AS (SELECT doc_id, place, ln || CASE WHEN place < nl THEN chr(10) ELSE '' END AS u, trim(ln) AS w FROM e),
s AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY place) AS k FROM u WHERE w <> ''),
t AS (SELECT doc_id, k, w AS a, lead(w, 1) OVER d AS b, lead(w, 2) OVER d AS c FROM s WINDOW d AS (PARTITION BY doc_id ORDER BY k)),
r AS (SELECT *, row_number() OVER (PARTITION BY a, b, c ORDER BY doc_id, k) AS seen FROM t WHERE c IS NOT NULL),
g AS (SELECT DISTINCT doc_id, k + j AS k FROM r, (VALUES (0), (1), (2)) v(j) WHERE seen > 1),
m AS (SELECT u.doc_id, u.place, u.u, s.k IS NOT NULL AS solid, g.k IS NOT NULL AS gone
  FROM u LEFT JOIN s ON s.doc_id = u.doc_id AND s.place = u.place LEFT JOIN g ON g.doc_id = u.doc_id AND g.k = s.k),
z AS (SELECT doc_id, sum(CAST(solid AS BIGINT)) AS n_units, sum(CAST(gone AS BIGINT)) AS n_removed,
  coalesce(string_agg(CASE WHEN NOT gone THEN u END, '' ORDER BY place), '') AS clean FROM m GROUP BY doc_id)
SELECT d.doc_id, CAST(z.n_units AS BIGINT) AS n_units, CAST(z.n_removed AS BIGINT) AS n_removed,
  CAST(CASE WHEN d.text IS NOT NULL THEN length(z.clean) END AS BIGINT) AS clean_chars,
  CASE WHEN d.text IS NOT NULL THEN sha256(z.clean) END AS clean_sha256
FROM documents d JOIN z USING (doc_id)
"""
