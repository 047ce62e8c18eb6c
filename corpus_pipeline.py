"""A training corpus from `documents`: language, repeated passages, near duplicates, mixture, packed sequences.

Each stage reads what the one before it wrote. Language identification drops documents without a sure language;
line deduplication takes repeated passages out of texts and drops documents of which nothing is left; of each group
of near duplicates one document stays, without passages inside lines that others hold; mixing gives each document at
least one pass and documents of small sources more; packing cuts all tokens into sequences, and keeps the passes of a
document in different ones.

All stages but the last return the columns of their documents, so a pass is a row again, and the order within the
mixture isn't carried on: packing makes its own by content, and places every token of the mixture once.

Defined cases: a document with a null or empty text, or without a letter, has no sure language and goes with the first
stage; null ids, languages, sources and counts stay as they are (null is a source of its own); rows that repeat are
judged alike, stay or go together, and are packed as documents of their own; a text of any length is worked on whole;
an empty table gives an empty one; extra columns pass through all stages but the last, whatever their names.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.llm import langid, linededup, mixing, neardup, packing
from hopgraph.session import discard, drop_tables, recording, stage

#: Under this score no language is sure.
LEAST_SCORE = 0.5
#: Near duplicates share so many hundredths of their five-word shingles. 48 bands of 5 miss a pair there seldom.
LEAST_PERCENT, BANDS, ROWS = 80, 48, 5


#: Tables that the last stage's result reads; the next stage begins after that result is written.
_left: list[str] = []


def _tidy(step: Callable) -> Callable:
    """A stage that deletes, before it begins, what the stage before it left in the shared folder."""

    @functools.wraps(step)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        read = {f.rsplit("/", 1)[0] for f in docs.inputFiles()} if _left else set()
        drop_tables(spark, [path for path in _left if path not in read])
        with recording() as made:
            found = step(spark, docs, sf_dir)
        _left[:] = made
        return found

    return run


def _numbered(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """The documents under names that no operator uses, and the names of their columns there."""
    names = {c: f"column_{i}" for i, c in enumerate(docs.columns)}
    return docs.toDF(*names.values()), names


def _named(numbered: DataFrame, names: dict[str, str], **values: Column) -> DataFrame:
    """The documents' columns again, some with other values."""
    return numbered.select(*(values.get(c, F.col(held)).alias(c) for c, held in names.items()))


def _shortened(numbered: DataFrame, names: dict[str, str], removed: str) -> DataFrame:
    """Documents with their clean texts, but for those of which nothing is left; n_chars follows a changed text."""
    changed = F.col(removed) > 0
    left = numbered.where(~changed | (F.trim(F.translate("clean_text", "\n\t\r", "   ")) != ""))
    n_chars = F.when(changed, F.char_length("clean_text").cast("long")).otherwise(F.col(names["n_chars"]))
    return _named(left, names, text=F.col("clean_text"), n_chars=n_chars)


@_tidy
def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is sure; `und` ones go."""
    table, names = _numbered(docs)
    judged = langid.language_of(table, [F.col(c) for c in names.values()], names["doc_id"], names["text"], names["lang"])
    return _named(judged.where((F.col("lang_pred") != langid.UNKNOWN) & (F.col("score") >= LEAST_SCORE)), names)


@_tidy
def remove_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without what stands earlier in the corpus: three lines or sentences in a row, or more, and passages inside
    them. A document that would lose most of its words to passages is left as it is: the next stage says whose copy it is."""
    table, names = _numbered(docs)
    done = linededup.drop_repeats(table, names["doc_id"], names["text"], unit="sentence")
    lines, _ = _numbered(stage(_shortened(done, names, "n_removed"), "pipeline-lines"))
    runs = linededup.drop_passages(lines, names["doc_id"], names["text"])
    most = F.col("n_words_removed") * 2 > mixing.n_tokens(F.col(names["text"]))
    some = runs.withColumns({"clean_text": F.when(most, F.col(names["text"])).otherwise(F.col("clean_text")), "n_words_removed": F.when(most, 0).otherwise(F.col("n_words_removed"))})
    return _shortened(some, names, "n_words_removed")


@_tidy
def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, of similarity LEAST_PERCENT or more; then the texts of those that
    stay without passages that another holds, which the stage before left in those that were mostly copies."""
    table, names = _numbered(docs)
    one = stage(neardup.drop_near_duplicates(table, names["doc_id"], names["text"], percent=LEAST_PERCENT, bands=BANDS, rows=ROWS), "pipeline-one-of-each")
    return _shortened(linededup.drop_passages(one, names["doc_id"], names["text"]), names, "n_words_removed")


@_tidy
def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each time the mixture takes a document."""
    table, names = _numbered(docs)
    return _named(mixing.realise(table, names["doc_id"], names["source"], names["text"], **mixing.TARGET), names)


@_tidy
def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in their sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", remove_repeated_lines),
    ("near_dedup", keep_one_of_each),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES:
        before, docs = docs, stage(step(spark, docs, sf_dir), f"pipeline-{name}")
        if name != STAGES[0][0]:
            discard(spark, before)
    return docs


#: A learned language and a greedy packing aren't SQL; tests hold the stages against brute force.
ORACLE_SQL = None
