"""Language identification with string kernels.

The kernel of two texts is a blended spectrum with presence: the number of distinct byte n-grams, n from 1 to
`order`, that both hold, over the geometric mean of their own numbers. A few training texts serve as Nyström
landmarks: a text's features are its kernel values against them, times the inverse square root of the kernel
among the landmarks. One-versus-rest kernel ridge regression is a linear ridge on these features. A batch
is scored by two matrix products: presence (texts by n-grams) times landmarks, then times coefficients.

The model is fitted on a bounded sample of labelled rows: of each of the `most_labels` most frequent languages the
`per_language` texts of least hash, as far as they have `sample_chars` characters together (a longer text is passed
over). This bounds what reaches the driver, and the n-grams of the landmarks, so the model's size too.
Predictions read the text alone and cover every whole text.

Defined cases: a null text or one without a letter is `und` with score 0; so is every text where there is
no labelled row; ties go to the first language by name; repeated rows are scored alike; a text of any length is
read whole; an empty table gives no row; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType
from pyspark.sql.window import Window

from hopgraph.llm.batches import bounded, trimmed

UNKNOWN = "und"


def _clean(text: str) -> np.ndarray:
    return np.frombuffer(f" {' '.join(text.lower().split())} ".encode(), dtype=np.uint8)


def grams(text: str, order: int = 3) -> np.ndarray:
    """The distinct n-grams of a text as sorted integers; the length is part of the integer."""
    b = _clean(text).astype(np.uint32)
    found, run = [], np.zeros(b.size, dtype=np.uint32)
    for n in range(1, order + 1):
        if b.size < n:
            break
        run = (run[: b.size - n + 1] << np.uint32(8)) | b[n - 1 :]
        if n <= 2:
            held = np.zeros(1 << (8 * n), dtype=bool)
            held[run] = True
            one = np.flatnonzero(held).astype(np.uint32)
        else:
            one = np.unique(run)
        found.append(one + np.uint32((1 << (8 * n)) if n > 1 else 0))
    return np.concatenate(found)


@dataclass
class KernelModel:
    """Landmarks and coefficients; its size is that of the landmarks' n-grams, which the sample's bound limits."""

    languages: list[str]
    vocabulary: np.ndarray  # sorted n-grams of the landmarks
    landmarks: np.ndarray  # n-grams by landmarks, presence over the root of the landmark's own count
    coefficients: np.ndarray  # landmarks by languages
    order: int

    def kernel(self, found: list[np.ndarray]) -> np.ndarray:
        """Kernel values of texts, given by their n-grams, against the landmarks."""
        presence = np.zeros((len(found), self.vocabulary.size), dtype=np.float32)
        for k, g in enumerate(found):
            at = np.searchsorted(self.vocabulary, g)
            at[at == self.vocabulary.size] = 0
            presence[k, at[self.vocabulary[at] == g]] = 1
        own = np.array([max(g.size, 1) for g in found], dtype=np.float32)
        return presence @ self.landmarks / np.sqrt(own)[:, None]

    def decide(self, found: list[np.ndarray]) -> tuple[list[str], list[float]]:
        """Language and score of each text; scores are a soft maximum over the regressions."""
        values = (self.kernel(found) @ self.coefficients).astype(np.float64)
        best = values.argmax(axis=1)
        power = np.exp(8 * (values - values.max(axis=1, keepdims=True)))
        share = 1 / power.sum(axis=1)
        # the products are of single precision, whose last digits depend on the batch: none of them are given out
        return [self.languages[k] for k in best], np.round(np.clip(share, 0, 1), 5).tolist()


def fit(texts: list[str], labels: list[str], landmarks: int = 128, order: int = 3, ridge: float = 1e-2) -> KernelModel | None:
    """Fit on labelled texts; None where there is none. Landmarks are dealt evenly over the languages."""
    pairs = [(t, label) for t, label in zip(texts, labels, strict=True) if t and any(map(str.isalpha, t))]
    languages = sorted({label for _, label in pairs})
    if not languages:
        return None
    by = {x: [k for k, (_, label) in enumerate(pairs) if label == x] for x in languages}
    turns = [by[x][k] for k in range(max(map(len, by.values()))) for x in languages if k < len(by[x])]
    chosen = turns[:landmarks]
    found = [grams(t, order) for t, _ in pairs]
    vocabulary = np.unique(np.concatenate([found[k] for k in chosen]))
    marks = np.zeros((vocabulary.size, len(chosen)), dtype=np.float32)
    for j, k in enumerate(chosen):
        marks[np.searchsorted(vocabulary, found[k]), j] = 1 / np.sqrt(found[k].size)
    model = KernelModel(languages, vocabulary, marks, np.zeros((len(chosen), len(languages))), order)
    values = np.concatenate([model.kernel(found[a : a + 64]) for a in range(0, len(found), 64)]).astype(np.float64)
    among = values[chosen]
    scale, vectors = np.linalg.eigh((among + among.T) / 2)
    keep = scale > 1e-6 * scale.max()
    root = vectors[:, keep] / np.sqrt(scale[keep])
    features = values @ root
    target = np.where(np.array([label for _, label in pairs])[:, None] == np.array(languages)[None, :], 1.0, -1.0)
    weight = 1 / np.array([len(by[label]) for _, label in pairs])  # languages count alike
    gram = (features * weight[:, None]).T @ features
    solved = np.linalg.solve(gram + ridge * np.trace(gram) / gram.shape[0] * np.eye(gram.shape[0]), (features * weight[:, None]).T @ target)
    model.coefficients = (root @ solved).astype(np.float32)
    return model


#: Labels that are learned, and characters of the sample of one.
MOST_LABELS, SAMPLE_CHARS = 200, 2_000_000


def sample(docs: DataFrame, doc_id: str, text: str, label: str, allowed: Column, per_language: int, most_labels: int = MOST_LABELS, sample_chars: int = SAMPLE_CHARS) -> tuple[list[str], list[str]]:
    """At most `per_language` labelled texts, and `sample_chars` characters, of each of at most `most_labels` languages:
    texts of least hash of id and text."""
    spark = docs.sparkSession
    known = docs.where(allowed & F.col(label).isNotNull() & F.col(text).isNotNull())
    rows = known.select(F.col(label).cast("string").alias("label"), F.col(text).alias("text"), F.xxhash64(F.col(doc_id).cast("string"), F.col(text)).alias("h"))
    labels = rows.groupBy("label").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "label").limit(most_labels).collect()
    if not labels:
        return [], []
    # of a frequent language only a part of the hashes is ranked, some four times as many as are asked for
    parts = spark.createDataFrame([(r.label, min(1_000_000, 4_000_000 * per_language // r.n + 1)) for r in labels], "label string, part long")
    light = rows.join(F.broadcast(parts), "label").where(F.pmod(F.xxhash64("h"), F.lit(1_000_000)) < F.col("part")).select("label", "h", F.char_length("text").alias("n"))
    least = light.withColumn("place", F.row_number().over(Window.partitionBy("label").orderBy("h", "n"))).where(F.col("place") <= per_language)
    left, wanted = dict.fromkeys((r.label for r in labels), sample_chars), set()
    for r in least.orderBy("label", "h").collect():
        if r.n <= left[r.label]:
            left[r.label] -= r.n
            wanted.add((r.label, r.h))
    chosen = spark.createDataFrame(sorted(wanted), "label string, h long")
    some = rows.join(F.broadcast(chosen), ["label", "h"], "left_semi").dropDuplicates(["label", "h"]).collect()
    some.sort(key=lambda r: (r.label, r.h))
    return [r.text for r in some], [r.label for r in some]


def predict(docs: DataFrame, model: KernelModel | None, keep: list[Column], text: str = "text") -> DataFrame:
    """`keep`, then lang_pred and score, for every row."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    chosen = docs.select(*keep, F.col(text).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = held.value
        for whole in batches:
            for at in range(0, whole.num_rows, 64):
                batch = whole.slice(at, 64)
                texts = batch.column(batch.num_columns - 1).to_pylist()
                names, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
                real = [k for k, t in enumerate(texts) if t and any(map(str.isalpha, t))] if model else []
                if real:
                    for k, name, score in zip(real, *model.decide([grams(texts[k], model.order) for k in real]), strict=True):
                        names[k], scores[k] = name, score
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(names, pa.string()), pa.array(scores, pa.float64())], [*batch.schema.names[:-1], "lang_pred", "score"])

    schema = StructType([*chosen.schema.fields[:-1], StructField("lang_pred", StringType()), StructField("score", DoubleType())])
    return bounded(chosen).mapInArrow(trimmed(run), schema)


def held_out(doc_id: str = "doc_id") -> Column:
    """Documents that training never sees: crc32 of the id as text leaves 1 when divided by 3."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 3 == 1, F.lit(False))


def language_of(docs: DataFrame, keep: list[Column], doc_id: str = "doc_id", text: str = "text", label: str = "lang", per_language: int = 400, landmarks: int = 128) -> DataFrame:
    """Fit on the documents that aren't held out, then predict every document."""
    texts, labels = sample(docs, doc_id, text, label, ~held_out(doc_id), per_language)
    return predict(docs, fit(texts, labels, landmarks), keep, text)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return language_of(docs, [F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out")])
