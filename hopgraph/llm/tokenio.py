"""Token ids on disk: one zstandard frame for each document, under one shared dictionary.

File format, little-endian:

    magic "ZIDS1\\n" (6 bytes) | sha256 of the dictionary (32) | bytes of an id: 2 or 4 (u8)
    frames, one after the other
    index: for each document id (i64, the least value for null), n_ids (i64), offset of its frame (i64)
    end: n_documents (u64), offset of the index (u64), magic again

The dictionary lies beside the files as `dictionary.zdict`; its hash in each file tells a reader whether
the two belong together. A frame is found through the index alone, so a short document is read without its
neighbours. Files hold ascending document ids, and file k + 1 none below those of file k; an id of many rows, as null may
be, has several files, dealt by a hash of the text.

Defined cases: a null text is empty and has the end id alone; a null id is stored as the least value, read back as null
and comes first; rows of one id stand in the order of their file and frame, and repeated rows stay; a text of any length is
one frame; an empty table gives no file and no row; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import warnings
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.llm.batches import bounded, slices, trimmed
from hopgraph.llm.encoding import default_tokenizer, encoder
from hopgraph.session import new_path, stage

MAGIC = b"ZIDS1\n"
NULL_ID = -(1 << 63)
INDEX = np.dtype([("doc_id", "<i8"), ("n", "<i8"), ("at", "<i8")])
END = "<QQ6s"


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def qualified(spark: SparkSession, path: str) -> str:
    """`path` with the scheme that Spark gives it: without one of its own, that of the default file system."""
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    uri = place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(place).toUri().toString()
    return uri.replace("file:/", "file:///", 1) if uri.startswith("file:/") and not uri.startswith("file://") else uri


def _dictionary(raw: bytes):
    import zstandard

    return zstandard.ZstdCompressionDict(raw) if raw else None


def train_dictionary(docs: DataFrame, text: str, tokenizer: str, sample: int, size: int, n_rows: int, sample_chars: int = 16 << 20) -> bytes:
    """A zstandard dictionary from at most `sample` different whole texts, in the order of their hashes, as far as they
    have `sample_chars` characters together.

    Hashes are ranked first, and the chosen texts fetched after; so much reaches the driver, and no more. The
    dictionary serves all documents. Where there are too few different texts for zstandard to train on, a
    warning says so, and the empty dictionary is returned.
    """
    import zstandard

    hashed = docs.where(F.col(text).isNotNull()).select(F.xxhash64(text).alias("h"), F.char_length(text).alias("n"), F.col(text).alias("t"))
    # several times as many as are asked for, so that a task sends a few hashes only
    share = min(1.0, 8 * sample / max(n_rows, 1))
    light = hashed.where(F.pmod(F.xxhash64("h"), F.lit(1_000_000)) < int(share * 1_000_000) + 1).select("h", "n").distinct()
    chosen, chars = [], 0
    for r in light.orderBy("h", "n").limit(sample).collect():
        if chars + r.n <= sample_chars:
            chosen.append((r.h,))
            chars += r.n
    coder = encoder(tokenizer)
    wide = 2 if coder.n_ids <= 65536 else 4
    texts: list[str] = []
    if chosen:
        wanted = docs.sparkSession.createDataFrame(chosen, "h long")
        texts = [r.t for r in hashed.join(F.broadcast(wanted), "h", "left_semi").dropDuplicates(["h"]).orderBy("h").collect()]
    ids = [np.frombuffer(x, "<u4").astype(f"<u{wide}").tobytes() for x in coder.encode(texts)]
    try:
        return zstandard.train_dictionary(size, ids).as_bytes()
    except zstandard.ZstdError as why:
        warnings.warn(f"no dictionary from {len(ids)} texts ({why}): frames are compressed without one", stacklevel=2)
        return b""


def encode_frames(rows: DataFrame, dictionary: bytes, tokenizer: str, level: int, end_id: int) -> DataFrame:
    """(doc_id, file_no, n_ids, frame) of rows (doc_id, text, file_no); a null text is empty and still has the end id."""
    held = rows.sparkSession.sparkContext.broadcast(dictionary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        coder = encoder(tokenizer)
        wide = 2 if coder.n_ids <= 65536 else 4
        press = zstandard.ZstdCompressor(level=level, dict_data=_dictionary(held.value))
        for whole in batches:
            for batch in slices(whole, 512):
                n, frames = [], []
                for ids in coder.encode([t or "" for t in batch.column(2).to_pylist()]):
                    a = np.append(np.frombuffer(ids, "<u4"), np.uint32(end_id))
                    n.append(a.size)
                    frames.append(press.compress(a.astype(f"<u{wide}").tobytes()))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(frames, pa.binary())], ["doc_id", "file_no", "n_ids", "frame"])

    return bounded(rows.select("doc_id", "file_no", "text")).mapInArrow(trimmed(run), "doc_id long, file_no int, n_ids long, frame binary")


def _boundaries(docs: DataFrame, doc_id: str, n_files: int) -> tuple[list[int], list[int]]:
    """Ids that part the documents into ranges of like counts, the last of each range but the final one; and how many
    files each range has, which is several where one id is a range of its own."""
    if n_files < 2:
        return [], [1]
    cuts = [k / n_files for k in range(1, n_files)]
    found = docs.agg(F.percentile_approx(F.coalesce(F.col(doc_id).cast("long"), F.lit(NULL_ID)), cuts, 10 * n_files)).first()[0] or []
    often = {v: n for v, n in Counter(found).items() if n > 1}
    ends = sorted({*found, *(v - 1 for v in often if v > NULL_ID)})
    return ends, [often.get(v, 1) for v in ends] + [1]


def _file_number(doc_id: Column, text: Column, ends: list[int], files: list[int]) -> Column:
    """The range of an id by halving, rather than one comparison an end; within it the file by a hash of the text."""
    if len(ends) < 1:
        return F.lit(0)
    n, at, bounds = len(ends), F.lit(0), F.lit(ends)
    step = 1 << (n.bit_length() - 1)
    while step:
        after = at + F.lit(step)
        at = F.when((after <= n) & (F.element_at(bounds, F.least(after, F.lit(n))) < F.coalesce(doc_id, F.lit(NULL_ID))), after).otherwise(at)
        step >>= 1
    base = F.element_at(F.lit([sum(files[:k]) for k in range(len(files))]), at + 1)
    return (base + F.pmod(F.xxhash64(text), F.element_at(F.lit(files), at + 1).cast("long"))).cast("int")


def write_ids(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", tokenizer: str | None = None, docs_per_file: int = 50_000, level: int = 3, end_id: int = 0, dictionary_sample: int = 1_000, dictionary_size: int = 64 << 10) -> DataFrame:
    """Encode every whole text, append `end_id`, and write the files of this format below `path`.

    Returns the manifest (file_no, file, n_docs, n_ids), one row a file. A task writes under a name of
    its own and then renames, so a task that runs twice leaves one whole file. `path` is one that Spark's
    default file system reads where it names none.
    """
    spark = docs.sparkSession
    tokenizer = tokenizer or default_tokenizer()
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    n_rows = rows.count()
    raw = train_dictionary(rows, "text", tokenizer, dictionary_sample, dictionary_size, n_rows)
    base = qualified(spark, path)
    fs, place = _filesystem(base)
    fs.create_dir(place, recursive=True)
    with fs.open_output_stream(f"{place}/dictionary.zdict") as out:
        out.write(raw)
    ends, files = _boundaries(rows, "doc_id", max(1, -(-n_rows // docs_per_file)))
    frames = encode_frames(rows.withColumn("file_no", _file_number(F.col("doc_id"), F.col("text"), ends, files)), raw, tokenizer, level, end_id)
    wide = 2 if encoder(tokenizer).n_ids <= 65536 else 4
    # a file to a task, by its number itself
    ordered = frames.repartitionById(sum(files), F.col("file_no")).sortWithinPartitions("file_no", "doc_id", "frame")
    digest = hashlib.sha256(raw).digest()

    def save(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, place = _filesystem(base)
        out, no, index, at, name, temporary = None, None, [], 0, "", ""

        def close():
            table = np.array(index, dtype=INDEX)
            out.write(table.tobytes())
            out.write(struct.pack(END, len(index), at, MAGIC))
            out.close()
            fs.move(temporary, name)
            sums = [[no], [f"{base}/part-{no:06d}.zids"], [len(index)], [int(table["n"].sum())]]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(sums, (pa.int32(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["file_no", "file", "n_docs", "n_ids"])

        for batch in batches:
            for key, doc, n, frame in zip(*(batch.column(c).to_pylist() for c in ("file_no", "doc_id", "n_ids", "frame")), strict=True):
                if key != no:
                    if out is not None:
                        yield close()
                    no, index, name = key, [], f"{place}/part-{key:06d}.zids"
                    temporary = f"{place}/.{uuid.uuid4().hex}"
                    out = fs.open_output_stream(temporary)
                    out.write(MAGIC + digest + bytes([wide]))
                    at = len(MAGIC) + 33
                index.append((NULL_ID if doc is None else doc, n, at))
                out.write(frame)
                at += len(frame)
        if out is not None:
            yield close()

    return stage(bounded(ordered).mapInArrow(trimmed(save), "file_no int, file string, n_docs long, n_ids long"), "zids-manifest")


class IdsFile:
    """One file of the format, opened for reading by position."""

    def __init__(self, uri: str, dictionary: bytes):
        import zstandard

        fs, place = _filesystem(uri)
        self.source = fs.open_input_file(place)
        size = self.source.size()
        n, self.index_at, magic = struct.unpack(END, self.source.read_at(struct.calcsize(END), size - struct.calcsize(END)))
        head = self.source.read_at(len(MAGIC) + 33, 0)
        if magic != MAGIC or head[: len(MAGIC)] != MAGIC:
            raise ValueError(f"{uri} is not a file of this format, or not a whole one")
        if head[len(MAGIC) : -1] != hashlib.sha256(dictionary).digest():
            raise ValueError(f"{uri} was written with another dictionary")
        self.dtype = f"<u{head[-1]}"
        self.index = np.frombuffer(self.source.read_at(n * INDEX.itemsize, self.index_at), dtype=INDEX)
        self.reader = zstandard.ZstdDecompressor(dict_data=_dictionary(dictionary))

    def ids(self, k: int) -> np.ndarray:
        """The ids of the k-th document of the file, through the offset index."""
        start = int(self.index["at"][k])
        end = int(self.index["at"][k + 1]) if k + 1 < self.index.size else self.index_at
        return np.frombuffer(self.reader.decompress(self.source.read_at(end - start, start)), self.dtype).astype("<u4")

    def find(self, doc_id: int) -> np.ndarray | None:
        """The ids of the first document of that id, or None."""
        k = int(np.searchsorted(self.index["doc_id"], doc_id))
        return self.ids(k) if k < self.index.size and self.index["doc_id"][k] == doc_id else None


def read_ids(spark: SparkSession, manifest: DataFrame, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 (and ids), read from the files; start counts all ids before."""
    files = sorted(manifest.select("file_no", "file", "n_ids").collect())  # one small row a file, never one a document
    if not files:
        return spark.createDataFrame([], "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)
    before, rows = 0, []
    for _, name, n in files:
        rows.append((name, before))
        before += n
    columns = ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids

    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fs, place = _filesystem(name.rsplit("/", 1)[0])
                with fs.open_input_stream(f"{place}/dictionary.zdict") as f:
                    file = IdsFile(name, f.read())
                n = file.index["n"]
                starts = start + np.cumsum(n) - n
                for a in range(0, n.size, 1024):
                    b = min(a + 1024, n.size)
                    ids = [file.ids(k) for k in range(a, b)]
                    docs = file.index["doc_id"][a:b]
                    out = [pa.array(docs, pa.int64(), mask=docs == NULL_ID), pa.array(starts[a:b]), pa.array([x.size for x in ids], pa.int64()), pa.array([zlib.crc32(x.tobytes()) for x in ids], pa.int64())]
                    if with_ids:
                        out.append(pa.array([x.astype("int64") for x in ids], pa.list_(pa.int64())))
                    yield pa.RecordBatch.from_arrays(out, columns)

    numbered = [(k, *row) for k, row in enumerate(rows)]
    named = spark.createDataFrame(numbered, "k int, file string, before long").repartitionById(len(rows), F.col("k")).drop("k")
    return bounded(named).mapInArrow(trimmed(load), "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)


def op8_token_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document through the files: doc_id, start, n_tokens, ids_crc32."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return read_ids(spark, write_ids(docs, new_path(spark, "zids")))
