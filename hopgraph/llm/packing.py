"""Packing of documents into windows by lexical retrieval.

Every text becomes token ids with an end id. Whole windows of a long document fill sequences of their own;
what remains of each document goes to a shard. A shard holds a BM25 inverted index over its pieces, token
ids being the terms. The longest unused piece seeds a window, with all its terms as the query; the index ranks the
unused pieces, of which the nearest fill the window greedily. When none of them fits whole, the nearest one is cut and
its rest stays unused; when they are used up, the next in the ranking follow, as far as there are scores. So only the
last tokens of a shard are left over, and these go to sequences whose lengths are powers of two.

Shards are dealt by content, so that neighbours meet. A piece's BM25 weights, projected at random to a few dimensions,
go down a tree that was fitted on a sample: each node cuts along the direction in which its pieces differ most, where
their tokens divide as the shards do. Equal pieces differ in a hash of their ids, so a large group of them divides too.
Rows that repeat an id and a text, as the passes of a mixture do, are kept in different windows of their shard, as long as
there is anything else to fill a window with.

Inverse document frequencies and the mean length are taken over the whole corpus.

Defined cases: a null text is empty and has the end id alone; rows with one id are separate documents; a text of any
length is encoded whole, its whole windows are sequences of their own, and ties in the ranking go by id; an empty table
gives no row; a null id is kept. Extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import itertools
import zlib
from functools import cache
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.llm.batches import bounded, release, slices, trimmed
from hopgraph.llm.encoding import default_tokenizer, encoder, forget
from hopgraph.session import stage

K1, B = 1.2, 0.75
PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def tokens(docs: DataFrame, doc_id: str, text: str, tokenizer: str, end_id: int) -> DataFrame:
    """One row a document (doc_id, ids as 16- or 32-bit little-endian bytes, n), counts being null; a task's last row has
    no ids: its counts say, for each token id as 64 bits, how many documents of the task hold it, and n how many there are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(tokenizer)
        kind = "<u2" if coder.n_ids <= 65536 else "<u4"
        counts, docs_seen = np.zeros(coder.n_ids, dtype=np.int64), 0
        seen = np.zeros(coder.n_ids, dtype=bool)

        def rows(doc_ids, data, n, counted=None):
            return pa.RecordBatch.from_arrays([doc_ids, pa.array(data, pa.binary()), pa.array(n, pa.int64()), pa.array([counted] * len(n), pa.binary())], ["doc_id", "ids", "n", "counts"])

        for whole in batches:
            for batch in slices(whole, 512):
                data, n = [], []
                for ids in coder.encode([t or "" for t in batch.column(1).to_pylist()]):
                    a = np.append(np.frombuffer(ids, "<u4"), np.uint32(end_id))
                    seen[a] = True
                    held = np.flatnonzero(seen)
                    counts[held] += 1
                    seen[held] = False
                    data.append(a.astype(kind).tobytes())
                    n.append(a.size)
                docs_seen += len(n)
                yield rows(batch.column(0), data, n)
        if docs_seen:
            yield rows(pa.array([None], pa.int64()), [None], [docs_seen], counts.tobytes())

    chosen = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return bounded(chosen).mapInArrow(trimmed(run), "doc_id long, ids binary, n long, counts binary")


def document_frequencies(encoded: DataFrame, n_ids: int) -> np.ndarray:
    """Documents that hold each token id, over all documents; the vocabulary bounds what is collected."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(n_ids, dtype=np.int64)
        for batch in batches:
            for raw in batch.column(0).to_pylist():
                total += np.frombuffer(raw, np.int64)
        held = np.flatnonzero(total)
        if held.size:
            yield pa.RecordBatch.from_arrays([pa.array(held), pa.array(total[held])], ["token", "df"])

    sums = encoded.where("counts IS NOT NULL").select("counts").mapInArrow(trimmed(add), "token long, df long").groupBy("token").agg(F.sum("df").alias("df"))
    found = sums.toPandas()
    out = np.zeros(n_ids, dtype=np.int64)
    out[found["token"].to_numpy(dtype=np.int64)] = found["df"].to_numpy(dtype=np.int64)
    return out


#: Dimensions of a piece's sketch, pieces a shard that fit the tree, and the most of them in all.
SKETCH, FIT_PIECES, MOST_FIT = 32, 256, 1 << 18
#: How far equal pieces are drawn apart; sketches have length 1.
APART = np.float32(1e-4)


@cache
def _axes(n_ids: int) -> np.ndarray:
    return np.random.default_rng(17).standard_normal((n_ids, SKETCH), dtype=np.float32)


def term_counts(pieces: list[np.ndarray], width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(piece, token, how often) of every distinct token of each piece, pieces in order; at least one must not be empty."""
    lengths = np.array([p.size for p in pieces])
    # one sorted array of (piece, token) in the narrowest type, as a shard's memory is a few times its size
    keys = np.concatenate(pieces).astype(np.uint32 if len(pieces) * width < 1 << 32 else np.uint64)
    keys += np.repeat(np.arange(len(pieces), dtype=keys.dtype) * keys.dtype.type(width), lengths)
    keys.sort()
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    tf = np.diff(first, append=keys.size).astype(np.float32)
    keys = keys[first]
    piece = (keys // keys.dtype.type(width)).astype(np.int32)
    keys -= piece.astype(keys.dtype) * keys.dtype.type(width)
    return piece, keys.astype(np.uint16 if width <= 1 << 16 else np.uint32), tf


def term_weights(token: np.ndarray, tf: np.ndarray, lengths: np.ndarray, idf: np.ndarray, mean_length: float) -> np.ndarray:
    """BM25 weights; `lengths` are those of the terms' pieces."""
    norm = (K1 * (1 - B + B * lengths / max(mean_length, 1.0))).astype(np.float32)
    return idf.astype(np.float32)[token] * (tf * np.float32(K1 + 1)) / (tf + norm)


def sketches(pieces: list[np.ndarray], idf: np.ndarray, mean_length: float) -> np.ndarray:
    """The projected BM25 weights of pieces that aren't empty, a row of length 1 for each."""
    lengths = np.array([p.size for p in pieces])
    piece, token, tf = term_counts(pieces, idf.size)
    weight = term_weights(token, tf, lengths[piece], idf, mean_length)
    out = np.add.reduceat(_axes(idf.size)[token] * weight[:, None], np.searchsorted(piece, np.arange(len(pieces))), axis=0)
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), np.float32(1e-9))


def fit_tree(sketches: np.ndarray, apart: np.ndarray, sizes: np.ndarray, n: int, first: int = 0) -> int | tuple:
    """A shard's number, or (direction, cut, lower tree, upper tree); `sizes` are the tokens of each sampled piece."""
    if n == 1:
        return first
    low = n // 2
    direction = np.zeros(sketches.shape[1], dtype=np.float32)
    if len(sketches) > 1:
        around = sketches - sketches.mean(axis=0)
        direction = np.linalg.eigh(around.T @ around)[1][:, -1].astype(np.float32)
    value = sketches @ direction + APART * apart
    order = np.argsort(value, kind="stable")
    tokens = np.cumsum(sizes[order])
    cut = value[order[min(np.searchsorted(tokens, tokens[-1] * low / n), len(order) - 1)]] if len(order) else APART * low / n
    under = value < cut
    return direction, cut, fit_tree(sketches[under], apart[under], sizes[under], low, first), fit_tree(sketches[~under], apart[~under], sizes[~under], n - low, first + low)


def shards_of(tree: int | tuple, vectors: np.ndarray, apart: np.ndarray) -> np.ndarray:
    """The shard of each sketch."""
    out = np.zeros(len(vectors), dtype=np.int64)
    open_nodes = [(tree, np.arange(len(vectors)))]
    while open_nodes:
        node, which = open_nodes.pop()
        if isinstance(node, int):
            out[which] = node
        elif which.size:
            direction, cut, lower, upper = node
            # row by row, so that equal sketches have equal values in every batch
            under = (vectors[which] * direction).sum(axis=1) + APART * apart[which] < cut
            open_nodes += [(lower, which[under]), (upper, which[~under])]
    return out


class ShardIndex:
    """A BM25 inverted index over the pieces of one shard.

    Tokens of at least an eighth of the pieces have a row of weights, for which a block of queries is one matrix
    product; the others have a list of pieces.
    """

    def __init__(self, pieces: list[np.ndarray], idf: np.ndarray, mean_length: float, terms: int | None = None):
        self.n = len(pieces)
        lengths = np.array([p.size for p in pieces], dtype=np.int64)
        width = idf.size
        doc, token, tf = term_counts(pieces, width)
        weight = term_weights(token, tf, lengths[doc], idf, mean_length)
        del tf
        # query terms of each piece: all, or those of the largest weight
        bounds = np.searchsorted(doc, np.arange(self.n + 1, dtype=np.int32))
        self.query = [token[a:b] if terms is None else token[a + np.argsort(-weight[a:b], kind="stable")[:terms]] for a, b in itertools.pairwise(bounds)]
        df = np.bincount(token, minlength=width)
        often = np.flatnonzero(df * 8 >= self.n)
        self.row = np.full(width, -1, dtype=np.int32)
        self.row[often] = np.arange(often.size)
        in_row = self.row[token] >= 0
        self.rows = np.zeros((often.size, self.n), dtype=np.float32)
        self.rows[self.row[token[in_row]], doc[in_row]] = weight[in_row]
        doc, token, weight = doc[~in_row], token[~in_row], weight[~in_row]
        by_token = np.argsort(token, kind="stable")
        self.doc, self.weight = doc[by_token].astype(np.intp), weight[by_token].astype(np.float64)
        df[often] = 0
        self.at = np.concatenate([[0], np.cumsum(df)])
        self.pieces = np.arange(self.n)  # those that the index still holds
        self.ready: dict[int, np.ndarray] = {}  # what the rows give for queries that come soon

    def forget(self, unused: np.ndarray) -> None:
        """Leave out pieces that are used up; they are not scored from now on."""
        held = unused[self.pieces]
        stays = held[self.doc]
        self.at = np.concatenate([[0], np.cumsum(stays)])[self.at]
        self.doc, self.weight = (np.cumsum(held) - 1)[self.doc[stays]], self.weight[stays]
        self.rows, self.pieces = np.ascontiguousarray(self.rows[:, held]), self.pieces[held]
        self.ready = {seed: found[held] for seed, found in self.ready.items() if unused[seed]}

    def prepare(self, seeds: list[int]) -> None:
        """The rows' part of the scores of several queries at once."""
        asked = np.zeros((len(seeds), len(self.rows)), dtype=np.float32)
        for k, seed in enumerate(seeds):
            row = self.row[self.query[seed]]
            asked[k, row[row >= 0]] = 1
        self.ready = dict(zip(seeds, asked @ self.rows, strict=True))

    def scores(self, seed: int) -> np.ndarray:
        """The score of each piece in `pieces` for the seed's query terms."""
        if seed not in self.ready:
            self.prepare([seed])
        terms = self.query[seed].astype(np.int64)
        found = self.ready.pop(seed)
        starts, ends = self.at[terms], self.at[terms + 1]
        spans = [slice(a, b) for a, b in zip(starts.tolist(), ends.tolist(), strict=True) if a < b]
        if spans:
            found = found + np.bincount(np.concatenate([self.doc[s] for s in spans]), np.concatenate([self.weight[s] for s in spans]), found.size)
        return found


#: Queries whose part over frequent tokens is worked out together.
BLOCK = 32


def pack_pieces(pieces: list[np.ndarray], idf: np.ndarray, mean_length: float, window: int, neighbours: int, terms: int | None = None, alike: np.ndarray | None = None) -> list[list[tuple[int, int, int]]]:
    """Sequences of (piece, first token, tokens) that hold every token once; all but a few last are full.

    `neighbours` is the number that is ranked at once; the rest of the ranking follows where they don't fill a window.
    Pieces of one number in `alike` share a window only where nothing else is left.
    """
    index = ShardIndex(pieces, idf, mean_length, terms)
    size = np.array([p.size for p in pieces], dtype=np.int64)
    alike = np.arange(len(pieces)) if alike is None else alike
    several = np.bincount(alike)[alike] > 1
    taken = np.zeros(len(pieces), dtype=np.int64)  # tokens of each piece already placed
    unused = size > 0
    order = np.argsort(-size, kind="stable")
    sequences: list[list[tuple[int, int, int]]] = []
    at, left = 0, int(size.sum())
    held = int(unused.sum())  # pieces in the index

    def place(sequence, piece, most):
        n = min(int(size[piece] - taken[piece]), most)
        sequence.append((int(piece), int(taken[piece]), n))
        taken[piece] += n
        unused[piece] = taken[piece] < size[piece]
        return n

    def fit(sequence, found, space, whole):
        for piece in found.tolist():
            if not space:
                break
            if not unused[piece] or whole and size[piece] - taken[piece] > space:
                continue
            if several[piece]:
                if alike[piece] in inside:
                    continue
                inside.add(alike[piece])
            space -= place(sequence, piece, space)
        return space

    while left >= window:
        while not unused[order[at]]:
            at += 1
        seed, sequence = int(order[at]), []
        inside = {alike[seed]}
        space = window - place(sequence, seed, window)
        if space:
            n_unused = int(np.count_nonzero(unused))
            if n_unused < 0.7 * held:
                index.forget(unused)
                held = n_unused
            if seed not in index.ready:
                ahead = order[at : at + 4 * BLOCK]
                index.prepare([seed, *ahead[unused[ahead]][: BLOCK - 1].tolist()])
            score = np.where(unused[index.pieces], index.scores(seed), -1.0)
            k, done = min(neighbours, score.size), 0
            near = np.argpartition(-score, k - 1)[:k]
            near = near[np.lexsort((near, -score[near]))]
            near = index.pieces[near[score[near] > 0]]
            while space and near.size:
                space = fit(sequence, near, space, True)
                space = fit(sequence, near, space, False)  # none of the nearest fits whole: cut
                if not space:
                    break
                if not done:  # the nearest are used up: the whole ranking, of which they are the first
                    ranking = np.flatnonzero(score > 0)
                    ranking = index.pieces[ranking[np.lexsort((ranking, -score[ranking]))]]
                    done = near.size
                near, done = ranking[done : done + neighbours], done + neighbours
            if space:  # no neighbour is left
                others = order[at:][unused[order[at:]]]
                space = fit(sequence, others, space, False)
                for piece in others.tolist() if space else ():  # nothing but copies of what the window holds
                    if space and unused[piece]:
                        space -= place(sequence, piece, space)
        sequences.append(sequence)
        left -= window
    rest = [p for p in order[at:] if unused[p]]
    while left:  # powers of two hold the last tokens without padding
        space, sequence = 1 << (left.bit_length() - 1), []
        left -= space
        while space:
            space -= place(sequence, rest[0], space)
            if not unused[rest[0]]:
                rest.pop(0)
        sequences.append(sequence)
    return sequences


def pack_documents(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", tokenizer: str | None = None, window: int = 1024, end_id: int = 0, shard_tokens: int = 3_000_000, neighbours: int = 64, terms: int | None = None) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    `window` is a power of two. A shard holds about `shard_tokens` tokens, so a task's memory doesn't grow
    with the corpus and the number of shards does. Documents are dealt to shards by the content of their
    last piece, which is all that shards match, and sequence ids are the shard's number times 2^32 plus the sequence's number there.
    """
    tokenizer = tokenizer or default_tokenizer()
    spark = docs.sparkSession
    n_ids = encoder(tokenizer).n_ids
    kind = "<u2" if n_ids <= 65536 else "<u4"
    encoded = stage(tokens(docs, doc_id, text, tokenizer, end_id), "pack-tokens")
    n_docs, n_all, n_rest = encoded.where("counts IS NULL").agg(F.count("*"), F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(F.col("n") % window), F.lit(0))).first()
    df = document_frequencies(encoded, n_ids)
    idf = np.log1p((n_docs - df + 0.5) / (df + 0.5))
    mean_length = n_all / max(n_docs, 1)
    n_shards = max(1, round(n_rest / shard_tokens))
    idf = idf.astype(np.float32)
    held = spark.sparkContext.broadcast(idf)  # as long as the vocabulary

    def apart_of(doc: int | None, raw: bytes) -> float:
        return zlib.crc32(raw, 0 if doc is None else doc & 0xFFFFFFFF) / (1 << 32)

    def sampled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 256):
                raws = part.column(1).to_pylist()
                ids = [np.frombuffer(raw, kind) for raw in raws]
                rest = [x[x.size - x.size % window :] for x in ids]
                apart = [apart_of(doc, raw) for doc, raw in zip(part.column(0).to_pylist(), raws, strict=True)]
                vectors = [v.tobytes() for v in sketches(rest, held.value, mean_length)]
                yield pa.RecordBatch.from_arrays([pa.array(vectors, pa.binary()), pa.array(apart, pa.float64()), pa.array([x.size for x in rest], pa.int64())], ["v", "a", "n"])

    tree: int | tuple = 0
    if n_shards > 1:
        share = min(FIT_PIECES * n_shards, MOST_FIT) / n_docs
        some = encoded.where(F.col("counts").isNull() & (F.col("n") % window > 0) & (F.pmod(F.xxhash64("doc_id", "ids"), F.lit(1_000_000)) < int(share * 1_000_000) + 1))
        fit = bounded(some.select("doc_id", "ids")).mapInArrow(trimmed(sampled), "v binary, a double, n long").orderBy("a", "v").toPandas()
        vectors = np.frombuffer(b"".join(fit["v"]), np.float32).reshape(-1, SKETCH)
        tree = fit_tree(vectors, fit["a"].to_numpy(np.float32), fit["n"].to_numpy(np.int64), n_shards)
    dealt = spark.sparkContext.broadcast(tree)  # a node a shard

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 256):
                out = {k: [] for k in ("shard", "doc_id", "start", "length", "ids_crc32", "doc_tokens", "ids")}
                docs, raws = part.column(0).to_pylist(), part.column(1).to_pylist()
                every = [np.frombuffer(raw, kind) for raw in raws]
                apart = [apart_of(doc, raw) for doc, raw in zip(docs, raws, strict=True)]
                rests = [k for k, ids in enumerate(every) if ids.size % window]
                shards = np.array([int(a * n_shards) for a in apart])  # without a piece to match, any one
                if n_shards > 1 and rests:
                    vectors = sketches([every[k][every[k].size - every[k].size % window :] for k in rests], held.value, mean_length)
                    shards[rests] = shards_of(dealt.value, vectors, np.array([apart[k] for k in rests], dtype=np.float32))
                for doc, ids, shard in zip(docs, every, shards.tolist(), strict=True):
                    for start in range(0, ids.size, window):
                        piece = ids[start : start + window]
                        full = piece.size == window
                        row = (shard, doc, start, piece.size, zlib.crc32(piece.astype("<u4").tobytes()) if full else None, ids.size, None if full else piece.tobytes())
                        for k, v in zip(out, row, strict=True):
                            out[k].append(v)
                types = (pa.int64(),) * 6 + (pa.binary(),)
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), types, strict=True)], list(out))

    pieces = bounded(encoded.where("counts IS NULL").select("doc_id", "ids")).mapInArrow(trimmed(cut), "shard long, doc_id long, start long, length long, ids_crc32 long, doc_tokens long, ids binary")

    def fill(shard: pa.Table) -> pa.Table:
        forget()
        rows = list(zip(*(shard[c].to_pylist() for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "ids")), strict=True))
        rows.sort(key=lambda r: (r[0] is not None, r[0] or 0, r[4], r[1], r[3] or 0, r[5] or b""))
        sequence_id = shard["shard"][0].as_py() << 32
        out = []
        for doc, start, length, crc, doc_tokens, raw in rows:
            if raw is None:
                out.append((doc, start, length, crc, doc_tokens, sequence_id, 0))
                sequence_id += 1
        own = [r for r in rows if r[5] is not None]
        ids = [np.frombuffer(r[5], kind) for r in own]
        known: dict[tuple, int] = {}  # rows that repeat, as passes of a mixture do
        alike = np.array([known.setdefault((r[0], r[5]), len(known)) for r in own])
        for sequence in pack_pieces(ids, held.value, mean_length, window, neighbours, terms, alike) if ids else []:
            offset = 0
            for piece, first, n in sequence:
                doc, start, _, _, doc_tokens, _ = own[piece]
                out.append((doc, start + first, n, zlib.crc32(ids[piece][first : first + n].astype("<u4").tobytes()), doc_tokens, sequence_id, offset))
                offset += n
            sequence_id += 1
        names = [c.split()[0] for c in PIECE.split(", ")]
        release()
        return pa.table([pa.array(v, pa.int64()) for v in zip(*out, strict=True)], names)

    return bounded(pieces).groupBy("shard").applyInArrow(fill, PIECE)


def op4_retrieval_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in sequences of at most 1024 tokens: one row a piece."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
