"""Near duplicates by one-permutation MinHash with optimal densification, banded buckets and star edges.

A document's set holds the hashes of its distinct windows of five words (fewer words: the whole sequence as
one; no word: empty, linked with nothing). One pass hashes each shingle once: its top bits name a bin, its
value is kept if least there, and an empty bin borrows from the first filled bin in an order of its own.
Bands of bins are bucket keys. Equal sets are one class before any bucket is formed.

Within a bucket only stars are candidates: members against hubs, never all pairs. Links are confirmed on
full sets. A bucket is settled once its members lie in one component; the others get more hubs each round
(4, 32, 256, ...), until every two members are in one component, ruled out or compared. So no link between
members of a bucket is lost, and the work grows with what is not settled.

What rules a pair out is exact. A shingle that no other unsettled set holds cannot be shared, so a set's shared
shingles, counted in 16 parts of the hash range, bound every intersection: no more than the sum of the parts'
lesser counts. In a large group of near copies that have drifted apart, few pairs outlive this bound.

With 32 bands of 6 bins, two sets of similarity 0.85 share no bucket with a probability of 4e-6 to 2e-5 on average
(simulated for unions of 20 to 2,000 shingles; independent bins would give 3e-7, but the bins of one permutation share
their placement). 40 bands of 6 give 2e-7 to 7e-7 for a quarter more bucket rows.

Defined cases: a null text has no word; a null id never is a component's id unless all its members have
none; rows that repeat are members of one class; a text of any length gives one whole set, which must fit a task's
memory; ties go to the least id; an empty table gives no row; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.llm.batches import bounded, trimmed
from hopgraph.llm import wordhash
from hopgraph.operators.components import star_components
from hopgraph.session import discard, drop_tables, recording, stage

#: Rows up to which the candidates' ids are sent to every executor; beyond, both sides are shuffled.
BROADCAST_ROWS = 2_000_000
#: Parts of the hash range in which shared shingles are counted.
PARTS = 16


def shingle_sets(texts: list[bytes], size: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    hashes, counts = wordhash.words(texts, lower=True)
    ends = np.cumsum(counts)
    shingles = wordhash.windows(hashes, size)
    out = []
    for n, end in zip(counts.tolist(), ends.tolist(), strict=True):
        if n >= size:
            out.append(np.unique(shingles[end - n : end - size + 1]))
        elif n:
            out.append(wordhash.windows(hashes[end - n : end], n))
        else:
            out.append(np.empty(0, dtype=np.uint64))
    return out


class Signer:
    """Band hashes of shingle sets."""

    def __init__(self, bands: int, rows: int):
        self.bands, self.rows, self.k = bands, rows, bands * rows
        # order[i]: the bins in the order in which empty bin i asks them; rank: its inverse
        i = np.arange(self.k, dtype=np.uint64)
        keys = wordhash.mix(i[:, None] * np.uint64(self.k) + i[None, :] + np.uint64(1))
        self.order = np.argsort(keys, axis=1).astype(np.int32)
        self.rank = np.argsort(self.order, axis=1).astype(np.int32)
        self.factors = wordhash.mix(np.arange(self.k, dtype=np.uint64) + np.uint64(77)) | np.uint64(1)

    def __call__(self, shingles: np.ndarray) -> np.ndarray:
        """One 64-bit bucket key for each band; the set must not be empty."""
        bins = ((shingles >> np.uint64(32)) * np.uint64(self.k)) >> np.uint64(32)  # ascending, as the set is
        first = np.flatnonzero(np.concatenate([[True], bins[1:] != bins[:-1]]))
        filled = bins[first].astype(np.int64)
        value = np.zeros(self.k, dtype=np.uint64)
        value[filled] = shingles[first]
        if filled.size < self.k:
            has = np.zeros(self.k, dtype=bool)
            has[filled] = True
            empty = np.flatnonzero(~has)
            if filled.size <= 24:
                value[empty] = value[filled[np.argmin(self.rank[empty][:, filled], axis=1)]]
            else:
                step, left, source = 0, empty, value.copy()
                while left.size:
                    ask = self.order[left, step]
                    found = has[ask]
                    value[left[found]] = source[ask[found]]
                    left, step = left[~found], step + 1
        # a bin's own factor makes the sum over a band depend on places
        return wordhash.mix((wordhash.mix(value) * self.factors).reshape(self.bands, self.rows).sum(axis=1, dtype=np.uint64) + np.arange(self.bands, dtype=np.uint64))


def _set_key(shingles: np.ndarray) -> bytes:
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()


def signatures(docs: DataFrame, doc_id: str, text: str, shingle: int, bands: int, rows: int) -> DataFrame:
    """row, doc_id, text_hash, n_shingles, set_key, bands of every document; `row` numbers the rows of one run."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        sign, row = Signer(bands, rows), TaskContext.get().partitionId() << 36
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                sets = shingle_sets([(t or "").encode() for t in batch.column(1).to_pylist()], shingle)
                keys = [sign(s).view(np.int64) if s.size else None for s in sets]
                out = [pa.array(np.arange(row, row + len(sets))), batch.column(0), batch.column(2), pa.array([s.size for s in sets], pa.int64()), pa.array([_set_key(s) for s in sets], pa.binary()), pa.array(keys, pa.list_(pa.int64()))]
                row += len(sets)
                yield pa.RecordBatch.from_arrays(out, ["row", "doc_id", "text_hash", "n_shingles", "set_key", "bands"])

    chosen = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("text_hash"))
    return bounded(chosen).mapInArrow(trimmed(run), "row long, doc_id long, text_hash long, n_shingles long, set_key binary, bands array<long>")


def _candidate_sets(docs: DataFrame, doc_id: str, text: str, shingle: int, nodes: DataFrame) -> DataFrame:
    """(node, shingles) of the classes in `nodes` (node, doc_id, set_key), from their texts read again."""
    n = nodes.count()
    wanted = nodes.select(F.col("doc_id").alias("want")).distinct()
    wanted = F.broadcast(wanted) if n <= BROADCAST_ROWS else wanted
    chosen = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    some = chosen.join(wanted, chosen.doc_id.eqNullSafe(F.col("want")), "left_semi").select("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                sets = shingle_sets([(t or "").encode() for t in whole.column(0).slice(at, 256).to_pylist()], shingle)
                yield pa.RecordBatch.from_arrays([pa.array([_set_key(s) for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], ["set_key", "shingles"])

    found = bounded(some).mapInArrow(trimmed(run), "set_key binary, shingles binary")
    return found.join(nodes.select("node", "set_key"), "set_key").dropDuplicates(["node"]).select("node", "shingles")


def _compare(edges: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b, linked) for each edge, by the whole sets: 100 * intersection >= percent * union."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            linked = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = np.concatenate([x, y])
                both.sort()
                shared = int(np.count_nonzero(both[1:] == both[:-1]))
                linked.append(100 * shared >= percent * (both.size - shared))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(linked)], ["a", "b", "linked"])

    left = edges.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("x")), "a")
    both = left.join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("y")), "b")
    return bounded(both.select("a", "b", "x", "y")).mapInArrow(trimmed(run), "a long, b long, linked boolean")


def _shared_profiles(sets: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, s0 ... s15): how many shingles of a set another set in `nodes` holds too, by parts of the hash range."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for node, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                shingles = np.frombuffer(raw, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(shingles.size, node)), pa.array(shingles)], ["node", "shingle"])

    # dealt by shingle once, for what several sets hold and for the join with it, which read the same columns for that
    held = bounded(sets.join(nodes, "node", "left_semi")).mapInArrow(trimmed(run), "node long, shingle long").repartition("shingle")
    several = held.groupBy("shingle").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high").select("shingle")
    part = F.shiftrightunsigned("shingle", 60)
    return held.join(several, "shingle").groupBy("node").agg(*(F.count(F.when(part == k, 1)).alias(f"s{k}") for k in range(PARTS)))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 5, percent: int = 85, bands: int = 32, rows: int = 6) -> DataFrame:
    """One row a document: doc_id, n_shingles, component_id (the least id reachable over links), kept, and
    text_hash, by which rows of one id are told apart. The result is stored, all tables on the way to it are deleted."""
    spark = docs.sparkSession
    with recording() as made:
        found = stage(_near_duplicates(spark, docs, doc_id, text, shingle, percent, bands, rows), "dup-found")
    drop_tables(spark, made[:-1])
    return found


def _near_duplicates(spark: SparkSession, docs: DataFrame, doc_id: str, text: str, shingle: int, percent: int, bands: int, rows: int) -> DataFrame:
    signed = stage(signatures(docs, doc_id, text, shingle, bands, rows), "dup-signed")
    full = signed.where("n_shingles > 0")
    classes = stage(full.groupBy("set_key").agg(F.min("row").alias("node"), F.min("doc_id").alias("least")), "dup-classes")
    reps = full.join(classes, full.row == classes.node, "left_semi")

    keyed = reps.select(F.col("row").alias("node"), F.col("n_shingles").alias("n"), F.explode("bands").alias("bucket"))
    hubs = keyed.groupBy("bucket").agg(F.min(F.struct("node", "n")).alias("hub"), F.count("*").alias("members")).where("members > 1")
    member = stage(keyed.join(hubs.select("bucket", "hub"), "bucket"), "dup-buckets")
    ids = signed.select(F.col("row").alias("node"), "doc_id", "set_key")
    nodes = stage(ids.join(member.select("node").distinct(), "node"), "dup-nodes")
    sets = stage(_candidate_sets(docs, doc_id, text, shingle, nodes), "dup-sets")

    alike = F.least("n", "hub_n") * 100 >= F.greatest("n", "hub_n") * percent
    stars = member.select("node", "n", F.col("hub.node").alias("hub"), F.col("hub.n").alias("hub_n")).where("hub < node").where(alike)
    first = stars.groupBy("node").agg(F.min("hub").alias("hub")).select(F.col("node").alias("a"), F.col("hub").alias("b"))
    tested = stage(_compare(first, sets, percent), "dup-tested")
    member = member.drop("hub")
    labels = stage(star_components(tested.where("linked")), "dup-labels")
    profiles, hubs_each = None, 4
    parts = [f"s{k}" for k in range(PARTS)]
    reach = lambda most, n: most * (100 + percent) >= n * percent  # noqa: E731  whether so large an intersection would link
    while True:
        named = member.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        open_buckets = named.groupBy("bucket").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.min("n").alias("least_n")).where("low < high").select("bucket", "least_n")
        unsettled = stage(named.join(open_buckets, "bucket"), "dup-open")
        if unsettled.isEmpty():
            break
        if profiles is None:
            profiles = stage(_shared_profiles(sets, unsettled.select("node").distinct()), "dup-profiles")
            # a set whose shared shingles reach no partner of the least fitting size has no link there
            smallest = F.greatest("least_n", F.ceil(F.col("n") * percent / 100))
            able = reach(sum(map(F.col, parts)), F.col("n") + smallest)
            member = stage(unsettled.join(profiles, "node").where(able).drop("label", "least_n"), "dup-able")
            discard(spark, unsettled)
            continue
        group = unsettled.groupBy("bucket", "label").agg(F.count("*").alias("size"))
        ranked = unsettled.join(group, ["bucket", "label"]).withColumn("place", F.row_number().over(Window.partitionBy("bucket").orderBy("size", F.xxhash64("bucket", "node"))))
        chosen = ranked.where(F.col("place") <= hubs_each).select("bucket", F.col("node").alias("hub"), F.col("n").alias("hub_n"), F.col("label").alias("hub_label"), *(F.col(c).alias(f"hub_{c}") for c in parts))
        chosen = stage(chosen, "dup-hubs")
        common = sum((F.least(F.col(c), F.col(f"hub_{c}")) for c in parts), F.lit(0))
        star = unsettled.join(chosen, "bucket").where((F.col("label") != F.col("hub_label")) & alike & reach(common, F.col("n") + F.col("hub_n")))
        edges = star.select(F.greatest("node", "hub").alias("a"), F.least("node", "hub").alias("b")).distinct()
        edges = edges.join(tested, ["a", "b"], "left_anti")
        more = stage(_compare(edges, sets, percent), "dup-tested")
        links = more.where("linked")
        if not links.isEmpty():
            name = labels.select(F.col("node"), F.col("label"))
            ends = links.join(name.toDF("a", "la"), "a", "left").join(name.toDF("b", "lb"), "b", "left").select(F.coalesce("la", "a").alias("a"), F.coalesce("lb", "b").alias("b"))
            merged = star_components(ends).toDF("old", "new")
            # a label that no link reaches stays; a node that had none may be an end itself
            known = labels.join(merged, labels.label == merged.old, "left").select("node", F.coalesce("new", "label").alias("label"))
            fresh = merged.select(F.col("old").alias("node"), F.col("new").alias("label")).join(labels, "node", "left_anti")
            labels = stage(known.union(fresh), "dup-labels")
        tested = tested.union(more)
        rest = unsettled.join(chosen.select("bucket", F.col("hub").alias("node")), ["bucket", "node"], "left_anti")
        member = stage(rest.select("bucket", "node", "n", *parts), "dup-rest")
        discard(spark, unsettled, chosen)
        hubs_each *= 8
    named = classes.join(labels, "node", "left").select("set_key", "least", F.coalesce("label", "node").alias("label"))
    least = named.groupBy("label").agg(F.min("least").alias("component_id"))
    of = named.join(least, "label").select("set_key", "component_id")
    out = signed.select("doc_id", "text_hash", "n_shingles", "set_key").join(of, "set_key", "left")
    component = F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), "text_hash").withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def op5_minhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near duplicates among all documents, similarity 0.85 on five-word shingles."""
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def drop_near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **settings: int) -> DataFrame:
    """`docs` without the documents that aren't the first of their group; rows that repeat one id and text stay
    or go together."""
    found = near_duplicates(docs, doc_id, text, **settings)
    gone = stage(found.where("not kept").select(F.col("doc_id").alias("__id"), F.col("text_hash").alias("__hash")).distinct(), "dup-gone")
    discard(docs.sparkSession, found)
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_ROWS else gone
    plain = docs.select(*(docs[c].alias(str(i)) for i, c in enumerate(docs.columns)), docs[doc_id].alias("i"), F.xxhash64(docs[text]).alias("h"))
    left = plain.join(gone, F.col("i").eqNullSafe(F.col("__id")) & (F.col("h") == F.col("__hash")), "left_anti")
    return left.select(*(F.col(str(i)).alias(c) for i, c in enumerate(docs.columns)))


OP5_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, sh FROM (
    SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN CAST([] AS VARCHAR[])
      WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
      ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS sh FROM w)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT i.a, i.b FROM i JOIN n x ON x.doc_id = i.a JOIN n y ON y.doc_id = i.b WHERE 100 * i.k >= 85 * (x.n + y.n - i.k)),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN c ON c.a = d.doc_id
"""
