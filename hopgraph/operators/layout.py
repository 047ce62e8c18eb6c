"""Edge-sets: a partition's edges tiled by source range and destination range, packed as CSR or CSC."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.model import PropertyGraph
from hopgraph.operators.ingest import running_sum
from hopgraph.operators.partition import collect_cuts, owner, range_cut
from hopgraph.session import new_path


def by_source(graph: PropertyGraph, buckets: int | None = None, key: str = "src") -> PropertyGraph:
    """The graph with its edges stored once, in buckets of a hash of their source (or of `key`) and sorted by it.

    A join with a frontier, or with ranks, then shuffles that side alone. The table lies in the shared folder, and its
    name is known to the session.
    """
    spark = graph.edges.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"hopgraph_edges_{uuid.uuid4().hex}"
    writer = graph.edges.repartition(n, key).write.bucketBy(n, key).sortBy(key)
    writer.format("parquet").option("path", new_path(spark, "edges")).saveAsTable(name)
    return PropertyGraph(spark.table(name), graph.vertices)


#: Bytes of a tile's edges in `grid`, at `choose_grid`'s 16 an edge.
TILE_BYTES = 4 << 20


def choose_grid(n_edges: int, p: int, bytes_budget: int = 64 << 20, bytes_per_edge: int = 16) -> tuple[int, int]:
    """(rows, columns) of a partition's grid, so that a tile of mean size fits the budget."""
    tiles = max(1, -(-n_edges * bytes_per_edge // (p * bytes_budget)))
    rows = max(1, int(tiles**0.5))
    return rows, -(-tiles // rows)


def grid(n_edges: int, p: int, rows: int = 2, columns: int = 4) -> tuple[int, int]:
    """A grid of `rows` by `columns` tiles to a partition, or a finer one where tiles would be too large for one task."""
    fine = choose_grid(n_edges, p, TILE_BYTES)
    return max(rows, fine[0]), max(columns, fine[1])


def tile(edges: DataFrame, degrees: DataFrame, p: int, rows: int, columns: int) -> DataFrame:
    """Edges with pid, trow, tcol: block rows share a partition's out-degrees evenly, block columns share all
    in-degrees. One pass over the degrees gives the cuts, one over the edges deals them; no edge is sorted."""
    cuts = collect_cuts(range_cut(degrees, p))
    bands = collect_cuts(range_cut(degrees, columns, "in"))
    # block rows within a partition: the degrees' running sum over all vertices, less what it is where the partition begins
    summed = running_sum(degrees, F.col("out_deg"), ["v"], "before").withColumn("pid", owner(F.col("v"), cuts))
    whole = F.broadcast(summed.groupBy("pid").agg(F.min("before").alias("start"), F.sum("out_deg").alias("total")))  # p rows
    row = F.least(F.lit(rows - 1), F.floor((F.col("before") - F.col("start")) * rows / F.greatest("total", F.lit(1)))).cast("int")
    tops = summed.join(whole, "pid").withColumn("trow", row).groupBy("pid", "trow").agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
    starts = sorted((r.lo, r.pid, r.trow) for r in tops.collect())  # p times `rows` of them
    numbered = [(k, lo, 0) for k, (lo, _, _) in enumerate(starts)]
    pids, trows = F.array(*(F.lit(s[1]) for s in starts)), F.array(*(F.lit(s[2]) for s in starts))
    placed = edges.withColumn("__k", owner(F.col("src"), numbered)).withColumn("pid", pids[F.col("__k")]).withColumn("trow", trows[F.col("__k")])
    return placed.withColumn("tcol", owner(F.col("dst"), bands)).drop("__k")


def tile_counts(tiled: DataFrame) -> DataFrame:
    """(pid, trow, tcol, n_edges) of tiles that hold an edge."""
    return tiled.groupBy("pid", "trow", "tcol").agg(F.count("*").alias("n_edges"))


def consolidate(tiles: DataFrame, axis: str = "h", min_edges: int = 1) -> DataFrame:
    """(pid, trow_lo, trow_hi, tcol_lo, tcol_hi, n_edges) of tiles merged with their neighbours.

    Along an axis the running sum of edges, divided by `min_edges`, numbers the merged tiles. `h` merges within a
    block row, `v` within a block column, `hv` first along rows and then what has one column span. Tiles are metadata,
    a few to a partition.
    """
    now = tiles.select("pid", *(F.col(c).alias(f"{c}_{e}") for c in ("trow", "tcol") for e in ("lo", "hi")), "n_edges") if "trow" in tiles.columns else tiles
    for way in axis:
        keys, along = (["pid", "trow_lo", "trow_hi"], "tcol_lo") if way == "h" else (["pid", "tcol_lo", "tcol_hi"], "trow_lo")
        over = Window.partitionBy(*keys).orderBy(along).rowsBetween(Window.unboundedPreceding, -1)
        group = F.floor(F.coalesce(F.sum("n_edges").over(over), F.lit(0)) / min_edges)
        merged = now.withColumn("__g", group).groupBy(*keys, "__g")
        spans = [F.min("trow_lo").alias("a"), F.max("trow_hi").alias("b"), F.min("tcol_lo").alias("c"), F.max("tcol_hi").alias("d"), F.sum("n_edges").alias("e")]
        now = merged.agg(*spans).select("pid", F.col("a").alias("trow_lo"), F.col("b").alias("trow_hi"), F.col("c").alias("tcol_lo"), F.col("d").alias("tcol_hi"), F.col("e").alias("n_edges"))
    return now


def pack(tiled: DataFrame, fmt: str = "csr", keys: tuple[str, ...] = ("pid", "trow", "tcol")) -> DataFrame:
    """One row a tile: its ranges, and offsets, targets and weights as arrays.

    CSR has an offset for each source from src_lo to src_hi, and one more, so a source is its place less src_lo; targets are
    ids of the whole graph, as they may lie in any range. CSC is the same for destinations. A tile is of a chosen size, so
    one task sorts it.
    """
    mine, other = ("src", "dst") if fmt == "csr" else ("dst", "src")

    def build(table: pa.Table) -> pa.Table:
        a, b = table[mine].to_numpy(), table[other].to_numpy()
        order = np.lexsort((b, a))
        a, b, w = a[order], b[order], table["w"].to_numpy()[order]
        offsets = np.searchsorted(a, np.arange(a[0], a[-1] + 2))
        spans = {f"{mine}_lo": a[0], f"{mine}_hi": a[-1], f"{other}_lo": b.min(), f"{other}_hi": b.max()}
        row = {k: pa.array([table[k][0].as_py()], pa.int32()) for k in keys}
        row |= {k: pa.array([int(spans[k])], pa.int64()) for k in ("src_lo", "src_hi", "dst_lo", "dst_hi")}
        row["n_edges"] = pa.array([a.size], pa.int64())
        row |= {k: pa.array([v], pa.list_(t)) for k, v, t in (("offsets", offsets, pa.int32()), ("targets", b, pa.int64()), ("weights", w, pa.float64()))}
        return pa.table(row)

    schema = ", ".join(f"{k} int" for k in keys) + ", src_lo long, src_hi long, dst_lo long, dst_hi long, n_edges long, offsets array<int>, targets array<long>, weights array<double>"
    rows = tiled.select(*(F.col(k).cast("int").alias(k) for k in keys), "src", "dst", "w").groupBy(*keys).applyInArrow(build, schema)
    return rows.select(*keys, "src_lo", "src_hi", "dst_lo", "dst_hi", "n_edges", F.struct("offsets", "targets", "weights").alias(fmt))


#: Edges of a tile that `unpack` writes to one Arrow batch.
UNPACKED_ROWS = 1 << 16


def unpack(packed: DataFrame, fmt: str = "csr") -> DataFrame:
    """The edges (src, dst, w) of packed tiles. A tile's arrays are read once and leave as columns, some rows at a time, so
    the work is linear in a tile's edges."""
    mine, other = ("src", "dst") if fmt == "csr" else ("dst", "src")

    def spread(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                lo, (offsets, targets, weights) = batch["lo"][k].as_py(), (batch[c][k].values for c in ("o", "t", "w"))
                offsets = offsets.to_numpy()
                ids = np.repeat(np.arange(lo, lo + offsets.size - 1), np.diff(offsets))
                for at in range(0, len(targets), UNPACKED_ROWS):
                    part = {mine: pa.array(ids[at : at + UNPACKED_ROWS], pa.int64()), other: targets.slice(at, UNPACKED_ROWS), "w": weights.slice(at, UNPACKED_ROWS)}
                    yield pa.RecordBatch.from_pydict({c: part[c] for c in ("src", "dst", "w")})

    spans = packed.select(F.col(f"{mine}_lo").alias("lo"), F.col(f"{fmt}.offsets").alias("o"), F.col(f"{fmt}.targets").alias("t"), F.col(f"{fmt}.weights").alias("w"))
    return spans.mapInArrow(spread, "src long, dst long, w double")


def local_rows(edges: DataFrame, degrees: DataFrame, p: int, fmt: str = "csr") -> DataFrame:
    """(pid, local_v, offset, local_other): the packed form row by row, by prefix sums alone.

    CSR rows belong to the source's range and count from its first id; `offset` is where the vertex's run begins. The
    other end is kept as a global id less the same first id, negative or beyond for remote ones.
    """
    side, mine, other = ("out", "src", "dst") if fmt == "csr" else ("in", "dst", "src")
    cuts = collect_cuts(range_cut(degrees, p, side))
    firsts = F.array(*(F.lit(lo) for _, lo, _ in cuts))
    numbers = [(k, lo, hi) for k, (_, lo, hi) in enumerate(cuts)]
    pids = F.array(*(F.lit(pid) for pid, _, _ in cuts))
    k = owner(F.col(mine), numbers)
    rows = edges.select(pids[k].alias("pid"), (F.col(mine) - firsts[k]).alias("local_v"), (F.col(other) - firsts[k]).alias("local_other"))
    sizes = running_sum(rows.groupBy("pid", "local_v").agg(F.count("*").alias("n")), F.col("n"), ["pid", "local_v"], "before")
    starts = F.broadcast(sizes.groupBy("pid").agg(F.min("before").alias("start")))  # p rows
    offsets = sizes.join(starts, "pid").select("pid", "local_v", (F.col("before") - F.col("start")).alias("offset"))
    return rows.join(offsets, ["pid", "local_v"]).select("pid", "local_v", "offset", "local_other")


def write(packed: DataFrame, path: str) -> None:
    """Store tiles by partition, ordered so that row groups cover narrow ranges."""
    packed.repartition("pid").sortWithinPartitions("pid", "src_lo", "dst_lo").write.partitionBy("pid").parquet(path)


def read(spark: SparkSession, path: str, pids: list[int] | None = None) -> DataFrame:
    """Stored tiles, or those of some partitions alone, which prunes the files."""
    tiles = spark.read.parquet(path)
    return tiles if pids is None else tiles.where(F.col("pid").isin(pids))
