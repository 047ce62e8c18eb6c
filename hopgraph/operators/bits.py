"""Many traversals at once in bit lanes: a long holds a vertex's bit for each of 64 traversals.

A level is: frontier rows (v, lane, mask) meet the edges once for all their traversals; `bit_or` combines what
arrives at a vertex, in part before the shuffle; bits already visited are cleared; what is left is the next frontier
and is added to the visited bits.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopgraph.model import NO_LIMIT, PropertyGraph
from hopgraph.operators.partition import owner
from hopgraph.operators.traverse import MERGE_LEVELS, _edges, _sized
from hopgraph.session import stage

LANE = 64


def seed(queries: DataFrame) -> DataFrame:
    """(v, lane, mask) of the sources; traversal t has bit t mod 64 of lane t div 64."""
    bit = F.expr(f"shiftleft(1L, cast(tid % {LANE} as int))")
    return queries.groupBy("v", F.expr(f"cast(tid div {LANE} as int)").alias("lane")).agg(F.bit_or(bit).alias("mask"))


def arrivals(edges: DataFrame, frontier: DataFrame, n: int) -> DataFrame:
    """(v, lane, mask) along each edge of the frontier, not yet combined."""
    return edges.join(_sized(frontier.select(F.col("v").alias("src"), "lane", "mask"), n), "src").select(F.col("dst").alias("v"), "lane", "mask")


def fresh_bits(came: DataFrame, known: list[DataFrame]) -> DataFrame:
    """(v, lane, mask, seen) where bits arrive or are known: the bits that are new, and all of them. Arrivals and known bits
    meet in one shuffle, combined in part before it."""
    nothing = F.lit(0).cast("long")
    rows = came.select("v", "lane", "mask", nothing.alias("old"))
    for one in known:
        rows = rows.union(one.select("v", "lane", nothing, "mask"))
    met = rows.groupBy("v", "lane").agg(F.bit_or("mask").alias("came"), F.bit_or("old").alias("old"))
    return met.select("v", "lane", F.expr("came & ~old").alias("mask"), F.expr("came | old").alias("seen"))


def _merged(tables: list[DataFrame]) -> DataFrame:
    rows = tables[0].select("v", "lane", "mask")
    for one in tables[1:]:
        rows = rows.union(one.select("v", "lane", "mask"))
    return rows.groupBy("v", "lane").agg(F.bit_or("mask").alias("mask"))


def khop_bits(graph: PropertyGraph, queries: DataFrame, k: int = NO_LIMIT, direction: str = "out") -> DataFrame:
    """(v, lane, mask, depth): the bits that turned on at each level.

    Visited bits are those of all levels before; every few levels they are put into one table.
    """
    edges = _edges(graph, direction, None, None)
    level = stage(seed(queries).withColumn("depth", F.lit(0)), "bits")
    out, known, n, depth = level, [level], level.count(), 0
    while n and depth < k:
        depth += 1
        fresh = fresh_bits(arrivals(edges, level, n), known).where("mask <> 0")
        level = stage(fresh.select("v", "lane", "mask", F.lit(depth).alias("depth")), "bits")
        n = level.count()
        out = out.union(level)
        known.append(level)
        if len(known) > MERGE_LEVELS and n and depth < k:
            known = [stage(_merged(known), "bits")]
    return out


def emit_levels(bits: DataFrame) -> DataFrame:
    """(tid, v, depth) of every bit."""
    places = F.filter(F.sequence(F.lit(0), F.lit(LANE - 1)), lambda b: F.getbit("mask", b) == 1)
    rows = bits.select("v", "lane", "depth", F.explode(places).alias("bit"))
    return rows.select((F.col("lane").cast("long") * LANE + F.col("bit")).alias("tid"), "v", "depth")


def counts(bits: DataFrame, by: tuple[str, ...] = ("tid",)) -> DataFrame:
    """Answers per traversal (and depth), summed bit by bit without a row for each answer."""
    keep = [c for c in by if c != "tid"]
    sums = bits.groupBy("lane", *keep).agg(F.array(*(F.sum(F.getbit("mask", F.lit(b)).cast("long")) for b in range(LANE))).alias("sums"))
    rows = sums.select("lane", *keep, F.posexplode("sums").alias("bit", "n")).where("n > 0")
    return rows.select((F.col("lane").cast("long") * LANE + F.col("bit")).alias("tid"), *keep, "n")


def totals(bits: DataFrame) -> DataFrame:
    """(depth, n): all answers of each level."""
    return bits.groupBy("depth").agg(F.sum(F.bit_count("mask")).cast("long").alias("n"))


def lane_width(bits: int = 512, max_lanes: int = 8) -> int:
    """Traversals to a batch: the bits of a cache line, or as many lanes as are allowed."""
    return min(bits // LANE, max_lanes) * LANE


def khop_tiles(packed: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(v, lane, mask, depth) over packed tiles: a partition's tiles and the frontier rows of its vertices meet in one
    task, which walks the tiles' arrays and combines its outgoing bits before the shuffle.

    packed: (pid, src_lo, src_hi, csr) as `layout.pack` makes them.
    """
    bounds = packed.groupBy("pid").agg(F.min("src_lo").alias("lo"), F.max("src_hi").alias("hi"))  # a row a partition
    cuts = sorted((r.pid, r.lo, r.hi) for r in bounds.collect())

    def walk(tiles: pd.DataFrame, frontier: pd.DataFrame) -> pd.DataFrame:
        parts = []
        if len(frontier):
            for lane, rows in frontier.groupby("lane"):
                v, mask = rows["v"].to_numpy(np.int64), rows["mask"].to_numpy(np.int64).view(np.uint64)
                order = np.argsort(v)
                v, mask = v[order], mask[order]
                for lo, offsets, targets in zip(tiles["src_lo"], tiles["offsets"], tiles["targets"], strict=True):
                    offsets, targets = np.asarray(offsets), np.asarray(targets, dtype=np.int64)
                    a, b = np.searchsorted(v, [lo, lo + offsets.size - 1])
                    local = v[a:b] - lo
                    n = offsets[local + 1] - offsets[local]
                    if not n.sum():
                        continue
                    at = np.repeat(offsets[local] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                    hit = targets[at]
                    dst, back = np.unique(hit, return_inverse=True)
                    out = np.zeros(dst.size, dtype=np.uint64)
                    np.bitwise_or.at(out, back, np.repeat(mask[a:b], n))
                    parts.append(pd.DataFrame({"v": dst, "lane": np.int32(lane), "mask": out.view(np.int64)}))
        return pd.concat(parts) if parts else pd.DataFrame({"v": np.array([], np.int64), "lane": np.array([], np.int32), "mask": np.array([], np.int64)})

    arrays = packed.select("pid", "src_lo", "csr.offsets", "csr.targets")
    level = stage(seed(queries).withColumn("depth", F.lit(0)), "tiles")
    out, visited = level, level.drop("depth")
    for depth in range(1, k + 1):
        # the frontier goes to the partition that owns the vertex
        owned = level.select(owner(F.col("v"), cuts).alias("part"), "v", "lane", "mask")
        came = arrays.groupBy("pid").cogroup(owned.groupBy("part")).applyInPandas(walk, "v long, lane int, mask long")
        met = stage(fresh_bits(came, [visited]), "tiles")
        level = met.where("mask <> 0").select("v", "lane", "mask", F.lit(depth).alias("depth"))
        out = out.union(level)
        visited = met.select("v", "lane", F.col("seen").alias("mask"))
        if level.isEmpty():
            break
    return out
