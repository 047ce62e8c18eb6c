"""Partition-centric programs: a range of vertices with its out-edges is one unit, which works on until it has
nothing to do, and exchanges messages with the owners of remote vertices between supersteps.

A superstep is one cogrouped stage: a partition's edges on one side; its state and inbox, tagged, on the other. The
outbox is combined per (traversal, vertex) by minimum before its shuffle. Spark has no messages inside a stage, so
"asynchronous" means that a partition runs many hops between exchanges and that a smaller depth, when it arrives,
reopens a vertex. Depths only fall, so a run ends; results equal the level-by-level ones.
"""

from __future__ import annotations

from abc import ABC, abstractmethod
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopgraph.model import PropertyGraph
from hopgraph.operators.ingest import degrees
from hopgraph.operators.partition import collect_cuts, owner, range_cut
from hopgraph.session import discard, stage

@dataclass
class Unit:
    """What a program sees of its partition in one superstep."""

    src: np.ndarray  # out-edges, by source
    dst: np.ndarray
    lo: int
    hi: int
    superstep: int
    outbox: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)
    idle: bool = False

    def __post_init__(self):
        order = np.argsort(self.src, kind="stable")
        self.src, self.dst = self.src[order], self.dst[order]
        self.offsets = np.searchsorted(self.src, np.arange(self.lo, self.hi + 2))

    def owns(self, v: np.ndarray) -> np.ndarray:
        return (v >= self.lo) & (v <= self.hi)

    def owned(self) -> np.ndarray:
        return np.arange(self.lo, self.hi + 1)

    def remote_neighbors(self) -> np.ndarray:
        far = np.unique(self.dst)
        return far[~self.owns(far)]

    def is_remote_neighbor(self, v: np.ndarray) -> np.ndarray:
        return np.isin(v, self.remote_neighbors())

    def known(self) -> np.ndarray:
        return np.concatenate([self.owned(), self.remote_neighbors()])

    def contains(self, v: np.ndarray) -> np.ndarray:
        return self.owns(v) | self.is_remote_neighbor(v)

    def emit(self, tid: np.ndarray, v: np.ndarray, value: np.ndarray) -> None:
        """Send values to vertices by their ids; their owners find them in the next inbox."""
        self.outbox.append((tid, v, value))

    def done(self) -> None:
        """Nothing more to do unless a message comes; a unit that doesn't say so is called again in the next superstep."""
        self.idle = True

    def out_edges(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indices into `v` and the targets of its out-edges."""
        a = self.offsets[v - self.lo]
        n = self.offsets[v - self.lo + 1] - a
        at = np.repeat(a - (np.cumsum(n) - n), n) + np.arange(n.sum())
        return np.repeat(np.arange(v.size), n), self.dst[at]


class PartitionProgram(ABC):
    """One method, called for each partition and superstep with its state and inbox, both (tid, v, value)."""

    @abstractmethod
    def step(self, unit: Unit, state: pd.DataFrame, inbox: pd.DataFrame) -> pd.DataFrame:
        """The rows of state that changed."""


class TraversalProgram(PartitionProgram):
    """Depths up to `k`. With `sync` a partition advances one hop a superstep, else until it runs dry.

    `first_touch` never corrects a depth: the shortcut that loses answers, kept to show it.
    """

    def __init__(self, k: int, sync: bool = False, first_touch: bool = False):
        self.k, self.sync, self.first_touch = k, sync, first_touch

    def _lower(self, known: tuple[np.ndarray, np.ndarray], cells: np.ndarray, depth: np.ndarray) -> tuple[tuple[np.ndarray, np.ndarray], np.ndarray]:
        """The known cells and depths, both sorted by cell, with smaller depths put in; and the cells that changed."""
        order = np.lexsort((depth, cells))
        cells, depth = cells[order], depth[order]
        first = np.concatenate([[True], cells[1:] != cells[:-1]]) if cells.size else np.empty(0, dtype=bool)
        cells, depth = cells[first], depth[first]
        held, best = known
        at = np.searchsorted(held, cells)
        found = np.zeros(cells.size, dtype=bool)
        inside = at < held.size
        found[inside] = held[at[inside]] == cells[inside]
        better = np.zeros(cells.size, dtype=bool)
        if not self.first_touch:
            better[found] = depth[found] < best[at[found]]
        best[at[better]] = depth[better]
        fresh = ~found
        if fresh.any():
            held, best = np.insert(held, at[fresh], cells[fresh]), np.insert(best, at[fresh], depth[fresh])
        return (held, best), cells[better | fresh]

    def step(self, unit: Unit, state: pd.DataFrame, inbox: pd.DataFrame) -> pd.DataFrame:
        # a cell is a traversal and a vertex; only cells that were reached are held
        width = unit.hi - unit.lo + 1
        tids = np.unique(np.concatenate([state["tid"], inbox["tid"]]).astype(np.int64))
        cell = lambda rows: np.searchsorted(tids, rows["tid"]) * width + rows["v"].to_numpy(np.int64) - unit.lo
        known = cell(state)
        order = np.argsort(known)
        known = known[order], state["value"].to_numpy(np.int64)[order]
        known, changed = self._lower(known, cell(inbox), inbox["value"].to_numpy(np.int64))
        touched = [changed]
        first = int(inbox["value"].min()) if len(inbox) else self.k
        for depth in range(first, self.k):
            mine = np.unique(np.concatenate(touched))
            reached = known[1][np.searchsorted(known[0], mine)]
            if not (reached >= depth).any():
                break
            mine = mine[reached == depth]
            which, target = unit.out_edges(mine % width + unit.lo)
            row = (mine // width)[which]
            near = unit.owns(target) & (not self.sync)
            unit.emit(tids[row[~near]], target[~near], np.full(int((~near).sum()), depth + 1))
            known, changed = self._lower(known, row[near] * width + target[near] - unit.lo, np.full(int(near.sum()), depth + 1))
            touched.append(changed)
        unit.done()
        cells = np.unique(np.concatenate(touched))
        return pd.DataFrame({"tid": tids[cells // width], "v": cells % width + unit.lo, "value": known[1][np.searchsorted(known[0], cells)]})


@dataclass
class Run:
    """A finished run: its state, and what each superstep cost."""

    state: DataFrame
    supersteps: int
    messages: list[int]
    changed: list[int]


def run_program(graph: PropertyGraph, seeds: DataFrame, program: PartitionProgram, p: int, max_supersteps: int = 1000, balance_on: str = "out") -> Run:
    """Run until no partition has a message and all are done. seeds: (tid, v, value), the first inbox."""
    edges = graph.edges.select("src", "dst")
    found = degrees(edges)
    cuts = collect_cuts(range_cut(found, p, balance_on))
    # vertices that no range names, sources of no edge at all, fall to the nearest range
    ends = seeds.agg(F.min("v"), F.max("v")).first()
    if not cuts:
        return Run(seeds, 0, [], [])
    bounds = {pid: (lo, hi) for pid, lo, hi in cuts}
    first, last = cuts[0][0], cuts[-1][0]
    bounds[first] = (min(bounds[first][0], ends[0]), bounds[first][1])
    bounds[last] = (bounds[last][0], max(bounds[last][1], ends[1]))
    for (pid, lo, _), (_, nxt, _) in zip(cuts, cuts[1:]):  # noqa: B905
        bounds[pid] = (bounds[pid][0] if pid == first else lo, nxt - 1)
    shards = stage(edges.withColumn("pid", owner(F.col("src"), cuts)), "shards")
    tagged = lambda rows, kind: rows.select(owner(F.col("v"), cuts).alias("pid"), F.lit(kind).alias("kind"), "tid", "v", F.col("value").cast("long").alias("value"))
    state = None
    inbox = stage(tagged(seeds, 1), "inbox")
    messages, changed, supersteps, n = [], [], 0, inbox.count()
    while n and supersteps < max_supersteps:
        supersteps += 1
        messages.append(n)
        rows = inbox if state is None else state.union(inbox)

        number = supersteps

        def work(key: tuple, own: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
            told = rows[rows["kind"] == 1]
            if not len(rows[rows["kind"] > 0]):  # neither a message nor work of its own that isn't done
                return pd.DataFrame({"kind": [], "tid": [], "v": [], "value": []}).astype("int64")
            lo, hi = bounds[int(key[0])]
            unit = Unit(own["src"].to_numpy(np.int64), own["dst"].to_numpy(np.int64), lo, hi, number)
            after = program.step(unit, rows[rows["kind"] == 0], told).assign(kind=0)
            sent = [pd.DataFrame({"kind": 1, "tid": t, "v": v, "value": x}) for t, v, x in unit.outbox]
            more = [] if unit.idle else [pd.DataFrame({"kind": [2], "tid": [-1], "v": [lo], "value": [0]})]
            out = pd.concat([after, *sent, *more])[["kind", "tid", "v", "value"]]
            return out.groupby(["kind", "tid", "v"], as_index=False)["value"].min()

        result = stage(shards.groupBy("pid").cogroup(rows.groupBy("pid")).applyInPandas(work, "kind long, tid long, v long, value long"), "superstep")
        fresh = result.where("kind = 0")
        changed.append(fresh.count())
        combined = result.where("kind = 1").groupBy("tid", "v").agg(F.min("value").alias("value"))
        held = tagged(fresh, 0) if state is None else state.union(tagged(fresh, 0))
        merged = held.groupBy("pid", "kind", "tid", "v").agg(F.min("value").alias("value"))
        after = stage(merged, "state")
        # a message that doesn't beat what its owner knows is not sent
        useful = combined.join(after.select("tid", "v", F.col("value").alias("known")), ["tid", "v"], "left").where("known IS NULL OR value < known")
        discard(shards.sparkSession, inbox)
        # partitions that didn't say they are done are called again, with or without a message
        inbox = stage(tagged(useful, 1).union(tagged(result.where("kind = 2"), 2)), "inbox")
        n, state = inbox.count(), after
    return Run(state.select("tid", "v", F.col("value").cast("int").alias("depth")) if state is not None else seeds, supersteps, messages, changed)


def khop_partitioned(graph: PropertyGraph, queries: DataFrame, k: int, p: int = 3, update: str = "async", first_touch: bool = False, balance_on: str = "out") -> Run:
    """Depths (tid, v, depth) by partition programs; update is 'async' or 'sync'."""
    return run_program(graph, queries.select("tid", "v", F.lit(0).cast("long").alias("value")), TraversalProgram(k, update == "sync", first_touch), p, balance_on=balance_on)


def pull_boundary(values: DataFrame, boundary: DataFrame) -> DataFrame:
    """(pid, v, value): values of remote vertices for each partition that reads them."""
    return boundary.join(values, "v")


def push_boundary(messages: DataFrame, cuts: list[tuple[int, int, int]], combine: Callable = F.min) -> DataFrame:
    """(pid, v, value): messages (v, value) combined and addressed to their owners."""
    return messages.groupBy("v").agg(combine("value").alias("value")).withColumn("pid", owner(F.col("v"), cuts))


def edge_map(packed: DataFrame, fn: Callable[[np.ndarray, np.ndarray, np.ndarray], pd.DataFrame], schema: str) -> DataFrame:
    """Apply `fn(src, dst, w)` to the edges of each packed tile, tiles side by side."""

    def run(batches):
        for batch in batches:
            for lo, o, t, w in zip(batch["src_lo"], batch["offsets"], batch["targets"], batch["weights"], strict=True):
                yield fn(lo + np.repeat(np.arange(len(o) - 1), np.diff(o)), np.asarray(t), np.asarray(w))

    return packed.select("src_lo", "csr.offsets", "csr.targets", "csr.weights").mapInPandas(run, schema)
