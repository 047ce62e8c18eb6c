"""Many traversals over a graph small enough for each task to hold its edges: no shuffle between levels.

The edges go to each worker once, as arrays sorted by destination; traversals are dealt to tasks, which run theirs to
the end. For sparse graphs with many sources, where levels of the whole job are far larger than the edges. The bound is
on edges, which are counted first; `hold` gives None beyond it, and callers go on with the engine's levels.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopgraph.model import NO_LIMIT, PropertyGraph

#: Edges up to which a graph is held by each task: 16 bytes an edge.
HELD_EDGES = 4_000_000
#: Bytes of the masks of all vertices at one level, of which a search has three tables, and longs of a vertex's mask at
#: most: they bound how many traversals of a task run at once.
LEVEL_BYTES, MOST_WORDS = 96 << 20, 32
#: Vertices of a block, and how many of them, at least, have an edge pulled at once.
BLOCK_ROWS, FEW_ROWS = 2048, 4
#: Traversals that a task runs, more or less, and rows of an Arrow batch of results.
TASK_TRAVERSALS, BATCH_ROWS = 1024, 1 << 16
#: Hops by which a vertex hangs on the one searched for it, and searches that a kind of these must spare.
MOST_LED, LEAST_SPARED = 4, 256


@dataclass(frozen=True)
class Held:
    """ids in ascending order; edges as places in them, sorted by destination, then source; weights or None."""

    ids: np.ndarray
    src: np.ndarray
    dst: np.ndarray
    w: np.ndarray | None

    def places(self, v: np.ndarray) -> np.ndarray:
        """The places of vertices, -1 for what is on no edge."""
        if not self.ids.size:
            return np.full(v.size, -1)
        at = np.minimum(np.searchsorted(self.ids, v), self.ids.size - 1)
        return np.where(self.ids[at] == v, at, -1)


def hold(graph: PropertyGraph, weights: bool = False, most: int | None = None, of: Callable[[Held], object] = lambda g: g):
    """A broadcast of the graph's edges, or of what `of` makes of them; None for more than `most` edges."""
    edges = graph.edges.select("src", "dst", *(["w"] if weights else [])).where("src IS NOT NULL AND dst IS NOT NULL")
    if edges.count() > (HELD_EDGES if most is None else most):
        return None
    found = edges.toArrow()
    a, b = (found[c].to_numpy().astype(np.int64) for c in ("src", "dst"))
    ids = np.unique(np.concatenate([a, b]))
    src, dst = np.searchsorted(ids, a).astype(np.int32), np.searchsorted(ids, b).astype(np.int32)
    order = np.lexsort((src, dst))
    w = found["w"].to_numpy().astype(np.float64)[order] if weights else None
    return edges.sparkSession.sparkContext.broadcast(of(Held(ids, src[order], dst[order], w)))


def _dealt(queries: DataFrame, each: int) -> DataFrame:
    """(tid, vs): a row a traversal with its sources, dealt evenly."""
    rows = queries.groupBy("tid").agg(F.collect_set("v").alias("vs"))
    return rows.repartition(max(1, -(-queries.select("tid").distinct().count() // each)))


@dataclass(frozen=True)
class Pulls:
    """The edges as a level pulls them: vertices stand in blocks of `size` neighbouring ids, in a block by falling
    in-degree, so that the r-th edges into a block come to its first rows. rows: where each of Held's places stands."""

    rows: np.ndarray
    size: int
    blocks: list[tuple]
    #: Which block has an edge to which.
    of: np.ndarray
    to: np.ndarray


def pulls(g: Held) -> Pulls:
    n = g.ids.size
    deg = np.bincount(g.dst, minlength=n)
    order = np.lexsort((-deg, np.arange(n) // BLOCK_ROWS))
    rows = np.empty(n, dtype=np.int64)
    rows[order] = np.arange(n)
    src, dst, deg = rows[g.src], rows[g.dst], deg[order]
    src = src[np.argsort(dst, kind="stable")]
    first = np.concatenate([[0], np.cumsum(deg)])
    blocks = []
    for lo in range(0, n, BLOCK_ROWS):
        hi = min(n, lo + BLOCK_ROWS)
        d, at = deg[lo:hi], first[lo:hi]
        rounds = []
        while len(rounds) < d[0] and ((m := np.count_nonzero(d > len(rounds))) >= FEW_ROWS or not rounds):
            rounds.append(src[at[:m] + len(rounds)])
        # the few vertices of more edges than there are rounds pull the rest one by one
        rest = [src[at[i] + len(rounds) : at[i] + d[i]] for i in range(np.count_nonzero(d > len(rounds)))]
        blocks.append((lo, hi, rounds, rest))
    k = len(blocks)
    pairs = np.unique(rows[g.src] // BLOCK_ROWS * k + rows[g.dst] // BLOCK_ROWS)
    return Pulls(rows, BLOCK_ROWS, blocks, pairs // max(k, 1), pairs % max(k, 1))


def level_totals(graph: PropertyGraph, queries: DataFrame | None = None, k: int = NO_LIMIT) -> DataFrame | None:
    """(depth, n): how many (traversal, vertex) pairs are at each distance, by 64 traversals to a long; None where the graph
    is too large to be held. Only a row a level leaves a task. Without queries, a traversal from each vertex on an edge.

    Traversals are dealt by ranges of tid, or of ids: where near ids are near in the graph, those of a task reach a vertex
    at about the same level, and a level touches the blocks of vertices about its frontier alone.
    """
    of = (lambda g: (g, pulls(g), leads(g))) if queries is None else (lambda g: (replace(g, src=g.src[:0], dst=g.dst[:0]), pulls(g)))
    sent = hold(graph, of=of)
    if sent is None:
        return None
    spark = graph.edges.sparkSession
    kind = "depth int, n long"

    def words(g: Held) -> int:
        return int(max(1, min(MOST_WORDS, LEVEL_BYTES // (8 * max(g.ids.size, 1)))))

    def emit(totals: dict[int, int]) -> pa.RecordBatch:
        found = {d: n for d, n in totals.items() if d <= k}
        return pa.RecordBatch.from_pydict({"depth": pa.array(list(found), pa.int32()), "n": pa.array(list(found.values()), pa.int64())})

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (g, p), totals = sent.value, {}
        rows = [np.stack([batch[c].to_numpy() for c in ("tid", "v")]) for batch in batches]
        # in the order of tid, each pair once
        tid, v = np.unique(np.concatenate(rows, axis=1), axis=1) if rows else np.zeros((2, 0), dtype=np.int64)
        t = np.cumsum(np.diff(tid, prepend=tid[:1]) != 0)
        for lo, hi in _even(int(t[-1]) + 1 if t.size else 0, 64 * words(g)):
            a, b = np.searchsorted(t, [lo, hi])
            # a source that no edge names reaches itself
            totals[0] = totals.get(0, 0) + int(b - a)
            at = g.places(v[a:b])
            for depth, n, _ in _search(p, p.rows[at[at >= 0]], t[a:b][at >= 0] - lo, hi - lo, k):
                totals[depth] = totals.get(depth, 0) + n
        yield emit(totals)

    def search_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in batch["id"].to_pylist():
                g, p, lead = sent.value
                yield emit(_search_led(p, lead, *lead.tasks[i], words(g), k) if i < len(lead.tasks) else lead.within)

    if queries is None:
        n = len(sent.value[2].tasks) + 1  # the last for the ways to the heads
        parts = spark.range(0, n, 1, n).mapInArrow(search_all, kind)
    else:
        asked = queries.select("tid", "v").where("tid IS NOT NULL AND v IS NOT NULL")
        n = -(-asked.select("tid").distinct().count() // TASK_TRAVERSALS)
        parts = asked.repartitionByRange(max(1, n), "tid").mapInArrow(search, kind)
    return parts.groupBy("depth").agg(F.sum("n").alias("n")).where("n <> 0")


def _even(n: int, most: int) -> list[tuple[int, int]]:
    """Ranges of 0 to n of much the same length, `most` at most."""
    cuts = np.linspace(0, n, -(-n // most) + 1).astype(np.int64).tolist()
    return list(zip(cuts[:-1], cuts[1:], strict=True))


@dataclass(frozen=True)
class Leads:
    """Searches that stand for others. A vertex whose one edge leads to x is a hop further than x from all but itself, so it
    hangs on the vertex where its way first has a choice, by at most MOST_LED hops, and needs no search.

    heads: the searched vertices, those with as many hanging at each distance together; first and led: their runs of
    hanging vertices, and for each of these how many hang on it, itself included, by their distance from the head. tasks:
    ranges of heads, and how many they stand for at each distance. within: pairs on the ways to the heads, by distance.
    """

    heads: np.ndarray
    first: np.ndarray
    led: np.ndarray
    n_led: np.ndarray
    tasks: list[tuple[int, int, np.ndarray]]
    within: dict[int, int]


def leads(g: Held) -> Leads:
    n = g.ids.size
    away = g.src != g.dst
    src, dst = g.src[away], g.dst[away]
    step = np.arange(n)
    step[src] = dst
    step[np.bincount(src, minlength=n) != 1] = -1  # these search for themselves
    # hops to the first vertex with a choice, as far as there is one, by doubling
    head, hops = np.where(step < 0, np.arange(n), step), (step >= 0).astype(np.int64)
    for _ in range(n.bit_length()):
        hops, head = hops + hops[head], head[head]
    hops[step[head] >= 0] = 0  # on a circle, or on the way to one
    hops %= MOST_LED + 1
    while True:
        head, at = np.arange(n), np.flatnonzero(hops)
        for i in range(MOST_LED):
            go = hops > i
            head[go] = step[head[go]]
        several, one = np.unique(head[at], return_inverse=True)
        shapes = np.zeros((several.size, MOST_LED + 1), dtype=np.int32)
        shapes[:, 0] = 1
        np.add.at(shapes, (one, hops[at]), 1)
        kinds, kind, many = np.unique(shapes, axis=0, return_inverse=True, return_counts=True)
        # heads that few others are like would fill no search: what hangs there goes by itself
        few = many * (kinds.sum(axis=1) - 1) < LEAST_SPARED
        if not few.any():
            break
        alone = np.zeros(n, dtype=bool)
        alone[several[few[kind.reshape(-1)]]] = True
        hops[alone[head]] = 0
    lone = hops == 0
    lone[several] = False
    heads = np.concatenate([np.flatnonzero(lone), several[np.argsort(kind.reshape(-1), kind="stable")]])
    tasks, end = [], 0
    for each, m in zip([np.eye(1, MOST_LED + 1, dtype=np.int32)[0], *kinds], [heads.size - several.size, *many.tolist()], strict=True):
        tasks += [(end + lo, end + hi, each.astype(np.int64)) for lo, hi in _even(m, TASK_TRAVERSALS)]
        end += m
    # each hanging vertex counts at those that its way passes, and is as far from them as they are nearer to the head
    place = np.empty(n, dtype=np.int64)
    place[at] = np.arange(at.size)
    sums, within, x = np.zeros((at.size, MOST_LED + 1), dtype=np.int32), {}, at.copy()
    for i in range(MOST_LED):
        on = hops[at] > i
        np.add.at(sums, (place[x[on]], hops[at][on]), 1)
        within[i] = int(np.count_nonzero(on))
        x[on] = step[x[on]]
    place[heads] = np.arange(heads.size)
    order = np.argsort(place[head[at]], kind="stable")
    first = np.searchsorted(place[head[at]][order], np.arange(heads.size + 1))
    return Leads(heads, first, at[order], sums[order], tasks, within)


def _search_led(p: Pulls, lead: Leads, lo: int, hi: int, kind: np.ndarray, words: int, k: int) -> dict[int, int]:
    """The pairs of the heads from lo to hi and of what hangs on them, but for those among what hangs on one head."""
    totals: dict[int, int] = {}
    for a, b in _even(hi - lo, 64 * words):
        a, b = lo + a, lo + b
        run = slice(lead.first[a], lead.first[b])
        t = np.repeat(np.arange(b - a), np.diff(lead.first[a : b + 1]))
        for depth, n, hit in [(0, b - a, []), *_search(p, p.rows[lead.heads[a:b]], np.arange(b - a), b - a, k, (p.rows[lead.led[run]], t))]:
            less = lead.n_led[run][hit].sum(axis=0)
            for j, m in enumerate((n * kind - less).tolist()):
                totals[depth + j] = totals.get(depth + j, 0) + m
    return totals


def _search(p: Pulls, at: np.ndarray, t: np.ndarray, n: int, k: int, watched: tuple[np.ndarray, np.ndarray] | None = None) -> Iterator[tuple[int, int, np.ndarray]]:
    """From level 1 on, the depth, how many pairs `n` traversals reach there, and which of the pairs (row, traversal) in
    `watched` are among them; traversal t[i] has the source in row at[i]."""
    shape = p.rows.size, max(1, -(-n // 64))
    last, came = np.zeros(shape, dtype=np.uint64), np.zeros(shape, dtype=np.uint64)
    np.bitwise_or.at(last, (at, t // 64), np.uint64(1) << (t % 64).astype(np.uint64))
    unseen = ~last
    rows, of = watched or (at[:0], t[:0])
    word, bit = of // 64, np.uint64(1) << (of % 64).astype(np.uint64)
    n_blocks = len(p.blocks)
    # bits that a block's rows have yet to get, and the blocks with bits in each table
    left = np.array([(hi - lo) * n for lo, hi, _, _ in p.blocks]) - np.bincount(at // p.size, minlength=n_blocks)
    live, stale = np.bincount(at // p.size, minlength=n_blocks) > 0, np.zeros(n_blocks, dtype=bool)
    one, bits = np.empty((p.size, shape[1]), dtype=np.uint64), np.empty((p.size, shape[1]), dtype=np.uint8)
    depth = 0
    while depth < k and live.any():
        depth += 1
        reached = np.zeros(n_blocks, dtype=bool)
        reached[p.to[live[p.of]]] = True
        reached &= left > 0
        found, total = np.zeros(n_blocks, dtype=bool), 0
        for b in np.flatnonzero(reached):
            lo, hi, rounds, rest = p.blocks[b]
            now, old = came[lo:hi], unseen[lo:hi]
            n_first = rounds[0].size
            np.take(last, rounds[0], axis=0, out=now[:n_first], mode="clip")
            now[n_first:] = 0
            for src in rounds[1:]:
                np.take(last, src, axis=0, out=one[: src.size], mode="clip")
                np.bitwise_or(now[: src.size], one[: src.size], out=now[: src.size])
            for i, src in enumerate(rest):
                for x in range(0, src.size, p.size):
                    now[i] |= np.bitwise_or.reduce(last[src[x : x + p.size]], axis=0)
            np.bitwise_and(now, old, out=now)
            np.bitwise_xor(old, now, out=old)
            new = int(np.bitwise_count(now, out=bits[: hi - lo]).sum(dtype=np.int64))
            found[b] = new > 0
            left[b] -= new
            total += new
        if not total:
            break
        for b in np.flatnonzero(stale & ~reached):
            came[p.blocks[b][0] : p.blocks[b][1]] = 0
        last, came, live, stale = came, last, found, live
        yield depth, total, np.flatnonzero(last[rows, word] & bit)


def shortest(graph: PropertyGraph, queries: DataFrame, k: int = NO_LIMIT, dmax: float | None = None) -> DataFrame | None:
    """(tid, v, dist, parent) as `traverse.sssp` gives them, or None where the graph is too large to be held."""
    sent = hold(graph, weights=True)
    if sent is None:
        return None

    def relax(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = sent.value
        for batch in batches:
            for tid, vs in zip(batch["tid"].to_pylist(), batch["vs"].to_pylist(), strict=True):
                v, dist, parent = _relax(g, np.array(vs, dtype=np.int64), k, dmax)
                for at in range(0, v.size, BATCH_ROWS):
                    p = parent[at : at + BATCH_ROWS]
                    columns = pa.array(v[at : at + BATCH_ROWS]), pa.array(dist[at : at + BATCH_ROWS]), pa.array(np.maximum(p, 0), mask=p < 0)
                    known = columns[2] if not g.ids.size else pa.array(g.ids).take(columns[2].cast(pa.int64()))
                    yield pa.RecordBatch.from_pydict({"tid": pa.array([tid] * len(columns[0]), pa.int64()), "v": columns[0], "dist": columns[1], "parent": known.cast(pa.int64())})

    return _dealt(queries, 4).mapInArrow(relax, "tid long, v long, dist double, parent long")


def _relax(g: Held, sources: np.ndarray, k: int, dmax: float | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vertices reached, distances, and places of parents, -1 for none; rounds as those of `traverse.sssp`."""
    dist, parent = np.full(g.ids.size, np.inf), np.full(g.ids.size, -1, dtype=np.int64)
    at = g.places(sources)
    apart = sources[at < 0]
    dist[at[at >= 0]] = 0.0
    changed, rounds = dist == 0.0, 0
    while rounds < k and changed.any():
        rounds += 1
        e = np.flatnonzero(changed[g.src])
        if not e.size:
            break
        src, dst = g.src[e], g.dst[e]
        d = dist[src] + g.w[e]
        if dmax is not None:
            kept = d <= dmax
            src, dst, d = src[kept], dst[kept], d[kept]
        # only what is nearer than before counts; its edges keep the order of destinations, then sources
        nearer = d < dist[dst]
        src, dst, d = src[nearer], dst[nearer], d[nearer]
        changed = np.zeros(g.ids.size, dtype=bool)
        if not d.size:
            break
        starts = np.flatnonzero(np.diff(dst, prepend=-1))
        least, to = np.minimum.reduceat(d, starts), dst[starts]
        best = np.flatnonzero(d == np.repeat(least, np.diff(starts, append=d.size)))
        first = best[np.flatnonzero(np.diff(dst[best], prepend=-1))]  # the least source of each
        dist[to], parent[to] = least, src[first]
        changed[to] = True
    found = np.flatnonzero(np.isfinite(dist))
    lone = np.zeros(apart.size)
    return np.concatenate([g.ids[found], apart]), np.concatenate([dist[found], lone]), np.concatenate([parent[found], lone.astype(np.int64) - 1])
