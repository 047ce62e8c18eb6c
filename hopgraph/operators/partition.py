"""Contiguous vertex ranges with like numbers of edges, and what lies on their boundaries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from hopgraph.operators.ingest import running_sum

_WEIGHTS = {"out": "out_deg", "in": "in_deg", "both": "out_deg + in_deg", "vertices": "1"}


def range_numbers(degrees: DataFrame, p: int, balance_on: str = "out") -> DataFrame:
    """(v, out_deg, in_deg, pid): a vertex's range follows from the edges of all smaller ids."""
    weight = F.expr(_WEIGHTS[balance_on]).cast("long")
    summed = running_sum(degrees, weight, ["v"], "before")
    total = degrees.agg(F.sum(weight)).first()[0] or 1
    pid = F.least(F.lit(p - 1).cast("long"), F.expr(f"(before * {p}) div {max(total, 1)}"))
    return summed.withColumn("pid", pid.cast("int")).drop("before")


def range_cut(degrees: DataFrame, p: int, balance_on: str = "out") -> DataFrame:
    """(pid, lo, hi, n_out, n_in, n_vertices), at most `p` rows; an empty range has no row."""
    numbered = range_numbers(degrees, p, balance_on)
    return numbered.groupBy("pid").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("out_deg").alias("n_out"), F.sum("in_deg").alias("n_in"), F.count("*").alias("n_vertices"))


def collect_cuts(cuts: DataFrame) -> list[tuple[int, int, int]]:
    """(pid, lo, hi) in order; `p` rows, never more."""
    return sorted((r.pid, r.lo, r.hi) for r in cuts.select("pid", "lo", "hi").collect())


def owner(v: Column, cuts: list[tuple[int, int, int]]) -> Column:
    """The range of a vertex by halving over the bounds: no join, and no shuffle, for the few cuts there are."""

    def search(low: int, high: int) -> Column:
        if high - low == 1:
            return F.lit(cuts[low][0])
        middle = (low + high) // 2
        return F.when(v >= cuts[middle][1], search(middle, high)).otherwise(search(low, middle))

    return search(0, len(cuts)) if cuts else F.lit(0)


def hash_pid(v: Column, p: int, mixed: bool = True) -> Column:
    """A vertex's partition by hash, or by remainder where other engines must agree."""
    return F.pmod(F.xxhash64(v) if mixed else v.cast(LongType()), F.lit(p)).cast("int")


def place(edges: DataFrame, cuts: list[tuple[int, int, int]], side: str = "out", partitions: int | None = None) -> DataFrame:
    """Edges with pid and the ends' owners, dealt so that a range is in one task.

    `out` places an edge with its source, `in` with its destination, `both` twice, marked by `side`.
    """
    owned = edges.withColumn("src_pid", owner(F.col("src"), cuts)).withColumn("dst_pid", owner(F.col("dst"), cuts))
    out = owned.withColumn("pid", F.col("src_pid")).withColumn("side", F.lit("out"))
    into = owned.withColumn("pid", F.col("dst_pid")).withColumn("side", F.lit("in"))
    chosen = {"out": out, "in": into, "both": out.unionByName(into)}[side]
    return chosen.repartitionById(partitions or max(len(cuts), 1), F.col("pid"))


def boundary(edges: DataFrame, cuts: list[tuple[int, int, int]]) -> DataFrame:
    """(pid, v): the remote vertices that a range's out-edges reach."""
    crossing = edges.select(owner(F.col("src"), cuts).alias("pid"), owner(F.col("dst"), cuts).alias("other"), F.col("dst").alias("v"))
    return crossing.where("pid <> other").select("pid", "v").distinct()


def boundary_growth(edges: DataFrame, degrees: DataFrame, ps: tuple[int, ...] = (1, 3, 6, 9)) -> DataFrame:
    """(p, cut_edges, boundary) for each number of ranges."""
    out = None
    for p in ps:
        cuts = collect_cuts(range_cut(degrees, p))
        ends = edges.select(owner(F.col("src"), cuts).alias("a"), owner(F.col("dst"), cuts).alias("b"), F.col("dst"))
        one = ends.where("a <> b").agg(F.count("*").alias("cut_edges"), F.count_distinct("a", "dst").alias("boundary")).select(F.lit(p).alias("p"), "cut_edges", "boundary")
        out = one if out is None else out.union(one)
    return out


def remote_vertices(degrees: DataFrame, cuts: DataFrame) -> DataFrame:
    """(pid, remote): all vertices outside a range, the wider reading of a boundary."""
    n = degrees.count()
    return cuts.select("pid", (F.lit(n) - F.col("n_vertices")).alias("remote"))


def balance(placed: DataFrame) -> DataFrame:
    """(pid, n_edges)."""
    return placed.groupBy("pid").agg(F.count("*").alias("n_edges"))


def imbalance(loads: DataFrame) -> DataFrame:
    """(most, mean, imbalance) of loads (pid, n_edges): how far the fullest partition lies above the mean."""
    one = loads.agg(F.max("n_edges").alias("most"), F.avg("n_edges").alias("mean"))
    return one.select("most", "mean", (F.col("most") / F.col("mean")).alias("imbalance"))


def rebalance(cuts: DataFrame, degrees: DataFrame, p: int, tolerance: float = 0.2, balance_on: str = "out") -> tuple[DataFrame, bool]:
    """The old cuts while no range holds more than (1 + tolerance) times the mean of edges, else new ones."""
    bounds = collect_cuts(cuts)
    # ids beyond the last bound belong to the last range until it is cut anew
    now = degrees.withColumn("pid", owner(F.col("v"), bounds))
    sums = now.groupBy("pid").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("out_deg").alias("n_out"), F.sum("in_deg").alias("n_in"), F.count("*").alias("n_vertices"))
    weight = F.expr({"out": "n_out", "in": "n_in", "both": "n_out + n_in", "vertices": "n_vertices"}[balance_on])
    top, mean = sums.agg(F.max(weight), F.avg(weight)).first()
    if top is None or top <= (1 + tolerance) * mean:
        return sums, False
    return range_cut(degrees, p, balance_on), True
