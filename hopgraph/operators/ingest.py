"""Clean-up of edges, degrees, and dense vertex ids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from hopgraph.session import stage


def normalize(edges: DataFrame, symmetrize: bool = False, keep_multi: bool = False, keep_loops: bool = False) -> DataFrame:
    """Edges without null ends, loops (which never change what is reached) and, unless kept, parallel edges."""
    rows = edges.where("src IS NOT NULL AND dst IS NOT NULL")
    if not keep_loops:
        rows = rows.where("src <> dst")
    weight = F.col("w") if "w" in edges.columns else F.lit(1.0)
    rows = rows.select("src", "dst", weight.alias("w"))
    if symmetrize:
        rows = rows.union(rows.select("dst", "src", "w"))
    return rows if keep_multi else rows.groupBy("src", "dst").agg(F.min("w").alias("w"))


def degrees(edges: DataFrame) -> DataFrame:
    """(v, out_deg, in_deg) of every vertex on an edge: one aggregation over both ends."""
    one, none = F.lit(1), F.lit(0)
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("v"), one.alias("o"), none.alias("i")), F.struct(F.col("dst").alias("v"), none.alias("o"), one.alias("i")))).alias("e"))
    return ends.groupBy("e.v").agg(F.sum("e.o").alias("out_deg"), F.sum("e.i").alias("in_deg"))


def running_sum(rows: DataFrame, value: Column, order: list[str], name: str) -> DataFrame:
    """`rows` with the sum of `value` over all rows before, in `order`, without a global window.

    Ranges are sorted apart; their totals, one row a range, are summed first and added back.
    """
    ranged = stage(rows.withColumn("__value", value).repartitionByRange(*order).withColumn("__part", F.spark_partition_id()), "ranges")
    totals = ranged.groupBy("__part").agg(F.sum("__value").alias("__total"))
    before = F.coalesce(F.sum("__total").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = F.broadcast(totals.select("__part", before.alias("__offset")))  # one row a range
    within = F.coalesce(F.sum("__value").over(Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return ranged.withColumn("__within", within).join(offsets, "__part").withColumn(name, F.col("__within") + F.col("__offset")).drop("__part", "__value", "__within", "__offset")


def reindex(vertices: DataFrame, key: str = "ext_id", how: str = "ordered", degree: str = "degree") -> DataFrame:
    """(key, id): ids 0, 1, ... in the order of the key, or by falling `degree`, or by a hash."""
    orders = {"ordered": [key], "degree": ["__minus", key], "hash": ["__hash", key]}
    rows = vertices
    if how == "degree":
        rows = rows.withColumn("__minus", -F.col(degree))
    elif how == "hash":
        rows = rows.withColumn("__hash", F.xxhash64(key))
    return running_sum(rows, F.lit(1).cast("long"), orders[how], "id").select(key, "id")


def relabel(edges: DataFrame, ids: DataFrame, key: str = "ext_id") -> DataFrame:
    """Edges between external keys as edges between ids."""
    a, b = ids.select(F.col(key).alias("src"), F.col("id").alias("a")), ids.select(F.col(key).alias("dst"), F.col("id").alias("b"))
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"), *rest)
