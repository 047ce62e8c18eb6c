"""Connected components of an edge table that is never collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopgraph.session import discard, stage


def star_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, label) of every node on an edge, the label being the least node of its component.

    Turns of large-star and small-star steps: each node points its larger neighbours, then its smaller
    ones, at the least node it knows. Every turn is joins and minimum aggregations only, so a hub of any
    degree is spread over tasks, and the edge table shrinks to one star for each component in a number of
    turns that grows with the logarithm of the longest path. Null ends and loops are ignored.
    """
    x, y = F.col(a), F.col(b)
    now = stage(edges.where(x != y).select(F.greatest(x, y).alias("a"), F.least(x, y).alias("b")).distinct(), "cc")
    mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1_000_003)).first()
    for _ in range(max_rounds):
        if not mark[0]:
            break
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        known = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(known, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        after = stage(small.union(known.select("a", F.col("m").alias("b"))).distinct(), "cc")
        found = after.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1_000_003)).first()
        discard(now.sparkSession, now)
        now, same, mark = after, found == mark, found
        if same:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} turns")
    return now.select(F.col("a").alias("node"), F.col("b").alias("label")).union(now.select("b", "b").distinct())
