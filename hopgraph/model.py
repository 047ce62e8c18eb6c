"""Schemas of the engine's tables, and the graph that methods take."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("w", T.DoubleType())])
QUERIES = T.StructType([T.StructField("tid", T.LongType()), T.StructField("v", T.LongType())])
#: A level that no traversal reaches.
NO_LIMIT = 1 << 20


@dataclass(frozen=True)
class PropertyGraph:
    """Directed edges (src, dst, w and any properties), and vertices (id, ...) where there are more than the edges name.

    `w` is a double; edges of one weight have 1.0. Properties stand in columns of their own, or in a map `props`.
    """

    edges: DataFrame
    vertices: DataFrame | None = None

    def vertex_ids(self) -> DataFrame:
        if self.vertices is not None:
            return self.vertices.select("id")
        return self.edges.select(F.col("src").alias("id")).union(self.edges.select("dst")).distinct()

    def reversed(self) -> PropertyGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return PropertyGraph(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest), self.vertices)


def validate_graph(graph: PropertyGraph) -> PropertyGraph:
    """The graph if its columns fit; raises ValueError with what is wrong."""
    kinds = dict(graph.edges.dtypes)
    for name in ("src", "dst"):
        if kinds.get(name) not in ("bigint", "int"):
            raise ValueError(f"edges need an integer column {name}, not {kinds.get(name)}")
    if graph.vertices is not None and "id" not in graph.vertices.columns:
        raise ValueError("vertices need a column id")
    return graph
