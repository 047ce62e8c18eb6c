"""Nearest vectors: every vector against all, a block of queries at a time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def knn(vectors: DataFrame, k: int, key: str = "vec_id", value: str = "embedding", block: int = 4096) -> DataFrame:
    """(src, dst, w, place): the `k` nearest of each vector by cosine distance, ties by id.

    Vectors are cut into blocks of bounded size; each pair of blocks is one task's matrix product, which keeps k rows a
    query; the k least over blocks follow. Work is quadratic, as an exact answer asks.
    """
    n = vectors.count()
    blocks = max(1, -(-n // block))
    held = vectors.select(F.col(key).alias("id"), F.col(value).alias("x"), F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int").alias("b"))
    left = held.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("side", F.lit(0))
    right = held.select("id", "x", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("b"), F.col("b").alias("other"), F.lit(1).alias("side"))

    def product(table: pa.Table) -> pa.Table:
        ids, side = table["id"].to_numpy(), table["side"].to_numpy()
        x = np.array(table["x"].to_pylist(), dtype=np.float64)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-30)
        q, t = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        t = t[np.argsort(ids[t], kind="stable")]
        out = {"src": [], "dst": [], "w": []}
        for a in range(0, q.size, 256):
            some = q[a : a + 256]
            d = np.round(1 - x[some] @ x[t].T, 12)
            d[ids[some][:, None] == ids[t][None, :]] = np.inf
            near = np.argsort(d, axis=1, kind="stable")[:, :k]
            for i, row in enumerate(near):
                row = row[np.isfinite(d[i, row])]
                out["src"] += [ids[some[i]]] * row.size
                out["dst"] += ids[t[row]].tolist()
                out["w"] += d[i, row].tolist()
        return pa.table({"src": pa.array(out["src"], pa.int64()), "dst": pa.array(out["dst"], pa.int64()), "w": pa.array(out["w"], pa.float64())})

    found = left.unionByName(right).groupBy("b", "other").applyInArrow(product, "src long, dst long, w double")
    place = F.row_number().over(Window.partitionBy("src").orderBy("w", "dst"))
    return found.withColumn("place", place).where(F.col("place") <= k)
