"""Connected components of an edge table: at once while its edges are few, else by alternating large-star and small-star rounds."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import cut, cut_counted

#: Edges (16 bytes each) that the driver may join itself; rounds of jobs take any number beyond.
AT_ONCE = 1 << 20


def least_ids(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of edges, and for each the smallest id it is connected with."""
    ids, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    x, y = place[: len(u)], place[len(u) :]
    root = np.arange(len(ids))
    while len(x):
        np.minimum.at(root, np.maximum(root[x], root[y]), np.minimum(root[x], root[y]))
        while (further := root[root] < root).any():
            root[further] = root[root[further]]
        open_ = root[x] != root[y]
        x, y = x[open_], y[open_]
    return ids, ids[root]


def connected(edges: DataFrame, max_rounds: int = 60, at_once: int = AT_ONCE) -> DataFrame:
    """(id, component) for every id in ``edges(u, v)``; the component is its smallest id.

    Up to ``at_once`` distinct edges, counted as they are written, meet on the driver. Beyond it, a
    large-star round links each larger neighbour of a node to the least id around the node, a
    small-star round links the smaller neighbours and the node itself. Rounds end when every node
    hangs from its root, and only counts reach the driver.
    """
    state, seen = cut_counted(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct(), "cc")
    if seen["n"] <= at_once:
        got = state.toArrow()
        ids, component = least_ids(*(got.column(c).to_numpy().astype(np.int64) for c in ("u", "v")))
        return cut(edges.sparkSession.createDataFrame(pa.table({"id": ids, "component": component})), "cc")
    for _ in range(max_rounds):
        both = state.union(state.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("e"))
        state = cut(small.select(F.col("e.v").alias("u"), F.col("e.m").alias("v")).filter("u <> v").distinct(), "cc")
        roots = state.select(F.col("v").alias("u")).distinct()
        if state.join(roots, "u", "left_semi").limit(1).count() == 0 and state.groupBy("u").count().filter("count > 1").limit(1).count() == 0:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return state.select(F.col("u").alias("id"), F.col("v").alias("component")).union(state.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
