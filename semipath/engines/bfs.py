"""Reachability without annotations, the baseline of all engines."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut, discard, reread, store, tidy
from .loop import BROADCAST_ROWS


def seeds(g: AnnotatedGraph, sources) -> DataFrame:
    """(qid, id) from one id, several, or a table (qid, id)."""
    if isinstance(sources, DataFrame):
        return sources.select(F.col("qid").cast("int").alias("qid"), F.col("id").cast("bigint").alias("id"))
    ids = [sources] if isinstance(sources, int) else list(sources)
    return g.edges.sparkSession.createDataFrame([(k, i) for k, i in enumerate(ids)], "qid int, id bigint")


#: Layers of visited vertices that are read side by side before they become one table.
MOST_LAYERS = 16


@tidy
def bfs(g: AnnotatedGraph, sources, max_hops: int | None = None) -> ProvResult:
    """(qid, id, hops): fewest edges from every source.

    Visited layers are files of one scan, made one table every ``MOST_LAYERS`` layers, so that plans do not grow with the depth.
    """
    started, stats = time.perf_counter(), Stats("bfs")
    spark = g.edges.sparkSession
    edges = cut(g.edges.select("src", "dst").distinct(), "edges")
    begin = seeds(g, sources).distinct().withColumn("hops", F.lit(0))
    paths: list[str] = []

    def visited() -> DataFrame:
        return spark.read.schema(begin.schema).parquet(*paths)

    def keep(layer: DataFrame) -> tuple[DataFrame, int]:
        seen = Observation()
        paths.append(store(layer.observe(seen, F.count(F.lit(1)).alias("n")), "layer"))
        return reread(begin, paths[-1]), seen.get["n"]

    layer, size = keep(begin)
    while size and (max_hops is None or stats.supersteps < max_hops):
        front = layer.select("qid", F.col("id").alias("src"))
        front = F.broadcast(front) if size <= BROADCAST_ROWS else front
        met = edges.join(front, "src").select("qid", F.col("dst").alias("id")).distinct()
        if len(paths) > MOST_LAYERS:
            old, paths = paths, [store(visited(), "layer")]
            for path in old[:-1]:
                discard(spark, path)
        layer, size = keep(met.join(visited(), ["qid", "id"], "left_anti").withColumn("hops", F.lit(stats.supersteps + 1)))
        stats.supersteps += 1
        stats.accepted += size
    stats.seconds = time.perf_counter() - started
    return ProvResult(visited(), stats)


def bfs_sql(g: AnnotatedGraph, source: int, max_hops: int, view: str = "semipath_edges") -> DataFrame:
    """(id) reached within a hop bound by recursive SQL (Spark's recursion keeps duplicates, so it needs the bound)."""
    g.edges.select("src", "dst").distinct().createOrReplaceTempView(view)
    return g.edges.sparkSession.sql(
        f"WITH RECURSIVE r(id, hops) AS (SELECT CAST({int(source)} AS BIGINT), 0 UNION ALL SELECT e.dst, r.hops + 1 FROM r JOIN {view} e ON e.src = r.id WHERE r.hops < {int(max_hops)}) SELECT DISTINCT id FROM r"
    )


def reached(g: AnnotatedGraph, source: int) -> DataFrame:
    return bfs(g, source).df.select("id")
