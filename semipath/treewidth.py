"""Sizes of graphs and estimates of their treewidth from both sides."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engines import eliminate
from .graph import AnnotatedGraph
from .runtime import cut
from .semirings import boolean


def undirected(g: AnnotatedGraph) -> DataFrame:
    e = g.edges.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    return e


def upper(g: AnnotatedGraph, max_rounds: int = 10_000, max_edges: int = 5_000_000) -> tuple[int, dict]:
    """Largest degree met when vertices of least degree go first, and the log (fill, peak)."""
    sr = boolean()
    u = undirected(g)
    edges = cut(u.unionByName(u.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).withColumn("w", F.lit(True)), "tw")
    width, rounds, peak = 0, 0, edges.count()
    begun = peak
    while peak <= max_edges and rounds < max_rounds:
        inner = edges.select(F.col("src").alias("id")).distinct()
        gone = cut(eliminate.choose(edges, inner, "degree", "independent"), "gone")
        row = gone.agg(F.count("*").alias("n"), F.max("degree").alias("d")).first()
        if not row["n"]:
            return width, {"rounds": rounds, "peak_edges": peak, "edges": begun}
        width = max(width, row["d"])
        more = eliminate.shortcut(edges, gone, sr).filter("src <> dst")
        edges = cut(eliminate.fold(edges, more, gone, sr), "tw")
        peak = max(peak, edges.count())
        rounds += 1
    raise RuntimeError(f"gave up after {rounds} rounds at {peak} edges; the width is at least {width}")


def lower(g: AnnotatedGraph) -> int:
    """Degeneracy: the largest least degree while peeling."""
    u = cut(undirected(g), "tw")
    edges = cut(u.unionByName(u.select(F.col("dst").alias("src"), F.col("src").alias("dst"))), "tw")
    k = 0
    while True:
        deg = edges.groupBy("src").agg(F.count("*").alias("d"))
        least = deg.agg(F.min("d")).first()[0]
        if least is None:
            return k
        k = max(k, least)
        gone = deg.filter(F.col("d") <= k).select("src")
        edges = cut(edges.join(gone, "src", "left_anti").join(gone.withColumnRenamed("src", "dst"), "dst", "left_anti").select("src", "dst"), "tw")


def graph_stats(g: AnnotatedGraph, name: str) -> DataFrame:
    """One row: dataset, vertices, edges, loops, largest out-degree."""
    e = g.edges
    v = g.ids().agg(F.count("*").alias("vertices"))
    out = e.groupBy("src").count().agg(F.max("count").alias("max_out_degree"))
    size = e.agg(F.count("*").alias("edges"), F.count_if(F.col("src") == F.col("dst")).alias("loops"))
    return v.crossJoin(size).crossJoin(out).select(F.lit(name).alias("dataset"), "vertices", "edges", "loops", "max_out_degree")  # one row each
