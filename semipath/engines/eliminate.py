"""Vertex elimination for semirings with a c-complete star.

Eliminating k adds, for every edge p → k and k → q, the weight in ⊗ loop* ⊗ out to p → q. Vertices
that are not adjacent can go in one round: an independent set of local minima of the chosen order.
Loops stay apart from other edges, and the star is applied once, when their vertex goes.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut, tidy
from ..semirings import Semiring
from .bfs import bfs
from .loop import Unfinished

SOURCE, TARGET = -1, -2  # added endpoints s' and t'
ORDERS = ("id", "degree", "degree_desc", "fill", "simplicial")


def require(sr: Semiring) -> None:
    if not (sr.props.has_star and sr.props.c_complete):
        raise ValueError(f"elimination needs a c-complete star; {sr.name} has none")


def degrees(edges: DataFrame) -> DataFrame:
    """(id, degree): distinct neighbours in either direction, loops left out."""
    both = edges.filter("src <> dst").select(F.col("src").alias("id"), F.col("dst").alias("n")).union(edges.filter("src <> dst").select(F.col("dst").alias("id"), F.col("src").alias("n")))
    return both.distinct().groupBy("id").agg(F.count("*").alias("degree"))


def fill_counts(edges: DataFrame) -> DataFrame:
    """(id, fill): pairs of neighbours without an edge, which eliminating the vertex would add (undirected)."""
    u = edges.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    near = u.select(F.col("a").alias("id"), F.col("b").alias("n")).union(u.select(F.col("b").alias("id"), F.col("a").alias("n")))
    pairs = near.alias("x").join(near.alias("y"), F.col("x.id") == F.col("y.id")).filter("x.n < y.n").select(F.col("x.id").alias("id"), F.col("x.n").alias("a"), F.col("y.n").alias("b"))
    return pairs.join(u, ["a", "b"], "left_anti").groupBy("id").agg(F.count("*").alias("fill"))


def ranking(edges: DataFrame, order: str) -> DataFrame:
    """(id, rank column r1, tie column r2): smaller goes first."""
    tie = F.xxhash64("id").alias("r2")
    deg = degrees(edges).withColumn("degree", F.col("degree"))
    if order == "id":
        return deg.select("id", F.col("id").alias("r1"), tie, "degree")
    if order == "degree":
        return deg.select("id", F.col("degree").alias("r1"), tie, "degree")
    if order == "degree_desc":
        return deg.select("id", (-F.col("degree")).alias("r1"), tie, "degree")
    if order == "fill":
        return deg.join(fill_counts(edges), "id", "left").select("id", F.coalesce("fill", F.lit(0)).alias("r1"), tie, "degree")
    if order == "simplicial":
        low = deg.filter("degree <= 8")
        own = edges.join(low.select(F.col("id").alias("src")), "src", "left_semi").unionByName(edges.join(low.select(F.col("id").alias("dst")), "dst", "left_semi"))
        fill = fill_counts(edges.join(own.select("src").union(own.select("dst")).distinct().select("src"), "src", "left_semi").select("src", "dst"))
        ready = deg.join(fill, "id", "left").select("id", F.when((F.col("degree") <= 8) & F.col("fill").isNull(), 0).otherwise(F.col("degree")).alias("r1"), tie, "degree")
        return ready
    raise ValueError(f"order must be one of {ORDERS}")


def choose(edges: DataFrame, inner: DataFrame, order: str, batching: str) -> DataFrame:
    """Vertices to eliminate in this round: the first one, or all that come before all their neighbours."""
    rank = ranking(edges, order).join(inner, "id", "left_semi")
    key = F.struct("r1", "r2", "id")
    if batching == "strict":
        return rank.orderBy("r1", "r2", "id").limit(1).select("id", "degree")
    both = edges.filter("src <> dst").select("src", "dst").union(edges.filter("src <> dst").select(F.col("dst"), F.col("src"))).distinct()
    near = both.join(rank.select(F.col("id").alias("dst"), key.alias("k")), "dst").groupBy("src").agg(F.min("k").alias("least")).withColumnRenamed("src", "id")
    return rank.join(near, "id", "left").filter(F.col("least").isNull() | (key < F.col("least"))).select("id", "degree")


def shortcut(edges: DataFrame, gone: DataFrame, sr: Semiring) -> DataFrame:
    """Edges p → q through vertices of ``gone`` (pairwise not adjacent)."""
    at = gone.select("id")
    loops = edges.filter("src = dst").select(F.col("src").alias("id"), *(F.col(n).alias(f"l_{n}") for n in sr.names))
    into = edges.filter("src <> dst").join(at.withColumnRenamed("id", "dst"), "dst", "left_semi").select(F.col("src").alias("p"), F.col("dst").alias("id"), *(F.col(n).alias(f"a_{n}") for n in sr.names))
    out = edges.filter("src <> dst").join(at.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("src").alias("id"), F.col("dst").alias("q"), *(F.col(n).alias(f"b_{n}") for n in sr.names))
    met = into.join(loops, "id", "left").join(out, "id")
    through = sr.times(sr.times(sr.cols("a_"), sr.star_of(sr.cols("l_"))), sr.cols("b_"))
    return met.select(F.col("p").alias("src"), F.col("q").alias("dst"), *sr.named(through))


def fold(edges: DataFrame, more: DataFrame, gone: DataFrame, sr: Semiring, made: bool = False) -> DataFrame:
    """The edges that stay, ⊕ those that come; with ``made`` also how many came for each."""
    at = gone.select("id")
    rest = edges.join(at.withColumnRenamed("id", "src"), "src", "left_anti").join(at.withColumnRenamed("id", "dst"), "dst", "left_anti")
    both, came = rest.unionByName(more), []
    if made:
        both, came = rest.withColumn("made", F.lit(0)).unionByName(more.withColumn("made", F.lit(1))), [F.sum("made").alias("made")]
    summed = both.groupBy("src", "dst").agg(*sr.named(sr.plus_agg(sr.cols())), *came)
    return summed if sr.is_zero is None else summed.filter(~sr.is_zero(sr.cols()))


def prepare(g: AnnotatedGraph, s: int, t: int, prune: bool) -> DataFrame:
    """Merged edges on some way from s to t, with the added endpoints."""
    sr, spark = g.semiring, g.edges.sparkSession
    edges = g.merge_parallel().edges.select("src", "dst", *sr.names)
    if prune:
        edges = cut(edges, "edges")
        there = bfs(AnnotatedGraph(edges, sr), s).df.select("id")
        back = bfs(AnnotatedGraph(edges, sr).reverse(), t).df.select("id")
        edges = AnnotatedGraph(edges, sr).restrict(vertex_ids=there.intersect(back)).edges
    ends = spark.createDataFrame([(SOURCE, s), (t, TARGET)], "src bigint, dst bigint").select("src", "dst", *sr.named(sr.one()))
    return edges.unionByName(ends)


@tidy
def pair(g: AnnotatedGraph, s: int, t: int, order: str = "degree", batching: str = "independent", prune: bool = True, tail_rows: int = 0, max_rounds: int = 100_000, deadline: float | None = None) -> ProvResult:
    """One row (src = s, dst = t, value), none if t cannot be reached.

    Rounds go on until no inner vertex is left; under ``tail_rows`` edges one task finishes the rest.
    """
    sr, started = g.semiring, time.perf_counter()
    require(sr)
    stats = Stats(f"eliminate_{order}_{batching}", extra={"width": 0, "peak_edges": 0, "shortcuts": 0})
    edges = cut(prepare(g, s, t, prune), "elim")
    n = edges.count()
    stats.extra["peak_edges"] = n
    while True:
        inner = edges.select(F.col("src").alias("id")).union(edges.select(F.col("dst").alias("id"))).filter(~F.col("id").isin(SOURCE, TARGET)).distinct()
        if n <= tail_rows:
            edges = cut(_tail(edges, sr), "elim")
            break
        gone = cut(choose(edges, inner, order, batching), "gone")
        row = gone.agg(F.count("*").alias("n"), F.max("degree").alias("width")).first()
        if not row["n"]:
            break
        if stats.supersteps >= max_rounds:
            raise Unfinished(f"not eliminated within {max_rounds} rounds", stats)
        if deadline is not None and time.perf_counter() - started > deadline:
            stats.timed_out, stats.seconds = True, time.perf_counter() - started
            raise Unfinished(f"vertices are left after {deadline} s", stats)
        edges = cut(fold(edges, shortcut(edges, gone, sr), gone, sr, made=True), "elim")
        n, made = edges.agg(F.count(F.lit(1)), F.sum("made")).first()
        edges = edges.drop("made")
        stats.extra["shortcuts"] += made or 0
        stats.supersteps += 1
        stats.expanded += row["n"]
        stats.extra["width"] = max(stats.extra["width"], row["width"])
        stats.extra["peak_edges"] = max(stats.extra["peak_edges"], n)
    stats.seconds = time.perf_counter() - started
    stats.attempted = stats.extra["shortcuts"]
    answer = edges.filter((F.col("src") == SOURCE) & (F.col("dst") == TARGET))
    return ProvResult(answer.select(F.lit(s).cast("bigint").alias("src"), F.lit(t).cast("bigint").alias("dst"), *sr.names), stats)


def dense_tail(rows: list[tuple], sr: Semiring) -> tuple | None:
    """Eliminate all inner vertices of a small edge list by least degree."""
    py = sr.py
    out: dict[int, dict] = {}
    into: dict[int, dict] = {}
    for a, b, *w in rows:
        v = py.plus(out.setdefault(a, {}).get(b), tuple(w))
        out[a][b] = v
        into.setdefault(b, {})[a] = v
    todo = (set(out) | set(into)) - {SOURCE, TARGET}
    while todo:
        k = min(todo, key=lambda v: (len(out.get(v, {})) * len(into.get(v, {})), v))
        todo.remove(k)
        star = py.star(out.get(k, {}).get(k))
        succ, pred = out.pop(k, {}), into.pop(k, {})
        for p, wp in pred.items():
            if p == k:
                continue
            out[p].pop(k)
            head = py.times(wp, star)
            for q, wq in succ.items():
                if q != k and (w := py.times(head, wq)) is not None:
                    v = py.plus(out[p].get(q), w)
                    out[p][q] = v
                    into.setdefault(q, {})[p] = v
        for q in succ:
            if q != k:
                into[q].pop(k, None)
    return out.get(SOURCE, {}).get(TARGET)


def _tail(edges: DataFrame, sr: Semiring) -> DataFrame:
    kinds = "src bigint, dst bigint, " + ", ".join(f"{n} {t}" for n, t in sr.columns)

    def one(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = [r for pdf in batches for r in pdf.itertuples(index=False, name=None)]
        v = dense_tail(rows, sr)
        if v is not None:
            yield pd.DataFrame([(SOURCE, TARGET, *v)], columns=["src", "dst", *sr.names])

    return edges.select("src", "dst", *sr.names).coalesce(1).mapInPandas(one, kinds)


def source(g: AnnotatedGraph, s: int, order: str = "degree", batching: str = "independent") -> ProvResult:
    """(id, value) for every vertex: eliminate all but s, keep what each had, and substitute back.

    A vertex eliminated in round i is reached as ⊕ over its in-edges at that time of value(p) ⊗ in ⊗ loop*,
    where every p is s or goes later; so values follow in reverse rounds.
    """
    sr, started = g.semiring, time.perf_counter()
    require(sr)
    stats = Stats("eliminate_source", extra={"width": 0})
    edges = cut(g.merge_parallel().edges.select("src", "dst", *sr.names), "elim")
    logs: list[DataFrame] = []
    while True:
        inner = edges.select(F.col("src").alias("id")).union(edges.select(F.col("dst").alias("id"))).filter(F.col("id") != s).distinct()
        isolated = inner.join(edges.filter("src <> dst").select(F.col("src").alias("id")).union(edges.filter("src <> dst").select(F.col("dst").alias("id"))), "id", "left_anti")
        gone = cut(choose(edges, inner, order, batching).select("id", "degree").unionByName(isolated.withColumn("degree", F.lit(0).cast("bigint"))), "gone")
        row = gone.agg(F.count("*").alias("n"), F.max("degree").alias("width")).first()
        if not row["n"]:
            break
        loops = edges.filter("src = dst").select(F.col("src").alias("dst"), *(F.col(n).alias(f"l_{n}") for n in sr.names))
        into = edges.filter("src <> dst").join(gone.select(F.col("id").alias("dst")), "dst", "left_semi").join(loops, "dst", "left")
        closed = sr.times(sr.cols(), sr.star_of(sr.cols("l_")))
        logs.append(cut(into.select("src", "dst", *sr.named(closed)), "log"))
        edges = cut(fold(edges, shortcut(edges, gone, sr), gone, sr), "elim")
        stats.supersteps += 1
        stats.expanded += row["n"]
        stats.extra["width"] = max(stats.extra["width"], row["width"] or 0)
    loop_s = edges.filter((F.col("src") == s) & (F.col("dst") == s)).select(*(F.col(n).alias(f"l_{n}") for n in sr.names))
    one_row = g.edges.sparkSession.range(1).select(F.lit(s).cast("bigint").alias("id"))
    values = cut(one_row.join(F.broadcast(loop_s), F.lit(True), "left").select("id", *sr.named(sr.star_of(sr.cols("l_")))), "values")
    for log in reversed(logs):
        sent = log.join(values.select(F.col("id").alias("src"), *(F.col(n).alias(f"v_{n}") for n in sr.names)), "src")
        new = sent.select(F.col("dst").alias("id"), *sr.named(sr.times(sr.cols("v_"), sr.cols()))).groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols())))
        values = cut(values.unionByName(new), "values")
    stats.seconds = time.perf_counter() - started
    return ProvResult(values, stats)
