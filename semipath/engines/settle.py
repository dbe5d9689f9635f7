"""Priority settling for 0-closed semirings with a total order.

A vertex whose pending value is best can never improve, since extending a path cannot improve it.
Schedules differ in how many vertices one round takes:

* ``auto``: ``heap`` where the edges are few enough and the value has an order in Python, else ``bucket``.
  Beyond ``HEAP_ROWS`` edges, both take buckets in one task over arrays up to ``arrays.ROWS``, and rounds beyond.
* ``ties``: all pending vertices of the best key; each vertex is expanded once.
* ``outbound``: every vertex no worse than the best pending value extended by its own best outgoing
  edge; still one expansion a vertex, in far fewer rounds.
* ``bucket``: all keys within ``width`` of the best one; a vertex may be expanded again.
* ``all``: everything pending (no priority).
* ``heap``: a true priority queue in one task a run, for edge tables under a checked number of rows.
* ``ties`` and ``outbound`` of one source run over arrays from the start, as their rounds are many, unless
  ``where="rounds"``.
* ``levels``: for ⊗-idempotent chains, reachability over edges at least as good as each level.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut, cut_counted, tidy
from ..semirings import Semiring
from . import arrays, loop
from .bfs import bfs, seeds

HEAP_ROWS = 2_000_000


def require(sr: Semiring) -> None:
    if not (sr.props.zero_closed and sr.props.total_order and sr.best_first):
        raise ValueError(f"settle needs a 0-closed semiring with a total order; {sr.name} is not")


def start(sr: Semiring, seed: DataFrame) -> DataFrame:
    return seed.select("*", *sr.named(sr.one()))


def picker(sr: Semiring, edges: DataFrame, schedule: str, width: int | None, by: list[str], edge_keys: tuple[str, ...] = (), runs: tuple[int, ...] | None = None):
    """How a schedule narrows the pending rows of a round; ``runs`` are the values of ``by`` where they are few and known."""
    key = sr.best_first(sr.cols("r_"))
    if schedule == "all":
        return None
    if schedule == "ties":
        return loop.by_rule(sr, lambda k, best: k == best, by, runs)
    if schedule == "bucket":
        if width is None:
            width = edges.agg(F.max(sr.best_first(sr.cols()))).first()[0] or 1
        return loop.by_rule(sr, lambda k, best: F.floor(k / width) == F.floor(best / width), by, runs)
    if schedule == "outbound":
        on = ["src", *edge_keys]
        best_out = cut(edges.groupBy(*on).agg(F.min_by(F.struct(*sr.cols()), sr.best_first(sr.cols())).alias("o")).select(F.col("src").alias("id"), *edge_keys, "o"), "best-out")

        def pick(rows: DataFrame) -> DataFrame:
            reach = rows.join(best_out, ["id", *edge_keys], "left")
            onward = sr.best_first(sr.times(sr.cols("r_"), [F.col(f"o.{n}") for n in sr.names]))
            bound = reach.groupBy(*by).agg(F.min(onward).alias("bound"), F.min(key).alias("best")) if by else reach.agg(F.min(onward).alias("bound"), F.min(key).alias("best"))
            bound = F.broadcast(bound)
            joined = rows.join(bound, by) if by else rows.crossJoin(bound)  # one row a run
            return joined.filter((key <= F.coalesce("bound", key)) | (key == F.col("best")))

        return pick
    raise ValueError(f"unknown schedule {schedule!r}")


def heap_fits(sr: Semiring, edges: DataFrame) -> bool:
    """Whether one task may hold the edges: their number is counted, and values are plain numbers."""
    try:
        py_key(sr)
    except ValueError:
        return False
    return all(t in ("bigint", "boolean") for _, t in sr.columns) and edges.count() <= HEAP_ROWS


@tidy
def source(g: AnnotatedGraph, s, schedule: str = "auto", width: int | None = None, zero_stop: bool = True, deadline: float | None = None, max_supersteps: int = 10_000, where: str = "auto") -> ProvResult:
    """(id, value) from one source, (qid, id, value) from several."""
    sr = g.semiring
    require(sr)
    many = not isinstance(s, int)
    keys = ("qid", "id") if many else ("id",)
    seed = seeds(g, s) if many else seeds(g, s).drop("qid")
    if schedule == "levels":
        return _levels(g, s)
    edges = cut(g.merge_parallel().edges, "edges")
    rounds = deadline is not None or where == "rounds"
    if schedule == "auto":
        schedule = "heap" if heap_fits(sr, edges) else "bucket" if sr.columns[0][1] == "bigint" else "all"
        rounds = rounds or schedule == "all"
    elif schedule == "heap":
        py_key(sr)  # raises where values have no order in Python
        if edges.count() > HEAP_ROWS:
            schedule = "bucket" if sr.columns[0][1] == "bigint" else "all"
            rounds = rounds or schedule == "all"
    else:
        rounds = rounds or schedule not in ("ties", "outbound")
    if schedule == "heap":
        return _heap(sr, edges, start(sr, seed), keys)
    if not rounds and not many and zero_stop and max_supersteps >= 10_000 and in_arrays(sr) and arrays.fits(edges):
        return _arrays(sr, edges, s, schedule, width)
    runs = tuple(range(len(s))) if many and not isinstance(s, DataFrame) else None
    pick = picker(sr, edges, schedule, width, ["qid"] if many else [], runs=runs)
    return loop.run(sr, start(sr, seed), edges, f"settle_{schedule}", keys, pick=pick, zero_stop=zero_stop, deadline=deadline, max_supersteps=max_supersteps)


@tidy
def pair(g: AnnotatedGraph, s: int, t: int, schedule: str = "bucket", width: int | None = None) -> ProvResult:
    """The value at t only; rounds end once nothing pending is better than t's value."""
    sr = g.semiring
    require(sr)
    if schedule not in ("ties", "bucket"):
        raise ValueError("pair settles by ties or buckets")
    edges = cut(g.merge_parallel().edges, "edges")
    seed = start(sr, seeds(g, s).drop("qid"))
    out = loop.run(sr, seed, edges, f"settle_{schedule}_pair", pick=picker(sr, edges, schedule, width, []), target=t)
    return ProvResult(out.df.filter(F.col("id") == t), out.stats)


class Adjacency:
    """Edges as arrays sorted by source: a broadcast of some 16 bytes an edge and 8 a value."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, values: list[np.ndarray]):
        order = np.argsort(src, kind="stable")
        self.ids, first = np.unique(src[order], return_index=True)
        self.begin = np.append(first, len(src))
        self.dst, self.values = dst[order], [v[order] for v in values]

    def thaw(self) -> tuple[dict[int, tuple[int, int]], list[int], list[tuple]]:
        """Python objects for one task's run: range of edges by vertex, targets, values."""
        begin = self.begin.tolist()
        return {v: (begin[i], begin[i + 1]) for i, v in enumerate(self.ids.tolist())}, self.dst.tolist(), list(zip(*(v.tolist() for v in self.values)))


def heap_values(sr: Semiring, near: tuple, begin: int, key) -> tuple[dict, int]:
    """Values of settled vertices by a queue that a single process holds, and the edges it has extended."""
    ranges, to, weights = near
    done: dict = {}
    queue, n, met = [(key(sr.py.one), 0, begin, sr.py.one)], 0, 0
    while queue:
        _, _, v, value = heapq.heappop(queue)
        if v in done:
            continue
        done[v] = value
        first, last = ranges.get(v, (0, 0))
        met += last - first
        for i in range(first, last):
            if to[i] not in done and (got := sr.py.times(value, weights[i])) is not None:
                n += 1
                heapq.heappush(queue, (key(got), n, to[i], got))
    return done, met


def py_key(sr: Semiring):
    """Python twin of ``best_first`` for scalar semirings."""
    if sr.name == "boolean":
        return lambda v: not v[0]
    if sr.params.get("dual"):
        return lambda v: -v[0]
    if sr.name.startswith(("tropical", "features", "every_edge")):
        return lambda v: v[0]
    if sr.name.startswith("top1"):
        return lambda v: v[0][0]
    if sr.name.startswith("shortest_label"):
        return lambda v: (v[0][0], v[0][1], v[0][2])
    raise ValueError(f"no heap order for {sr.name}")


def _heap(sr: Semiring, edges: DataFrame, seed: DataFrame, keys: tuple[str, ...]) -> ProvResult:
    n = edges.count()
    if n > HEAP_ROWS:
        raise ValueError(f"{n} edges are too many for one task; use another schedule")
    started, names, key = time.perf_counter(), sr.names, py_key(sr)
    table = edges.select("src", "dst", *names).toPandas()  # a checked number of rows
    sent = edges.sparkSession.sparkContext.broadcast(Adjacency(table["src"].to_numpy(), table["dst"].to_numpy(), [table[x].to_numpy() for x in names]))
    kinds = {"qid": "int", "id": "bigint"} | dict(sr.columns)

    def one(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        near = None
        for pdf in batches:
            near = near or sent.value.thaw()
            for rec in pdf.to_dict("records"):
                found, met = heap_values(sr, near, int(rec["id"]), key)
                rows = pd.DataFrame([{**rec, "id": v, **dict(zip(names, value))} for v, value in found.items()])
                yield rows.assign(met=np.where(np.arange(len(rows)) == 0, met, 0))

    out, counted = cut_counted(seed.mapInPandas(one, ", ".join(f"{c} {kinds[c]}" for c in [*keys, *names]) + ", met bigint"), "heap", met=F.sum("met"))
    return ProvResult(out.drop("met"), Stats("settle_heap", 1, attempted=counted["met"] or 0, accepted=counted["n"], seconds=time.perf_counter() - started))


def in_arrays(sr: Semiring) -> bool:
    return sr.name in ("tropical", "features1", "features1d")


def _arrays(sr: Semiring, edges: DataFrame, s: int, schedule: str, width: int | None) -> ProvResult:
    """A run over arrays in one task; costs of features are the distances from their one."""
    started, name = time.perf_counter(), sr.names[0]
    plus = sr.name == "tropical"
    top, dual = arrays.MOST, bool(sr.params.get("dual"))
    cost = F.lit(top) - F.col(name) if dual else F.col(name)
    if width is None and schedule == "bucket":
        width = (edges.agg(F.expr(f"cast(avg({name}) / 2 as bigint)")).first()[0] if plus else 1) or 1
    found, (n,) = arrays.run(edges, [cost], [top], s, "plus" if plus else "max", schedule, width or 1, tag="settled")
    value = F.lit(top) - F.col("cost") if dual else F.col("cost")
    return ProvResult(found.select("id", value.alias(name)), Stats(f"settle_{schedule}", n["supersteps"], n["attempted"], n["accepted"], seconds=time.perf_counter() - started))


def _levels(g: AnnotatedGraph, s: int) -> ProvResult:
    """Sweep distinct edge values from best to worst; what a level reaches first has that value."""
    sr = g.semiring
    if not sr.props.otimes_idempotent or len(sr.columns) != 1:
        raise ValueError("levels need a ⊗-idempotent chain of one column")
    started, stats = time.perf_counter(), Stats("settle_levels")
    edges = cut(g.merge_parallel().edges, "edges")
    key = sr.best_first(sr.cols())
    levels = [r["k"] for r in edges.select(key.alias("k")).distinct().orderBy("k").limit(1001).collect()]
    if len(levels) > 1000:
        raise ValueError("too many levels for a sweep; use another schedule")
    found = cut(start(sr, seeds(g, s).drop("qid")), "levels")
    for level in levels:
        part = AnnotatedGraph(edges.filter(key <= level), sr)
        step = bfs(part, found.select(F.lit(0).alias("qid"), "id"))
        value = edges.filter(key == level).select(*(F.first(n).alias(n) for n in sr.names))
        new = step.df.select("id").join(found, "id", "left_anti")
        found = cut(found.unionByName(new.crossJoin(F.broadcast(value)).select("id", *sr.names)), "levels")  # one row
        stats.supersteps += step.stats.supersteps
    stats.seconds = time.perf_counter() - started
    return ProvResult(found, stats)
