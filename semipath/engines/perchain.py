"""Per-chain settling for distributive lattices (0-closed and ⊗-idempotent semirings).

Edge values are decomposed into levels on chains; ⊕ and ⊗ become the larger and smaller level on
every chain, each of which is a total order, so a vertex is settled once on each chain. The
independent runs are fused: one state keyed by (dim, id) and one shuffle a round for all of them, as
many rounds as the slowest chain needs. Under a checked number of edges every chain is one task with
a priority queue instead, all chains side by side.
"""

from __future__ import annotations

import heapq
import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut, tidy
from ..semirings.base import Props, Semiring
from ..semirings.builtin import Twin
from ..semirings.chains import ChainCode, build_code, freeze, top_levels
from . import arrays, loop, settle
from .bfs import seeds

#: Edges that one task of the ``heap`` schedule holds at most.
HEAP_ROWS = 1_000_000


def chain_semiring() -> Semiring:
    """(max, min) over levels; level 0 is zero."""
    twin = Twin(lambda a, b: max(a, b), lambda a, b: min(a, b), (0,))
    return Semiring(
        "chain", (("level", "bigint"),), lambda c: [F.max(c[0])], lambda a, b: [F.greatest(a[0], b[0])], lambda a, b: [F.least(a[0], b[0])], lambda: [F.lit(0).cast("bigint")],
        Props(True, True, True, 0, True), None, lambda c: c[0] <= 0, lambda c: -c[0], twin,
    )


def require(sr: Semiring) -> None:
    if not sr.props.lattice:
        raise ValueError(f"perchain needs a 0-closed, ⊗-idempotent semiring; {sr.name} is not")


@tidy
def source(
    g: AnnotatedGraph, s: int, code: ChainCode | None = None, execution: str = "fused", decompose: str = "lazy", zero_stop: bool = True, lazy_init: bool = True, schedule: str = "auto",
    deadline: float | None = None, target: int | None = None, where: str = "auto",
) -> ProvResult:
    """(id, value) from one source; with ``target`` each chain ends once that vertex is settled on it.

    Schedules: ``ties`` settles the best level of every chain, so each (dim, id) is expanded once;
    ``heap`` does so with a queue in one task a chain; ``auto`` takes ``heap`` up to ``HEAP_ROWS`` edges and
    ``ties`` beyond; ``all`` takes whole frontiers (no settling). ``decompose="lazy"`` finds levels of edges
    when a round meets them, ``"eager"`` of all edges before. Without ``zero_stop`` values that are zero on
    a chain are passed on too; without ``lazy_init`` every vertex has a zero row at the start. Up to ``arrays.ROWS`` edges
    ``ties`` and ``all`` run in one task over arrays, all chains on one copy of the edges; beyond, with a deadline or with
    ``where="rounds"``, by rounds of the shared loop.
    """
    sr, started = g.semiring, time.perf_counter()
    require(sr)
    if execution not in ("fused", "sequential"):
        raise ValueError(f"unknown execution {execution!r}")
    if decompose not in ("lazy", "eager"):
        raise ValueError(f"unknown decomposition {decompose!r}")
    edges = cut(g.merge_parallel().edges, "edges")
    code = code or build_code(sr, edges)
    if schedule == "auto":
        schedule = "heap" if lazy_init and zero_stop and edges.count() <= HEAP_ROWS else "ties"
    if schedule == "heap" and edges.count() > HEAP_ROWS:
        schedule = "ties"
    total = Stats(f"perchain_{execution}_{schedule}", extra={"chains": code.n_chains})
    if schedule == "heap":
        parts = _heap(edges, s, code, sr, decompose, target, total, execution)
    elif schedule in ("ties", "all") and deadline is None and where != "rounds" and arrays.fits(edges):
        parts = _arrays(edges, s, code, sr, execution, decompose, zero_stop, lazy_init, schedule, target, total)
    else:
        parts = _rounds(g, edges, s, code, sr, execution, decompose, zero_stop, lazy_init, schedule, deadline, target, total)
    df = code.recompose(parts, sr, ["id"])
    if sr.is_zero is not None:
        df = df.filter(~sr.is_zero(sr.cols()))
    df = cut(df if target is None else df.filter(F.col("id") == target), "perchain")
    total.seconds = time.perf_counter() - started
    return ProvResult(df, total)


def _rounds(g, edges, s, code, sr, execution, decompose, zero_stop, lazy_init, schedule, deadline, target, total) -> DataFrame:
    """Rows (dim, id, level) by rounds of the shared loop."""
    chain = chain_semiring()
    if decompose == "eager":
        edges = cut(code.decompose(edges, sr).select("src", "dst", "levels"), "levels")
    leveled = (lambda hops: hops) if decompose == "eager" else (lambda hops: code.decompose(hops, sr))
    tops = F.array(*top_levels(code))
    seed = seeds(g, s).drop("qid").select("id", F.posexplode(tops).alias("dim", "level"))
    if not lazy_init:
        dims = F.explode(F.sequence(F.lit(0), F.lit(code.n_chains - 1))).alias("dim")
        seed = seed.unionByName(g.ids().filter(F.col("id") != s).select("id", dims, F.lit(0).cast("bigint").alias("level")))
    if execution == "fused":
        pick = settle.picker(chain, edges, schedule, None, ["dim"], runs=tuple(range(code.n_chains)))
        decode = lambda hops: leveled(hops).withColumn("level", F.get("levels", F.col("dim")))
        runs = [loop.run(chain, seed, edges, total.engine, ("dim", "id"), pick=pick, deadline=deadline, zero_stop=zero_stop, target=target, decode=decode)]
        parts = runs[0].df
    else:
        runs, parts = [], None
        for d in range(code.n_chains):
            decode = lambda hops, d=d: leveled(hops).withColumn("level", F.get("levels", F.lit(d)))
            own = seed.filter(F.col("dim") == d).drop("dim")
            runs.append(loop.run(chain, own, edges, total.engine, pick=settle.picker(chain, edges, schedule, None, []), deadline=deadline, zero_stop=zero_stop, target=target, decode=decode))
            part = runs[-1].df.withColumn("dim", F.lit(d))
            parts = part if parts is None else parts.unionByName(part)
    for r in runs:
        total.supersteps += r.stats.supersteps
        total.attempted += r.stats.attempted
        total.accepted += r.stats.accepted
    if decompose == "eager":
        total.extra["decomposed"] = edges.count()
    else:  # edges that some chain has reached
        total.extra["decomposed"] = edges.join(parts.filter("level > 0").select(F.col("id").alias("src")).distinct(), "src", "left_semi").count()
    return parts


def _arrays(edges, s, code, sr, execution, decompose, zero_stop, lazy_init, schedule, target, total) -> DataFrame:
    """Rows (dim, id, level) by one task for all chains; a chain's cost is its top level less the level."""
    tops = list(code.tops)
    costs = [F.lit(top).cast("bigint") - F.get("levels", F.lit(d)) for d, top in enumerate(tops)]
    found, counted = arrays.run(code.decompose(edges, sr), costs, tops, s, "max", schedule, zero_stop=zero_stop, lazy_init=lazy_init, target=target, tag="chains")
    total.supersteps = (max if execution == "fused" else sum)(c["supersteps"] for c in counted)
    total.attempted, total.accepted = sum(c["attempted"] for c in counted), sum(c["accepted"] for c in counted)
    total.extra["decomposed"] = edges.count() if decompose == "eager" else counted[-1]["decomposed"]
    top = F.element_at(F.array(*top_levels(code)), F.col("dim") + 1)
    return found.select("dim", "id", (top - F.col("cost")).alias("level"))


def widest(near: tuple, s: int, top: int, level: list, find, target: int | None) -> tuple[dict[int, int], int]:
    """Levels of the vertices settled on one chain, and the edges extended; ``level`` holds what ``find`` has given so far."""
    ranges, to, _ = near
    done: dict[int, int] = {}
    best = {s: top}
    queue, met = [(-top, s)], 0
    while queue:
        minus, v = heapq.heappop(queue)
        if v in done:
            continue
        done[v] = -minus
        if v == target:
            break
        first, last = ranges.get(v, (0, 0))
        met += last - first
        for i in range(first, last):
            if level[i] is None:
                level[i] = find(i)
            got = min(-minus, level[i])
            if got > best.get(to[i], 0):  # zero is never passed on
                best[to[i]] = got
                heapq.heappush(queue, (-got, to[i]))
    return done, met


def _heap(edges: DataFrame, s: int, code: ChainCode, sr: Semiring, decompose: str, target: int | None, total: Stats, execution: str) -> DataFrame:
    """Rows (dim, id, level) by one task a chain (or one task for all, one after another)."""
    n = edges.count()
    if n > HEAP_ROWS:
        raise ValueError(f"{n} edges are too many for a queue")
    tops, level_of, names = list(code.tops), code.level_of, sr.names
    rows = edges.select("src", "dst", *names)
    dims = F.explode(F.sequence(F.lit(0), F.lit(code.n_chains - 1)))
    keyed = rows.withColumn("dim", dims) if execution == "fused" else rows.withColumn("dim", F.lit(-1))
    n_chains, plain = code.n_chains, code.kind == "columns"

    def one(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        near = settle.Adjacency(pdf["src"].to_numpy(), pdf["dst"].to_numpy(), [pdf[x].to_numpy() for x in names]).thaw()
        values, out = near[2], []
        touched = np.zeros(len(values), bool)
        known: dict[tuple, int] = {}
        for d in range(n_chains) if key[0] < 0 else [int(key[0])]:

            def find(i: int, d: int = d) -> int:
                touched[i] = True
                value = values[i] if plain else freeze(values[i])
                if (d, value) not in known:
                    known[d, value] = level_of(value, d)
                return known[d, value]

            level = [find(i) for i in range(len(values))] if decompose == "eager" else [None] * len(values)
            found, met = widest(near, s, tops[d], level, find, target)
            out.append(pd.DataFrame({"dim": d, "id": list(found), "level": list(found.values()), "what": 0}))
            out.append(pd.DataFrame({"dim": d, "id": 0, "level": [met], "what": 1}))
        out.append(pd.DataFrame({"dim": int(key[0]), "id": 0, "level": [int(touched.sum())], "what": 2}))
        return pd.concat(out)

    shape = "dim int, id bigint, level bigint, what int"
    own = [(d, s, top, 0) for d, top in enumerate(tops)]  # stands also where there is no edge at all
    spark = edges.sparkSession
    found = cut(keyed.groupBy("dim").applyInPandas(one, shape).unionByName(spark.createDataFrame(own, shape)), "chains")
    is_of = lambda k: F.when(F.col("what") == k, F.col("level"))
    counted = found.agg(F.sum(is_of(1)).alias("met"), F.max(is_of(2)).alias("touched"), F.count_if(F.col("what") == 0).alias("n")).first()
    total.supersteps = 1 if execution == "fused" else n_chains
    total.attempted, total.accepted = counted["met"] or 0, counted["n"]
    total.extra["decomposed"] = counted["touched"] or 0
    return found.filter("what = 0").drop("what")


def _reach(edges: DataFrame, s: int) -> DataFrame:
    from ..semirings import boolean
    from .bfs import bfs

    return bfs(AnnotatedGraph(edges.select("src", "dst", F.lit(True).alias("w")), boolean()), s).df.select(F.col("id").alias("src"))


@tidy
def pair(g: AnnotatedGraph, s: int, t: int, prune: bool = False, **options) -> ProvResult:
    """The value at t: every chain ends once t is settled on it. ``prune`` first keeps only edges from which t can be reached."""
    if prune:
        g = g.restrict(vertex_ids=_reach(g.reverse().edges, t).withColumnRenamed("src", "id"))
    return source(g, s, target=t, **options)
