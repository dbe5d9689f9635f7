"""Residual relaxation for k-closed semirings, and for any semiring on acyclic graphs.

A vertex keeps its value and a residual, what was added since it last passed something on. Queues:
``fifo`` takes all residuals a round; ``best`` takes those whose key lies within ``width`` of the best
one; ``topological`` takes a vertex once all its reached predecessors have passed theirs on.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut, reread, store, tidy
from ..semirings.builtin import MONOMIALS
from ..semirings.chains import build_code
from . import arrays, loop, packed
from .bfs import bfs, seeds
from .settle import start


@tidy
def source(
    g: AnnotatedGraph, s, queue: str = "fifo", width: int | None = None, source_value: str = "definition", max_supersteps: int = 10_000, deadline: float | None = None,
    where: str = "auto",
) -> ProvResult:
    """(id, value) from one source, (qid, id, value) from several.

    ``fifo`` on features runs its rounds in one task over arrays up to ``arrays.ROWS`` edges, unless ``where="rounds"``.

    ``source_value="unit"`` sets a source's own value to one at the end, whatever cycles add.
    """
    sr = g.semiring
    if queue == "topological":
        out = topological(g, s)
    else:
        if sr.props.closed_k is None:
            raise ValueError(f"relax needs a k-closed semiring; {sr.name} is not (topological takes any on acyclic graphs)")
        many = not isinstance(s, int)
        keys = ("qid", "id") if many else ("id",)
        seed = start(sr, seeds(g, s) if many else seeds(g, s).drop("qid"))
        edges = cut(g.merge_parallel().edges, "edges")
        if queue == "fifo" and sr.name.startswith("features") and not many and deadline is None and max_supersteps >= 10_000 and where != "rounds" and arrays.fits(edges):
            return _own_value(sr, _arrays(sr, edges, s), s, source_value)
        pick = None
        if queue == "best":
            if sr.best_first is None:
                raise ValueError(f"{sr.name} has no key to take the best residual by")
            if width is None:
                width = edges.agg(F.max(sr.best_first(sr.cols()))).first()[0] or 1
            runs = tuple(range(len(s))) if many and not isinstance(s, DataFrame) else None
            pick = loop.by_rule(sr, lambda k, best: k < best + width, ["qid"] if many else [], runs)
        elif queue != "fifo":
            raise ValueError(f"unknown queue {queue!r}")
        out = loop.run(sr, seed, edges, f"relax_{queue}", keys, pick=pick, residual_is_value=sr.props.oplus_idempotent and sr.props.zero_closed, max_supersteps=max_supersteps, deadline=deadline)
    return _own_value(sr, out, s, source_value)


def _arrays(sr, edges: DataFrame, s: int) -> ProvResult:
    """Whole frontiers of all columns together; a column's cost is its distance from one."""
    started, code, top = time.perf_counter(), build_code(sr), arrays.MOST
    costs = [F.lit(top) - F.get("levels", F.lit(d)) for d in range(code.n_chains)]
    found, (n,) = arrays.run(code.decompose(edges, sr), costs, [top] * code.n_chains, s, "max", "all", together=True, tag="relaxed")
    df = code.recompose(found.select("dim", "id", (F.lit(top) - F.col("cost")).alias("level")), sr, ["id"])
    df = cut(df.filter(~sr.is_zero(sr.cols())), "relaxed")
    return ProvResult(df, Stats("relax_fifo", n["supersteps"], n["attempted"], n["accepted"], seconds=time.perf_counter() - started))


def _own_value(sr, out: ProvResult, s, source_value: str) -> ProvResult:
    if source_value == "unit":
        if not isinstance(s, int):
            raise ValueError("source_value='unit' is for one source")
        own = F.col("id") == s
        out.df, out.packed = out.df.select("id", *(F.when(own, o).otherwise(F.col(n)).alias(n) for n, o in zip(sr.names, sr.one()))), None
    elif source_value != "definition":
        raise ValueError(source_value)
    return out


@tidy
def pair(g: AnnotatedGraph, s: int, t: int, width: int | None = None) -> ProvResult:
    """The value at t; ends when no residual can reach better than the worst entry that t keeps (positive weights)."""
    sr = g.semiring
    if sr.best_first is None or not (sr.props.zero_closed or "k" in sr.params):
        raise ValueError("relax.pair needs a key by which extensions only get worse")
    edges = cut(g.merge_parallel().edges, "edges")
    k = sr.params.get("k", 1)
    width = width or edges.agg(F.max(sr.best_first(sr.cols()))).first()[0] or 1
    key = sr.best_first(sr.cols("r_"))

    def settled(state: DataFrame) -> bool:
        v = sr.cols("v_")[0]
        full = F.element_at(F.filter(v, lambda x: x.isNotNull()), -1) if "k" in sr.params else sr.best_first([v])
        enough = F.size(v) >= k if "k" in sr.params else F.lit(True)
        row = state.agg(F.min(F.when((F.col("id") == t) & enough, full)).alias("t"), F.min(F.when(F.col(f"r_{sr.names[0]}").isNotNull(), key)).alias("p")).first()
        return row["t"] is not None and (row["p"] is None or row["t"] <= row["p"])

    seed = start(sr, seeds(g, s).drop("qid"))
    pick = loop.by_rule(sr, lambda k, best: k < best + width, [], None)
    out = loop.run(sr, seed, edges, "relax_pair", pick=pick, residual_is_value=sr.props.zero_closed and sr.props.oplus_idempotent, stop=settled)
    return ProvResult(out.df.filter(F.col("id") == t), out.stats)


def waves(g: AnnotatedGraph, s: int) -> tuple[DataFrame, Stats]:
    """Values of the part that s reaches, in waves of vertices whose predecessors have all passed on.

    Rows are (id, need, done, values); ``need`` counts edges whose message is still to come. Rows that are
    not done at the end have a cycle at or before them. One job a wave, at most one message an edge.
    """
    sr, started, stats = g.semiring, time.perf_counter(), Stats("relax_topological")
    near = bfs(g, s).df.select("id")
    edges = cut(g.merge_parallel().edges.join(near.withColumnRenamed("id", "src"), "src", "left_semi"), "reach")
    into = edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("need"))
    own = F.col("id") == s
    begin = near.join(into, "id", "left").select("id", F.coalesce("need", F.lit(0)).alias("need"), F.lit(False).alias("done"), *(F.when(own, o).alias(n) for n, o in zip(sr.names, sr.named(sr.one()))))
    ready = (F.col("need") == 0) & ~F.col("done")
    facts = {"ready": F.count_if(ready), "bytes": F.sum(F.when(ready, held_bytes(sr)))}
    # a version holds the rows that were still open; those ready in it are done, and stay there
    paths: list[str] = []

    def version(df: DataFrame) -> tuple[DataFrame, dict]:
        seen = Observation()
        paths.append(store(df.observe(seen, *(c.alias(k) for k, c in facts.items())), "wave"))
        return reread(df, paths[-1]), seen.get

    state, got = version(begin)
    while got["ready"]:
        now = state.filter(ready).select(F.col("id").alias("src"), *(F.col(n).alias(f"q_{n}") for n in sr.names))
        small = got["ready"] <= loop.BROADCAST_ROWS and got["bytes"] <= loop.BROADCAST_BYTES
        now = F.broadcast(now) if small else now.hint("merge")  # sizes of files say little of nested values
        sent = edges.join(now, "src")
        out = [F.when(F.col(f"q_{n}").isNotNull(), x) for n, x in zip(sr.names, sr.times(sr.cols("q_"), sr.cols()))]
        mail = sent.select(F.col("dst").alias("id"), F.lit(-1).cast("bigint").alias("need"), F.lit(None).cast("boolean").alias("done"), *sr.named(out))
        kept = state.filter(~ready).select("id", "need", "done", *sr.names)
        joined = kept.unionByName(mail).groupBy("id").agg(F.sum("need").alias("need"), F.bool_or("done").alias("done"), *sr.named(_some(sr)))
        state, got = version(joined)
        stats.supersteps += 1
    done = state.sparkSession.read.schema(state.schema).parquet(*paths).filter("need = 0").withColumn("done", F.lit(True))
    stats.attempted = edges.count()
    stats.seconds = time.perf_counter() - started
    return done.unionByName(state.filter("need <> 0")), stats


def held_bytes(sr):
    """Bytes of a value in memory, roughly; nested arrays are counted by what they hold."""
    out = F.lit(48).cast("bigint")
    for n, t in sr.columns:
        if t == MONOMIALS:
            out = out + F.coalesce(F.aggregate(n, F.lit(0).cast("bigint"), lambda s, x: s + 64 + 8 * F.size(x["m"])), F.lit(0))
        elif t.startswith("array"):
            out = out + F.coalesce(F.size(n), F.lit(0)) * (8 if t == "array<bigint>" else 64)
        else:
            out = out + 32
    return out


def _some(sr) -> list:
    """⊕ of a group's rows, NULL where none has a value."""
    any_value = F.count(sr.names[0]) > 0
    return [F.when(any_value, a) for a in sr.plus_agg(sr.cols())]


def topological(g: AnnotatedGraph, s: int) -> ProvResult:
    """One pass by waves over the acyclic part that s reaches; takes any semiring. Polynomials over few variables go packed."""
    if g.semiring.name == "polynomial" and isinstance(s, int) and (found := packed.run(g.edges, s)):
        return ProvResult(found[0].polynomials(), found[1], found[0])
    state, stats = waves(g, s)
    if state.filter("NOT done").limit(1).count():
        raise ValueError("the reachable part has a cycle")
    return ProvResult(state.select("id", *g.semiring.names), stats)
