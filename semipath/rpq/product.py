"""Regular path queries: products of graphs with automata, evaluation, conjunctions."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..engines.bfs import bfs
from ..graph import AnnotatedGraph
from ..result import ProvResult
from .automaton import Dfa, compile


def labels_of(g: AnnotatedGraph, limit: int = 10_000) -> list[str]:
    found = [r["label"] for r in g.edges.select("label").distinct().limit(limit + 1).collect()]
    if len(found) > limit:
        raise ValueError(f"over {limit} labels")
    return sorted(found)


def two_way(g: AnnotatedGraph) -> AnnotatedGraph:
    """Adds every edge reversed, its label marked with ^."""
    back = g.reverse().edges.withColumn("label", F.concat(F.lit("^"), "label"))
    return replace(g, edges=g.edges.unionByName(back))


def product(g: AnnotatedGraph, dfa: Dfa, source: int | None = None) -> AnnotatedGraph:
    """Edges between (vertex, state) pairs, numbered id * n + state.

    With ``source`` only pairs that it reaches are built: labels no state reads go first, then a
    traversal over bare endpoints prunes the rest.
    """
    table = F.broadcast(dfa.table(g.edges.sparkSession))  # as many rows as the automaton has moves
    at = lambda v, q: (F.col(v) * dfa.n + F.col(q)).cast("bigint")
    edges = g.edges.join(table, "label").select(at("src", "q").alias("src"), at("dst", "q2").alias("dst"), *g.semiring.names)
    if source is not None:
        near = bfs(AnnotatedGraph(edges, g.semiring), source * dfa.n).df.select(F.col("id").alias("src"))
        edges = edges.join(near, "src", "left_semi")
    return AnnotatedGraph(edges, g.semiring)


def evaluate(g: AnnotatedGraph, source: int, text: str, target: int | None = None, engine: str = "auto", **options) -> ProvResult:
    """(id, value): ⊕ over paths from the source whose labels match."""
    from ..planner import prov

    if "^" in text:
        g = two_way(g)
    dfa = compile(text, labels_of(g))
    out = prov(product(g, dfa, source), source * dfa.n, engine=engine, **options)
    sr = g.semiring
    ends = out.df.filter(F.pmod("id", F.lit(dfa.n)).isin(*sorted(dfa.accepting))) if dfa.accepting else out.df.limit(0)
    ends = ends.select(F.floor(F.col("id") / dfa.n).cast("bigint").alias("id"), *sr.names).groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols())))
    out.stats.extra["states"] = dfa.n
    return ProvResult(ends if target is None else ends.filter(F.col("id") == target), out.stats)


def relation(g: AnnotatedGraph, text: str, max_rounds: int = 1000) -> DataFrame:
    """(src, dst, values) of all pairs that a finite expression links, label by label (acyclic automata)."""
    if "^" in text:
        g = two_way(g)
    dfa, sr = compile(text, labels_of(g)), g.semiring
    table = F.broadcast(dfa.table(g.edges.sparkSession))
    edges = g.edges.join(table, "label")
    front = edges.filter("q = 0").select(F.col("src").alias("s"), F.col("dst").alias("at"), F.col("q2").alias("q"), *sr.names)
    out, rounds = [], 0
    depth = _longest(dfa)
    while rounds < depth:
        out.append(front.filter(F.col("q").isin(*sorted(dfa.accepting))))
        rounds += 1
        if rounds < depth:
            nxt = edges.select(F.col("src").alias("at"), "q", F.col("dst").alias("to"), F.col("q2").alias("q3"), *(F.col(n).alias(f"b_{n}") for n in sr.names))
            front = front.join(nxt, ["at", "q"]).select("s", F.col("to").alias("at"), F.col("q3").alias("q"), *sr.named(sr.times(sr.cols(), sr.cols("b_")))).groupBy("s", "at", "q").agg(*sr.named(sr.plus_agg(sr.cols())))
    rows = out[0]
    for r in out[1:]:
        rows = rows.unionByName(r)
    return rows.groupBy(F.col("s").alias("src"), F.col("at").alias("dst")).agg(*sr.named(sr.plus_agg(sr.cols())))


def _longest(dfa: Dfa) -> int:
    out: dict[int, set[int]] = {}
    for a, _, b in dfa.moves:
        out.setdefault(a, set()).add(b)

    def depth(q: int, seen: frozenset[int]) -> int:
        if q in seen:
            raise ValueError("a conjunction takes expressions without repetition")
        return max((1 + depth(b, seen | {q}) for b in out.get(q, ())), default=0)

    return depth(0, frozenset())


def conjunctive(g: AnnotatedGraph, atoms: list[tuple[str, str, str]], head: list[str]) -> DataFrame:
    """Atoms (x, expression, y) joined on shared variables; ⊗ of their values, ⊕ over what is projected away."""
    sr = g.semiring
    if not sr.props.commutative:
        raise ValueError("a conjunction multiplies in no fixed order; it needs a commutative semiring")
    total, known = None, []
    for x, text, y in atoms:
        part = relation(g, text).select(F.col("src").alias(x), F.col("dst").alias(y), *(F.col(n).alias(f"b_{n}") for n in sr.names)) if x != y else relation(g, text).filter("src = dst").select(F.col("src").alias(x), *(F.col(n).alias(f"b_{n}") for n in sr.names))
        names = list(dict.fromkeys((x, y)))
        if total is None:
            total, known = part.select(*names, *(F.col(f"b_{n}").alias(n) for n in sr.names)), names
            continue
        shared = [v for v in names if v in known]
        if not shared:
            raise ValueError(f"atom ({x}, {y}) shares no variable with those before it")
        joined = total.join(part, shared)
        known = list(dict.fromkeys([*known, *names]))
        total = joined.select(*known, *sr.named(sr.times(sr.cols(), sr.cols("b_"))))
    return total.groupBy(*head).agg(*sr.named(sr.plus_agg(sr.cols())))
