"""Which engine evaluates which semiring: the most specialised one that its properties allow."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import semirings as S
from .engines import closure, counting, eliminate, perchain, relax, settle
from .engines.bfs import bfs
from .graph import AnnotatedGraph
from .result import ProvResult
from .semirings import Semiring


def has_code(sr: Semiring) -> bool:
    return sr.props.lattice and (sr.name.startswith(("features", "divisor")) or sr.name in ("boolean", "posbool"))


def choose(sr: Semiring, acyclic: bool = False, pair: bool = False, all_pairs: bool = False, values_wanted: bool = True) -> str:
    """Engine name by the order of tests; raises naming the missing property."""
    p = sr.props
    if all_pairs and p.has_star:
        return "squaring" if p.oplus_idempotent and p.closed_k is not None else "closure"
    if sr.name == "boolean" and not values_wanted:
        return "bfs"
    if p.zero_closed and p.total_order and sr.best_first is not None:
        return "settle"
    if has_code(sr):
        return "perchain"
    if acyclic:
        return "topological"
    if p.closed_k is not None:
        return "relax"
    if sr.name == "counting":
        return "counting"
    if p.c_complete and p.has_star:
        return "eliminate" if pair else "eliminate_source"
    raise ValueError(f"{sr.name} on a cyclic graph: it is not k-closed and has no c-complete star")


def prov(g: AnnotatedGraph, source: int, target: int | None = None, rpq: str | None = None, engine: str = "auto", acyclic: bool = False, include_unreached: bool = False, **options) -> ProvResult:
    """Provenance from a source, to one target or to all, optionally along a label expression."""
    if rpq is not None:
        from .rpq import evaluate

        return evaluate(g, source, rpq, target, engine=engine, acyclic=acyclic, **options)
    if engine == "auto":
        engine = choose(g.semiring, acyclic=acyclic, pair=target is not None)
    if engine == "eliminate":
        if target is None:
            raise ValueError("eliminate answers one pair; eliminate_source answers all targets")
        return eliminate.pair(g, source, target, **options)
    run = {
        "settle": lambda: settle.source(g, source, **options), "perchain": lambda: perchain.source(g, source, **options), "relax": lambda: relax.source(g, source, **options),
        "topological": lambda: relax.source(g, source, queue="topological"), "counting": lambda: counting.source(g, source), "bfs": lambda: bfs(g, source), "eliminate_source": lambda: eliminate.source(g, source, **options),
    }
    if engine not in run:
        raise ValueError(f"unknown engine {engine!r}")
    out = run[engine]()
    if target is not None:
        out.df = out.df.filter(f"id = {int(target)}")
    if include_unreached:
        out.df = g.ids().join(out.df, "id", "left")
    return out


def prov_batch(g: AnnotatedGraph, pairs: DataFrame, **options) -> ProvResult:
    """(qid, s, t, values) for a table (qid, s, t): one loop for all sources."""
    from pyspark.sql import functions as F

    out = settle.source(g, pairs.select("qid", F.col("s").alias("id")), **options)
    got = pairs.join(out.df.withColumnRenamed("id", "t"), ["qid", "t"], "left")
    return ProvResult(got.select("qid", "s", "t", *g.semiring.names), out.stats)


#: Vertices up to which closure takes its pivots one by one, and the size of its blocks beyond.
SINGLE_PIVOTS, BLOCK = 200, 256


def all_pairs(g: AnnotatedGraph, **options) -> ProvResult:
    if choose(g.semiring, all_pairs=True) == "squaring":
        return closure.squaring(g, **options)
    return closure.all_pairs(g, **options) if g.ids().count() <= SINGLE_PIVOTS else closure.blocked(g, BLOCK, **options)


def every_semiring() -> list[Semiring]:
    return [
        S.tropical(), S.topk(1), S.topk(3), S.counting(), S.boolean(), S.features(1), S.features(3), S.features(3, dual=True), S.polynomial(), S.series(3), S.shortest_label(),
        S.divisor(60), S.divisor(60, "gcd"), S.posbool(), S.absorptive(), S.regular(), S.some_edge(), S.every_edge(), S.product(S.tropical(), S.features(2, dual=True)),
    ]


def engines_for(sr: Semiring) -> list[str]:
    """All engines whose requirements hold, most specialised first."""
    p = sr.props
    fits = [
        ("settle", p.zero_closed and p.total_order and sr.best_first is not None), ("perchain", has_code(sr)), ("relax", p.closed_k is not None),
        ("eliminate", p.has_star and p.c_complete), ("closure", p.has_star), ("topological", True),
    ]
    return [name for name, ok in fits if ok]


NOTES = {"posbool": "positive Boolean functions, as for set semantics of relational queries", "absorptive": "absorptive polynomials, as for recursive rules"}


def taxonomy(spark: SparkSession) -> DataFrame:
    """Semirings by property, with the engine chosen on cyclic graphs and all that apply."""
    rows = []
    for sr in every_semiring():
        p = sr.props
        try:
            chosen = choose(sr)
        except ValueError:
            chosen = "none"
        rows.append((sr.name, p.commutative, p.oplus_idempotent, p.otimes_idempotent, p.closed_k, p.zero_closed, p.total_order, p.has_star, p.c_complete, p.lattice, chosen, ",".join(engines_for(sr)), NOTES.get(sr.name, "")))
    return spark.createDataFrame(rows, "semiring string, commutative boolean, plus_idempotent boolean, times_idempotent boolean, closed_k int, zero_closed boolean, total_order boolean, has_star boolean, c_complete boolean, lattice boolean, engine string, engines string, note string")


def explain(sr: Semiring, **where) -> str:
    """Why an engine was chosen, in words."""
    p = sr.props
    facts = [name for name, ok in (("0-closed", p.zero_closed), (f"{p.closed_k}-closed", p.closed_k not in (None, 0)), ("total order", p.total_order), ("⊗-idempotent", p.otimes_idempotent), ("c-complete star", p.c_complete and p.has_star)) if ok]
    return f"{sr.name}: {', '.join(facts) or 'no closure property'} → {choose(sr, **where)}"
