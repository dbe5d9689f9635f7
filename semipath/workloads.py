"""Experiment workloads: run logs of engines over grids of parameters, and their summaries."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import planner, treewidth, views
from .engines import closure, eliminate, perchain, relax, settle
from .engines.bfs import bfs
from .engines.loop import Unfinished
from .graph import AnnotatedGraph, feature_values
from .result import ProvResult
from .semirings import Semiring, divisor, features, topk, tropical
from .runtime import cut
from .semirings import chains as C
from .semirings import laws
from .semirings.builtin import exponents_of

def logged(run, *args, **options) -> ProvResult:
    """A run, or only its counters where it did not end in time."""
    try:
        return run(*args, **options)
    except Unfinished as e:
        return ProvResult(None, e.stats)


LOG = "dataset string, engine string, semiring string, weights string, k int, m int, seconds double, supersteps int, attempted bigint, accepted bigint, timed_out boolean, vertices bigint"


def row(dataset: str, r: ProvResult, sr: Semiring, weights: str = "original", k: int = 1, m: int = 0, vertices: int = 0) -> tuple:
    s = r.stats
    return dataset, s.engine, sr.name, weights, k, m, float(s.seconds), s.supersteps, s.attempted, s.accepted, s.timed_out, vertices


def log(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, LOG)


def ten_pairs(n: int, slice_: int = 50) -> list[tuple[int, int]]:
    """Ten pairs in a seeded order of a slice of the ids."""
    found = sorted(((s * 7919 + t * 104729) % 1000003, s, t) for s in range(min(n, slice_)) for t in range(min(n, slice_)) if s != t)
    return [(s, t) for _, s, t in found[:10]]


def distances(spark: SparkSession, sf_dir: str, names: tuple = ("road", "random", "trust"), modes: tuple = ("original", "random", "same")) -> DataFrame:
    """Traversal, settle, relax (tropical and top-1) on each data set and weight mode."""
    rows = []
    make = {"road": views.road, "random": views.random_graph, "trust": views.trust, "social": views.social, "bio": views.bio}
    for name in names:
        for mode in modes:
            g = make[name](spark, sf_dir, mode)
            s = views.random_source(g) if name == "random" else 0
            rows.append(row(name, bfs(g, s), tropical(), mode))
            rows.append(row(name, settle.source(g, s, "bucket", 6000 if mode != "same" else 1), tropical(), mode))
            rows.append(row(name, relax.source(g, s), tropical(), mode))
            rows.append(row(name, relax.source(g.lift(topk(1), [F.array("w")]), s), topk(1), mode))
    return log(spark, rows)


def topk_grid(spark: SparkSession, sf_dir: str, ks: tuple = (1, 2, 4, 8, 16, 32), modes: tuple = ("original", "random", "same"), view: str = "road", deadline: float | None = None) -> DataFrame:
    """Time and relaxations in k by weight mode."""
    rows = []
    for mode in modes:
        g = {"road": views.road, "trust": views.trust}[view](spark, sf_dir, mode)
        for k in ks:
            rows.append(row(view, logged(relax.source, g.lift(topk(k), [F.array("w")]), 0, deadline=deadline), topk(k), mode, k))
    return log(spark, rows)


def topk_relaxations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Relaxations of top-k on the trust graph for k = 1, 2, 4."""
    return topk_grid(spark, sf_dir, (1, 2, 4), ("original",), "trust").select("dataset", "k", "supersteps", "attempted", "accepted")


def elimination_orders(spark: SparkSession, sf_dir: str, orders: tuple = ("id", "degree", "degree_desc", "fill", "simplicial"), t: int = 7) -> DataFrame:
    """Orders of elimination on the trade graph with two weight modes."""
    rows = []
    for mode in ("original", "same"):
        g = views.trade(spark, sf_dir)
        g = g if mode == "original" else g.lift(tropical(), [F.lit(1)])
        rows += [row("trade", eliminate.pair(g, 0, t, order=o), tropical(), mode) for o in orders]
    return log(spark, rows)


def feature_engines(spark: SparkSession, sf_dir: str, m: int = 5) -> DataFrame:
    """Eliminate, relax and perchain on three features."""
    rows, sr = [], features(3)
    for name, make in (("road", views.road), ("trust", views.trust)):
        g = cut_edges(make(spark, sf_dir).lift(sr, feature_values(3, m)).merge_parallel())
        rows += [row(name, relax.source(g, 0), sr, k=3, m=m), row(name, perchain.source(g, 0), sr, k=3, m=m)]
    g = cut_edges(views.trade(spark, sf_dir).lift(sr, feature_values(3, m)))
    rows += [row("trade", r, sr, k=3, m=m) for r in (eliminate.pair(g, 0, 7), relax.source(g, 0), perchain.source(g, 0))]
    return log(spark, rows)


def feature_grid(spark: SparkSession, sf_dir: str, ks: tuple = (1, 2, 3, 4, 6, 8), ms: tuple = (2, 4, 8), deadline: float | None = None) -> DataFrame:
    """Number of features by values of each, relax and perchain."""
    rows, g = [], cut_edges(views.road(spark, sf_dir))
    for k in ks:
        for m in ms:
            f = g.lift(features(k), feature_values(k, m))
            rows += [row("road", logged(relax.source, f, 0, deadline=deadline), f.semiring, k=k, m=m), row("road", perchain.source(f, 0), f.semiring, k=k, m=m)]
    return log(spark, rows)


def random_growth(spark: SparkSession, sf_dir: str, sizes: tuple = (1000, 4000, 15000)) -> DataFrame:
    """Three features on random graphs of growing size; three sources each."""
    rows, sr = [], features(3)
    for n in sizes:
        g = views.random_graph(spark, sf_dir, limit=n)
        for s in [r["src"] for r in g.edges.groupBy("src").count().filter("count >= 3").orderBy("src").limit(3).collect()]:
            f = g.lift(sr, feature_values(3, 5))
            rows += [row("random", relax.source(f, s), sr, k=3, m=5, vertices=n), row("random", perchain.source(f, s), sr, k=3, m=5, vertices=n)]
    return log(spark, rows)


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Decomposition, stopping, start-up and schedule switches of per-chain runs; ``extensions`` is at most chains times edges when settling."""
    g = cut_edges(views.trust(spark, sf_dir).lift(features(3), feature_values(3, 5)).merge_parallel())
    runs = {
        "heap": {}, "heap_sequential": {"execution": "sequential"}, "heap_eager": {"decompose": "eager"}, "ties": {"schedule": "ties"}, "no_zero_stop": {"schedule": "ties", "zero_stop": False},
        "full_init": {"schedule": "ties", "lazy_init": False}, "frontiers": {"schedule": "all"},
    }
    bound = 3 * g.edges.count()
    rows, base = [], None
    for name, options in runs.items():
        r = perchain.source(g, 0, **options)
        base = base or r.df
        same = base.exceptAll(r.df).union(r.df.exceptAll(base)).limit(1).count() == 0
        rows.append((name, r.stats.extra["decomposed"], r.stats.supersteps, r.stats.attempted, r.stats.attempted <= bound, same, float(r.stats.seconds)))
    return spark.createDataFrame(rows, "variant string, decomposed bigint, supersteps int, extensions bigint, in_bound boolean, agrees boolean, seconds double")


def treewidths(spark: SparkSession, sf_dir: str, names: tuple = ("trade", "road", "chain", "turns", "session"), max_edges: int = 300_000) -> DataFrame:
    """Sizes of views and bounds of their treewidth; no upper bound where elimination passes ``max_edges``."""
    make = {"trade": views.trade, "road": views.road, "chain": views.chain, "turns": views.turns, "session": views.session, "trust": views.trust, "random": views.random_graph, "social": views.social, "bio": views.bio}
    rows = []
    for name in names:
        g = make[name](spark, sf_dir)
        g = AnnotatedGraph(cut(g.edges, "view"), g.semiring)
        try:
            upper = treewidth.upper(g, max_edges=max_edges)[0]
        except RuntimeError:
            upper = None
        rows.append((name, g.ids().count(), g.edges.count(), treewidth.lower(g), upper))
    return spark.createDataFrame(rows, "dataset string, vertices bigint, edges bigint, lower bigint, upper bigint")


def engine_comparison(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Engines that answer the same question on the trade graph: whether they agree, and their counters."""
    g = views.trade(spark, sf_dir)
    found = {
        "settle": settle.source(g, 0), "relax": relax.source(g, 0), "eliminate": eliminate.source(g, 0), "heap": settle.source(g, 0, "heap"),
        "squaring": ProvResult(closure.squaring(g).df.filter("src = 0").select(F.col("dst").alias("id"), "w"), settle.Stats("squaring")),
    }
    base = found["settle"].df.select("id", "w")
    rows = [(name, r.stats.supersteps, r.stats.attempted, r.df.select("id", "w").exceptAll(base).union(base.exceptAll(r.df.select("id", "w"))).count() == 0) for name, r in found.items()]
    return spark.createDataFrame(rows, "engine string, supersteps int, attempted bigint, agrees boolean")


def summary(runs: DataFrame, *by: str) -> DataFrame:
    """Mean, least and most seconds and relaxations by group, and the spread."""
    return runs.groupBy(*by).agg(F.avg("seconds").alias("mean_s"), F.min("seconds").alias("min_s"), F.max("seconds").alias("max_s"), (F.max("seconds") / F.min("seconds")).alias("spread"), F.avg("attempted").alias("attempted"))


def slope(runs: DataFrame, x: str, y: str, *by: str) -> DataFrame:
    """Growth of y as a power of x."""
    return runs.filter(F.col(y) > 0).groupBy(*by).agg(F.regr_slope(F.log(y), F.log(x)).alias("power"))


def speedup(runs: DataFrame, a: str, b: str, *by: str) -> DataFrame:
    """Seconds of engine a over those of b, and its orders of magnitude."""
    mean = runs.groupBy(*by, "engine").agg(F.avg("seconds").alias("s"))
    x, y = (mean.filter(F.col("engine") == e).select(*by, F.col("s").alias(n)) for e, n in ((a, "a_s"), (b, "b_s")))
    return x.join(y, list(by)).withColumn("ratio", F.col("a_s") / F.col("b_s")).withColumn("magnitude", F.log10("ratio"))


# --- lattices and laws ----------------------------------------------------------------------------------
def _divisors(n: int) -> tuple[Semiring, list[tuple]]:
    sr = divisor(n)
    primes = sr.params["primes"]
    return sr, [tuple(sum(d % p**e == 0 for e in range(1, m + 1)) for p, m in primes.items()) for d in range(1, n + 1) if n % d == 0]


def _number(x: tuple, sr: Semiring) -> int:
    return math.prod(p**e for p, e in zip(sr.params["primes"], x))


def edge_divisors(spark: SparkSession, sf_dir: str, n: int) -> tuple[Semiring, list[tuple]]:
    """The lattice that the divisors of n on the road's edges generate; an edge's weight picks one."""
    sr, values = _divisors(n)
    number = F.element_at(F.array(*(F.lit(_number(x, sr)) for x in values)), (F.col("w") % len(values) + 1).cast("int"))
    met = views.road(spark, sf_dir).edges.select(number.alias("n")).distinct().collect()  # at most the divisors of n
    by_number = {_number(x, sr): x for x in values}
    return sr, C.generated_lattice([by_number[r["n"]] for r in met], sr)


def irreducibles(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    sr, values = edge_divisors(spark, sf_dir, n)
    return spark.createDataFrame([(_number(x, sr),) for x in C.join_irreducibles(values, sr)], "element int")


def cover_pairs(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    sr, values = edge_divisors(spark, sf_dir, n)
    return spark.createDataFrame([(_number(x, sr), _number(y, sr)) for x, y in C.covers(values, sr)], "lower bigint, upper bigint")


def embedding(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    sr, values = edge_divisors(spark, sf_dir, n)
    cover = C.chain_cover(C.join_irreducibles(values, sr), sr)
    return spark.createDataFrame(C.check_embedding(values, cover, sr), "check_name string, ok boolean")


#: Edges whose weights are equal modulo this have the same values in all semirings of ``edge_values``.
RESIDUES = 60


def edge_values(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """For each semiring the distinct values that the weights of all edges of the road have in it, from one scan."""
    w = F.col("w")
    long = lambda c: c.cast("bigint")
    monomial = lambda m, c: F.struct(m.cast("array<bigint>").alias("m"), long(F.lit(c)).alias("c"))
    either = lambda a, b: F.when(w % 2 == 0, a).otherwise(b)
    poly = either(F.array(monomial(F.array(w % 3), 1)), F.array(monomial(F.array(), 1), monomial(F.array(w % 3), 2)))
    letter = either(F.lit("a"), F.lit("b"))
    three = [w % 3, w % 4, w % 2]
    forms = {
        "tropical": [w % 12], "top1": [F.array(w % 12)], "top3": [either(F.array(w % 3), F.array(w % 4, w % 4 + w % 3))], "counting": [F.when(w % 5 == 0, -1).otherwise(w % 5)], "boolean": [w % 2 == 0],
        "features1": [w % 12], "features3": three, "features3d": three, "some_edge": [w % 12], "every_edge": [w % 12], "polynomial": [poly], "series3": [poly],
        "shortest_label": [F.struct(long(w % 3).alias("d"), F.lit(1).alias("n"), F.array(letter).alias("p"))], "regular": [letter], "tropicalxfeatures2d": three,
        "posbool": [F.array(either(F.array(w % 3), F.array(w % 3, w % 3 + 1)))], "absorptive": [F.array(either(F.array(w % 3), F.array(w % 3, w % 3)))],
    }
    met = cut(views.road(spark, sf_dir).edges.select((w % RESIDUES).alias("w")).distinct(), "residues")
    out = {}
    for sr in planner.every_semiring():
        name = "shortest_label" if sr.name.startswith("shortest_label") else sr.name
        if name.startswith("divisor"):
            _, values = _divisors(60)
            number = F.element_at(F.array(*(long(F.lit(_number(x, sr))) for x in values)), (w % len(values) + 1).cast("int"))
            columns = exponents_of(number, sr)
        else:
            columns = forms[name]
        out[sr.name] = met.select(*(c.cast(t).alias(n) for (n, t), c in zip(sr.columns, columns))).distinct()
    return out


#: Values by hand, for tests of the laws themselves.
SAMPLES = {
    "tropical": [(0,), (1,), (3,), (7,)], "top3": [([0],), ([1, 2],), ([1, 3, 3],), ([2, 2, 9],)], "counting": [(1,), (2,), (-1,), (5,)], "boolean": [(True,), (False,)],
    "features3": [(0, 0, 0), (1, 0, 2), (0, 3, 1), (2, 2, 2)], "features3d": [(0, 0, 0), (1, 0, 2), (0, 3, 1), (2, 2, 2)], "some_edge": [(0,), (1,), (4,)], "every_edge": [(9,), (1,), (4,)],
    "top1": [([0],), ([3],), ([7],)], "features1": [(0,), (3,), (5,)], "divisor60_gcd": [(0, 0, 0), (1, 0, 0), (0, 1, 0), (2, 0, 1)],
    "polynomial": [([([], 1)],), ([([1], 1)],), ([([], 2), ([1, 2], 1)],), ([([2], 3)],)], "series3": [([([], 1)],), ([([1], 1)],), ([([1], 2), ([1, 2], 1)],), ([([2], 3)],)],
    "shortest_label_shortlex": [((0, 0, []),), ((2, 1, ["a"]),), ((2, 2, ["a", "b"]),), ((1, 1, ["c"]),)], "regular": [("ε",), ("a",), ("b",), ("a.b",)],
    "tropicalxfeatures2d": [(0, 9, 9), (3, 1, 4), (2, 5, 2), (7, 4, 4)], "divisor60_lcm": [(2, 1, 1), (1, 0, 0), (0, 1, 0), (2, 0, 1)], "posbool": [([[]],), ([[1]],), ([[1, 2]],), ([[1], [2, 3]],)], "absorptive": [([[]],), ([[1]],), ([[1, 1, 2]],), ([[1], [2, 3]],)],
}


#: Expressions stand for languages: these laws hold of the strings too, the others only of what they denote.
OF_STRINGS = ("plus_commutative", "plus_idempotent", "times_associative", "times_unit")


def promised(sr: Semiring) -> list[str]:
    """Laws that a semiring's declaration promises of its stored values."""
    held = [law for law, ok in laws.expected(sr).items() if ok]
    return [law for law in held if law in OF_STRINGS] if sr.name == "regular" else held


def overheads(spark: SparkSession, sf_dir: str, modes: tuple = ("original", "random", "same"), text: str = "has_nation.has_customer.placed") -> DataFrame:
    """(measure, dataset, weights, value): run times of settling over traversal, of each weight mode over the original
    one, of a path expression over the plain run on the same labelled graph, and the states of its automaton."""
    rows, first = [], None
    for mode in modes:
        g = cut_edges(views.trust(spark, sf_dir, mode))
        plain, found = bfs(g, 0).stats.seconds, settle.source(g, 0).stats.seconds
        first = first or found
        rows += [("settle_over_traversal", "trust", mode, found / plain), ("weights_over_original", "trust", mode, found / first)]
    g = cut_edges(views.schema_graph(spark, sf_dir))
    plain, limited = planner.prov(g, 0), planner.prov(g, 0, rpq=text)
    rows += [("expression_over_plain", "schema", "original", limited.stats.seconds / plain.stats.seconds), ("automaton_states", "schema", "original", float(limited.stats.extra["states"]))]
    rows += [("reached_plain", "schema", "original", float(plain.df.count())), ("reached_expression", "schema", "original", float(limited.df.count()))]
    return spark.createDataFrame(rows, "measure string, dataset string, weights string, value double")


def cut_edges(g: AnnotatedGraph) -> AnnotatedGraph:
    return AnnotatedGraph(cut(g.edges, "edges"), g.semiring, g.vertices)


def law_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Laws that each semiring's declaration promises, checked on all triples of the values that the road's edges have in it."""
    out, values = None, edge_values(spark, sf_dir)
    for sr in planner.every_semiring():
        held = laws.check(sr, values[sr.name]).select(F.lit(sr.name).alias("semiring"), "law", "ok").filter(F.col("law").isin(*promised(sr)))
        out = held if out is None else out.unionByName(held)
    return out


def taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planner's table of semirings, with the number of laws that hold of the road's edge values, and whether all promised ones do."""
    held = law_table(spark, sf_dir).groupBy("semiring").agg(F.count_if("ok").alias("laws_held"), F.bool_and("ok").alias("holds_on_edges"))
    return planner.taxonomy(spark).join(F.broadcast(held), "semiring", "left")  # one row a semiring


def vehicle(spark: SparkSession) -> DataFrame:
    """The vehicle example: least height class needed, and whether a station lies on the way, with and without one road."""
    roads = [(0, 1, 4.0, 0), (1, 2, 4.5, 0), (2, 3, 5.0, 0), (0, 3, 2.1, 0), (3, 4, 9.0, 1)]
    rows = []
    for link in (True, False):
        edges = spark.createDataFrame([(a, b, int(h * 1000), st) for a, b, h, st in roads if link or (a, b) != (1, 2)], "src bigint, dst bigint, h bigint, st bigint")
        heights = AnnotatedGraph.of(edges, features(1, dual=True), [F.col("h")])
        stations = AnnotatedGraph.of(edges, views_some(), [F.col("st")])
        h = settle.source(heights, 0, "all").df.filter("id = 4").first()["f1"]
        s = relax.source(stations, 0).df.filter("id = 4").first()["w"]
        rows.append((link, h / 1000, s > 0))
    return spark.createDataFrame(rows, "with_link boolean, height double, station boolean")


def views_some() -> Semiring:
    from .semirings import some_edge

    return some_edge()
