"""Polynomials specialised to other semirings, paths listed one by one, and the four readings of one feature."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engines import relax, settle
from .engines.bfs import seeds
from .engines.loop import BROADCAST_ROWS
from .engines.packed import PackedPolynomials
from .graph import AnnotatedGraph
from .result import ProvResult
from .runtime import cut, cut_counted, tidy
from .semirings import Semiring, every_edge, features, some_edge


def _times_c(value: DataFrame, sr: Semiring, *keep: str) -> DataFrame:
    """Products ``p`` added up ``c`` times."""
    if sr.props.oplus_idempotent:
        return value.select(*keep, "p")
    plus = lambda a, b: F.struct(*sr.named(sr.plus([a[n] for n in sr.names], [b[n] for n in sr.names])))
    return value.select(*keep, F.aggregate(F.slice(F.array_repeat("p", F.col("c").cast("int")), 2, F.greatest(F.col("c").cast("int") - 1, F.lit(0))), F.col("p"), plus).alias("p"))


@tidy
def evaluate_packed(polynomials: PackedPolynomials, sr: Semiring, values: DataFrame) -> DataFrame:
    """As ``evaluate_poly``: each distinct monomial is multiplied out once, and meets all its places by its integer."""
    rows = polynomials.rows()
    keys, got = cut_counted(rows.select("key").distinct(), "keys")
    monomials = keys.select(F.col("key").alias("id"), F.array(F.struct(polynomials.variables(F.col("key")).alias("m"), F.lit(1).cast("bigint").alias("c"))).alias("w"))
    products = evaluate_poly(monomials, sr, values).select(F.col("id").alias("key"), F.struct(*sr.cols()).alias("p"))
    products = cut(products, "products")
    met = rows.join(F.broadcast(products) if got["n"] <= BROADCAST_ROWS else products, "key")
    return _times_c(met, sr, "id").select("id", "p.*").groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols())))


def evaluate_poly(polynomials: DataFrame, sr: Semiring, values: DataFrame, id_col: str = "id", poly_col: str = "w") -> DataFrame:
    """(id, value columns): polynomials (id, w) with the variables replaced by ``values`` (var and the semiring's columns).

    Monomials become rows, their variables meet the values by a join on ``var``, and one grouped fold a monomial
    multiplies them. A coefficient c is the c-fold ⊕ (one times itself where ⊕ is idempotent). A monomial with a
    variable that has no value is zero, as is an identifier all of whose monomials are.
    """
    if not sr.props.commutative:
        raise ValueError(f"{sr.name} does not commute, and monomials have no order")
    rows = polynomials.select(F.col(id_col).alias("id"), F.posexplode(poly_col).alias("at", "x")).select("id", "at", F.col("x.c").alias("c"), F.col("x.m").alias("m"))
    one = F.struct(*sr.named(sr.one()))
    shape = ", ".join(f"{n}: {t}" for n, t in sr.columns).replace(": ", ":")
    own = F.array_sort(F.collect_list(F.when(F.col("hit"), F.struct(*sr.cols()))))
    times = lambda a, b: F.struct(*sr.named(sr.times([a[n] for n in sr.names], [b[n] for n in sr.names])))
    spread = rows.select("id", "at", "c", F.size("m").alias("degree"), F.explode_outer("m").alias("var"))
    met = spread.join(values.select("var", F.lit(True).alias("hit"), *sr.names), "var", "left")
    folded = met.groupBy("id", "at", "c", "degree").agg(own.alias("own")).filter(F.size("own") == F.col("degree"))
    product = F.aggregate("own", one.cast(f"struct<{shape}>"), times)
    value = folded.select("id", "c", product.alias("p"))
    return _times_c(value, sr, "id").select("id", "p.*").groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols())))


@tidy
def enumerate_paths(g: AnnotatedGraph, s: int, max_hops: int, most: int = 10_000_000) -> ProvResult:
    """(id, path, value) of every path from s with at most ``max_hops`` edges; the baseline that lists what engines sum.

    Paths are multiplied without limit on cyclic graphs, so more than ``most`` of them raise.
    """
    sr = g.semiring
    edges = cut(g.edges.select("src", "dst", *(F.col(n).alias(f"e_{n}") for n in sr.names)), "edges")
    layer = cut(seeds(g, s).select("id", F.array("id").alias("path"), *sr.named(sr.one())), "paths")
    found, total = layer, 1
    out = settle.Stats("enumerate")
    for _ in range(max_hops):
        met = layer.join(edges, F.col("id") == F.col("src"))
        layer = cut(met.select(F.col("dst").alias("id"), F.concat("path", F.array("dst")).alias("path"), *sr.named(sr.times(sr.cols(), sr.cols("e_")))), "paths")
        n = layer.count()
        total += n
        out.supersteps += 1
        if not n:
            break
        if total > most:
            raise ValueError(f"over {most} paths")
        found = found.unionByName(layer)
    out.attempted = total - 1
    return ProvResult(found, out)


def path_feature(g: AnnotatedGraph, s: int, feature, paths: str = "some", edges: str = "every", threshold: int | None = None) -> ProvResult:
    """(id, w[, holds]): the highest t such that ``paths`` (some or every) have ``edges`` (some or every) of a feature of at least t.

    With a threshold, ``holds`` says whether t reaches it. The feature is a column expression over edges, 0 or more.
    """
    modes = {
        ("some", "every"): (features(1, dual=True), lambda h: settle.source(h, s)), ("every", "some"): (features(1), lambda h: settle.source(h, s)),
        ("some", "some"): (some_edge(), lambda h: relax.source(h, s)), ("every", "every"): (every_edge(), lambda h: relax.source(h, s)),
    }
    if (paths, edges) not in modes:
        raise ValueError("paths and edges are 'some' or 'every'")
    sr, run = modes[paths, edges]
    out = run(g.lift(sr, [feature]))
    df = out.df.select("id", F.col(sr.names[0]).alias("w"))
    return ProvResult(df if threshold is None else df.withColumn("holds", F.col("w") >= threshold), out.stats)
