"""Matrix closure (all pairs) over coordinate matrices (src, dst, value).

* ``all_pairs``: pivots one after another, as elimination does but without removal.
* ``squaring``: for idempotent ⊕, squares of 1 ⊕ A until nothing changes; logarithmically many rounds.
* ``blocked``: block pivots; blocks of values meet in cogroups, so one round serves many pivots.
* ``power_sum``: the sum of the first powers, exact for acyclic matrices of that depth.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult, Stats
from ..runtime import cut
from ..semirings import Semiring

MAX_VERTICES = 100_000


def _start(g: AnnotatedGraph, allow_quadratic: bool) -> tuple[Semiring, DataFrame, DataFrame]:
    sr = g.semiring
    if not sr.props.has_star:
        raise ValueError(f"closure needs a star; {sr.name} has none")
    ids = cut(g.ids(), "ids")
    if not allow_quadratic and ids.count() > MAX_VERTICES:
        raise ValueError("all pairs of so many vertices; pass allow_quadratic=True to go on")
    return sr, cut(g.merge_parallel().edges.select("src", "dst", *sr.names), "matrix"), ids


def with_unit(matrix: DataFrame, ids: DataFrame, sr: Semiring) -> DataFrame:
    """⊕ the unit on the diagonal: the empty path of every vertex."""
    unit = ids.select(F.col("id").alias("src"), F.col("id").alias("dst"), *sr.named(sr.one()))
    return _summed(matrix.unionByName(unit), sr)


def _summed(rows: DataFrame, sr: Semiring) -> DataFrame:
    out = rows.groupBy("src", "dst").agg(*sr.named(sr.plus_agg(sr.cols())))
    return out if sr.is_zero is None else out.filter(~sr.is_zero(sr.cols()))


def multiply(a: DataFrame, b: DataFrame, sr: Semiring) -> DataFrame:
    """Rows of A B before summing."""
    x = a.select("src", F.col("dst").alias("mid"), *(F.col(n).alias(f"a_{n}") for n in sr.names))
    y = b.select(F.col("src").alias("mid"), "dst", *(F.col(n).alias(f"b_{n}") for n in sr.names))
    return x.join(y, "mid").select("src", "dst", *sr.named(sr.times(sr.cols("a_"), sr.cols("b_"))))


def all_pairs(g: AnnotatedGraph, allow_quadratic: bool = False) -> ProvResult:
    sr, matrix, ids = _start(g, allow_quadratic)
    started, stats = time.perf_counter(), Stats("closure_pivot")
    for k in [r["id"] for r in ids.orderBy("id").collect()]:  # the pivots' ids alone, under MAX_VERTICES
        loop = F.broadcast(matrix.filter((F.col("src") == k) & (F.col("dst") == k)).select(*(F.col(n).alias(f"l_{n}") for n in sr.names)))  # one row
        into = matrix.filter(F.col("dst") == k).select("src", *(F.col(n).alias(f"a_{n}") for n in sr.names))
        out = matrix.filter(F.col("src") == k).select("dst", *(F.col(n).alias(f"b_{n}") for n in sr.names))
        met = into.join(loop, F.lit(True), "left").crossJoin(out)  # one column by one row of the matrix
        through = met.select("src", "dst", *sr.named(sr.times(sr.times(sr.cols("a_"), sr.star_of(sr.cols("l_"))), sr.cols("b_"))))
        matrix = cut(_summed(matrix.unionByName(through), sr), "matrix")
        stats.supersteps += 1
    stats.seconds = time.perf_counter() - started
    return ProvResult(with_unit(matrix, ids, sr), stats)


def squaring(g: AnnotatedGraph, allow_quadratic: bool = False) -> ProvResult:
    sr, matrix, ids = _start(g, allow_quadratic)
    if not (sr.props.oplus_idempotent and sr.props.closed_k is not None):
        raise ValueError("squaring would count paths twice; it needs an idempotent, k-closed semiring")
    started, stats = time.perf_counter(), Stats("closure_squaring")
    matrix = cut(with_unit(matrix, ids, sr), "matrix")
    while True:
        squared = cut(_summed(multiply(matrix, matrix, sr), sr), "matrix")
        stats.supersteps += 1
        old = matrix.select("src", "dst", *(F.col(n).alias(f"o_{n}") for n in sr.names))
        moved = squared.join(old, ["src", "dst"], "left").filter(F.col(f"o_{sr.names[0]}").isNull() | sr.differs(sr.cols(), sr.cols("o_"))).limit(1).count()
        matrix = squared
        if not moved:
            break
    stats.seconds = time.perf_counter() - started
    return ProvResult(matrix, stats)


def power_sum(g: AnnotatedGraph, k: int, allow_quadratic: bool = False) -> ProvResult:
    """Sum of powers 0..k."""
    sr = g.semiring
    ids = cut(g.ids(), "ids")
    base = cut(g.merge_parallel().edges.select("src", "dst", *sr.names), "matrix")
    started, stats = time.perf_counter(), Stats("closure_powers")
    total, power = with_unit(base.limit(0), ids, sr), None
    for _ in range(k):
        power = base if power is None else cut(_summed(multiply(power, base, sr), sr), "matrix")
        total = total.unionByName(power)
        stats.supersteps += 1
        if not power.limit(1).count():
            break
    stats.seconds = time.perf_counter() - started
    return ProvResult(_summed(total, sr), stats)


def block_star(cells: dict, sr: Semiring) -> dict:
    """Closure of one block without the unit: pivots in order over a dict of cells."""
    py = sr.py
    cells = dict(cells)
    for k in sorted({i for ij in cells for i in ij}):
        star = py.star(cells.get((k, k)))
        into = [(i, w) for (i, j), w in cells.items() if j == k]
        out = [(j, w) for (i, j), w in cells.items() if i == k]
        for (i, a), (j, b) in itertools.product(into, out):
            v = py.plus(cells.get((i, j)), py.times(py.times(a, star), b))
            if v is not None:
                cells[i, j] = v
    return cells


def blocked(g: AnnotatedGraph, block: int, allow_quadratic: bool = False) -> ProvResult:
    """Closure by block pivots: star of the diagonal block, then the cells that pass through it."""
    sr, matrix, ids = _start(g, allow_quadratic)
    started, stats = time.perf_counter(), Stats("closure_blocked")
    order = ids.select("id", (F.row_number().over(_one_order()) - 1).alias("at")) if ids.count() <= MAX_VERTICES else None
    if order is None:
        raise ValueError("too many vertices to number in one task")
    n_blocks = -(-ids.count() // block)
    order = F.broadcast(cut(order.select("id", F.floor(F.col("at") / block).alias("b")), "blocks"))  # under MAX_VERTICES rows
    at = lambda df, c, b: df.join(order.select(F.col("id").alias(c), F.col("b").alias(b)), c)
    matrix = cut(at(at(matrix, "src", "bs"), "dst", "bd"), "matrix")
    kinds = "src bigint, dst bigint, " + ", ".join(f"{n} {t}" for n, t in sr.columns)
    names = ["src", "dst", *sr.names]

    def star(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cells = {(r[0], r[1]): tuple(r[2:]) for pdf in batches for r in pdf.itertuples(index=False, name=None)}
        if cells:
            yield pd.DataFrame([(i, j, *w) for (i, j), w in block_star(cells, sr).items()], columns=names)

    for b in range(n_blocks):
        # one block of at most block² cells goes to one task
        closed = cut(matrix.filter((F.col("bs") == b) & (F.col("bd") == b)).select(*names).coalesce(1).mapInPandas(star, kinds), "star")
        unit = with_unit(closed, ids.join(order.filter(F.col("b") == b), "id", "left_semi"), sr)
        into, out = matrix.filter(F.col("bd") == b).select(*names), matrix.filter(F.col("bs") == b).select(*names)
        # A_ib (1 ⊕ D⁺) A_bj for all i, j; D⁺ itself replaces the diagonal block by the same formula
        left = cut(_summed(multiply(into, unit, sr), sr), "panel")
        through = _summed(multiply(left, out, sr), sr)
        fresh = _summed(matrix.select(*names).unionByName(through), sr)
        matrix = cut(at(at(fresh, "src", "bs"), "dst", "bd"), "matrix")
        stats.supersteps += 1
    stats.seconds = time.perf_counter() - started
    return ProvResult(with_unit(matrix.select(*names), ids, sr), stats)


def _one_order():
    from pyspark.sql import Window

    return Window.orderBy("id")
