"""Law checks on samples: axioms, orders and closedness as DataFrames of (law, ok, witness)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import Semiring


def check(sr: Semiring, sample: DataFrame) -> DataFrame:
    """Semiring axioms on every triple of a small sample (its size is cubed here)."""
    n = sample.count()
    if n > 200:
        raise ValueError(f"a sample of {n} values makes {n**3} triples; take 200 at most")
    sample = sample.coalesce(1)  # at most 200 rows
    one = lambda p: sample.select(*(F.col(c).alias(p + c) for c in sr.names))
    triples = one("a_").crossJoin(one("b_")).crossJoin(one("c_"))
    a, b, c = (sr.cols(p) for p in ("a_", "b_", "c_"))
    same = lambda x, y: ~sr.differs(x, y)
    laws = {
        "plus_associative": same(sr.plus(sr.plus(a, b), c), sr.plus(a, sr.plus(b, c))),
        "plus_commutative": same(sr.plus(a, b), sr.plus(b, a)),
        "times_associative": same(sr.times(sr.times(a, b), c), sr.times(a, sr.times(b, c))),
        "times_unit": same(sr.times(sr.one(), a), a) & same(sr.times(a, sr.one()), a),
        "left_distributive": same(sr.times(a, sr.plus(b, c)), sr.plus(sr.times(a, b), sr.times(a, c))),
        "right_distributive": same(sr.times(sr.plus(b, c), a), sr.plus(sr.times(b, a), sr.times(c, a))),
        "times_commutative": same(sr.times(a, b), sr.times(b, a)),
        "plus_idempotent": same(sr.plus(a, a), a),
        "times_idempotent": same(sr.times(a, a), a),
        "zero_closed": same(sr.plus(sr.one(), a), sr.one()),
    }
    witness = F.to_json(F.struct(*(F.col(p + n) for p in ("a_", "b_", "c_") for n in sr.names)))
    row = triples.agg(*(x for k, ok in laws.items() for x in (F.bool_and(ok).alias(k), F.min(F.when(~ok, witness)).alias(f"{k}_w"))))
    return reduce(DataFrame.unionByName, (row.select(F.lit(k).alias("law"), F.coalesce(k, F.lit(True)).alias("ok"), F.col(f"{k}_w").alias("witness")) for k in laws))


def expected(sr: Semiring) -> dict[str, bool]:
    """What the declared properties say of the laws."""
    p = sr.props
    axioms = dict.fromkeys(("plus_associative", "plus_commutative", "times_associative", "times_unit", "left_distributive", "right_distributive"), True)
    return axioms | {"times_commutative": p.commutative, "plus_idempotent": p.oplus_idempotent, "times_idempotent": p.otimes_idempotent, "zero_closed": p.zero_closed}


def closedness(sr: Semiring, sample: DataFrame, kmax: int) -> int | None:
    """Least k up to ``kmax`` for which the sum of powers 0..k is that of 0..k+1 on the whole sample."""
    a = sr.cols()
    sums = [sr.one()]
    for i in range(1, kmax + 2):
        sums.append(sr.plus(sums[-1], sr.power(a, i)))
    row = sample.agg(*(F.bool_and(~sr.differs(sums[k], sums[k + 1])).alias(f"k{k}") for k in range(kmax + 1))).first()
    return next((k for k in range(kmax + 1) if row[f"k{k}"]), None)
