"""What an engine needs to know of a semiring, as builders of Spark columns.

A value is a tuple of physical columns (one for most semirings, one a dimension for features and
products). The semiring's zero is never stored: a missing row stands for it. ``plus_agg`` aggregates
rows of a group, ``plus`` and ``times`` combine two values of one row; all of them take and give lists
of columns. ``plus_agg`` must ignore NULL rows, as Spark's own aggregates do.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F

Cols = list[Column]


@dataclass(frozen=True)
class Props:
    """Algebraic properties by which the planner picks an engine."""

    commutative: bool = True
    oplus_idempotent: bool = False
    otimes_idempotent: bool = False
    closed_k: int | None = None  # k-closed for this k, None if for none
    total_order: bool = False
    has_star: bool = True
    c_complete: bool = True

    @property
    def zero_closed(self) -> bool:
        return self.closed_k == 0

    @property
    def lattice(self) -> bool:
        return self.zero_closed and self.otimes_idempotent


@dataclass(frozen=True)
class Semiring:
    name: str
    columns: tuple[tuple[str, str], ...]
    plus_agg: Callable[[Cols], Cols]
    plus: Callable[[Cols, Cols], Cols]
    times: Callable[[Cols, Cols], Cols]
    one: Callable[[], Cols]
    props: Props
    star: Callable[[Cols], Cols] | None = None
    is_zero: Callable[[Cols], Column] | None = None
    best_first: Callable[[Cols], Column] | None = None  # ascending = best first
    py: Any = None  # plain Python twin: zero, one, plus, times, star over tuples of columns
    params: dict = field(default_factory=dict)

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.columns]

    def cols(self, prefix: str = "") -> Cols:
        return [F.col(prefix + n) for n in self.names]

    def named(self, cols: Cols, prefix: str = "") -> Cols:
        return [c.cast(t).alias(prefix + n) for c, (n, t) in zip(cols, self.columns)]

    def star_of(self, a: Cols) -> Cols:
        """Star of a value that may be missing (a missing loop has the star of zero, which is one)."""
        if not self.props.has_star:
            raise ValueError(f"{self.name} has no star")
        missing = a[0].isNull()
        if self.star is None:
            return self.one()
        return [F.when(missing, o).otherwise(s) for o, s in zip(self.one(), self.star(a))]

    def plus_or(self, a: Cols, b: Cols) -> Cols:
        """⊕ of two values either of which may be missing (all NULL)."""
        both = self.plus(a, b)
        return [F.when(a[0].isNull(), y).when(b[0].isNull(), x).otherwise(z) for x, y, z in zip(a, b, both)]

    def differs(self, a: Cols, b: Cols) -> Column:
        out = F.lit(False)
        for x, y in zip(a, b):
            out = out | ~x.eqNullSafe(y)
        return out

    def power(self, a: Cols, i: int) -> Cols:
        out = self.one()
        for _ in range(i):
            out = self.times(out, a)
        return out

    def leq(self, a: Cols, b: Cols) -> Column:
        """Natural order of an idempotent semiring: a ⊑ b iff a ⊕ b = b."""
        if not self.props.oplus_idempotent:
            raise ValueError(f"{self.name} is not idempotent, so ⊕ gives no order")
        return ~self.differs(self.plus(a, b), b)
