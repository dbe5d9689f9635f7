"""Numbers of paths with cycles, at linear work: infinite where a cycle lies on the way, else by levels."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..graph import AnnotatedGraph
from ..result import ProvResult
from . import relax


def source(g: AnnotatedGraph, s: int) -> ProvResult:
    """(id, w) with -1 for infinity. What peeling by in-degree leaves has a cycle at or before it."""
    if g.semiring.name != "counting":
        raise ValueError("counting.source needs the counting semiring")
    state, stats = relax.waves(g, s)
    value = F.when(F.col("done"), F.col("w")).otherwise(F.lit(-1))
    stats.engine = "counting"
    return ProvResult(state.select("id", *g.semiring.named([value])), stats)
