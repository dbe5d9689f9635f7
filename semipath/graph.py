"""Annotated graphs as edge tables (src, dst, [label], value columns)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .semirings import Semiring


@dataclass(frozen=True)
class AnnotatedGraph:
    """Edges with values of a semiring. Vertices are those of edges unless a table adds isolated ones."""

    edges: DataFrame
    semiring: Semiring
    vertices: DataFrame | None = None

    @classmethod
    def of(cls, edges: DataFrame, semiring: Semiring, values: list[Column], label: str | None = None, vertices: DataFrame | None = None) -> AnnotatedGraph:
        """From any edge table with ``src`` and ``dst`` and expressions for the semiring's columns."""
        keep = [F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst")] + ([F.col(label).alias("label")] if label else [])
        return cls(edges.select(*keep, *semiring.named(values)), semiring, vertices)

    @property
    def labelled(self) -> bool:
        return "label" in self.edges.columns

    def validate(self) -> AnnotatedGraph:
        """Raise on NULL endpoints or values and, for top-k, on arrays that are not sorted."""
        bad = F.col("src").isNull() | F.col("dst").isNull()
        for n, t in self.semiring.columns:
            bad = bad | F.col(n).isNull()
            if t == "array<bigint>":
                bad = bad | (F.array_sort(n) != F.col(n)) | (F.size(n) > self.semiring.params.get("k", 1 << 30))
        if self.edges.filter(bad).limit(1).count():
            raise ValueError(f"edges with NULL or malformed {self.semiring.name} values")
        return self

    def merge_parallel(self) -> AnnotatedGraph:
        """⊕ of parallel edges; sums over paths stay the same by distributivity."""
        keys = ["src", "dst"] + (["label"] if self.labelled else [])
        merged = self.edges.groupBy(*keys).agg(*self.semiring.named(self.semiring.plus_agg(self.semiring.cols())))
        return replace(self, edges=self._nonzero(merged))

    def _nonzero(self, edges: DataFrame) -> DataFrame:
        return edges if self.semiring.is_zero is None else edges.filter(~self.semiring.is_zero(self.semiring.cols()))

    def reverse(self) -> AnnotatedGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def undirected(self) -> AnnotatedGraph:
        return replace(self, edges=self.edges.unionByName(self.reverse().edges))

    def restrict(self, edge_pred: Column | None = None, vertex_ids: DataFrame | None = None) -> AnnotatedGraph:
        """Edges that satisfy a predicate and run between given vertices (``id``)."""
        edges = self.edges if edge_pred is None else self.edges.filter(edge_pred)
        if vertex_ids is not None:
            ids = vertex_ids.select("id").distinct()
            edges = edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return replace(self, edges=edges)

    def lift(self, semiring: Semiring, values: Callable[[DataFrame], list[Column]] | list[Column]) -> AnnotatedGraph:
        """The same edges with values of another semiring."""
        cols = values(self.edges) if callable(values) else values
        return AnnotatedGraph.of(self.edges, semiring, cols, "label" if self.labelled else None, self.vertices)

    def ids(self) -> DataFrame:
        both = self.edges.select(F.col("src").alias("id")).union(self.edges.select(F.col("dst").alias("id")))
        return (both if self.vertices is None else both.union(self.vertices.select("id"))).distinct()


def random_weight() -> Column:
    """Deterministic stand-in for uniform weights 1..3000."""
    return (1 + F.pmod(F.col("src") * 2654435761 + F.col("dst") * 40503 + 12345, F.lit(3000))).cast("bigint")


def feature_values(k: int, m: int, weight: str = "w") -> list[Column]:
    """f_i = (w (2 i + 1) + src i + dst) mod m for i = 1..k."""
    return [F.pmod(F.col(weight) * (2 * i + 1) + F.col("src") * i + F.col("dst"), F.lit(m)).cast("bigint") for i in range(1, k + 1)]
