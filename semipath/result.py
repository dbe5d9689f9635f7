"""Results of engines: a durable table and the counters of the run."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame


@dataclass
class Stats:
    """What a run did. ``attempted`` counts edge extensions, ``accepted`` the values they changed."""

    engine: str = ""
    supersteps: int = 0
    attempted: int = 0
    accepted: int = 0
    expanded: int = 0
    seconds: float = 0.0
    timed_out: bool = False
    extra: dict = field(default_factory=dict)


@dataclass
class ProvResult:
    df: DataFrame
    stats: Stats
    packed: Any = None  # the same polynomials in fewer bytes (engines/packed.py), where there are any

    def as_view(self, name: str) -> DataFrame:
        self.df.createOrReplaceTempView(name)
        return self.df

    def write(self, path: str, mode: str = "error", partition_by: str | None = None) -> None:
        writer = self.df.write.mode(mode)
        (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
