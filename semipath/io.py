"""Graphs from and to files: Parquet, ORC, JSON, CSV and plain edge lists, batch and streaming, and bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import AnnotatedGraph
from .semirings import Semiring


def edge_list(lines: DataFrame, weight: bool = True, comment: str = "#") -> DataFrame:
    """(src, dst[, w]) of text lines ``value``: two ids and perhaps a number, parted by white space or a comma.

    Blank lines and comments go; lines of another form raise when read.
    """
    parts = F.split(F.trim("value"), r"[\s,]+")
    rows = lines.filter(~F.trim("value").startswith(comment) & (F.length(F.trim("value")) > 0)).select(parts.alias("p"))
    names = ["src", "dst"] + ["w"] * weight
    # elements beyond the array raise under ANSI, as do ids that are no numbers
    return rows.select(*(F.element_at("p", k + 1).cast("bigint").alias(n) for k, n in enumerate(names)))


def read_edges(spark: SparkSession, path: str, form: str = "parquet", src: str = "src", dst: str = "dst", weight: str | None = "w", label: str | None = None, **options) -> DataFrame:
    """(src, dst[, label][, w]) from a file or folder; only these columns are read."""
    if form == "edges":
        return edge_list(spark.read.text(path), weight is not None, options.get("comment", "#"))
    df = spark.read.format(form).options(**options).load(path)
    keep = {"src": src, "dst": dst} | ({"label": label} if label else {}) | ({"w": weight} if weight else {})
    kinds = {"src": "bigint", "dst": "bigint", "label": "string", "w": "bigint"}
    return df.select(*(F.col(f"`{theirs}`").cast(kinds[ours]).alias(ours) for ours, theirs in keep.items()))


def write_graph(g: AnnotatedGraph, path: str, buckets: int = 0, table: str | None = None, mode: str = "error") -> None:
    """Edges as Parquet sorted by source inside range partitions, or as a table bucketed by source, so joins on it need no shuffle."""
    if table is None:
        g.edges.repartitionByRange("src").sortWithinPartitions("src", "dst").write.mode(mode).parquet(path)
    else:
        g.edges.write.mode(mode).option("path", path).bucketBy(buckets or 200, "src").sortBy("src").saveAsTable(table)


def read_graph(spark: SparkSession, path: str, sr: Semiring) -> AnnotatedGraph:
    """What ``write_graph`` wrote for a graph over this semiring."""
    df = spark.read.parquet(path)
    return AnnotatedGraph.of(df, sr, sr.cols(), "label" if "label" in df.columns else None)


def read_stream(spark: SparkSession, path: str, schema: str = "src bigint, dst bigint, w bigint", form: str = "parquet", files_per_trigger: int = 16) -> DataFrame:
    """Edges as they arrive as files in a folder."""
    return spark.readStream.schema(schema).format(form).option("maxFilesPerTrigger", files_per_trigger).load(path)
