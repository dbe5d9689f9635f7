"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space and upper-case letters that the text contracts name.
WHITE = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pick(df: DataFrame, **columns: str) -> DataFrame:
    """Only the named columns, under our own names, whatever else ``df`` carries."""
    return df.select(*(F.col(f"`{theirs}`").alias(ours) for ours, theirs in columns.items()))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate ``value`` once and use it many times inside ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


#: Rows, and bytes, that stand as Python objects at a time (a longer row stands alone).
ROWS = 1000
PIECE_BYTES = 8 << 20


def give_back() -> None:
    """Return freed memory of this worker to the machine: workers live on, and their pools with them."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def bounded_batches(spark: SparkSession) -> None:
    """Have Spark hand Arrow batches of ``PIECE_BYTES`` to Python: long texts would else stand 64 MB at a time on both sides.

    A setting of the session that may change while it runs; smaller ones stay.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch() > PIECE_BYTES:
        spark.conf.set(name, str(PIECE_BYTES))


def pieces(batch: pa.RecordBatch, most_rows: int, most_bytes: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of a batch in order, halved until they keep to the rows and bytes that may stand at a time."""
    if batch.num_rows > most_rows or (batch.num_rows > 1 and batch.nbytes > most_bytes):
        half = batch.num_rows // 2
        yield from pieces(batch.slice(0, half), most_rows, most_bytes)
        yield from pieces(batch.slice(half), most_rows, most_bytes)
    elif batch.num_rows:
        yield batch


def worked(batches: Iterator[pa.RecordBatch], types: pa.Schema, work: Callable[..., dict[str, list]], names: tuple[str, ...], arrow: bool, most_bytes: int) -> Iterator[pa.RecordBatch]:
    """Output batches of ``work`` over pieces; what a piece took goes back before the next one, else pools keep the most of many."""

    def made(piece: pa.RecordBatch) -> pa.RecordBatch:
        out = work(*(piece.column(n) if arrow else piece.column(n).to_pylist() for n in names))
        return pa.RecordBatch.from_arrays([v if isinstance(v := out[f.name], pa.Array) else pa.array(v, f.type) for f in types], schema=types)

    for batch in batches:
        for piece in pieces(batch, 1 << 30 if arrow else ROWS, most_bytes):
            yield made(piece)
            give_back()


def by_batch(df: DataFrame, schema: str, work: Callable[..., dict[str, list]], *names: str, arrow: bool = False, most_bytes: int = PIECE_BYTES) -> DataFrame:
    """``work(*columns)`` over pieces of every Arrow batch of ``df``; its dict becomes an output batch.

    Columns come as lists, with ``ROWS`` rows at most, or with ``arrow`` as Arrow arrays.
    """
    types = arrow_schema(schema)
    bounded_batches(df.sparkSession)
    return df.select(*names).mapInArrow(lambda batches: worked(batches, types, work, names, arrow, most_bytes), schema)


#: The column types used in our Arrow outputs.
ARROW = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string(), "binary": pa.binary(), "boolean": pa.bool_()}


def arrow_schema(schema: str) -> pa.Schema:
    def kind(name: str) -> pa.DataType:
        return pa.list_(ARROW[name[6:-1]]) if name.startswith("array<") else ARROW[name]

    return pa.schema([(part.split()[0], kind(part.split()[1])) for part in schema.split(",")])
