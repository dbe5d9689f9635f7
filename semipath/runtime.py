"""Shared execution helpers: durable cut points for lineage and small scalar reads.

Every intermediate that is read more than once, or that ends an iteration, is written as Parquet
under the folder the cluster names in ``spark.checkpoint.dir``. A lost executor then costs a re-read
of durable files and never a recomputation of the whole lineage.
"""

from __future__ import annotations

import atexit
import functools
import shutil
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_own_dirs: dict[str, str] = {}
#: Cut points written by the tidied functions that are running, innermost last.
_written: list[dict[str, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The shared folder for cut points; one of our own only where a local session names none (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
    app = spark.sparkContext.applicationId
    if app not in _own_dirs:
        folder = tempfile.mkdtemp(prefix="semipath-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        _own_dirs[app] = f"file://{folder}"
    return _own_dirs[app]


def cut(df: DataFrame, tag: str = "cut") -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of what was written."""
    return reread(df, store(df, tag))


def cut_counted(df: DataFrame, tag: str, **counts: Column) -> tuple[DataFrame, dict]:
    """As ``cut``, with aggregates taken in the same job; ``n`` counts the rows."""
    seen = Observation()
    watched = df.observe(seen, F.count(F.lit(1)).alias("n"), *(c.alias(k) for k, c in counts.items()))
    out = reread(df, store(watched, tag))
    return out, seen.get


def store(df: DataFrame, tag: str) -> str:
    name = f"{tag}-{uuid.uuid4().hex}"
    path = f"{shared_dir(df.sparkSession)}/{name}"
    df.write.parquet(path)
    if _written:
        _written[-1][name] = path
    return path


def folder(spark: SparkSession, tag: str) -> str:
    """A name in the shared folder for several tables that stay or go together."""
    name = f"{tag}-{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{name}"
    if _written:
        _written[-1][name] = path
    return path


def reread(df: DataFrame, path: str) -> DataFrame:
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession, path: str) -> None:
    """Remove a superseded cut point through Hadoop's file system (any store Spark can reach)."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    for names in _written:
        names.pop(path.rsplit("/", 1)[-1], None)


def tidy(run: Callable) -> Callable:
    """Remove a function's cut points when it returns, but for those that its result (a table, or one in ``df``) reads.

    What is kept passes to the tidied function around it, if there is one.
    """

    @functools.wraps(run)
    def inside(*args, **kwargs):
        _written.append({})
        try:
            result = run(*args, **kwargs)
        except BaseException:
            _written.pop()
            raise
        table = result if isinstance(result, DataFrame) else getattr(result, "df", None)
        mine = _written.pop()
        if table is not None and mine:
            read = {part for file in table.inputFiles() for part in file.split("/")}
            for name, path in mine.items():
                if name not in read:
                    discard(table.sparkSession, path)
                elif _written:
                    _written[-1][name] = path
        return result

    return inside
