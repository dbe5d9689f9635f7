"""Streams of edges and events: windows, deduplication, stateful edges, incremental distances.

Replays read a table's files as a stream with ``availableNow``, so the result can be compared with
the batch form over the same rows. Distances are monotone under insertions for idempotent ⊕: new
edges seed the residuals of the vertices they improve. Deletions need a new run.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from .engines import loop
from .graph import AnnotatedGraph
from .runtime import cut, shared_dir
from .semirings import Semiring, tropical


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream, its time column marked as UTC time."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    found = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, sf_dir))
    return found.withColumn("ts", F.col("ts").cast("timestamp"))


def _folder(spark: SparkSession, sf_dir: str) -> str:
    """A folder with the events only: streams read folders, and a table may be one file among others."""
    path = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    spark.read.parquet(f"{sf_dir}/events.parquet").write.parquet(path)
    return path


def replay(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to its end and read what it wrote."""
    spark, base = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/sink-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").outputMode("append").trigger(availableNow=True).start()
    else:
        write = lambda df, n: df.write.mode("overwrite").parquet(f"{base}/out")  # noqa: E731  complete mode: the last batch holds all
        query = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{base}/log").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return replay(g, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count("*").alias("n"))
    return replay(g, "complete").select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return replay(g, "complete").select("user_id", F.unix_timestamp("session_window.start").alias("start_s"), "n")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event arrives twice; duplicates within the watermark go."""
    s = event_stream(spark, sf_dir)
    twice = s.select("event_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy")).withWatermark("ts", "60 days")
    return replay(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def stateful_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An edge from a user's previous event to the next: the last event is kept as state."""

    def link(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = ([state.get[0]] if state.exists else []) + [int(i) for i in rows["event_id"]]
        state.update((ids[-1],))
        yield pd.DataFrame({"src": ids[:-1], "dst": ids[1:]}, dtype="int64")

    s = event_stream(spark, sf_dir).select("user_id", "event_id", "ts")
    return replay(s.groupBy("user_id").applyInPandasWithState(link, "src bigint, dst bigint", "last bigint", "append", "NoTimeout"))


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream edges meet a static transition table."""
    from .rpq import compile
    from .views import TYPES

    table = F.broadcast(compile("view|click|purchase", list(TYPES)).table(spark))
    s = event_stream(spark, sf_dir).join(table, F.col("event_type") == F.col("label")).select("event_id", "q2")
    return replay(s).select("event_id")


def late_events(spark: SparkSession, sf_dir: str, day: str = "2024-01-15", delay: str = "1 hour") -> DataFrame:
    """One row: events kept and events dropped as late, when those before ``day`` arrive after all others.

    The query ends and starts again from its log between the two arrivals, so the watermark of the first stands for the second.
    """
    events, base = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts"), f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"

    def arrive(part: DataFrame) -> int:
        part.write.mode("append").parquet(f"{base}/in")
        stream = spark.readStream.schema(events.schema).parquet(f"{base}/in").withColumn("ts", F.col("ts").cast("timestamp"))
        once = stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
        query = once.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
        return sum(op.numRowsDroppedByWatermark for step in query.recentProgress for op in step.stateOperators)

    early = F.col("ts") < F.lit(day)
    dropped = arrive(events.filter(~early)) + arrive(events.filter(early))
    return spark.read.parquet(f"{base}/out").agg(F.count("*").alias("kept")).withColumn("dropped", F.lit(dropped).cast("bigint"))


class IncrementalPaths:
    """Single-source values kept up to date as batches of edges arrive (idempotent, 0-closed semirings)."""

    def __init__(self, spark: SparkSession, sr: Semiring, source: int):
        if not (sr.props.oplus_idempotent and sr.props.zero_closed):
            raise ValueError(f"{sr.name}: values are monotone under insertions only for 0-closed idempotent semirings")
        self.spark, self.sr = spark, sr
        one = spark.range(1).select(F.lit(source).cast("bigint").alias("id"), *sr.named(sr.one()))
        self.values, self.edges = cut(one, "inc-values"), None

    def insert(self, batch: DataFrame) -> None:
        """Extend known values over the new edges, then relax from what improved over all edges."""
        sr = self.sr
        new = cut(AnnotatedGraph(batch, sr).merge_parallel().edges, "inc-edges")
        self.edges = new if self.edges is None else cut(AnnotatedGraph(self.edges.unionByName(new), sr).merge_parallel().edges, "inc-edges")
        known = self.values.select(F.col("id").alias("src"), *(F.col(n).alias(f"q_{n}") for n in sr.names))
        hops = new.join(known, "src").select(F.col("dst").alias("id"), *sr.named(sr.times(sr.cols("q_"), sr.cols()))).groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols())))
        old = self.values.select("id", *(F.col(n).alias(f"o_{n}") for n in sr.names))
        met = hops.join(old, "id", "left")
        improved = cut(met.filter(F.col(f"o_{sr.names[0]}").isNull() | sr.differs(sr.plus_or(sr.cols("o_"), sr.cols()), sr.cols("o_"))).select("id", *sr.names), "inc-seed")
        if improved.limit(1).count():
            out = loop.run(sr, improved, self.edges, "incremental")
            both = self.values.unionByName(out.df.select("id", *sr.names))
            self.values = cut(both.groupBy("id").agg(*sr.named(sr.plus_agg(sr.cols()))), "inc-values")

    def attach(self, stream: DataFrame, log: str):
        """Start a query that feeds every micro-batch; a batch repeated after a failure changes nothing."""
        return stream.writeStream.foreachBatch(lambda df, n: self.insert(df)).option("checkpointLocation", log).trigger(availableNow=True).start()


def incremental_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances over the trade graph when its edges arrive in three batches."""
    from .views import trade

    g = trade(spark, sf_dir)
    edges, inc = cut(g.edges, "trade"), IncrementalPaths(spark, tropical(), 0)
    for k in range(3):
        inc.insert(edges.filter(F.pmod(F.col("src") * 7 + F.col("dst"), F.lit(3)) == k))
    return inc.values.select("id", "w")


QUERIES: dict[str, tuple[Callable, str | None]] = {
    "stream_tumbling": (tumbling, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "stream_sliding": (sliding, "SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') - to_hours(6 * k), '%Y-%m-%d %H') AS start, count(*) AS n FROM events, range(4) t(k) GROUP BY ALL"),
    "stream_session": (sessions, "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, cast(floor(epoch(min(ts))) AS BIGINT) AS start_s, count(*) AS n FROM s GROUP BY user_id, k"),
    "stream_dedup": (dedup, "SELECT event_id FROM events"),
    "stream_stateful_edges": (stateful_edges, f"WITH {O.SESSION} SELECT src, dst FROM raw"),
    "stream_static_join": (static_join, "SELECT event_id FROM events WHERE event_type IN ('view', 'click', 'purchase')"),
    "stream_late_events": (late_events, "WITH m AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events WHERE ts >= TIMESTAMP '2024-01-15'), e AS (SELECT ts < TIMESTAMP '2024-01-15' AND ts <= mark AS late FROM events, m) SELECT count(*) FILTER (WHERE NOT late) AS kept, count(*) FILTER (WHERE late) AS dropped FROM e"),
    "stream_incremental_distance": (incremental_distance, O.distances(O.TRADE)),
}
