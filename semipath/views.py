"""Graph views over the given tables; integer arithmetic only, so SQL engines agree on every bit."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import AnnotatedGraph, random_weight
from .runtime import cut
from .semirings import tropical


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("bigint")


def weighted(edges: DataFrame, mode: str = "original") -> AnnotatedGraph:
    w = {"original": lambda: F.col("w"), "random": random_weight, "same": lambda: F.lit(1)}[mode]()
    return AnnotatedGraph.of(edges, tropical(), [w], "label" if "label" in edges.columns else None)


def n_orders(spark: SparkSession, sf_dir: str) -> int:
    return read(spark, sf_dir, "orders").agg(F.max("o_orderkey")).first()[0] + 1


def road(spark: SparkSession, sf_dir: str, mode: str = "original", back: bool = True) -> AnnotatedGraph:
    """A levelled tree over orders with lateral and (``back``) returning edges."""
    n = n_orders(spark, sf_dir)
    o = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("o"), (1 + cents("o_totalprice") % 3000).alias("u"), F.col("o_orderstatus").alias("status"))
    # two keys lie on one binary level when neither o + 2 is a power of two
    same_level = F.col("o").bitwiseAND(F.col("o") + 1) != F.lit(0)
    same_level = (F.col("o") + 2).bitwiseAND(F.col("o") + 1) != 0
    edge = lambda src, dst, w, when: F.when(when, F.struct(src.alias("src"), dst.alias("dst"), w.alias("w")))
    c, u = F.col("o"), F.col("u")
    arms = [edge(c, 2 * c + 1, u, 2 * c + 1 < n), edge(c, 2 * c + 2, u + 1, 2 * c + 2 < n), edge(c, c + 1, u + 2, (F.col("status") == "P") & same_level & (c + 1 < n))]
    if back:
        arms.append(edge(2 * c + 1, c, u + 3, (F.col("status") == "F") & (2 * c + 1 < n)))
    edges = o.select(F.explode(F.array_compact(F.array(*arms))).alias("e")).select("e.*")
    return weighted(edges, mode)


def random_graph(spark: SparkSession, sf_dir: str, mode: str = "original", limit: int | None = None) -> AnnotatedGraph:
    """Sparse random edges, 1.7 a vertex; ``limit`` keeps orders below it and wraps targets there."""
    n = limit or n_orders(spark, sf_dir)
    li = read(spark, sf_dir, "lineitem").filter("l_linenumber <= 3")
    li = li.filter(F.col("l_orderkey") < n) if limit else li
    edges = li.select(F.col("l_orderkey").alias("src"), ((F.col("l_partkey") * 7919 + F.col("l_suppkey") * 104729 + F.col("l_linenumber") * 31) % n).alias("dst"), (1 + cents("l_extendedprice") % 3000).alias("w"))
    return weighted(edges, mode)


def random_source(g: AnnotatedGraph) -> int:
    """The smallest id with three outgoing edges or more that reaches far: 8 at sf0.01, 3 at sf0.001."""
    return g.edges.groupBy("src").count().filter("count >= 3").agg(F.min("src")).first()[0]


def trust(spark: SparkSession, sf_dir: str, mode: str = "original") -> AnnotatedGraph:
    n = read(spark, sf_dir, "customer").count()
    li = read(spark, sf_dir, "lineitem").filter("l_linenumber = 1").select("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice")
    orders = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    edges = li.join(orders, "l_orderkey").select(F.col("o_custkey").alias("src"), ((F.col("l_partkey") * 31 + F.col("l_suppkey") * 17) % n).alias("dst"), (1 + cents("l_extendedprice") % 3000).alias("w"))
    return weighted(edges, mode)


def social(spark: SparkSession, sf_dir: str, mode: str = "original") -> AnnotatedGraph:
    pairs = read(spark, sf_dir, "lineitem").select("l_suppkey", (F.col("l_partkey") + 1_000_000).alias("p")).distinct()
    w = (1 + (F.col("l_suppkey") * 131 + F.col("p") * 17) % 3000).alias("w")
    there = pairs.select(F.col("l_suppkey").alias("src"), F.col("p").alias("dst"), w)
    return weighted(there.unionByName(pairs.select(F.col("p").alias("src"), F.col("l_suppkey").alias("dst"), w)), mode)


#: Vectors of one block: a pair of blocks takes some 100 MB in a task.
BLOCK = 2048


def nearest(own: np.ndarray, ids: np.ndarray, other: np.ndarray, other_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, d) of the k nearest others of each row by exact squared distance, ties by id."""
    most = max(np.abs(own).max(initial=0), np.abs(other).max(initial=0))
    exact = 4 * int(most) ** 2 * max(own.shape[1], 1) < 1 << 53  # else floats round, and integers are multiplied slowly
    a, b = (own.astype(np.float64), other.astype(np.float64)) if exact else (own, other)
    d = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * (a @ b.T)
    far = np.inf if exact else (1 << 63) - 1
    d[ids[:, None] == other_ids[None, :]] = far
    edge = np.partition(d, min(k, d.shape[1]) - 1, axis=1)[:, min(k, d.shape[1]) - 1]
    row, col = np.nonzero((d <= edge[:, None]) & (d < far))  # ties at the edge stay
    return ids[row], other_ids[col], d[row, col].astype(np.int64)


def bio(spark: SparkSession, sf_dir: str, mode: str = "original", k: int = 3) -> AnnotatedGraph:
    """Three nearest vectors by squared distance of quantised components, ties by id.

    Brute force over all pairs of blocks: a pair is one matrix product, and keeps the nearest of each row.
    """
    q = F.transform("embedding", lambda x: F.round(x.cast("double") * 10000).cast("bigint"))
    v = cut(read(spark, sf_dir, "embeddings").select("vec_id", q.alias("q")), "vectors")
    blocks = max(1, -(-v.count() // BLOCK))
    packed = v.select(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block"), F.struct("vec_id", "q").alias("v"))
    packed = cut(packed.groupBy("block").agg(F.collect_list("v").alias("v")), "blocks")
    pairs = packed.select("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"))
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(blocks * blocks, 4 * spark.sparkContext.defaultParallelism))
    pairs = pairs.join(packed.select(F.col("block").alias("other"), F.col("v").alias("o")), "other").select("block", "other", "o")
    pairs = pairs.join(packed, "block").select("v", "o").repartition(tasks)

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                sides = []
                for name in ("v", "o"):
                    rows = batch.column(name)[i].values
                    vectors = rows.field("q")
                    flat = vectors.flatten().to_numpy(zero_copy_only=False)
                    sides += [flat.reshape(len(rows), -1), rows.field("vec_id").to_numpy(zero_copy_only=False)]
                src, dst, d = nearest(*sides, k)
                yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), pa.array(d, pa.int64())], names=["src", "dst", "d"])

    found = pairs.mapInArrow(near, "src bigint, dst bigint, d bigint")
    ranked = found.withColumn("rn", F.row_number().over(Window.partitionBy("src").orderBy("d", "dst"))).filter(F.col("rn") <= k)
    return weighted(ranked.select("src", "dst", (1 + F.col("d") % 3000).alias("w")), mode)


def trade_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice")
    o = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    c = read(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("bigint").alias("src"))
    s = read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("bigint").alias("dst"))
    return li.join(o, "l_orderkey").join(c, "c_custkey").join(s, "l_suppkey").select("src", "dst", cents("l_extendedprice").alias("cents"))


def trade(spark: SparkSession, sf_dir: str) -> AnnotatedGraph:
    """Customer nation to supplier nation, weight 1 + least price in cents mod 3000."""
    return weighted(trade_rows(spark, sf_dir).groupBy("src", "dst").agg((1 + F.min("cents") % 3000).alias("w")))


OFFSET = {"region": 0, "nation": 1_000, "customer": 1_000_000, "orders": 1_000_000_000, "supplier": 1_000_000_000_000}


def schema_graph(spark: SparkSession, sf_dir: str) -> AnnotatedGraph:
    """Regions, nations, customers, orders and suppliers with labelled edges of weight 1 + (src 7 + dst 3) mod 10."""
    part = lambda df, src, so, dst, do, label: df.select((F.col(src).cast("bigint") + OFFSET[so]).alias("src"), (F.col(dst).cast("bigint") + OFFSET[do]).alias("dst"), F.lit(label).alias("label")).distinct()
    t = lambda n: read(spark, sf_dir, n)
    parts = [
        part(t("nation"), "n_regionkey", "region", "n_nationkey", "nation", "has_nation"), part(t("customer"), "c_nationkey", "nation", "c_custkey", "customer", "has_customer"),
        part(t("orders"), "o_custkey", "customer", "o_orderkey", "orders", "placed"), part(t("lineitem"), "l_orderkey", "orders", "l_suppkey", "supplier", "ships_from"),
        part(t("supplier"), "s_suppkey", "supplier", "s_nationkey", "nation", "based_in"),
    ]
    edges = parts[0]
    for p in parts[1:]:
        edges = edges.unionByName(p)
    return weighted(edges.withColumn("w", 1 + (F.col("src") * 7 + F.col("dst") * 3) % 10))


def _successors(df: DataFrame, by: str, order: list[str], id_col: str) -> DataFrame:
    """Every row and the next one of its group."""
    return df.withColumn("dst", F.lead(id_col).over(Window.partitionBy(by).orderBy(*order))).filter("dst IS NOT NULL").withColumnRenamed(id_col, "src")


def session(spark: SparkSession, sf_dir: str) -> AnnotatedGraph:
    """A user's events in order; the label is the target's type, the weight the seconds between plus one."""
    e = read(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = e.select(F.col("event_id").alias("src"), F.lead("event_id").over(w).alias("dst"), F.lead("event_type").over(w).alias("label"), (1 + F.unix_timestamp(F.lead("ts").over(w)) - F.unix_timestamp("ts")).alias("w"))
    return weighted(rows.filter("dst IS NOT NULL"))


def transitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(from_type, to_type, n) over consecutive events of a user."""
    e = read(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    return e.select(F.col("event_type").alias("from_type"), F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("to_type")).filter("to_type IS NOT NULL").groupBy("from_type", "to_type").agg(F.count("*").alias("n"))


TYPES = ("click", "error", "purchase", "signup", "view")


def transition_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, w) with types numbered in alphabetical order."""
    number = lambda c: (F.array_position(F.array(*map(F.lit, TYPES)), F.col(c)) - 1).cast("bigint")
    return transitions(spark, sf_dir).select(number("from_type").alias("src"), number("to_type").alias("dst"), F.col("n").alias("w"))


def turns(spark: SparkSession, sf_dir: str) -> AnnotatedGraph:
    c = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    w = Window.partitionBy("conv_id").orderBy("turn")
    rows = c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), (F.col("conv_id") * 1000 + F.lead("turn").over(w)).alias("dst"), F.lead("role").over(w).alias("label"), F.lit(1).alias("w"))
    return weighted(rows.filter("dst IS NOT NULL"))


def chain(spark: SparkSession, sf_dir: str) -> AnnotatedGraph:
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    edges = _successors(o, "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey")
    return weighted(edges.select("src", "dst", (1 + cents("o_totalprice") % 3000).alias("w")))


def source_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Successive documents of a (lang, source) with the target's labels, -1 where missing."""
    d = read(spark, sf_dir, "documents").select("doc_id", "lang", "source")
    rows = d.select(F.col("doc_id").alias("src"), F.lead("doc_id").over(Window.partitionBy("lang", "source").orderBy("doc_id")).alias("dst")).filter("dst IS NOT NULL")
    labels = read(spark, sf_dir, "labels").withColumnRenamed("doc_id", "dst")
    return rows.join(labels, "dst", "left").select("src", "dst", F.coalesce("quality", F.lit(-1)).cast("bigint").alias("quality"), F.coalesce("toxic", F.lit(-1)).cast("bigint").alias("toxic"))


def source_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As ``source_docs``, with an edge from the vertex -1 to the first document of every (lang, source)."""
    first = read(spark, sf_dir, "documents").groupBy("lang", "source").agg(F.min("doc_id").alias("dst"))
    labels = read(spark, sf_dir, "labels").select(F.col("doc_id").alias("dst"), "quality", "toxic")
    value = lambda c: F.coalesce(c, F.lit(-1)).cast("bigint").alias(c)
    return source_docs(spark, sf_dir).unionByName(first.join(labels, "dst", "left").select(F.lit(-1).cast("bigint").alias("src"), "dst", value("quality"), value("toxic")))


def hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(host, token): host of a page and first path token of each link on it."""
    p = read(spark, sf_dir, "pages").select(F.regexp_extract("url", r"://([^/]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="/([^"/]*)'), F.lit(1))).alias("token"))
    return p
