"""Corpus pipeline: language ID, quality rules, line dedup, near-duplicate removal, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns
of documents. Filtering stages drop the ids they reject: as an anti-join with a broadcast while
the rejected ids are few enough (counted first), else with a shuffle. Texts are shuffled only beyond that.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semipath.llm import language_id, line_dedup, minhash, packing, quality_rules
from semipath.llm.queries import vocabulary
from semipath.runtime import cut

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
BROADCAST_IDS = 1 << 20
#: Two stages contain models (language, thresholds from labels) that SQL cannot state; tests compare with brute force.
ORACLE_SQL = None


def without(docs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Documents that the verdicts (doc_id, kept) leave."""
    rejected = cut(verdicts.filter(~F.col("kept")).select("doc_id").distinct(), "rejected")
    if rejected.count() <= BROADCAST_IDS:
        rejected = F.broadcast(rejected)
    return docs.select(*COLUMNS).join(rejected, "doc_id", "left_anti")


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without(docs, language_id.identify(docs))


def apply_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without(docs, quality_rules.apply_rules(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts lose their repeated lines; the other columns pass through in the same scan."""
    kept = line_dedup.dedup_lines(docs, carry=("lang", "source"))
    return kept.select("doc_id", "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without(docs, minhash.near_duplicates(docs))


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, vocabulary())


STAGES = [
    ("language_id", identify_language),
    ("quality_rules", apply_quality_rules),
    ("line_dedup", dedup_lines),
    ("near_duplicates", drop_near_duplicates),
    ("packing", pack_windows),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir), name)
    return docs
