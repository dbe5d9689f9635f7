"""Counts beyond 38 digits, and waves whose values are too large for a broadcast."""

from pyspark.sql import functions as F

from semipath import catalog
from semipath.engines import loop, relax
from semipath.graph import AnnotatedGraph
from semipath.semirings import polynomial
from semipath.semirings.builtin import big_counting, limbs, limbs_text


def test_counts_of_a_long_chain_have_all_digits(spark, sf, tmp_path):
    orders = spark.read.parquet(f"{sf}/orders.parquet").limit(20).withColumn("o_custkey", F.lit(1).cast("bigint"))
    orders.write.parquet(str(tmp_path / "orders.parquet"))
    rows = sorted((r["o_orderdate"], r["o_orderkey"], r["o_totalprice"]) for r in spark.read.parquet(str(tmp_path / "orders.parquet")).collect())
    want, n = {}, 1
    for k, (_, key, price) in enumerate(rows):
        want[key] = str(n)
        n *= 1 + round(price * 100) % 3000
    assert len(max(want.values(), key=len)) > 40
    assert {r["id"]: r["n_paths"] for r in catalog.queries()["count_multiplicity_chain"](spark, str(tmp_path)).collect()} == want


def test_sums_and_products_carry(spark):
    sr, numbers = big_counting(), [999999, 10**17 + 7, (1 << 63) - 1, 1]
    df = spark.createDataFrame([(x,) for x in numbers], "x bigint").withColumn("w", limbs(F.array("x")))
    assert [r[0] for r in df.select(limbs_text(sr.times([F.col("w")], [F.col("w")])[0])).collect()] == [str(x * x) for x in numbers]
    assert df.agg(limbs_text(sr.plus_agg([F.col("w")])[0])).first()[0] == str(sum(numbers))


def test_large_values_are_not_broadcast(spark, monkeypatch):
    rows = [(a, b) for a in range(6) for b in range(a + 1, 6)]
    value = F.array(F.struct(F.array("dst").alias("m"), F.lit(1).cast("bigint").alias("c")))
    g = AnnotatedGraph.of(spark.createDataFrame(rows, "src bigint, dst bigint"), polynomial(), [value])
    want = sorted(map(str, relax.source(g, 0, "topological").df.collect()))
    monkeypatch.setattr(loop, "BROADCAST_BYTES", 100)
    sent = []
    broadcast = F.broadcast
    monkeypatch.setattr(relax.F, "broadcast", lambda df: sent.append(df) or broadcast(df))
    assert sorted(map(str, relax.source(g, 0, "topological").df.collect())) == want
    assert len(want) == 6 and len(sent) < 5
