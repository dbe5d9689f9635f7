"""Table functions for SQL users: automata, prime factors, and SQL functions of the scalar semirings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def prime_factors(n: int | None):
    """(prime, exponent) in rising order, by trial division up to the square root."""
    n, p = abs(n or 0), 2
    while p * p <= n:
        e = 0
        while n % p == 0:
            n //= p
            e += 1
        if e:
            yield p, e
        p += 1
    if n > 1:
        yield n, 1


class FactorLevels:
    """(prime, exponent) of an integer: its levels on the prime chains; none for NULL, 0 and 1."""

    def eval(self, n: int):
        yield from prime_factors(n)


class ChainCode:
    """(dim, level) of a value in the lattice of the divisors of n, joined by lcm: one row a prime of n."""

    def eval(self, value: int, n: int):
        own = dict(prime_factors(value))
        for dim, (p, most) in enumerate(prime_factors(n)):
            yield dim, min(own.get(p, 0), most)


class Transitions:
    """(q, label, q2, accepting) of a label expression over a comma-separated alphabet."""

    def eval(self, text: str, labels: str):
        from semipath.rpq.automaton import compile

        dfa = compile(text, [x.strip() for x in labels.split(",")])
        for a, x, b in dfa.moves:
            yield a, x, b, b in dfa.accepting


def register(spark: SparkSession) -> None:
    spark.udtf.register("factor_levels", F.udtf(FactorLevels, returnType="prime int, exponent int"))
    spark.udtf.register("chain_code", F.udtf(ChainCode, returnType="dim int, level int"))
    spark.udtf.register("rpq_transitions", F.udtf(Transitions, returnType="q int, label string, q2 int, accepting boolean"))
    for name, args, body in (
        ("sr_tropical_plus", "a BIGINT, b BIGINT", "least(a, b)"), ("sr_tropical_times", "a BIGINT, b BIGINT", "a + b"), ("sr_feature_plus", "a BIGINT, b BIGINT", "least(a, b)"),
        ("sr_feature_times", "a BIGINT, b BIGINT", "greatest(a, b)"), ("sr_count_times", "a DECIMAL(38,0), b DECIMAL(38,0)", "CASE WHEN a = 0 OR b = 0 THEN 0 WHEN a = -1 OR b = -1 THEN -1 ELSE a * b END"),
    ):
        kind = "DECIMAL(38,0)" if "DECIMAL" in args else "BIGINT"
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN CAST({body} AS {kind})")


def factors_of_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    spark.read.parquet(f"{sf_dir}/part.parquet").select(F.col("p_size").alias("n")).distinct().createOrReplaceTempView("semipath_sizes")
    return spark.sql("SELECT s.n, f.prime, f.exponent FROM semipath_sizes s, LATERAL factor_levels(s.n) f")


def codes_of_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels of every part size on the chains of the divisors of 60."""
    register(spark)
    spark.read.parquet(f"{sf_dir}/part.parquet").select(F.col("p_size").alias("n")).distinct().createOrReplaceTempView("semipath_sizes")
    return spark.sql("SELECT s.n, c.dim, c.level FROM semipath_sizes s, LATERAL chain_code(s.n, 60) c")
