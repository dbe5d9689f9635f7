"""Runs in one task over arrays against rounds of the shared loop and plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from semipath.engines import arrays, perchain, relax, settle
from semipath.graph import AnnotatedGraph
from semipath.semirings import features, tropical


def graph(spark, seed, sr, n=14, m=40, far=1):
    rng = random.Random(seed)
    rows = [(rng.randrange(n) * far, rng.randrange(n) * far, rng.randint(0, 5), rng.randint(0, 5)) for _ in range(m)]
    df = spark.createDataFrame(rows + [(90 * far, 91 * far, 1, 1)], "src bigint, dst bigint, a bigint, b bigint")
    return AnnotatedGraph.of(df, sr, [F.col("a") + 1] if sr.name == "tropical" else [F.col("a"), F.col("b")][: len(sr.names)]), rows[0][0]


def rows_of(result):
    return sorted(tuple(r) for r in result.df.collect())


@pytest.mark.parametrize("far", [1, 1 << 40])
def test_queue_goes_on_beyond_its_limit(spark, monkeypatch, far):
    g, s = graph(spark, 3, tropical(), far=far)
    want = rows_of(settle.source(g, s, "heap"))
    monkeypatch.setattr(settle, "HEAP_ROWS", 5)
    for schedule in ("heap", "auto"):
        assert rows_of(settle.source(g, s, schedule)) == want
    monkeypatch.setattr(arrays, "ROWS", 5)
    assert rows_of(settle.source(g, s, "heap")) == want


def test_strict_schedules_in_one_task_do_as_rounds_do(spark):
    for sr, schedule in ((tropical(), "outbound"), (features(1, dual=True), "ties")):
        g, s = graph(spark, 4, sr, m=20)
        a, b = settle.source(g, s, schedule), settle.source(g, s, schedule, where="rounds")
        assert rows_of(a) == rows_of(b)
        assert (a.stats.attempted, a.stats.accepted, a.stats.supersteps) == (b.stats.attempted, b.stats.accepted, b.stats.supersteps)


def test_features_need_no_job_a_round(spark, monkeypatch):
    g, s = graph(spark, 7, features(2), m=20)
    by_rounds = relax.source(g, s, where="rounds")
    chains = perchain.source(g, s, schedule="ties", where="rounds")
    want = rows_of(by_rounds)
    assert want == rows_of(chains)

    def never(*args, **options):
        raise AssertionError("a run by rounds")

    monkeypatch.setattr(perchain.loop, "run", never)
    out = relax.source(g, s)
    assert rows_of(out) == want
    assert (out.stats.attempted, out.stats.accepted, out.stats.supersteps) == (by_rounds.stats.attempted, by_rounds.stats.accepted, by_rounds.stats.supersteps)
    out = perchain.source(g, s, schedule="ties")
    assert rows_of(out) == want
    assert (out.stats.attempted, out.stats.accepted, out.stats.extra) == (chains.stats.attempted, chains.stats.accepted, chains.stats.extra)
    assert rows_of(perchain.source(g, s, schedule="all")) == want
    assert rows_of(perchain.source(g, s, schedule="ties", zero_stop=False, lazy_init=False)) == want
    monkeypatch.setattr(perchain, "HEAP_ROWS", 5)
    assert rows_of(perchain.source(g, s, schedule="heap")) == want
