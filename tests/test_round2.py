"""Per-chain settling, schedules by scalars, traversal layers, provenance helpers and graph files against plain Python."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from semipath import io, provenance, udtf
from semipath.engines import bfs as bfs_module
from semipath.engines import eliminate, perchain, relax, settle
from semipath.engines.bfs import bfs
from semipath.engines.loop import Unfinished
from semipath.graph import AnnotatedGraph
from semipath.semirings import counting, features, polynomial, tropical


def edges_of(seed, n=14, m=30, parts=1):
    rng = random.Random(seed)
    return [(rng.randrange(n) + 100 * p, rng.randrange(n) + 100 * p, rng.randint(0, 5), rng.randint(0, 5)) for p in range(parts) for _ in range(m)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "src bigint, dst bigint, a bigint, b bigint")


def widest(rows, s, at, dual):
    """Best bottleneck values of one column by rounds."""
    better, worse = (max, min) if dual else (min, max)
    best = {s: (1 << 63) - 1 if dual else 0}
    for _ in range(60):
        for r in rows:
            if r[0] in best:
                new = worse(best[r[0]], r[at])
                best[r[1]] = new if r[1] not in best else better(best[r[1]], new)
    return best


OPTIONS = [{}, {"execution": "sequential"}, {"decompose": "eager"}, {"schedule": "ties"}, {"schedule": "all"}, {"schedule": "ties", "zero_stop": False}, {"schedule": "ties", "zero_stop": False, "lazy_init": False, "decompose": "eager"}]


@pytest.mark.parametrize("dual", [False, True])
def test_per_chain_ways_agree_also_where_parts_are_unreachable(spark, dual):
    rows = edges_of(3, n=8, m=12, parts=2)
    sr = features(2, dual=dual)
    g = AnnotatedGraph.of(frame(spark, rows), sr, [F.col("a"), F.col("b")])
    s = rows[0][0]
    columns = [widest(rows, s, at, dual) for at in (2, 3)]
    zero = 0 if dual else (1 << 63) - 1
    want = {v: tuple(c.get(v, zero) for c in columns) for v in set(columns[0]) | set(columns[1])}
    want = {v: x for v, x in want.items() if any(y != zero for y in x)}
    for options in OPTIONS:
        out = perchain.source(g, s, **options)
        assert {r["id"]: (r["f1"], r["f2"]) for r in out.df.collect()} == want, options
        if options.get("schedule") != "all" and options.get("lazy_init", True):
            assert out.stats.attempted <= 2 * g.merge_parallel().edges.count()
    t = max(want)
    for options in ({}, {"schedule": "ties"}, {"prune": True}):
        assert [(r["f1"], r["f2"]) for r in perchain.pair(g, s, t, **options).df.collect()] == [want[t]]


def test_schedules_of_several_runs_agree(spark):
    rows = edges_of(5)
    g = AnnotatedGraph.of(frame(spark, rows), tropical(), [F.col("a") + 1])
    sources = [rows[0][0], rows[1][0], rows[2][0]]
    got = {}
    for schedule in ("heap", "ties", "bucket", "all"):
        got[schedule] = sorted(tuple(r) for r in settle.source(g, sources, schedule).df.select("qid", "id", "w").collect())
    table = spark.createDataFrame(list(enumerate(sources)), "qid int, id bigint")
    got["table"] = sorted(tuple(r) for r in settle.source(g, table, "bucket").df.select("qid", "id", "w").collect())
    assert len({repr(v) for v in got.values()}) == 1


def test_deadlines_give_no_values(spark):
    g = AnnotatedGraph.of(frame(spark, edges_of(1)), tropical(), [F.col("a") + 1])
    with pytest.raises(Unfinished) as e:
        relax.source(g, 0, deadline=0.0)
    assert e.value.stats.timed_out
    with pytest.raises(Unfinished):
        eliminate.pair(AnnotatedGraph.of(spark.createDataFrame([(0, 1), (1, 2), (2, 3)], "src bigint, dst bigint"), tropical(), [F.lit(1)]), 0, 3, deadline=0.0)


def test_elimination_counts_its_shortcuts(spark):
    g = AnnotatedGraph.of(spark.createDataFrame([(0, 1), (1, 2), (2, 3)], "src bigint, dst bigint"), tropical(), [F.lit(1)])
    out = eliminate.pair(g, 0, 3)
    assert out.df.first()["w"] == 3 and out.stats.extra["shortcuts"] >= 3


def test_traversal_of_a_long_line_keeps_its_plan_small(spark, monkeypatch):
    monkeypatch.setattr(bfs_module, "MOST_LAYERS", 3)
    g = AnnotatedGraph.of(spark.createDataFrame([(k, k + 1) for k in range(9)] + [(9, 0)], "src bigint, dst bigint"), tropical(), [F.lit(1)])
    out = bfs(g, 0)
    assert sorted((r["id"], r["hops"]) for r in out.df.collect()) == [(k, k) for k in range(10)]
    assert out.df._jdf.queryExecution().optimizedPlan().toString().count("Relation") == 1


def test_polynomials_specialise_and_paths_agree(spark):
    rng = random.Random(9)
    rows = [(a, b, rng.randint(1, 4)) for a, b in itertools.combinations(range(7), 2) if rng.random() < 0.6]
    df = spark.createDataFrame(rows, "src bigint, dst bigint, x bigint")
    one = F.array(F.struct(F.array("x").alias("m"), F.lit(1).cast("bigint").alias("c")))
    polynomials = relax.source(AnnotatedGraph.of(df, polynomial(), [one]), 0, "topological").df
    cost = spark.range(1, 5).select(F.col("id").alias("var"), (F.col("id") * 10).alias("w"))
    listed = provenance.enumerate_paths(AnnotatedGraph.of(df, tropical(), [F.col("x") * 10]), 0, 7).df.collect()
    best, n = {}, {}
    for r in listed:
        best[r["id"]] = min(best.get(r["id"], 1 << 60), r["w"])
        n[r["id"]] = n.get(r["id"], 0) + 1
    assert {r["id"]: r["w"] for r in provenance.evaluate_poly(polynomials, tropical(), cost).collect()} == best
    ones = cost.select("var", F.lit(1).cast("decimal(38,0)").alias("w"))
    assert {r["id"]: int(r["w"]) for r in provenance.evaluate_poly(polynomials, counting(), ones).collect()} == n
    with pytest.raises(ValueError):
        provenance.enumerate_paths(AnnotatedGraph.of(df, tropical(), [F.col("x")]), 0, 7, most=3)


def test_factors_and_codes():
    for n in range(0, 400):
        found = list(udtf.prime_factors(n))
        value = 1
        for p, e in found:
            value *= p**e
            assert all(p % q for q in range(2, p))
        assert value == (n if n > 1 else 1)
    assert list(udtf.ChainCode().eval(8, 60)) == [(0, 2), (1, 0), (2, 0)]


def test_graph_files(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# from to weight\n1 2 3\n\n 2,3,4 \n")
    got = io.read_edges(spark, str(tmp_path / "edges.txt"), "edges")
    assert sorted(tuple(r) for r in got.collect()) == [(1, 2, 3), (2, 3, 4)]
    g = AnnotatedGraph.of(got, tropical(), [F.col("w")])
    io.write_graph(g, str(tmp_path / "g"))
    again = io.read_graph(spark, str(tmp_path / "g"), tropical())
    assert sorted(tuple(r) for r in again.edges.collect()) == [(1, 2, 3), (2, 3, 4)]
    assert io.read_stream(spark, str(tmp_path / "g")).isStreaming
    got.select(F.col("src").alias("from"), F.col("dst").alias("to")).write.option("header", True).csv(str(tmp_path / "csv"))
    assert io.read_edges(spark, str(tmp_path / "csv"), "csv", "from", "to", None, header=True).count() == 2


def test_late_events_are_dropped_and_counted(spark, sf):
    import datetime

    from semipath import streaming

    times = [r["ts"] for r in spark.read.parquet(f"{sf}/events.parquet").select("ts").collect()]
    split = datetime.datetime(2024, 1, 20)
    mark = max(t for t in times if t >= split) - datetime.timedelta(hours=1)
    late = sum(t < split and t <= mark for t in times)
    assert 0 < late < len(times)
    assert streaming.late_events(spark, sf, day="2024-01-20").collect() == [(len(times) - late, late)]


def test_a_label_met_on_every_route(spark):
    from semipath.provenance import path_feature
    from semipath.semirings import boolean

    edges = [(-1, 0, 0), (0, 1, 1), (0, 2, 0), (1, 3, 0), (2, 3, 0), (1, 4, 0), (3, 5, 1)]
    g = AnnotatedGraph(spark.createDataFrame(edges, "src bigint, dst bigint, toxic bigint"), boolean())
    met = path_feature(g, -1, F.when(F.col("toxic") == 1, 2).otherwise(1).cast("bigint"), "every", "some", threshold=2).df
    assert {r["id"] for r in met.filter("holds").collect()} == {1, 4, 5}
