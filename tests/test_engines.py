import random

import pytest
from pyspark.sql import functions as F

from semipath import rpq
from semipath.engines import closure, counting, eliminate, perchain, relax, settle
from semipath.engines.bfs import bfs
from semipath.engines.loop import Unfinished
from semipath.graph import AnnotatedGraph
from semipath.semirings import counting as counts
from semipath.semirings import features, regular, topk, tropical


def graph(spark, rows, sr, values):
    edges = spark.createDataFrame(rows, "src bigint, dst bigint, x bigint")
    return AnnotatedGraph.of(edges, sr, values)


def weights(spark, rows):
    return graph(spark, rows, tropical(), [F.col("x")])


def tops(spark, rows, k=2):
    return graph(spark, rows, topk(k), [F.array("x")])


def got(result):
    return {r["id"]: r["w"] for r in result.df.collect()}


LINE = [(0, 1, 1), (1, 2, 1)]
CYCLE = [(0, 1, 1), (1, 0, 1)]
TWO_ROUTES = [(0, 1, 1), (0, 2, 1), (1, 3, 1), (2, 3, 1), (3, 4, 1)]


def test_source_value_by_definition_or_unit(spark):
    assert got(relax.source(tops(spark, CYCLE), 0)) == {0: [0, 2], 1: [1, 3]}
    assert got(relax.source(tops(spark, CYCLE), 0, source_value="unit"))[0] == [0]


def test_two_equal_routes_count_twice(spark):
    for queue in ("fifo", "best", "topological"):
        assert got(relax.source(tops(spark, TWO_ROUTES), 0, queue=queue)) == {0: [0], 1: [1], 2: [1], 3: [2, 2], 4: [3, 3]}


def test_zero_weight_cycle_ends(spark):
    assert got(relax.source(tops(spark, [(0, 1, 0), (1, 0, 0)]), 0)) == {0: [0, 0], 1: [0, 0]}


def test_elimination_applies_the_star_once(spark):
    assert eliminate.pair(tops(spark, LINE), 0, 2).df.first()["w"] == [2]
    g = graph(spark, LINE, counts(), [F.lit(1)])
    assert int(eliminate.pair(g, 0, 2).df.first()["w"]) == 1


def test_elimination_edge_cases(spark):
    g = weights(spark, [(0, 0, 5), (0, 1, 2), (0, 1, 7), (2, 3, 1)])
    assert eliminate.pair(g, 0, 1).df.first()["w"] == 2
    assert eliminate.pair(g, 0, 3).df.count() == 0
    assert eliminate.pair(weights(spark, LINE), 1, 1).df.first()["w"] == 0
    assert eliminate.pair(tops(spark, CYCLE), 0, 0).df.first()["w"] == [0, 2]


def test_regular_expressions_by_elimination(spark):
    edges = spark.createDataFrame([(0, 1, "a"), (1, 1, "b"), (1, 2, "c")], "src bigint, dst bigint, label string")
    g = AnnotatedGraph.of(edges, regular(), [F.col("label")])
    assert eliminate.pair(g, 0, 2).df.first()["w"] == "a.(b)*.c"


def test_counting_with_cycles(spark):
    g = graph(spark, [(0, 1, 1), (1, 2, 1), (2, 1, 1), (0, 3, 1), (2, 4, 1), (3, 5, 1), (0, 5, 1)], counts(), [F.lit(1)])
    assert {k: int(v) for k, v in got(counting.source(g, 0)).items()} == {0: 1, 1: -1, 2: -1, 3: 1, 4: -1, 5: 2}


def test_three_features_on_a_triangle(spark):
    rows = [(0, 1, 1), (1, 2, 2), (0, 2, 4)]
    g = graph(spark, rows, features(3), [F.col("x").bitwiseAND(b) / b for b in (4, 2, 1)]).undirected()
    for r in (perchain.source(g, 0), relax.source(g, 0), perchain.source(g, 0, execution="sequential")):
        assert {x["id"]: (x["f1"], x["f2"], x["f3"]) for x in r.df.collect()} == {0: (0, 0, 0), 1: (0, 0, 0), 2: (0, 0, 0)}


def test_requirements_are_checked(spark):
    with pytest.raises(ValueError):
        settle.source(tops(spark, LINE), 0)
    with pytest.raises(ValueError):
        perchain.source(weights(spark, LINE), 0)
    with pytest.raises(ValueError):
        relax.source(graph(spark, LINE, counts(), [F.lit(1)]), 0)
    with pytest.raises(ValueError):
        closure.squaring(tops(spark, LINE))
    with pytest.raises(ValueError):
        relax.source(weights(spark, CYCLE), 0, queue="topological")
    with pytest.raises(Unfinished):
        relax.source(weights(spark, LINE), 0, max_supersteps=1)


def test_engines_agree_on_random_graphs(spark):
    rng = random.Random(5)
    rows = [(rng.randrange(9), rng.randrange(9), rng.randrange(1, 9)) for _ in range(20)]
    g = weights(spark, rows)
    base = {0: 0}
    for _ in range(9):
        for a, b, x in rows:
            if a in base and base[a] + x < base.get(b, 1 << 30):
                base[b] = base[a] + x
    for schedule in ("bucket", "ties", "outbound", "all", "heap"):
        assert got(settle.source(g, 0, schedule)) == base, schedule
    for queue in ("fifo", "best"):
        assert got(relax.source(g, 0, queue)) == base
    assert got(eliminate.source(g, 0)) == base
    for r in (closure.squaring(g), closure.blocked(g, 3)):
        assert {x["dst"]: x["w"] for x in r.df.filter("src = 0").collect()} == base
    assert {x["id"] for x in bfs(g, 0).df.collect()} == set(base)


def test_each_vertex_expands_once_under_strict_schedules(spark):
    rng = random.Random(6)
    rows = [(rng.randrange(12), rng.randrange(12), rng.randrange(1, 9)) for _ in range(30)]
    g = weights(spark, rows)
    reached = set(got(settle.source(g, 0, "all")))
    n_edges = g.merge_parallel().edges.filter(F.col("src").isin(*reached)).count()
    for schedule in ("ties", "outbound"):
        assert settle.source(g, 0, schedule).stats.attempted == n_edges


def test_path_queries(spark):
    edges = spark.createDataFrame([(0, 1, "a"), (1, 2, "b"), (2, 1, "c"), (1, 3, "d"), (0, 3, "d")], "src bigint, dst bigint, label string")
    g = AnnotatedGraph.of(edges, tropical(), [F.lit(1)], "label")
    assert got(rpq.evaluate(g, 0, "a.(b|c)*.d")) == {3: 2}
    assert got(rpq.evaluate(g, 0, "_")) == {1: 1, 3: 1}
    assert got(rpq.evaluate(g, 3, "^d")) == {1: 1, 0: 1}
    once = AnnotatedGraph.of(edges, counts(), [F.lit(1)], "label")
    assert {k: int(v) for k, v in got(rpq.evaluate(once, 0, "(a|a.b*)", engine="counting")).items()} == {1: 1, 2: 1}
    assert not rpq.compile("a{2,3}", ["a"]).accepts(["a"]) and rpq.compile("a{2,3}", ["a"]).accepts(["a"] * 3)
    with pytest.raises(ValueError):
        rpq.compile("(a", ["a"])


def test_filter_pushdown_price_grows_with_the_table(spark):
    from semipath import catalog

    for size in ("sf0.001", "sf0.01"):
        d = f"/root/testdata/{size}"
        orders = spark.read.parquet(f"{d}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice").collect()
        want = sorted((r[0], r[1]) for r in orders if r["o_orderstatus"] == "F" and r["o_totalprice"] > 250000)
        out = catalog.queries()["op_filter_pushdown_price"](spark, d).collect()
        assert sorted(map(tuple, out)) == want and any(k >= 5000 for k, _ in want) == (size == "sf0.01")


def test_polynomials_over_the_whole_acyclic_road(spark, sf):
    from semipath import catalog, views

    edges, paths = {}, {0: {(): 1}}
    for r in views.road(spark, sf, back=False).edges.collect():
        edges.setdefault(r["src"], []).append((r["dst"], r["w"] % 3))
    for v in sorted(edges):  # every edge leads to a larger vertex
        for to, x in edges[v]:
            at = paths.setdefault(to, {})
            for m, c in paths[v].items():
                k = tuple(sorted((*m, x)))
                at[k] = at.get(k, 0) + c
    want = {(v, "*".join(map(str, m)), c) for v, at in paths.items() for m, c in at.items()}
    out = [tuple(r) for r in catalog.queries()["poly_road_dag"](spark, sf).collect()]
    assert len(paths) == 1500 and len(out) == len(want) and set(out) == want
