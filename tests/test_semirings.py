import pytest
from pyspark.sql import functions as F

from semipath import planner, workloads
from semipath.semirings import chains as C
from semipath.semirings import counting, divisor, features, laws, posbool, shortest_label, topk, tropical


def one(spark, sr, *values):
    shape = ", ".join(f"{n} {'bigint' if t.startswith('decimal') else t}" for n, t in sr.columns)
    return spark.createDataFrame([tuple(v) for v in values], shape).select(*sr.named(sr.cols()))


def apply(spark, sr, op, a, b):
    left, right = one(spark, sr, a), one(spark, sr, b)
    x = left.select(*(F.col(n).alias("a_" + n) for n in sr.names)).crossJoin(right.select(*(F.col(n).alias("b_" + n) for n in sr.names)))
    return tuple(x.select(*sr.named(op(sr.cols("a_"), sr.cols("b_")))).first())


def test_top2_sum_and_product(spark):
    sr = topk(2)
    assert apply(spark, sr, sr.plus, ([1, 2],), ([1, 3],)) == ([1, 1],)
    assert apply(spark, sr, sr.times, ([1, 2],), ([1, 3],)) == ([2, 3],)


def test_counting_with_infinity(spark):
    sr = counting()
    assert int(apply(spark, sr, sr.plus, (3,), (-1,))[0]) == -1
    assert int(one(spark, sr, (5,)).select(*sr.star_of(sr.cols())).first()[0]) == -1
    nothing = one(spark, sr, (5,)).select(F.lit(None).cast("decimal(38,0)").alias("w"))
    assert int(nothing.select(*sr.star_of(sr.cols())).first()[0]) == 1


@pytest.mark.parametrize("name", ["tropical", "top3", "counting", "features3", "divisor60_lcm", "posbool", "absorptive"])
def test_declared_laws_hold(spark, name):
    sr = next(s for s in planner.every_semiring() if s.name == name)
    got = {r["law"]: r["ok"] for r in laws.check(sr, one(spark, sr, *workloads.SAMPLES[name])).collect()}
    assert all(got[law] for law, promised in laws.expected(sr).items() if promised)


def test_laws_that_must_fail(spark):
    sr = topk(3)
    got = {r["law"]: r["ok"] for r in laws.check(sr, one(spark, sr, *workloads.SAMPLES["top3"])).collect()}
    assert not got["plus_idempotent"] and not got["times_idempotent"]
    assert laws.closedness(counting(), one(spark, counting(), (1,), (2,)), 3) is None
    assert laws.closedness(topk(3), one(spark, topk(3), ([0],), ([1, 2],)), 4) == 2
    assert laws.closedness(tropical(), one(spark, tropical(), (0,), (4,)), 2) == 0


def test_pure_lexicographic_ties_break_distributivity(spark):
    with pytest.raises(ValueError):
        shortest_label("lex")
    sr = shortest_label("lex", unsafe=True)
    row = lambda d, p: ((d, len(p), list(p)),)
    got = {r["law"]: r["ok"] for r in laws.check(sr, one(spark, sr, row(2, ["a"]), row(2, ["a", "b"]), row(1, ["c"]))).collect()}
    assert not got["right_distributive"]
    good = shortest_label()
    got = {r["law"]: r["ok"] for r in laws.check(good, one(spark, good, row(2, ["a"]), row(2, ["a", "b"]), row(1, ["c"]))).collect()}
    assert got["right_distributive"] and got["left_distributive"] and not got["times_commutative"]


def test_divisors_of_60():
    sr, values = workloads._divisors(60)
    irreducible = C.join_irreducibles(values, sr)
    assert sorted(workloads._number(x, sr) for x in irreducible) == [2, 3, 4, 5]
    cover = C.chain_cover(irreducible, sr)
    assert len(cover) == 3 == len(C.chain_cover(irreducible, sr, "greedy"))
    assert all(ok for _, ok in C.check_embedding(values, cover, sr))


def test_posbool_lattice_on_three_variables():
    sr = posbool()
    lattice = C.generated_lattice([([[1]],), ([[2]],), ([[3]],)], sr)
    cover = C.chain_cover(C.join_irreducibles(lattice, sr), sr)
    assert len(lattice) == 19  # twenty with the zero, which is never stored
    assert len(cover) == 3
    assert all(ok for name, ok in C.check_embedding(lattice, cover, sr) if name != "tight")
    with pytest.raises(C.TooLarge):
        C.generated_lattice([([[k]],) for k in range(5)], sr, limit=50)


def test_planner():
    assert planner.choose(tropical()) == "settle"
    assert planner.choose(features(3)) == "perchain"
    assert planner.choose(topk(3)) == "relax"
    assert planner.choose(counting()) == "counting"
    assert planner.choose(divisor(60)) == "perchain"
    assert planner.choose(topk(3), all_pairs=True) == "closure"
    poly = next(s for s in planner.every_semiring() if s.name == "polynomial")
    assert planner.choose(poly, acyclic=True) == "topological"
    with pytest.raises(ValueError, match="polynomial"):
        planner.choose(poly)


def test_taxonomy_hierarchy(spark):
    rows = planner.taxonomy(spark).collect()
    for r in rows:
        assert not (r["total_order"] and r["zero_closed"]) or r["closed_k"] == 0
        assert r["closed_k"] is None or r["c_complete"]
        assert not r["c_complete"] or r["has_star"]
        assert not r["lattice"] or (r["zero_closed"] and r["times_idempotent"] and r["plus_idempotent"])
