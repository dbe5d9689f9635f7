"""Packed polynomials against plain dictionaries, and the queries that use them."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from semipath import provenance
from semipath.engines import packed, relax
from semipath.graph import AnnotatedGraph
from semipath.semirings import counting, polynomial, tropical


def made(spark, rows):
    """Edges (src, dst, [(variables, coefficient)])."""
    table = spark.createDataFrame([(s, t, [{"m": list(m), "c": c} for m, c in w]) for s, t, w in rows], "src bigint, dst bigint, w array<struct<m:array<bigint>,c:bigint>>")
    return AnnotatedGraph(table, polynomial())


def brute(rows, s):
    out = {s: {(): 1}}
    for v in sorted({e[0] for e in rows}):  # every edge leads to a larger vertex
        for a, t, w in rows:
            if a == v and v in out:
                at = out.setdefault(t, {})
                for m, c in out[v].items():
                    for n, d in w:
                        k = tuple(sorted((*m, *n)))
                        at[k] = at.get(k, 0) + c * d
    return out


def some_edges(n, seed):
    rng = random.Random(seed)
    rows = [(v, rng.randrange(v + 1, min(n, v + 9)), [(rng.choices([-3, 2, 700], k=rng.randrange(1, 3)), rng.choice([1, 1, 2, -1])) for _ in range(rng.randrange(1, 3))]) for v in range(n - 1) for _ in range(2)]
    return [(s, t, list({tuple(sorted(m)): c for m, c in w}.items())) for s, t, w in rows]


def got(df):
    return {r["id"]: {tuple(x["m"]): x["c"] for x in r["w"]} for r in df.collect()}


@pytest.mark.parametrize("few", [packed.FEW, 0])  # waves in one task, and a job each
def test_equal_to_dictionaries(spark, monkeypatch, few):
    monkeypatch.setattr(packed, "FEW", few)
    rows = some_edges(12, 1)
    out = relax.source(made(spark, rows), 0, "topological")
    want = brute(rows, 0)
    assert out.packed is not None and got(out.df) == want
    for r in out.df.collect():
        assert [tuple(x["m"]) for x in r["w"]] == sorted(want[r["id"]])
    text = {(r["id"], r["monomial"]): r["c"] for r in out.packed.rows().select("id", out.packed.text(F.col("key")).alias("monomial"), "c").collect()}
    assert text == {(v, "*".join(map(str, m))): c for v, at in want.items() for m, c in at.items()}


def test_evaluation_meets_distinct_monomials(spark):
    rows = [(s, t, [(m, abs(c)) for m, c in w]) for s, t, w in some_edges(8, 2)]
    out = relax.source(made(spark, rows), 0, "topological")
    costs = spark.createDataFrame([(-3, 5), (2, 1)], "var bigint, w bigint")  # 700 has no value: its monomials are zero
    for sr in (tropical(), counting()):
        values = costs if sr.name == "tropical" else costs.withColumn("w", F.col("w").cast(dict(sr.columns)["w"]))
        want = {r["id"]: r["w"] for r in provenance.evaluate_poly(out.df, sr, values).collect()}
        assert {r["id"]: r["w"] for r in provenance.evaluate_packed(out.packed, sr, values).collect()} == want and len(want) > 2


def test_cycles_many_variables_and_overflow(spark):
    with pytest.raises(ValueError, match="cycle"):
        relax.source(made(spark, [(0, 1, [((1,), 1)]), (1, 2, [((1,), 1)]), (2, 1, [((1,), 1)])]), 0, "topological").df.count()
    many = [(v, v + 1, [((v,), 1)]) for v in range(70)]
    out = relax.source(made(spark, many), 0, "topological")
    assert out.packed is None and got(out.df) == brute(many, 0)
    big = [(v, v + 1, [((1,), 1 << 40)]) for v in range(2)]
    with pytest.raises(Exception, match="64 bits"):
        relax.source(made(spark, big), 0, "topological").df.count()


def test_a_vertex_with_more_messages_than_a_worker_holds(monkeypatch):
    monkeypatch.setattr(packed, "HELD", 50)
    schema = pa.schema([("id", pa.int64()), ("dst", pa.int64()), ("ahead", pa.int32()), ("base", pa.int64()), ("f", pa.int64()), ("m", pa.int32()), ("k", pa.binary()), ("c", pa.binary())])
    rows = [(3, None, None, i % 7, 2, 2, b"\0\4", b"\1\5") for i in range(200)] + [(3, 9, 4, 100, 6, None, None, None), (5, None, None, 0, 1, 1, b"\0", b"\1")]
    batches = [pa.RecordBatch.from_pylist([dict(zip(schema.names, r)) for r in rows[a : a + 30]], schema=schema) for a in range(0, len(rows), 30)]
    want: dict = {}
    for r in rows[:200]:
        for k, c in ((r[3], 1), (r[3] + 4, 5)):
            want[k] = want.get(k, 0) + 2 * c
    seen = {}
    for b in packed.wave(iter(batches)):
        for r in b.to_pylist():
            m = np.array([r["m"]])
            keys = packed.keys_of(np.array([r["base"]]), m, pa.array([r["k"]], pa.binary()))
            seen[r["at"], r["id"]] = r["f"], dict(zip(keys.tolist(), packed.numbers(pa.array([r["c"]], pa.binary()), m, packed.NUMBERS).tolist()))
    assert seen == {(packed.DONE, 3): (1, want), (4, 9): (6, {k + 100: c for k, c in want.items()}), (packed.DONE, 5): (1, {0: 1})}
