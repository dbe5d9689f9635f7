"""All queries of the engine by name, with the SQL that checks them where SQL can.

Names read engine_semiring_view[_variant]. Vertices come out as ``id``, values as integers.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from . import io, planner, provenance, relational, rpq, streaming, treewidth, views, workloads
from .engines import closure, counting, eliminate, perchain, relax, settle
from .engines.bfs import bfs, bfs_sql
from .engines.packed import PackedPolynomials
from .graph import AnnotatedGraph, feature_values
from .runtime import cut, shared_dir
from .semirings import INF, boolean, divisor, every_edge, features, polynomial, posbool, series, shortest_label, some_edge, topk, tropical
from .semirings import counting as counts
from .semirings.builtin import big_counting, divisor_of, exponents_of, limbs, limbs_text

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}

VIEWS = {"road": (views.road, O.road(), "0"), "random": (views.random_graph, O.RANDOM, O.RANDOM_SOURCE), "trust": (views.trust, O.TRUST, "0"), "social": (views.social, O.SOCIAL, "0"), "bio": (views.bio, O.BIO, "0")}
M = 5  # values a feature
DIVISORS = (1, 2, 3, 4, 5, 6, 10, 12, 15, 20, 30, 60)


def add(name: str, query: Query, sql: str | None = None) -> None:
    if name in _queries:
        raise KeyError(name)
    _queries[name] = query
    if sql is not None:
        _sql[name] = sql


def graph(view: str, spark: SparkSession, sf_dir: str, mode: str = "original") -> tuple[AnnotatedGraph, int]:
    g = VIEWS[view][0](spark, sf_dir, mode)
    return g, views.random_source(g) if view == "random" else 0


def longs(df: DataFrame, *keep: str) -> DataFrame:
    return df.select(*(F.col(c).cast("bigint").alias(c) for c in keep))


def ranks(df: DataFrame) -> DataFrame:
    """Top-k arrays as rows."""
    return df.select("id", F.posexplode("w").alias("at", "dist")).select("id", (F.col("at") + 1).cast("int").alias("rank"), "dist")


# --- reachability and distances -----------------------------------------------------------------------
def _hops(view: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir)
        return bfs(g, s).df.select("id", F.col("hops").cast("bigint").alias("hops"))

    return run


for _v in VIEWS:
    add(f"bfs_hops_{_v}", _hops(_v), O.hops(VIEWS[_v][1], VIEWS[_v][2]))


def _distance(view: str, how: Callable, mode: str = "original") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir, mode)
        return longs(how(g, s).df, "id", "w")

    return run


ENGINES = {
    "settle_bucket": lambda g, s: settle.source(g, s, "bucket", 6000), "settle_all": lambda g, s: settle.source(g, s, "all"), "settle_heap": lambda g, s: settle.source(g, s, "heap"),
    "relax_fifo": lambda g, s: relax.source(g, s), "relax_best": lambda g, s: relax.source(g, s, "best", 6000), "dispatch": lambda g, s: planner.prov(g, s, width=6000),
}
for _e, _views in {"settle_bucket": ("road", "random", "trust"), "settle_all": ("social", "bio"), "settle_heap": ("road", "random"), "relax_fifo": ("road", "trust"), "relax_best": ("road",), "dispatch": ("trust",)}.items():
    for _v in _views:
        add(f"{_e}_tropical_{_v}", _distance(_v, ENGINES[_e]), O.distances(VIEWS[_v][1], VIEWS[_v][2]))
for _m in ("random", "same"):
    add(f"settle_bucket_tropical_road_{_m}w", _distance("road", ENGINES["settle_bucket"], _m), O.distances(O.road(), "0", O.WEIGHT[_m]))


def _relax_top1(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = views.road(spark, sf_dir)
    return ranks(relax.source(g.lift(topk(1), [F.array("w")]), 0).df).select("id", F.col("dist").alias("w"))


add("relax_top1_road", _relax_top1, O.distances(O.road()))


def _outbound(spark: SparkSession, sf_dir: str) -> DataFrame:
    return longs(settle.source(views.trade(spark, sf_dir), 0, "outbound").df, "id", "w")


add("settle_outbound_tropical_trade", _outbound, O.distances(O.TRADE))
add("settle_ties_tropical_trade", lambda spark, d: longs(settle.source(views.trade(spark, d), 0, "ties").df, "id", "w"), O.distances(O.TRADE))
TARGET = 777
add("settle_pair_tropical_road", lambda spark, d: longs(settle.pair(views.road(spark, d), 0, TARGET, width=6000).df, "id", "w"), f"SELECT * FROM ({O.distances(O.road())}) WHERE id = {TARGET}")
add("relax_pair_top3_road", lambda spark, d: ranks(relax.pair(views.road(spark, d).lift(topk(3), [F.array("w")]), 0, TARGET, 6000).df), f"SELECT * FROM ({O.topk(O.road(), 3)}) WHERE id = {TARGET}")
add("reach_boolean_road", lambda spark, d: settle.source(views.road(spark, d).lift(boolean(), [F.lit(True)]), 0, "all").df.select("id", "w"), O.reach(O.road()))
add("bfs_sql_bounded_road", lambda spark, d: bfs_sql(views.road(spark, d), 0, 4).select("id"), f"SELECT id FROM ({O.hops(O.road())}) WHERE hops <= 4")

PAIRS = [(q, 0, (q * 104729 + 7919) % 1500) for q in range(10)]


def _batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = spark.createDataFrame([(q, q * 3, t) for q, _, t in PAIRS], "qid int, s bigint, t bigint")
    return planner.prov_batch(views.trust(spark, sf_dir), pairs, width=6000).df.select("qid", "s", "t", "w")


def _batch_sql() -> str:
    rows = ", ".join(f"({q}, {q * 3}, {t})" for q, _, t in PAIRS)
    return f"""WITH RECURSIVE {O.edges(O.TRUST)}, p(qid, s, t) AS (VALUES {rows}), d(qid, id, w) USING KEY (qid, id) AS (SELECT qid, cast(s AS BIGINT), cast(0 AS BIGINT) FROM p
    UNION SELECT d.qid, e.dst, min(d.w + e.w) FROM d JOIN e ON e.src = d.id LEFT JOIN recurring.d r ON r.qid = d.qid AND r.id = e.dst WHERE r.w IS NULL OR d.w + e.w < r.w GROUP BY d.qid, e.dst)
    SELECT cast(p.qid AS INTEGER) AS qid, cast(p.s AS BIGINT) AS s, cast(p.t AS BIGINT) AS t, d.w FROM p LEFT JOIN d ON d.qid = p.qid AND d.id = p.t"""


add("batch10_tropical_trust", _batch, _batch_sql())


# --- top-k --------------------------------------------------------------------------------------------
def _topk(view: str, k: int, queue: str = "fifo") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir)
        return ranks(relax.source(g.lift(topk(k), [F.array("w")]), s, queue, 6000 if queue == "best" else None).df)

    return run


for _v, _k, _q in (("road", 2, "fifo"), ("road", 3, "best"), ("road", 8, "fifo"), ("random", 3, "fifo"), ("trust", 3, "fifo")):
    add(f"relax_top{_k}_{_v}" + ("_best" if _q == "best" else ""), _topk(_v, _k, _q), O.topk(VIEWS[_v][1], _k, VIEWS[_v][2]))


# --- features -----------------------------------------------------------------------------------------
def _features(view: str, k: int, how: Callable, dual: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir)
        return longs(how(g.lift(features(k, dual), feature_values(k, M)), s).df, "id", *(f"f{i}" for i in range(1, k + 1)))

    return run


def _feature_sql(view: str, k: int, dual: bool = False) -> str:
    names = [f"f{i}" for i in range(1, k + 1)]
    args = (">", "least", str(INF)) if dual else ("<", "greatest", "0")
    return O.chains(O.feature_edges(VIEWS[view][1], k, M), k, VIEWS[view][2], *args, names, zero=0 if dual else INF)


FUSED = lambda g, s: perchain.source(g, s)
for _v, _k in (("road", 2), ("road", 3), ("road", 6), ("random", 3), ("trust", 3), ("bio", 3)):
    add(f"perchain_features{_k}_{_v}", _features(_v, _k, FUSED), _feature_sql(_v, _k))
for _n, _how in {
    "sequential": lambda g, s: perchain.source(g, s, execution="sequential"), "eager": lambda g, s: perchain.source(g, s, decompose="eager"), "ties": lambda g, s: perchain.source(g, s, schedule="ties"),
    "naive": lambda g, s: perchain.source(g, s, decompose="eager", zero_stop=False, lazy_init=False),
}.items():
    add(f"perchain_features3_trust_{_n}", _features("trust", 3, _how), _feature_sql("trust", 3))
add("perchain_dual3_road", _features("road", 3, FUSED, True), _feature_sql("road", 3, True))
add("relax_features3_road", _features("road", 3, lambda g, s: relax.source(g, s)), _feature_sql("road", 3))
add("settle_levels_feature1_trust", _features("trust", 1, lambda g, s: settle.source(g, s, "levels")), _feature_sql("trust", 1))
add("perchain_pair_features3_road", lambda spark, d: longs(perchain.pair(views.road(spark, d).lift(features(3), feature_values(3, M)), 0, TARGET).df, "id", "f1", "f2", "f3"), f"SELECT * FROM ({_feature_sql('road', 3)}) WHERE id = {TARGET}")


def _one_column(sr, view: str = "road") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir)
        return longs(relax.source(g.lift(sr, [F.col("w")]), s, source_value="definition").df, "id", "w")

    return run


def _walks(agg: str, one: str, better: str) -> str:
    return f"""WITH RECURSIVE {O.edges(O.road())}, d(id, w) USING KEY (id) AS (SELECT cast(0 AS BIGINT), cast({one} AS BIGINT)
    UNION SELECT e.dst, {agg}({'greatest' if agg == 'max' else 'least'}(d.w, e.w)) FROM d JOIN e ON e.src = d.id LEFT JOIN recurring.d r ON r.id = e.dst WHERE r.w IS NULL OR {'greatest' if agg == 'max' else 'least'}(d.w, e.w) {better} r.w GROUP BY e.dst)
    SELECT cast(id AS BIGINT) AS id, cast(w AS BIGINT) AS w FROM d"""


add("relax_some_edge_road", _one_column(some_edge()), _walks("max", "0", ">"))
add("relax_every_edge_road", _one_column(every_edge()), _walks("min", str(INF), "<"))


def _station(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders that every route from 0 reaches over edges of height class 3 or more (height 1 + w mod 40)."""
    g = views.road(spark, sf_dir)
    out = relax.source(g.lift(every_edge(), [1 + F.col("w") % 40]), 0)
    return longs(out.df.filter("w >= 3"), "id", "w")


add("all_paths_height_road", _station, f"SELECT * FROM ({_walks('min', str(INF), '<').replace('cast(w AS BIGINT) AS w FROM raw', 'cast(1 + w % 40 AS BIGINT) AS w FROM raw')}) WHERE w >= 3")


def _restrictions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each restriction on its own some route exists: each of three dual features reaches 2 or more."""
    g = views.road(spark, sf_dir).lift(features(3, dual=True), feature_values(3, M))
    return longs(perchain.source(g, 0).df.filter("f1 >= 2 AND f2 >= 2 AND f3 >= 2"), "id", "f1", "f2", "f3")


add("exists_restrictions_road", _restrictions, f"SELECT * FROM ({_feature_sql('road', 3, True)}) WHERE f1 >= 2 AND f2 >= 2 AND f3 >= 2")


# --- lattices -----------------------------------------------------------------------------------------
def _divisor(join: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sr = divisor(60, join)
        value = F.element_at(F.array(*map(F.lit, DIVISORS)), (F.col("w") % 12 + 1).cast("int"))
        g = views.road(spark, sf_dir).lift(sr, exponents_of(value, sr))
        return perchain.source(g, 0).df.select("id", divisor_of(sr.cols(), sr).alias("divisor"))

    return run


def _divisor_sql(join: str) -> str:
    value = f"(CASE w % 12 {' '.join(f'WHEN {i} THEN {x}' for i, x in enumerate(DIVISORS))} END)"
    most = {2: 2, 3: 1, 5: 1}
    rows = " UNION ALL ".join("SELECT src, dst, {} AS dim, {} AS f FROM v".format(i + 1, " + ".join(f"CASE WHEN x % {p**k} = 0 THEN 1 ELSE 0 END" for k in range(1, m + 1))) for i, (p, m) in enumerate(most.items()))
    prefix = f"{O.road()}, v AS (SELECT src, dst, {value} AS x FROM raw), e AS (SELECT src, dst, cast(dim AS INTEGER) AS dim, cast(f AS BIGINT) AS f FROM ({rows}))"
    up = join == "lcm"
    seeds = "CASE WHEN {} THEN {} ELSE {} END"
    del seeds
    body = O.chains(prefix, 3, "0", ">" if up else "<", "least" if up else "greatest", "@", ["e2", "e3", "e5"], zero=0)
    for p, m in most.items():
        body = body.replace("cast(@ AS BIGINT)", f"cast({m if up else 0} AS BIGINT)", 1)
        del p
    body = body[: body.rindex(" WHERE ")] if not up else body
    zero = "" if up else " WHERE NOT (e2 = 2 AND e3 = 1 AND e5 = 1)"
    return f"SELECT id, cast(power(2, e2) * power(3, e3) * power(5, e5) AS BIGINT) AS divisor FROM ({body}){zero}"


for _j in ("lcm", "gcd"):
    add(f"perchain_divisor60_road_{_j}", _divisor(_j), _divisor_sql(_j))


def _posbool(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Positive Boolean provenance over three variables on nations, as a readable formula."""
    g = views.trade(spark, sf_dir).lift(posbool(), [F.array(F.array((F.col("w") % 3).cast("bigint")))])
    formula = F.array_join(F.transform("w", lambda s: F.array_join(F.transform(s, lambda v: F.concat(F.lit("x"), v.cast("string"))), "&")), "|")
    return perchain.source(g, 0).df.select("id", formula.alias("formula"))


add("perchain_posbool_trade", _posbool)
# the lattice that the divisors on the road's edges generate: ⊕ of ⊗ of them, and the one of the semiring
_LATTICE = f"""WITH RECURSIVE {O.road()}, v AS (SELECT DISTINCT [{', '.join(map(str, DIVISORS))}][w % 12 + 1] AS n FROM raw UNION SELECT 60),
    m(n) AS (SELECT n FROM v UNION SELECT gcd(m.n, v.n) FROM m, v), l(n) AS (SELECT n FROM m UNION SELECT lcm(l.n, m.n) FROM l, m)"""
add("lattice_irreducibles_60", lambda spark, d: workloads.irreducibles(spark, d, 60), f"{_LATTICE} SELECT cast(n AS INTEGER) AS element FROM (SELECT x.n, (SELECT list(y.n) FROM l y WHERE x.n % y.n = 0 AND y.n < x.n) AS under FROM l x) WHERE n <> 1 AND list_reduce(under, lambda a, b: lcm(a, b)) IS DISTINCT FROM n")
add("lattice_embedding_60", lambda spark, d: workloads.embedding(spark, d, 60), "SELECT * FROM (VALUES ('one_to_one', true), ('plus_to_max', true), ('times_to_min', true), ('round_trip', true), ('tight', true)) t(check_name, ok)")
add("lattice_covers_60", lambda spark, d: workloads.cover_pairs(spark, d, 60), f"{_LATTICE}, p AS (SELECT a.n AS lower, b.n AS upper FROM l a JOIN l b ON b.n % a.n = 0 AND a.n <> b.n) SELECT cast(lower AS BIGINT) AS lower, cast(upper AS BIGINT) AS upper FROM p q WHERE NOT EXISTS (SELECT 1 FROM p x JOIN p y ON x.upper = y.lower WHERE x.lower = q.lower AND y.upper = q.upper)")


# --- counting and provenance --------------------------------------------------------------------------
def _count(view: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, s = graph(view, spark, sf_dir)
        return counting.source(g.lift(counts(), [F.lit(1)]), s).df.select("id", F.col("w").cast("bigint").alias("n_paths"))

    return run


for _v in ("road", "random", "trust"):
    add(f"count_infinite_{_v}", _count(_v), O.counts(VIEWS[_v][1], VIEWS[_v][2]))
add("count_paths_road_dag", lambda spark, d: relax.source(views.road(spark, d, back=False).lift(counts(), [F.lit(1)]), 0, "topological").df.select("id", F.col("w").cast("bigint").alias("n_paths")), O.dag_counts(O.road(False)))


def _chain_start(g: AnnotatedGraph) -> int:
    return g.edges.join(g.edges.select(F.col("dst").alias("src")), "src", "left_anti").agg(F.min("src")).first()[0]


CHAIN_START = "(SELECT min(src) FROM raw WHERE src NOT IN (SELECT dst FROM raw))"


def _count_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = cut_graph(views.chain(spark, sf_dir))
    return relax.source(g.lift(big_counting(), [limbs(F.array("w"))]), _chain_start(g), "topological").df.select("id", limbs_text(F.col("w")).alias("n_paths"))


def cut_graph(g: AnnotatedGraph) -> AnnotatedGraph:
    return AnnotatedGraph(cut(g.edges, "view"), g.semiring)


add("count_multiplicity_chain", _count_chain, O.dag_counts(O.CHAIN, CHAIN_START, "w").replace("cast(sum(n) AS BIGINT) AS n_paths", "cast(cast(sum(n) AS HUGEINT) AS VARCHAR) AS n_paths"))


def _count_trans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Walks from click to view over event transitions: infinitely many, by elimination."""
    t = views.transition_graph(spark, sf_dir)
    g = AnnotatedGraph.of(t, counts(), [F.col("w")])
    return eliminate.pair(g, 0, 4).df.select("src", "dst", F.col("w").cast("bigint").alias("n_paths"))


add("eliminate_count_trans", _count_trans, "SELECT cast(0 AS BIGINT) AS src, cast(4 AS BIGINT) AS dst, cast(-1 AS BIGINT) AS n_paths")


def _poly_rows(df: DataFrame, packed: PackedPolynomials | None = None) -> DataFrame:
    if packed is not None:
        return packed.rows().select("id", packed.text(F.col("key")).alias("monomial"), F.col("c").alias("coefficient"))
    return df.select("id", F.explode("w").alias("x")).select("id", F.array_join(F.transform("x.m", lambda v: v.cast("string")), "*").alias("monomial"), F.col("x.c").alias("coefficient"))


def _variable() -> list[Column]:
    return [F.array(F.struct(F.array(F.col("dst")).alias("m"), F.lit(1).cast("bigint").alias("c")))]


def _poly_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How-provenance along a customer's orders: one variable an edge, named by its target."""
    g = cut_graph(views.chain(spark, sf_dir))
    return _poly_rows(relax.source(g.lift(polynomial(), _variable()), _chain_start(g), "topological").df)


_POLY = """WITH RECURSIVE {edges}, p(id, m) AS (SELECT cast({source} AS BIGINT), cast([] AS BIGINT[]) UNION ALL SELECT e.dst, list_append(p.m, e.dst) FROM p JOIN e ON e.src = p.id)
SELECT cast(id AS BIGINT) AS id, array_to_string(list_sort(m), '*') AS monomial, cast(count(*) AS BIGINT) AS coefficient FROM p GROUP BY ALL"""
add("poly_chain", _poly_chain, _POLY.format(edges=O.edges(O.CHAIN), source=CHAIN_START))


def _weight_classes(g: AnnotatedGraph) -> DataFrame:
    """How-provenance from vertex 0 of an acyclic graph; an edge's variable is its weight modulo 3."""
    value = [F.array(F.struct(F.array(F.col("w") % 3).alias("m"), F.lit(1).cast("bigint").alias("c")))]
    out = relax.source(g.lift(polynomial(), value), 0, "topological")
    return _poly_rows(out.df, out.packed)


def _poly_dag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How-provenance on the road's first levels without returning edges; variables are weight classes.

    Cut to targets below 31, as its SQL is; ``poly_road_dag`` takes the whole view.
    """
    return _weight_classes(views.road(spark, sf_dir, back=False).restrict(F.col("dst") < 31))


add("poly_small_dag", _poly_dag, _POLY.format(edges=O.edges(O.road(False)).replace("FROM raw)", "FROM raw WHERE dst < 31)"), source="0").replace("list_append(p.m, e.dst)", "list_append(p.m, e.w % 3)"))


def _poly_road(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How-provenance on the whole road without returning edges. No SQL: it would enumerate every path; tests compare with brute force."""
    return _weight_classes(views.road(spark, sf_dir, back=False))


add("poly_road_dag", _poly_road)


def _series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Walks of at most three steps from click between event types, as a series up to degree 3 by elimination."""
    g = AnnotatedGraph.of(views.transition_graph(spark, sf_dir), series(3), [F.array(F.struct(F.array(F.col("src") * 10 + F.col("dst")).alias("m"), F.lit(1).cast("bigint").alias("c")))])
    out = eliminate.pair(g, 0, 4)
    return _poly_rows(out.df.select(F.col("dst").alias("id"), "w"))


add("series_degree3_trans", _series, f"""WITH RECURSIVE {O.TRANSITIONS}, k(name, i) AS (VALUES ('click', 0), ('error', 1), ('purchase', 2), ('signup', 3), ('view', 4)), e AS (SELECT x.i AS src, y.i AS dst FROM c JOIN k x ON x.name = c.a JOIN k y ON y.name = c.b),
p(id, m, h) AS (SELECT 0, cast([] AS BIGINT[]), 0 UNION ALL SELECT e.dst, list_append(p.m, e.src * 10 + e.dst), h + 1 FROM p JOIN e ON e.src = p.id WHERE h < 3)
SELECT cast(id AS BIGINT) AS id, array_to_string(list_sort(m), '*') AS monomial, cast(count(*) AS BIGINT) AS coefficient FROM p WHERE id = 4 GROUP BY ALL""")


def _label_value() -> list[Column]:
    return [F.struct(F.col("w").alias("d"), F.lit(1).alias("n"), F.array("label").alias("p"))]


def _labels(df: DataFrame) -> DataFrame:
    return df.select("id", F.col("w.d").alias("d"), F.array_join("w.p", "/").alias("labels"))


def _session_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = cut_graph(views.session(spark, sf_dir))
    return _labels(relax.source(g.lift(shortest_label(), _label_value()), _chain_start(g), "topological").df)


add("shortest_label_session", _session_start, f"""WITH RECURSIVE {O.SESSION}, p(id, d, labels) AS (SELECT cast({CHAIN_START} AS BIGINT), cast(0 AS BIGINT), '' UNION ALL
SELECT r.dst, p.d + r.w, CASE WHEN p.labels = '' THEN r.label ELSE p.labels || '/' || r.label END FROM p JOIN raw r ON r.src = p.id) SELECT cast(id AS BIGINT) AS id, cast(d AS BIGINT) AS d, labels FROM p""")
add("shortest_label_schema", lambda spark, d: _labels(settle.source(views.schema_graph(spark, d).lift(shortest_label(), _label_value()), 0, "all").df), f"""WITH RECURSIVE {O.SCHEMA},
d(id, d, n, labels) USING KEY (id) AS (SELECT cast(0 AS BIGINT), cast(0 AS BIGINT), 0, '' UNION
SELECT dst, x.d, x.n, x.labels FROM (SELECT e.dst, min({{'d': d.d + e.w, 'n': d.n + 1, 'labels': CASE WHEN d.labels = '' THEN e.label ELSE d.labels || '/' || e.label END}}) AS x FROM d JOIN raw e ON e.src = d.id GROUP BY e.dst) LEFT JOIN recurring.d r ON r.id = dst
WHERE r.d IS NULL OR x < {{'d': r.d, 'n': r.n, 'labels': r.labels}}) SELECT cast(id AS BIGINT) AS id, cast(d AS BIGINT) AS d, labels FROM d""")


# --- elimination and closure --------------------------------------------------------------------------
def _eliminate(order: str, sr_of: Callable | None = None, values: Callable | None = None, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = views.trade(spark, sf_dir)
        g = g if sr_of is None else g.lift(sr_of(), values())
        return eliminate.pair(g, 0, 7, order=order, **options).df

    return run


_TRADE07 = f"SELECT cast(0 AS BIGINT) AS src, id AS dst, w FROM ({O.distances(O.TRADE)}) WHERE id = 7"
for _o, _opts in {"id": {"batching": "strict"}, "degree": {}, "degree_desc": {}, "fill": {}, "simplicial": {}}.items():
    add(f"eliminate_tropical_trade_{_o}", _eliminate(_o, **_opts), _TRADE07)
add("eliminate_tropical_road_degree", lambda spark, d: eliminate.pair(views.road(spark, d), 0, TARGET).df, f"SELECT cast(0 AS BIGINT) AS src, id AS dst, w FROM ({O.distances(O.road())}) WHERE id = {TARGET}")
add("eliminate_tropical_road_tail", lambda spark, d: eliminate.pair(views.road(spark, d), 0, TARGET, tail_rows=1_000_000).df, f"SELECT cast(0 AS BIGINT) AS src, id AS dst, w FROM ({O.distances(O.road())}) WHERE id = {TARGET}")
add("eliminate_features3_trade", _eliminate("degree", lambda: features(3), lambda: feature_values(3, M)), f"SELECT cast(0 AS BIGINT) AS src, id AS dst, f1, f2, f3 FROM ({O.chains(O.feature_edges(O.TRADE, 3, M), 3, '0', '<', 'greatest', '0', ['f1', 'f2', 'f3'], zero=INF)}) WHERE id = 7")
add("eliminate_top3_trade", lambda spark, d: ranks(_eliminate("degree", lambda: topk(3), lambda: [F.array("w")])(spark, d).select(F.col("dst").alias("id"), "w")), f"SELECT * FROM ({O.topk(O.TRADE, 3, max_hops=12)}) WHERE id = 7")
add("eliminate_source_tropical_trade", lambda spark, d: longs(eliminate.source(views.trade(spark, d), 0).df, "id", "w"), O.distances(O.TRADE))
add("closure_pivot_tropical_trade", lambda spark, d: closure.all_pairs(views.trade(spark, d)).df, O.all_pairs(O.TRADE))
add("closure_squaring_tropical_trade", lambda spark, d: closure.squaring(views.trade(spark, d)).df, O.all_pairs(O.TRADE))
add("closure_blocked_tropical_trade", lambda spark, d: closure.blocked(views.trade(spark, d), 8).df, O.all_pairs(O.TRADE))
add("closure_squaring_boolean_trade", lambda spark, d: closure.squaring(views.trade(spark, d).lift(boolean(), [F.lit(True)])).df, f"SELECT src, dst, true AS w FROM ({O.all_pairs(O.TRADE)})")
add("closure_squaring_feature1_trade", lambda spark, d: closure.squaring(views.trade(spark, d).lift(features(1), feature_values(1, M))).df, O.all_pairs(O.TRADE, "<", "greatest(d.w, e.w)", "0", "f1", f"(w * 3 + src + dst) % {M}"))


def _multi(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = views.trade(spark, sf_dir)
    ids = g.ids().select(F.col("id").cast("int").alias("qid"), "id")
    return settle.source(g, ids, "all").df.select(F.col("qid").cast("bigint").alias("src"), F.col("id").alias("dst"), "w")


add("allpairs_multisource_trade", _multi, O.all_pairs(O.TRADE))
add("power_sum3_trade", lambda spark, d: closure.power_sum(views.trade(spark, d).lift(counts(), [F.lit(1)]), 3).df.select("src", "dst", F.col("w").cast("bigint").alias("n_paths")), f"""WITH {O.edges(O.TRADE, '1')}, v AS (SELECT src AS id FROM e UNION SELECT dst FROM e),
w1 AS (SELECT src, dst, 1 AS n FROM e), w2 AS (SELECT a.src, b.dst, sum(a.n * b.n) AS n FROM w1 a JOIN w1 b ON a.dst = b.src GROUP BY ALL), w3 AS (SELECT a.src, b.dst, sum(a.n * b.n) AS n FROM w2 a JOIN w1 b ON a.dst = b.src GROUP BY ALL)
SELECT cast(src AS BIGINT) AS src, cast(dst AS BIGINT) AS dst, cast(sum(n) AS BIGINT) AS n_paths FROM (SELECT id AS src, id AS dst, 1 AS n FROM v UNION ALL SELECT * FROM w1 UNION ALL SELECT * FROM w2 UNION ALL SELECT * FROM w3) GROUP BY ALL""")


# --- regular path queries -----------------------------------------------------------------------------
SHIPS = "has_nation.has_customer.placed.ships_from"
add("rpq_tropical_schema_ships", lambda spark, d: longs(rpq.evaluate(views.schema_graph(spark, d), 0, SHIPS, width=100).df, "id", "w"), O.rpq(O.SCHEMA, [(0, "has_nation", 1), (1, "has_customer", 2), (2, "placed", 3), (3, "ships_from", 4)], [4], "0"))
LOOP = "has_customer.(placed.ships_from.based_in.has_customer)*"
add("rpq_tropical_schema_loop", lambda spark, d: longs(rpq.evaluate(views.schema_graph(spark, d), 1000, LOOP, engine="settle", schedule="all").df, "id", "w"), O.rpq(O.SCHEMA, [(0, "has_customer", 1), (1, "placed", 2), (2, "ships_from", 3), (3, "based_in", 4), (4, "has_customer", 1)], [1], "1000"))
add("rpq_boolean_schema_ships", lambda spark, d: rpq.evaluate(views.schema_graph(spark, d).lift(boolean(), [F.lit(True)]), 1, SHIPS, engine="settle", schedule="all").df.select("id", "w"), f"SELECT id, true AS w FROM ({O.rpq(O.SCHEMA, [(0, 'has_nation', 1), (1, 'has_customer', 2), (2, 'placed', 3), (3, 'ships_from', 4)], [4], '1')})")
add("rpq_twoway_schema", lambda spark, d: longs(rpq.evaluate(views.schema_graph(spark, d), 1000, "^has_nation.has_nation", width=100).df, "id", "w"), O.rpq(O.SCHEMA.replace("raw AS (SELECT", "one AS (SELECT") + ", raw AS (SELECT * FROM one UNION ALL SELECT dst, src, '^' || label, w FROM one)", [(0, "^has_nation", 1), (1, "has_nation", 2)], [2], "1000"))


def _funnel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ways to follow one user's session from its first event through views and clicks to a purchase."""
    g = cut_graph(views.session(spark, sf_dir))
    out = rpq.evaluate(g.lift(counts(), [F.lit(1)]), _chain_start(g), "(_)*.view.(click|view)*.purchase", engine="topological")
    return out.df.select("id", F.col("w").cast("bigint").alias("n_paths"))


add("rpq_count_session_funnel", _funnel, f"""WITH RECURSIVE {O.SESSION}, p(id, labels) AS (SELECT cast({CHAIN_START} AS BIGINT), '' UNION ALL SELECT r.dst, p.labels || r.label || '.' FROM p JOIN raw r ON r.src = p.id)
SELECT cast(id AS BIGINT) AS id, cast(1 AS BIGINT) AS n_paths FROM p WHERE regexp_matches(labels, '(^|\\.)view\\.((click|view)\\.)*purchase\\.$')""")


def _turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversation spans of the form assistant, user, assistant, with their length."""
    return rpq.product_relation(views.turns(spark, sf_dir), "assistant.user.assistant").select("src", "dst", "w")


add("rpq_relation_turns", _turns, f"WITH {O.TURNS} SELECT a.src, c.dst, cast(a.w + b.w + c.w AS BIGINT) AS w FROM raw a JOIN raw b ON a.dst = b.src JOIN raw c ON b.dst = c.src WHERE a.label = 'assistant' AND b.label = 'user' AND c.label = 'assistant'")


def _crpq(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and orders shipped from a supplier of the customer's own nation, with the least total weight."""
    g = views.schema_graph(spark, sf_dir)
    return rpq.conjunctive(g, [("n", "has_customer", "c"), ("c", "placed.ships_from", "s"), ("s", "based_in", "n")], ["n", "c", "s"])


add("crpq_schema_triangle", _crpq, f"""WITH {O.SCHEMA}, r AS (SELECT a.src AS c, b.dst AS s, min(a.w + b.w) AS w FROM raw a JOIN raw b ON a.dst = b.src WHERE a.label = 'placed' AND b.label = 'ships_from' GROUP BY ALL)
SELECT h.src AS n, r.c, r.s, cast(min(h.w + r.w + i.w) AS BIGINT) AS w FROM raw h JOIN r ON h.dst = r.c JOIN raw i ON i.src = r.s AND i.dst = h.src WHERE h.label = 'has_customer' AND i.label = 'based_in' GROUP BY ALL""")


# --- statistics, taxonomy, measures ---------------------------------------------------------------------
def _stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("road", "random", "trust", "social"):
        row = treewidth.graph_stats(cut_graph(graph(name, spark, sf_dir)[0]), name)
        out = row if out is None else out.unionByName(row)
    return out


add("graph_stats_all", _stats, " UNION ALL ".join(f"SELECT '{n}' AS dataset, * FROM (WITH {VIEWS[n][1]}, v AS (SELECT src AS id FROM raw UNION SELECT dst FROM raw) SELECT (SELECT count(*) FROM v) AS vertices, count(*) AS edges, count(*) FILTER (WHERE src = dst) AS loops, (SELECT max(c) FROM (SELECT count(*) AS c FROM raw GROUP BY src)) AS max_out_degree FROM raw)" for n in ("road", "random", "trust", "social")))
add("degree_distribution_road", lambda spark, d: views.road(spark, d).edges.groupBy("src").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("vertices")), f"WITH {O.road()} SELECT degree, count(*) AS vertices FROM (SELECT count(*) AS degree FROM raw GROUP BY src) GROUP BY degree")
add("treewidth_bounds_trade", lambda spark, d: spark.createDataFrame([("trade", treewidth.lower(views.trade(spark, d)), treewidth.upper(views.trade(spark, d))[0])], "dataset string, lower bigint, upper bigint"))
add("taxonomy", workloads.taxonomy)
_LAWS = ", ".join(f"('{sr.name}', '{law}', true)" for sr in planner.every_semiring() for law in workloads.promised(sr))
add("law_checks", workloads.law_table, f"SELECT * FROM (VALUES {_LAWS}) t(semiring, law, ok)")
add("topk_relaxations_trust", workloads.topk_relaxations)
add("engine_comparison_trade", workloads.engine_comparison)
add("vehicle_example", lambda spark, d: workloads.vehicle(spark), "SELECT with_link, cast(height AS DOUBLE) AS height, station FROM (VALUES (true, 4.0, true), (false, 2.1, true)) t(with_link, height, station)")


# --- more engines on more views ---------------------------------------------------------------------------
for _v in ("road", "random", "trust"):
    add(f"settle_auto_tropical_{_v}", _distance(_v, lambda g, s: settle.source(g, s)), O.distances(VIEWS[_v][1], VIEWS[_v][2]))
add("settle_outbound_tropical_trust", _distance("trust", lambda g, s: settle.source(g, s, "outbound")), O.distances(O.TRUST))
add("perchain_features4_road", _features("road", 4, FUSED), _feature_sql("road", 4))
add("perchain_features3_trust_frontiers", _features("trust", 3, lambda g, s: perchain.source(g, s, schedule="all")), _feature_sql("trust", 3))
add("reach_boolean_trust", lambda spark, d: settle.source(views.trust(spark, d).lift(boolean(), [F.lit(True)]), 0).df.select("id", "w"), O.reach(O.TRUST))
add("eliminate_tropical_trade_id_independent", _eliminate("id"), _TRADE07)


def _feature_mode(paths: str, edges: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = views.road(spark, sf_dir)
        return longs(provenance.path_feature(g, 0, feature_values(1, M)[0], paths, edges).df.filter("id <> 0"), "id", "w")

    return run


add("path_feature_some_every_road", _feature_mode("some", "every"), f"SELECT id, f1 AS w FROM ({_feature_sql('road', 1, True)}) WHERE id <> 0")
add("path_feature_every_some_road", _feature_mode("every", "some"), f"SELECT id, f1 AS w FROM ({_feature_sql('road', 1)}) WHERE id <> 0")


def _poly_tropical(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Polynomials of the whole acyclic road specialised to distances: weight class x costs 1 + x."""
    value = [F.array(F.struct(F.array(F.col("w") % 3).alias("m"), F.lit(1).cast("bigint").alias("c")))]
    out = relax.source(views.road(spark, sf_dir, back=False).lift(polynomial(), value), 0, "topological")
    costs = spark.range(3).select(F.col("id").alias("var"), (F.col("id") + 1).alias("w"))
    return longs(provenance.evaluate_poly(out.df, tropical(), costs) if out.packed is None else provenance.evaluate_packed(out.packed, tropical(), costs), "id", "w")


add("poly_evaluated_road", _poly_tropical, O.distances(O.road(False), "0", "1 + w % 3"))


def _paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All paths of at most three edges from vertex 0 of the trust view, with their lengths."""
    return provenance.enumerate_paths(views.trust(spark, sf_dir), 0, 3).df.select("id", F.array_join(F.transform("path", lambda v: v.cast("string")), "/").alias("path"), "w")


add("enumerate_paths_trust", _paths, f"""WITH RECURSIVE {O.edges(O.TRUST)}, raw_e AS (SELECT src, dst, w FROM raw), p(id, path, w, h) AS (SELECT cast(0 AS BIGINT), '0', cast(0 AS BIGINT), 0
    UNION ALL SELECT r.dst, p.path || '/' || r.dst, p.w + r.w, p.h + 1 FROM p JOIN raw_e r ON r.src = p.id WHERE p.h < 3) SELECT cast(id AS BIGINT) AS id, path, cast(w AS BIGINT) AS w FROM p""")


def _text_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The road written as a text edge list and read back."""
    import uuid

    path = f"{shared_dir(spark)}/edge-list-{uuid.uuid4().hex}"
    views.road(spark, sf_dir).edges.select(F.concat_ws(" ", "src", "dst", "w").alias("value")).write.text(path)
    return io.read_edges(spark, path, "edges")


add("io_text_edges_road", _text_edges, f"WITH {O.road()} SELECT cast(src AS BIGINT) AS src, cast(dst AS BIGINT) AS dst, cast(w AS BIGINT) AS w FROM raw")

def _every_route(label: str, sql_test: str) -> tuple[Query, str]:
    """Whether every route from the start of a document's source meets a label, over all documents."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = AnnotatedGraph(views.source_chains(spark, sf_dir), boolean())
        met = provenance.path_feature(g, -1, F.when(F.expr(sql_test), 2).otherwise(1).cast("bigint"), "every", "some", threshold=2)
        return met.df.filter("id >= 0").select("id", F.col("holds").alias(f"meets_{label}"))

    return run, f"SELECT d.doc_id AS id, coalesce(bool_or({sql_test}) OVER (PARTITION BY lang, source ORDER BY d.doc_id), false) AS meets_{label} FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id"


add("every_route_toxic_docs", *_every_route("toxic", "toxic = 1"))
add("every_route_poor_docs", *_every_route("poor", "quality = 0"))
add("w1_overheads", workloads.overheads)

# --- experiment grids: seconds and counters of runs, so without SQL; agreement has it --------------------------
add("w1_distances", lambda spark, d: workloads.distances(spark, d, ("trust",), ("original", "same")))
add("w2_topk_grid_trust", lambda spark, d: workloads.topk_grid(spark, d, (1, 2, 4, 8), ("original", "random", "same"), "trust"))
add("w5_elimination_orders", workloads.elimination_orders)
add("w6_feature_engines", workloads.feature_engines)
add("w7_feature_grid_road", lambda spark, d: workloads.feature_grid(spark, d, (1, 2, 4), (2, 8)))
add("w8_random_growth", lambda spark, d: workloads.random_growth(spark, d, (1000, 4000)))
add("w9_treewidth_bounds", lambda spark, d: workloads.treewidths(spark, d))
add("w18_ablation_trust", workloads.ablation)
add("w18_ablation_agreement_trust", lambda spark, d: workloads.ablation(spark, d).select("variant", "agrees"), "SELECT variant, true AS agrees FROM (VALUES ('heap'), ('heap_sequential'), ('heap_eager'), ('ties'), ('no_zero_stop'), ('full_init'), ('frontiers')) t(variant)")
add("engine_agreement_trade", lambda spark, d: workloads.engine_comparison(spark, d).select("engine", "agrees"), "SELECT engine, true AS agrees FROM (VALUES ('settle'), ('relax'), ('eliminate'), ('heap'), ('squaring')) t(engine)")

for _name, (_q, _s) in relational.OPERATORS.items():
    add(_name, _q, _s)
for _name, (_q, _s) in streaming.QUERIES.items():
    add(_name, _q, _s)


def FLAGSHIP(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shortest distances from order 0 over the road-like graph."""
    return _queries["settle_bucket_tropical_road"](spark, sf_dir)


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)
