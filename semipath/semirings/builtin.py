"""The semirings of the inventory."""

from __future__ import annotations

import itertools
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from .base import Cols, Props, Semiring

#: Numeric infinity of feature values: above every value, absorbed by least and greatest as it should be.
INF = (1 << 63) - 1


class Twin:
    """The plain Python counterpart of a semiring over tuples of column values; None is zero."""

    def __init__(self, plus, times, one, star=None, is_zero=None):
        self._plus, self._times, self.one, self._star, self._zero = plus, times, one, star, is_zero or (lambda v: False)

    def plus(self, a, b):
        return b if a is None else a if b is None else self._plus(a, b)

    def times(self, a, b):
        if a is None or b is None:
            return None
        v = self._times(a, b)
        return None if self._zero(v) else v

    def star(self, a):
        return self.one if a is None or self._star is None else self._star(a)


def _single(name: str, kind: str, agg, plus, times, one, props: Props, twin: Twin, star=None, is_zero=None, key=None, **params) -> Semiring:
    return Semiring(
        name, (("w", kind),), lambda c: [agg(c[0])], lambda a, b: [plus(a[0], b[0])], lambda a, b: [times(a[0], b[0])], lambda: [one().cast(kind)], props,
        None if star is None else lambda a: [star(a[0])], None if is_zero is None else lambda c: is_zero(c[0]), None if key is None else lambda c: key(c[0]), twin, params,
    )


def tropical() -> Semiring:
    """Shortest distances."""
    twin = Twin(lambda a, b: min(a, b), lambda a, b: (a[0] + b[0],), (0,))
    return _single("tropical", "bigint", F.min, F.least, lambda a, b: a + b, lambda: F.lit(0), Props(True, True, False, 0, True), twin, key=lambda a: a)


def topk(k: int) -> Semiring:
    """The k shortest distances, a sorted array of at most k finite entries."""
    cut = lambda a: F.slice(F.array_sort(a), 1, k)
    times = lambda a, b: cut(F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x + y))))

    def star(a: Column) -> Column:
        one, power = F.array(F.lit(0).cast("bigint")), F.array(F.lit(0).cast("bigint"))
        total = one
        for _ in range(k - 1):
            power = times(power, a)
            total = cut(F.concat(total, power))
        return total

    def py_times(a, b):
        return (sorted(x + y for x in a[0] for y in b[0])[:k],)

    def py_star(a):
        total, power = [0], ([0],)
        for _ in range(k - 1):
            power = py_times(power, a)
            total = sorted(total + power[0])[:k]
        return (total,)

    twin = Twin(lambda a, b: (sorted(a[0] + b[0])[:k],), py_times, ([0],), py_star)
    return _single(
        f"top{k}", "array<bigint>", lambda c: cut(F.flatten(F.collect_list(c))), lambda a, b: cut(F.concat(a, b)), times, lambda: F.array(F.lit(0)),
        Props(True, k == 1, False, k - 1, k == 1), twin, star=star, key=lambda a: F.element_at(a, 1), k=k,
    )


COUNT = "decimal(38,0)"


def counting() -> Semiring:
    """S3: number of paths, -1 standing for infinitely many."""
    either = lambda a, b, finite: F.when((a == -1) | (b == -1), F.lit(-1).cast(COUNT)).otherwise(finite)
    agg = lambda c: F.when(F.bool_or(c == -1), F.lit(-1).cast(COUNT)).otherwise(F.sum(c).cast(COUNT))
    star = lambda a: F.lit(-1).cast(COUNT)  # noqa: E731  zero is never stored, so every stored loop counts
    twin = Twin(lambda a, b: (-1 if -1 in (a[0], b[0]) else a[0] + b[0],), lambda a, b: (-1 if -1 in (a[0], b[0]) else a[0] * b[0],), (1,), lambda a: (-1,))
    return _single("counting", COUNT, agg, lambda a, b: either(a, b, (a + b).cast(COUNT)), lambda a, b: either(a, b, (a * b).cast(COUNT)), lambda: F.lit(1), Props(True, False, False, None, False), twin, star=star, is_zero=lambda a: a == 0)


#: Digits of a limb of ``big_counting``: sums of products of limbs stay in 64 bits up to millions of limbs.
LIMB = 6


def _let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def limbs(a: Column) -> Column:
    """Carry over in an array of non-negative integers, lowest limb first, without zeros at its end."""
    base = F.lit(10**LIMB).cast("bigint")
    zeros = F.array(*[F.lit(0).cast("bigint")] * 4)
    begin = F.struct(F.array().cast("array<bigint>").alias("out"), F.lit(0).cast("bigint").alias("carry"))

    def step(s: Column, x: Column) -> Column:
        return _let(s["carry"] + x, lambda v: F.struct(F.concat(s["out"], F.array(v % base)).alias("out"), F.call_function("div", v, base).alias("carry")))

    full = F.aggregate(F.concat(a, zeros), begin, step)["out"]
    return _let(full, lambda x: F.slice(x, 1, F.array_max(F.transform(x, lambda v, i: F.when(v != 0, i + 1).otherwise(0)))))


def limbs_text(a: Column) -> Column:
    """Decimal digits of a normal array of limbs."""
    lower = F.transform(F.reverse(F.slice(a, 1, F.greatest(F.size(a) - 1, F.lit(0)))), lambda v: F.lpad(v.cast("string"), LIMB, "0"))
    return F.when(F.size(a) == 0, "0").otherwise(F.concat(F.element_at(a, F.greatest(F.size(a), F.lit(1))).cast("string"), F.array_join(lower, "")))


def big_counting() -> Semiring:
    """Numbers of paths of acyclic graphs without an upper limit, as arrays of limbs in base 10^6."""
    none = lambda: F.array().cast("array<bigint>")
    plain = lambda a, b: F.zip_with(a, b, lambda x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))

    def times(a: Column, b: Column) -> Column:
        def at(k: Column) -> Column:
            over = F.sequence(F.greatest(F.lit(0), k - F.size(b) + 1), F.least(k, F.size(a) - 1))
            return F.aggregate(over, F.lit(0).cast("bigint"), lambda s, i: s + F.get(a, i) * F.get(b, k - i))

        return F.when((F.size(a) == 0) | (F.size(b) == 0), none()).otherwise(limbs(F.transform(F.sequence(F.lit(0), F.greatest(F.size(a) + F.size(b) - 2, F.lit(0))), at)))

    number = lambda a: sum(x * 10 ** (LIMB * i) for i, x in enumerate(a))

    def split(n: int) -> tuple:
        out = []
        while n:
            n, x = divmod(n, 10**LIMB)
            out.append(x)
        return (out,)

    twin = Twin(lambda a, b: split(number(a[0]) + number(b[0])), lambda a, b: split(number(a[0]) * number(b[0])), ([1],), is_zero=lambda v: not v[0])
    agg = lambda c: limbs(F.aggregate(F.collect_list(c), none(), plain))
    return _single("big_counting", "array<bigint>", agg, lambda a, b: limbs(plain(a, b)), times, lambda: F.array(F.lit(1)), Props(True, False, False, None, False, has_star=False, c_complete=False), twin, is_zero=lambda a: F.size(a) == 0)


def boolean() -> Semiring:
    """Existence of a path."""
    twin = Twin(lambda a, b: (a[0] or b[0],), lambda a, b: (a[0] and b[0],), (True,), is_zero=lambda v: not v[0])
    return _single("boolean", "boolean", F.bool_or, lambda a, b: a | b, lambda a, b: a & b, lambda: F.lit(True), Props(True, True, True, 0, True), twin, is_zero=lambda a: ~a, key=lambda a: F.when(a, 0).otherwise(1))


def features(k: int, dual: bool = False) -> Semiring:
    """S5 (min over paths of max over edges) and S6 (its dual), one column a dimension."""
    names = tuple((f"f{i + 1}", "bigint") for i in range(k))
    low, high = F.least, F.greatest
    plus, times = (high, low) if dual else (low, high)
    agg, one, zero = (F.max, INF, 0) if dual else (F.min, 0, INF)
    p, t = (max, min) if dual else (min, max)
    twin = Twin(lambda a, b: tuple(map(p, a, b)), lambda a, b: tuple(map(t, a, b)), (one,) * k, is_zero=lambda v: all(x == zero for x in v))
    return Semiring(
        f"features{k}" + "d" * dual, names, lambda c: [agg(x) for x in c], lambda a, b: [plus(x, y) for x, y in zip(a, b)], lambda a, b: [times(x, y) for x, y in zip(a, b)],
        lambda: [F.lit(one).cast("bigint")] * k, Props(True, True, True, 0, k == 1), None, lambda c: reduce(lambda x, y: x & y, (x == zero for x in c)),
        (lambda c: -c[0] if dual else c[0]) if k == 1 else None, twin, {"k": k, "dual": dual},
    )


MONOMIALS = "array<struct<m:array<bigint>,c:bigint>>"


def _combined(a: Column, degree: int | None = None) -> Column:
    """Sum the coefficients of equal monomials; monomials come out sorted."""
    if degree is not None:
        a = F.filter(a, lambda x: F.size(x["m"]) <= degree)
    let = lambda v, body: F.element_at(F.transform(F.array(v), body), 1)

    def runs(x: Column) -> Column:
        """Equal monomials stand together in the sorted ``x``: one slice each, so the work stays in proportion."""
        n = F.size(x)
        first = F.filter(F.sequence(F.lit(1), n), lambda i: (i == 1) | (F.get(x, i - 1)["m"] != F.get(x, i - 2)["m"]))
        total = lambda begin, end: F.aggregate(F.slice(x, begin, end - begin), F.lit(0).cast("bigint"), lambda s, y: s + y["c"])
        each = lambda b: F.transform(b, lambda i, k: F.struct(F.get(x, i - 1)["m"].alias("m"), total(i, F.coalesce(F.get(b, k + 1), n + 1)).alias("c")))
        return F.when(n > 0, let(first, each)).otherwise(x)

    return let(F.array_sort(a), runs)


def _poly(name: str, degree: int | None, props: Props, star) -> Semiring:
    def times(a: Column, b: Column) -> Column:
        return _combined(F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: F.struct(F.array_sort(F.concat(x["m"], y["m"])).alias("m"), (x["c"] * y["c"]).alias("c"))))), degree)

    def py_sum(pairs):
        out: dict = {}
        for m, c in pairs:
            if degree is None or len(m) <= degree:
                out[m] = out.get(m, 0) + c
        return (tuple(sorted(out.items())),)

    py_times = lambda a, b: py_sum((tuple(sorted(m + n)), c * d) for m, c in a[0] for n, d in b[0])

    def py_star(a):
        total, power = ((), 1), ((((), 1),),)
        sums = [total]
        for _ in range(degree or 0):
            power = py_times(power, a)
            sums += power[0]
        return py_sum(sums)

    one = lambda: F.array(F.struct(F.array().cast("array<bigint>").alias("m"), F.lit(1).cast("bigint").alias("c")))
    built = None
    if star:

        def built(a: Column) -> Column:
            total = power = one()
            for _ in range(degree):
                power = times(power, a)
                total = _combined(F.concat(total, power), degree)
            return total

    twin = Twin(lambda a, b: py_sum(a[0] + b[0]), py_times, ((((), 1),),), py_star if star else None, is_zero=lambda v: not v[0])
    return _single(name, MONOMIALS, lambda c: _combined(F.flatten(F.collect_list(c)), degree), lambda a, b: _combined(F.concat(a, b), degree), times, one, props, twin, star=built, is_zero=lambda a: F.size(a) == 0, degree=degree)


def polynomial() -> Semiring:
    """How-provenance with integer coefficients; a monomial is a sorted array of variables."""
    return _poly("polynomial", None, Props(True, False, False, None, False, has_star=False, c_complete=False), False)


def series(max_degree: int) -> Semiring:
    """Power series up to a degree; the star sums powers of a value without constant term."""
    return _poly(f"series{max_degree}", max_degree, Props(True, False, False, None, False), True)


def shortest_label(tie: str = "shortlex", unsafe: bool = False) -> Semiring:
    """A shortest path's distance and labels; ties by number of labels, then by labels.

    ``tie="lex"`` compares labels alone, which is not compatible with appending; it needs ``unsafe``.
    """
    if tie not in ("shortlex", "lex"):
        raise ValueError(tie)
    if tie == "lex" and not unsafe:
        raise ValueError("pure lexicographic ties break distributivity; pass unsafe=True to study them")
    kind = "struct<d:bigint,n:int,p:array<string>>"
    rank = (lambda v: (v[0][0], v[0][1], v[0][2])) if tie == "shortlex" else (lambda v: (v[0][0], v[0][2]))
    both = lambda a, b: F.struct((a["d"] + b["d"]).alias("d"), (a["n"] + b["n"]).alias("n"), F.concat(a["p"], b["p"]).alias("p"))
    order = (lambda a: a) if tie == "shortlex" else (lambda a: F.struct(a["d"], a["p"]))
    twin = Twin(lambda a, b: min(a, b, key=rank), lambda a, b: ((a[0][0] + b[0][0], a[0][1] + b[0][1], [*a[0][2], *b[0][2]]),), ((0, 0, []),))
    return _single(
        f"shortest_label_{tie}", kind, lambda c: F.min_by(c, order(c)), lambda a, b: F.when(order(a) <= order(b), a).otherwise(b), both,
        lambda: F.struct(F.lit(0).cast("bigint").alias("d"), F.lit(0).alias("n"), F.array().cast("array<string>").alias("p")), Props(False, True, False, 0, tie == "shortlex"), twin, key=lambda a: a["d"],
    )


def prime_exponents(n: int) -> dict[int, int]:
    out, p = {}, 2
    while n > 1:
        while n % p == 0:
            out[p] = out.get(p, 0) + 1
            n //= p
        p += 1
    return out


def divisor(n: int, join: str = "lcm") -> Semiring:
    """Divisors of n with lcm as ⊕ and gcd as ⊗ (or the other way), stored as prime exponents."""
    primes = prime_exponents(n)
    names = tuple((f"e{p}", "bigint") for p in primes)
    up = join == "lcm"
    agg, plus, times = (F.max, F.greatest, F.least) if up else (F.min, F.least, F.greatest)
    one = list(primes.values()) if up else [0] * len(primes)
    zero = [0] * len(primes) if up else list(primes.values())
    p, t = (max, min) if up else (min, max)
    twin = Twin(lambda a, b: tuple(map(p, a, b)), lambda a, b: tuple(map(t, a, b)), tuple(one), is_zero=lambda v: list(v) == zero)
    return Semiring(
        f"divisor{n}_{join}", names, lambda c: [agg(x) for x in c], lambda a, b: [plus(x, y) for x, y in zip(a, b)], lambda a, b: [times(x, y) for x, y in zip(a, b)],
        lambda: [F.lit(x).cast("bigint") for x in one], Props(True, True, True, 0, len(primes) == 1), None,
        lambda c: reduce(lambda x, y: x & y, (x == z for x, z in zip(c, zero))), None, twin, {"n": n, "primes": primes, "join": join},
    )


def exponents_of(value: Column, sr: Semiring) -> Cols:
    """Prime exponents of a divisor column."""
    out = []
    for p, most in sr.params["primes"].items():
        out.append(sum((F.when(value % p**e == 0, 1).otherwise(0) for e in range(1, most + 1)), F.lit(0)).cast("bigint").alias(f"e{p}"))
    return out


def divisor_of(cols: Cols, sr: Semiring) -> Column:
    out = F.lit(1).cast("bigint")
    for c, p in zip(cols, sr.params["primes"]):
        out = out * F.pow(F.lit(p), c).cast("bigint")
    return out


def _absorbed(a: Column, inside) -> Column:
    """Drop what another element lies inside of, sort, and drop repeats."""
    once = F.array_distinct(a)
    return F.element_at(F.transform(F.array(once), lambda s: F.array_sort(F.filter(s, lambda x: ~F.exists(s, lambda y: (y != x) & inside(y, x))))), 1)


def _sets(name: str, merge, inside, idempotent: bool, py_merge, py_inside) -> Semiring:
    times = lambda a, b: _absorbed(F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: merge(x, y)))), inside)

    def py_min(sets):
        sets = {tuple(s) for s in sets}
        return ([list(s) for s in sorted(x for x in sets if not any(y != x and py_inside(y, x) for y in sets))],)

    twin = Twin(lambda a, b: py_min([*a[0], *b[0]]), lambda a, b: py_min(py_merge(x, y) for x in a[0] for y in b[0]), ([[]],))
    return _single(
        name, "array<array<bigint>>", lambda c: _absorbed(F.flatten(F.collect_list(c)), inside), lambda a, b: _absorbed(F.concat(a, b), inside), times,
        lambda: F.array(F.array().cast("array<bigint>")), Props(True, True, idempotent, 0, False), twin, is_zero=lambda a: F.size(a) == 0,
    )


def posbool() -> Semiring:
    """Positive Boolean functions as antichains of variable sets."""
    inside = lambda y, x: F.size(F.array_except(y, x)) == 0
    return _sets("posbool", lambda x, y: F.array_sort(F.array_union(x, y)), inside, True, lambda x, y: sorted({*x, *y}), lambda y, x: set(y) <= set(x))


def absorptive() -> Semiring:
    """Absorptive polynomials as antichains of monomials under divisibility."""

    def inside(y: Column, x: Column) -> Column:
        return F.forall(y, lambda v: F.size(F.filter(y, lambda u: u == v)) <= F.size(F.filter(x, lambda u: u == v)))

    def py_inside(y, x):
        return all(y.count(v) <= x.count(v) for v in y)

    return _sets("absorptive", lambda x, y: F.array_sort(F.concat(x, y)), inside, False, lambda x, y: sorted([*x, *y]), py_inside)


def regular() -> Semiring:
    """Regular expressions over edge labels (strings); only elimination and closure apply."""
    times = lambda a, b: F.when(a == "ε", b).when(b == "ε", a).otherwise(F.concat(a, F.lit("."), b))
    plus = lambda a, b: F.when(a == b, a).otherwise(F.concat(F.lit("("), F.least(a, b), F.lit("|"), F.greatest(a, b), F.lit(")")))

    def agg(c: Column) -> Column:
        s = F.array_sort(F.collect_set(c))
        return F.when(F.size(s) == 1, F.element_at(s, 1)).when(F.size(s) > 1, F.concat(F.lit("("), F.array_join(s, "|"), F.lit(")")))

    def py_plus(a, b):
        return a if a == b else ("(" + "|".join(sorted((a[0], b[0]))) + ")",)

    twin = Twin(py_plus, lambda a, b: b if a == ("ε",) else a if b == ("ε",) else (f"{a[0]}.{b[0]}",), ("ε",), lambda a: (f"({a[0]})*",))
    return _single("regular", "string", agg, plus, times, lambda: F.lit("ε"), Props(False, True, False, None, False), twin, star=lambda a: F.concat(F.lit("("), a, F.lit(")*")))


def some_edge() -> Semiring:
    """Does some path have some edge of a value this high (max, max); 1-closed."""
    twin = Twin(lambda a, b: max(a, b), lambda a, b: max(a, b), (0,), lambda a: a)
    return _single("some_edge", "bigint", F.max, F.greatest, F.greatest, lambda: F.lit(0), Props(True, True, True, 1, True), twin, star=lambda a: a, key=lambda a: -a)


def every_edge() -> Semiring:
    """The least edge value over all paths (min, min); 1-closed."""
    twin = Twin(lambda a, b: min(a, b), lambda a, b: min(a, b), (INF,), lambda a: a)
    return _single("every_edge", "bigint", F.min, F.least, F.least, lambda: F.lit(INF), Props(True, True, True, 1, True), twin, star=lambda a: a, key=lambda a: a)


def product(*parts: Semiring) -> Semiring:
    """The direct product; every part must be present or absent together with the others."""
    columns = tuple((f"p{i}_{n}", t) for i, s in enumerate(parts) for n, t in s.columns)
    widths = list(itertools.accumulate((len(s.columns) for s in parts), initial=0))
    split = lambda c: [c[a:b] for a, b in itertools.pairwise(widths)]
    each = lambda op, *args: [x for s, *a in zip(parts, *map(split, args)) for x in op(s, *a)]
    ks = [s.props.closed_k for s in parts]
    props = Props(
        all(s.props.commutative for s in parts), all(s.props.oplus_idempotent for s in parts), all(s.props.otimes_idempotent for s in parts),
        None if None in ks else max(ks), False, all(s.props.has_star for s in parts), all(s.props.c_complete for s in parts),
    )
    zero = None
    if all(s.is_zero for s in parts):
        zero = lambda c: reduce(lambda x, y: x & y, (s.is_zero(x) for s, x in zip(parts, split(c))))

    def py(op):
        return lambda a, b: tuple(x for s, u, v in zip(parts, split(a), split(b)) for x in op(s.py)(u, v))

    twin = Twin(py(lambda t: t._plus), py(lambda t: t._times), tuple(x for s in parts for x in s.py.one), lambda a: tuple(x for s, u in zip(parts, split(a)) for x in s.py.star(u)))
    return Semiring(
        "x".join(s.name for s in parts), columns, lambda c: each(lambda s, x: s.plus_agg(x), c), lambda a, b: each(lambda s, x, y: s.plus(x, y), a, b),
        lambda a, b: each(lambda s, x, y: s.times(x, y), a, b), lambda: [x for s in parts for x in s.one()], props, lambda a: each(lambda s, x: s.star_of(x), a), zero, None, twin, {"parts": parts},
    )
