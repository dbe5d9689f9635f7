"""Finite distributive lattices: join-irreducibles, chain covers, and codes for per-chain runs.

Lattices here are those that the edge values of a graph generate; they live on the driver under a limit.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import Semiring


class TooLarge(ValueError):
    """A lattice or its width is beyond the limit; relaxation still applies."""


def freeze(v):
    v = v.tolist() if hasattr(v, "tolist") else v
    return tuple(freeze(x) for x in v) if isinstance(v, (list, tuple)) else v


def generated_lattice(values: list[tuple], sr: Semiring, limit: int = 4096) -> list[tuple]:
    """Closure of the values under both operations."""
    found = {freeze(v) for v in values} | {freeze(sr.py.one)}
    todo = list(found)
    while todo:
        x = todo.pop()
        for y in list(found):
            for z in (sr.py.plus(x, y), sr.py.times(x, y)):
                if z is not None and (z := freeze(z)) not in found:
                    found.add(z)
                    todo.append(z)
                    if len(found) > limit:
                        raise TooLarge(f"over {limit} lattice elements")
    return sorted(found, key=repr)


def below(sr: Semiring, x: tuple, y: tuple) -> bool:
    """x ⊑ y, that is x ⊕ y = y."""
    return freeze(sr.py.plus(x, y)) == y


def covers(lattice: list[tuple], sr: Semiring) -> list[tuple[tuple, tuple]]:
    """Pairs (x, y) with x below y and nothing between."""
    under = {y: [x for x in lattice if x != y and below(sr, x, y)] for y in lattice}
    return [(x, y) for y in lattice for x in under[y] if not any(x in under[z] for z in under[y])]


def join_irreducibles(lattice: list[tuple], sr: Semiring) -> list[tuple]:
    """Elements that are no ⊕ of smaller ones; zero is not among them."""
    out = []
    for x in lattice:
        if sr.py._zero(x):
            continue
        joined = None
        for y in lattice:
            if y != x and below(sr, y, x):
                joined = y if joined is None else freeze(sr.py.plus(joined, y))
        if joined != x:
            out.append(x)
    return out


def chain_cover(poset: list[tuple], sr: Semiring, method: str = "matching", limit: int = 64) -> list[list[tuple]]:
    """Chains that partition the poset: as few as its width by matching, or greedily."""
    n = len(poset)
    less = [[j for j in range(n) if j != i and below(sr, poset[i], poset[j])] for i in range(n)]
    up: dict[int, int] = {}
    down: dict[int, int] = {}
    if method == "matching":

        def augment(i: int, seen: set[int]) -> bool:
            for j in less[i]:
                if j not in seen:
                    seen.add(j)
                    if j not in down or augment(down[j], seen):
                        down[j], up[i] = i, j
                        return True
            return False

        for i in range(n):
            augment(i, set())
    elif method == "greedy":
        for i in sorted(range(n), key=lambda i: -len(less[i])):
            options = [j for j in less[i] if j not in down]
            if options:
                j = max(options, key=lambda j: len(less[j]))
                up[i], down[j] = j, i
    else:
        raise ValueError(method)
    chains = []
    for i in range(n):
        if i not in down:
            chain = [i]
            while chain[-1] in up:
                chain.append(up[chain[-1]])
            chains.append([poset[k] for k in chain])
    if len(chains) > limit:
        raise TooLarge(f"{len(chains)} chains; at most {limit} are run")
    return sorted(chains, key=repr)


@dataclass
class ChainCode:
    """How values become levels on chains and back. Level 0 is the chain's added bottom, the semiring's zero; larger is better."""

    n_chains: int
    tops: list[int]
    decompose: Callable[[DataFrame, Semiring], DataFrame]  # adds ``levels`` array<bigint> in chain order
    recompose: Callable[[DataFrame, Semiring, list[str]], DataFrame]  # (keys, dim, level) to (keys, values)
    kind: str
    level_of: Callable[[tuple, int], int]  # one value's level on one chain, in plain Python


def levels_of(x: tuple, chains: list[list[tuple]], sr: Semiring) -> tuple[int, ...]:
    """Per chain the highest position of an element below x."""
    return tuple(max((k + 1 for k, c in enumerate(chain) if below(sr, c, x)), default=0) for chain in chains)


def joined(levels: tuple[int, ...], chains: list[list[tuple]], sr: Semiring) -> tuple | None:
    out = None
    for level, chain in zip(levels, chains):
        if level:
            out = sr.py.plus(out, chain[level - 1])
    return None if out is None else freeze(out)


def check_embedding(lattice: list[tuple], chains: list[list[tuple]], sr: Semiring) -> list[tuple[str, bool]]:
    """One-to-one, both homomorphisms, and covers to covers."""
    code = {x: levels_of(x, chains, sr) for x in lattice}
    of = lambda v: code.get(freeze(v)) if v is not None else (0,) * len(chains)
    pairs = [(x, y) for x in lattice for y in lattice]
    return [
        ("one_to_one", len(set(code.values())) == len(lattice)),
        ("plus_to_max", all(of(sr.py.plus(x, y)) == tuple(map(max, code[x], code[y])) for x, y in pairs)),
        ("times_to_min", all(of(sr.py.times(x, y)) == tuple(map(min, code[x], code[y])) for x, y in pairs)),
        ("round_trip", all(joined(code[x], chains, sr) in (x, None) for x in lattice)),
        ("tight", all(sum(b - a for a, b in zip(code[x], code[y])) == 1 for x, y in covers(lattice, sr))),
    ]


def build_code(sr: Semiring, values: DataFrame | None = None, limit: int = 4096, max_chains: int = 64) -> ChainCode:
    """Columns of features and divisors are chains already; other lattices are built from the values."""
    if sr.name.startswith("features"):
        return _column_code(sr, descending=not sr.params["dual"])
    if sr.name.startswith("divisor"):
        return _column_code(sr, descending=sr.params["join"] != "lcm")
    if sr.name == "boolean":
        return _column_code(sr, descending=False)
    if values is None:
        raise ValueError("a general lattice needs the edge values")
    rows = values.select(*sr.names).distinct().limit(limit + 1).collect()
    if len(rows) > limit:
        raise TooLarge(f"over {limit} distinct edge values")
    return lattice_code(sr, [tuple(r) for r in rows], limit, max_chains)


def _column_code(sr: Semiring, descending: bool) -> ChainCode:
    """Every column is a chain; its levels are the distances of the values from that column's zero.

    So larger levels are better, ⊕ is the larger and ⊗ the smaller level throughout.
    """
    zeros = [_zero_of(sr, i) for i in range(len(sr.names))]
    flip = lambda c, i: zeros[i] - c if descending else c - zeros[i]
    back = lambda c, i: zeros[i] - c if descending else c + zeros[i]
    boolean = sr.name == "boolean"

    def decompose(df: DataFrame, sr: Semiring) -> DataFrame:
        return df.withColumn("levels", F.array(*(flip(F.col(n).cast("bigint"), i) for i, n in enumerate(sr.names))))

    def recompose(df: DataFrame, sr: Semiring, keys: list[str]) -> DataFrame:
        at = lambda i: back(F.coalesce(F.max(F.when(F.col("dim") == i, F.col("level"))), F.lit(0)), i)
        return df.groupBy(*keys).agg(*(at(i).cast("boolean" if boolean else "bigint").alias(n) for i, n in enumerate(sr.names)))

    one = [flip(int(x), i) for i, x in enumerate(sr.py.one)]
    return ChainCode(len(sr.names), one, decompose, recompose, "columns", lambda value, dim: flip(int(value[dim]), dim))


def _zero_of(sr: Semiring, i: int) -> int:
    from .builtin import INF

    if sr.name.startswith("features"):
        return 0 if sr.params["dual"] else INF
    if sr.name.startswith("divisor"):
        return 0 if sr.params["join"] == "lcm" else list(sr.params["primes"].values())[i]
    return 0


def lattice_code(sr: Semiring, values: list[tuple], limit: int = 4096, max_chains: int = 64) -> ChainCode:
    lattice = generated_lattice(values, sr, limit)
    chains = chain_cover(join_irreducibles(lattice, sr), sr, limit=max_chains)
    code = {x: levels_of(x, chains, sr) for x in lattice}
    shape = ", ".join(f"{n} {t}" for n, t in sr.columns)
    thaw = lambda v: [thaw(x) for x in v] if isinstance(v, tuple) else v

    def decompose(df: DataFrame, sr: Semiring) -> DataFrame:
        table = df.sparkSession.createDataFrame([(*map(thaw, x), list(levels)) for x, levels in code.items()], f"{shape}, levels array<bigint>")
        return df.join(F.broadcast(table), sr.names)  # at most ``limit`` rows

    def recompose(df: DataFrame, sr: Semiring, keys: list[str]) -> DataFrame:
        rows = [(d, k + 1, *map(thaw, x)) for d, chain in enumerate(chains) for k, x in enumerate(chain)]
        table = df.sparkSession.createDataFrame(rows, f"dim int, level bigint, {shape}")
        return df.filter("level > 0").join(F.broadcast(table), ["dim", "level"]).groupBy(*keys).agg(*sr.named(sr.plus_agg(sr.cols())))

    return ChainCode(len(chains), [len(c) for c in chains], decompose, recompose, "lattice", lambda value, dim: code[freeze(value)][dim])


def top_levels(code: ChainCode) -> list[Column]:
    return [F.lit(t).cast("bigint") for t in code.tops]
