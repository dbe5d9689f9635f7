"""The superstep shared by settle, relax and per-chain runs.

State rows are keyed by ``keys`` (always ending in ``id``) and carry the value, and the residual ``r`` that still has to be
passed on (NULL when none). A round takes some residuals, extends them along edges and folds the
messages into the state by one grouped aggregation over state and messages together: one shuffle a
round, with messages combined before it. Each round is written once; counters, the best pending key
of every run and the value at a wanted target ride along as an Observation, so a round is one job,
the next one's choice is a plain filter, and the driver sees scalars only.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..result import ProvResult, Stats
from ..runtime import cut, discard, reread, store
from ..semirings import Semiring

#: Frontiers are broadcast to the edges up to so many rows and bytes; larger ones are shuffled.
BROADCAST_ROWS = 200_000
BROADCAST_BYTES = 32 << 20
#: Runs whose best keys are told apart in one Observation.
MOST_RUNS = 64


class Unfinished(RuntimeError):
    """A run hit its round limit or deadline; partial values are never returned as results."""

    def __init__(self, message: str, stats: Stats):
        super().__init__(message)
        self.stats = stats


@dataclass(frozen=True)
class Schedule:
    """Which pending rows a round takes, given the best key (ascending) of their run.

    ``run`` names the key column that tells independent runs apart, and ``runs`` its few values.
    """

    key: Callable[[str], Column]  # of the columns with a prefix
    takes: Callable[[Column, Column], Column]
    run: str | None = None
    runs: tuple[int, ...] = (0,)

    def best(self, known: dict[int, int]) -> Column:
        if self.run is None:
            return F.lit(known.get(0))
        out = F.lit(None).cast("bigint")
        for r in self.runs:
            if known.get(r) is not None:
                out = F.when(F.col(self.run) == r, F.lit(known[r])).otherwise(out)
        return out

    def own(self, r: int) -> Column:
        return F.lit(True) if self.run is None else F.col(self.run) == r


def weight(sr: Semiring) -> Column:
    """Bytes of a pending value, roughly: what arrays hold counts."""
    out = F.lit(32)
    for n, t in sr.columns:
        out = out + (F.coalesce(F.size(f"r_{n}"), F.lit(0)) * (8 if t == "array<bigint>" else 64) if t.startswith("array") else F.lit(128 if t.startswith("struct") else 64 if t == "string" else 16))
    return out


def run(
    sr: Semiring, seed: DataFrame, edges: DataFrame, engine: str, keys: tuple[str, ...] = ("id",), edge_keys: tuple[str, ...] = (), pick: Schedule | Callable[[DataFrame], DataFrame] | None = None,
    residual_is_value: bool = True, max_supersteps: int = 10_000, deadline: float | None = None, stop: Callable[[DataFrame], bool] | None = None, zero_stop: bool = True,
    target: int | None = None, decode: Callable[[DataFrame], DataFrame] | None = None,
) -> ProvResult:
    """Run rounds until no residual is left.

    ``seed`` has the keys and value columns. ``edges`` has src, dst, ``edge_keys`` (a part of ``keys``) and values;
    ``decode`` may add the values to the edges a round has met instead.
    ``pick`` narrows the rows that have a residual to those of this round; the others keep theirs. A
    ``Schedule`` needs scalars only, a function gets the pending rows. With a schedule and a ``target``, a run ends
    once nothing pending is better than the value there.
    ``residual_is_value``: with idempotent ⊕ a changed vertex passes on its whole value.
    """
    names = sr.names
    started, stats = time.perf_counter(), Stats(engine)
    value, res = sr.cols("v_"), sr.cols("r_")
    pending = res[0].isNotNull()
    order = pick if isinstance(pick, Schedule) else None

    def watched(df: DataFrame, **more: Column) -> tuple[DataFrame, Observation]:
        seen = Observation()
        facts = [F.count_if(pending).alias("waiting"), F.sum(F.when(pending, weight(sr))).alias("bytes"), *(c.alias(n) for n, c in more.items())]
        for r in order.runs if order else ():
            facts.append(F.min(F.when(pending & order.own(r), order.key("r_"))).alias(f"best_{r}"))
            if target is not None:
                facts.append(F.min(F.when((F.col("id") == target) & order.own(r), order.key("v_"))).alias(f"at_{r}"))
        return df.observe(seen, *facts), seen

    def standing(got: dict) -> dict[int, int]:
        """The best pending key of every run that is to go on."""
        best = {r: got[f"best_{r}"] for r in order.runs if got[f"best_{r}"] is not None} if order else {}
        return {r: b for r, b in best.items() if target is None or got[f"at_{r}"] is None or b < got[f"at_{r}"]}

    state = seed.select(*keys, *(F.col(n).alias(f"v_{n}") for n in names), *(F.col(n).alias(f"r_{n}") for n in names))
    begun, seen = watched(state)
    path = store(begun, "state")
    state, got = reread(state, path), seen.get
    best = standing(got)
    while got["waiting"] and (order is None or best):
        if stats.supersteps >= max_supersteps:
            raise Unfinished(f"{engine} has residuals left after {max_supersteps} rounds", stats)
        if deadline is not None and time.perf_counter() - started > deadline:
            stats.timed_out, stats.seconds = True, time.perf_counter() - started
            raise Unfinished(f"{engine} has residuals left after {deadline} s", stats)
        taken = pending if order is None else pending & F.coalesce(order.takes(order.key("r_"), order.best(best)), F.lit(False))
        front = state.filter(taken) if order or pick is None else pick(state.filter(pending))
        front = front.select(*keys, *(F.col(f"r_{n}").alias(f"q_{n}") for n in names))
        sent = front.withColumnRenamed("id", "src")
        if got["waiting"] <= BROADCAST_ROWS and got["bytes"] <= BROADCAST_BYTES:
            front, sent = F.broadcast(front), F.broadcast(sent)
        hops = edges.join(sent, ["src", *edge_keys])
        hops = hops if decode is None else decode(hops)
        out = sr.times(sr.cols("q_"), sr.cols())
        messages = hops.select(*(F.col("dst").alias("id") if k == "id" else F.col(k) for k in keys), *sr.named(out))
        if sr.is_zero is not None and zero_stop:
            messages = messages.filter(~sr.is_zero(sr.cols()))
        if order or pick is None:
            held, left = state, lambda n, t: F.when(~taken, F.col(f"r_{n}"))
        else:
            held, left = state.join(front.select(*keys, F.lit(True).alias("gone")), list(keys), "left"), lambda n, t: F.when(F.col("gone").isNull(), F.col(f"r_{n}"))
        kept = held.select(*keys, *(F.col(f"v_{n}") for n in names), *(left(n, t).alias(f"r_{n}") for n, t in sr.columns), *(F.lit(None).cast(t).alias(f"d_{n}") for n, t in sr.columns), F.lit(0).alias("sent"))
        came = messages.select(*keys, *(F.lit(None).cast(t).alias(f"{p}_{n}") for p in "vr" for n, t in sr.columns), *(F.col(n).alias(f"d_{n}") for n in names), F.lit(1).alias("sent"))
        grouped = kept.unionByName(came).groupBy(*keys)
        one_of = lambda c: F.first(c, ignorenulls=True).alias(c)  # noqa: E731  at most one row of a group is state
        sums = [a.alias(f"d_{n}") for n, a in zip(names, sr.plus_agg(sr.cols("d_")))]
        old = grouped.agg(*(one_of(f"{p}_{n}") for p in "vr" for n in names), *sums, F.sum("sent").alias("sent"))
        arrived = F.col("sent") > 0
        new = sr.plus_or(value, sr.cols("d_"))
        changed = arrived & (value[0].isNull() | sr.differs(new, value))
        joined = old.select(*keys, *(F.when(arrived, x).otherwise(v).alias(f"v_{n}") for n, x, v in zip(names, new, value)), *(F.col(f"r_{n}") for n in names), *(F.col(f"d_{n}") for n in names), changed.alias("changed"), "sent")
        passed = sr.cols("v_") if residual_is_value else sr.plus_or(res, sr.cols("d_"))
        after = joined.select(*keys, *(F.col(f"v_{n}") for n in names), *(F.when(F.col("changed"), x).otherwise(F.col(f"r_{n}")).alias(f"r_{n}") for n, x in zip(names, passed)), "changed", "sent")
        observed, seen = watched(after, changed=F.count_if("changed"), sent=F.sum("sent"))
        fresh = observed.drop("changed", "sent")
        new_path = store(fresh, "state")
        got = seen.get
        discard(seed.sparkSession, path)
        state, path = reread(fresh, new_path), new_path
        best = standing(got)
        stats.supersteps += 1
        stats.attempted += got["sent"] or 0
        stats.accepted += got["changed"] or 0
        if stop is not None and stop(state):
            break
    stats.seconds = time.perf_counter() - started
    return ProvResult(state.select(*keys, *(F.col(f"v_{n}").alias(n) for n in names)), stats)


def least_key(open_rows: DataFrame, key: Column, by: list[str]) -> DataFrame:
    """The best key of every independent run, one row each."""
    return open_rows.groupBy(*by).agg(F.min(key).alias("best")) if by else open_rows.agg(F.min(key).alias("best"))


def with_best(open_rows: DataFrame, key: Column, by: list[str]) -> DataFrame:
    best = F.broadcast(least_key(open_rows, key, by))
    return open_rows.join(best, by) if by else open_rows.crossJoin(best)  # one row


def by_rule(sr: Semiring, takes: Callable[[Column, Column], Column], by: list[str], runs: tuple[int, ...] | None):
    """A schedule by scalars where runs are few and known, else by a join with the best key of each."""
    key = lambda prefix: sr.best_first(sr.cols(prefix)).cast("bigint")
    if not by:
        return Schedule(key, takes)
    if runs is not None and len(runs) <= MOST_RUNS:
        return Schedule(key, takes, by[0], tuple(runs))
    return lambda rows: with_best(rows, key("r_"), by).filter(takes(key("r_"), F.col("best")))


__all__ = ["BROADCAST_ROWS", "Schedule", "Unfinished", "by_rule", "cut", "least_key", "run", "with_best"]
