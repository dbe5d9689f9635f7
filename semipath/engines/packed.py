"""Polynomials over few variables on acyclic graphs, in waves that meet every message once.

A monomial is one integer with some bits for the exponent of each variable, so that times a monomial is plus a number.
A value is one row: ``m`` monomials with ascending integers from ``base`` on, steps between them (``k``) and coefficients
(``c``) as bytes of 1, 2, 4 or 8 a number. A vertex' wave is its longest path from the source. A wave reads the messages
and edges of its own vertices only, sums equal monomials, and writes each value once and its messages by the wave
that will read them; these hold the value's own bytes with another base. ``run`` returns None where exponents need more
bits than an integer has, or the graph is larger than one task holds.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..result import Stats
from ..runtime import cut_counted, discard, folder
from . import arrays

#: Bits of all exponents together.
BITS = 62
#: Longest path that is gone by waves of files.
WAVES = 2000
#: Monomials that a worker sums side by side, and that it hands on at once.
HELD, HANDED = 1 << 20, 1 << 18
#: Bytes of a wave's files that one task reads, and those from which all cores share a wave.
TASK_BYTES, SHARED_BYTES = 16 << 20, 1 << 20
#: Vertices and edges of waves that one task goes through, and bytes of messages that it holds meanwhile.
FEW, GATHERED = 100_000, 32 << 20
#: Bytes of an Arrow batch handed to Python.
BATCH_BYTES = 8 << 20

VALUE = "id bigint, base bigint, m int, k binary, c binary"
ROW = "id bigint, dst bigint, ahead int, base bigint, f bigint, m int, k binary, c binary"
SENT = "at int, id bigint, base bigint, f bigint, m int, k binary, c binary"
STEPS = {1: np.uint8, 2: np.uint16, 4: np.uint32, 8: np.int64}
NUMBERS = {1: np.int8, 2: np.int16, 4: np.int32, 8: np.int64}
#: Where values stand beside the waves of messages.
DONE = -1


@dataclass(frozen=True)
class PackedPolynomials:
    """Values as rows of ``VALUE``; ``fields`` has (variable, first bit, bits), ascending by variable."""

    df: DataFrame
    fields: tuple[tuple[int, int, int], ...]

    def rows(self) -> DataFrame:
        """(id, key, c): one row a monomial."""

        def flat(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for ids, m, keys, coefs in decoded(batches):
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, m)), pa.array(keys), pa.array(coefs)], names=["id", "key", "c"])

        return self.df.mapInArrow(flat, "id bigint, key bigint, c bigint")

    def polynomials(self) -> DataFrame:
        """(id, w) with the semiring's own column."""

        def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for ids, m, keys, coefs in decoded(batches):
                ends = pa.array(np.concatenate([[0], np.cumsum(m)]).astype(np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(ids), *(pa.ListArray.from_arrays(ends, pa.array(x)) for x in (keys, coefs))], names=["id", "keys", "cs"])

        held = self.df.mapInArrow(lists, "id bigint, keys array<bigint>, cs array<bigint>")
        return held.select("id", F.array_sort(F.zip_with("keys", "cs", lambda key, c: F.struct(self.variables(key).alias("m"), c.alias("c")))).alias("w"))

    def exponents(self, key: Column) -> list[tuple[int, Column]]:
        return [(v, F.shiftright(key, first).bitwiseAND(F.lit((1 << bits) - 1)).cast("int")) for v, first, bits in self.fields]

    def variables(self, key: Column) -> Column:
        """A monomial as the sorted array of its variables."""
        return F.flatten(F.array(*(F.array_repeat(F.lit(v).cast("bigint"), e) for v, e in self.exponents(key))))

    def text(self, key: Column) -> Column:
        """The same joined by ``*``."""
        return F.substring(F.concat(*(F.repeat(F.lit(f"*{v}"), e) for v, e in self.exponents(key))), 2, (1 << 31) - 1)


# --- bytes ----------------------------------------------------------------------------------------------
def numbers(a: pa.Array, m: np.ndarray, types: dict[int, type]) -> np.ndarray:
    """The numbers of all rows one after another; a row's width is its bytes by its count."""
    out = np.empty(int(m.sum()), np.int64)
    if not len(m):
        return out
    width = np.asarray(pa.compute.binary_length(a)).astype(np.int64) // m
    ends = np.cumsum(m)
    for w in np.unique(width):
        rows = np.flatnonzero(width == w)
        part = (a if len(rows) == len(m) else a.take(pa.array(rows))).cast(pa.large_binary())
        offsets = np.frombuffer(part.buffers()[1], np.int64)[part.offset : part.offset + len(part) + 1]
        data = np.frombuffer(part.buffers()[2], np.uint8)[offsets[0] : offsets[-1]].view(types[int(w)])
        if len(rows) == len(m):
            out[:] = data
        else:
            n = m[rows]
            out[np.repeat(ends[rows] - np.cumsum(n), n) + np.arange(len(data))] = data
    return out


def packed(x: np.ndarray, m: np.ndarray, types: dict[int, type]) -> pa.Array:
    """Rows of ``m`` numbers as bytes of the narrowest type that holds all of a row."""
    if not len(m):
        return pa.array([], pa.large_binary())
    begin = np.cumsum(m) - m
    high, low = np.maximum.reduceat(x, begin), np.minimum.reduceat(x, begin)
    width = np.full(len(m), 8)
    for w in (4, 2, 1):
        width[(low >= np.iinfo(types[w]).min) & (high <= np.iinfo(types[w]).max)] = w
    parts, order = [], []
    for w in np.unique(width):
        rows = np.flatnonzero(width == w)
        data = (x if len(rows) == len(m) else x[np.repeat(width == w, m)]).astype(types[int(w)])
        offsets = np.concatenate([[0], np.cumsum(m[rows] * w)]).astype(np.int64)
        parts.append(pa.Array.from_buffers(pa.large_binary(), len(rows), [None, pa.py_buffer(offsets), pa.py_buffer(data)]))
        order.append(rows)
    if len(parts) == 1:
        return parts[0]
    return pa.concat_arrays(parts).take(pa.array(np.argsort(np.concatenate(order))))


def keys_of(base: np.ndarray, m: np.ndarray, k: pa.Array) -> np.ndarray:
    """Integers of monomials; sums over all rows may wrap, their differences do not."""
    run = np.cumsum(numbers(k, m, STEPS))
    return run + np.repeat(base - run[np.cumsum(m) - m], m)  # a row's first step is 0


def ints(a: pa.Array) -> np.ndarray:
    return a.to_numpy(zero_copy_only=False).astype(np.int64)


def slices(m: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Ranges of rows that hold up to ``most`` monomials, one row at least."""
    ends, at = np.cumsum(m), 0
    while at < len(m):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, side="right")))
        yield at, to
        at = to


def decoded(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(ids, monomials a row, their integers, their coefficients) of rows of ``VALUE``, some at a time."""
    for batch in batches:
        for at, to in slices(ints(batch.column(2)), HANDED):
            ids, base, m, k, c = batch.slice(at, to - at).columns
            m = ints(m)
            yield ints(ids), m, keys_of(ints(base), m, k), numbers(c, m, NUMBERS)


# --- one wave -------------------------------------------------------------------------------------------
@dataclass
class Held:
    """Polynomials of ``id``, each times ``f``; ``base``, ``m``, ``k``, ``c`` as in ``VALUE``."""

    id: np.ndarray
    base: np.ndarray
    f: np.ndarray
    m: np.ndarray
    k: pa.Array
    c: pa.Array

    def take(self, rows: np.ndarray) -> Held:
        at = pa.array(rows)
        return Held(self.id[rows], self.base[rows], self.f[rows], self.m[rows], self.k.take(at), self.c.take(at))

    def and_(self, other: Held) -> Held:
        join = np.concatenate
        return Held(*(join([a, b]) for a, b in ((self.id, other.id), (self.base, other.base), (self.f, other.f), (self.m, other.m))), pa.concat_arrays([self.k, other.k]), pa.concat_arrays([self.c, other.c]))

    def bytes(self) -> int:
        return 32 * len(self.id) + self.k.nbytes + self.c.nbytes

    def sent(self, at: np.ndarray) -> pa.RecordBatch:
        columns = [pa.array(at.astype(np.int32)), pa.array(self.id), pa.array(self.base), pa.array(self.f), pa.array(self.m.astype(np.int32)), self.k.cast(pa.binary()), self.c.cast(pa.binary())]
        return pa.RecordBatch.from_arrays(columns, names=["at", "id", "base", "f", "m", "k", "c"])


def within(x: np.ndarray) -> None:
    if len(x) and np.abs(x).max() >= 2.0**63 * (1 - 1e-12):
        raise OverflowError("a coefficient exceeds 64 bits")


def summed(mail: Held) -> Held:
    """One row a vertex with ``f`` 1; rows come sorted by id. A row alone keeps its bytes."""
    if not len(mail.id):
        return mail
    first = np.flatnonzero(np.concatenate([[True], mail.id[1:] != mail.id[:-1]]))
    count = np.diff(np.append(first, len(mail.id)))
    alone = (count == 1) & (mail.f[first] == 1)
    kept = mail.take(first[alone])
    if alone.all():
        return kept
    rest = mail.take(np.flatnonzero(np.repeat(~alone, count)))
    ids, count = mail.id[first[~alone]], count[~alone]
    which = np.repeat(np.repeat(np.arange(len(ids)), count), rest.m)
    keys, coefs = keys_of(rest.base, rest.m, rest.k), numbers(rest.c, rest.m, NUMBERS)
    times = np.repeat(rest.f, rest.m)
    largest = int(np.abs(coefs).max()) * int(np.abs(rest.f).max())
    if largest * int(count.max()) >= 1 << 62:
        within(coefs.astype(np.float64) * times)
    coefs = coefs * times
    span = int(keys.max()) + 1
    if len(ids) * span < 1 << 62:  # each row ascends, so a stable sort merges runs
        order = np.argsort(which * span + keys, kind="stable")
    else:
        order = np.lexsort((keys, which))
    which, keys, coefs = which[order], keys[order], coefs[order]
    new = np.concatenate([[True], (which[1:] != which[:-1]) | (keys[1:] != keys[:-1])])
    begin = np.flatnonzero(new)
    if largest * int(count.max()) >= 1 << 62:
        within(np.add.reduceat(coefs.astype(np.float64), begin))
    coefs, keys, which = np.add.reduceat(coefs, begin), keys[begin], which[begin]
    m = np.bincount(which, minlength=len(ids))
    begin = np.cumsum(m) - m
    steps = np.diff(keys, prepend=0)
    steps[begin] = 0
    return kept.and_(Held(ids, keys[begin], np.ones(len(ids), np.int64), m, packed(steps, m, STEPS), packed(coefs, m, NUMBERS)))


@dataclass
class Onward:
    """Edges from ``id``, one row a monomial."""

    id: np.ndarray
    dst: np.ndarray
    ahead: np.ndarray
    base: np.ndarray
    f: np.ndarray

    def take(self, rows) -> Onward:
        return Onward(self.id[rows], self.dst[rows], self.ahead[rows], self.base[rows], self.f[rows])

    def and_(self, other: Onward) -> Onward:
        return Onward(*(np.concatenate([getattr(self, n), getattr(other, n)]) for n in ("id", "dst", "ahead", "base", "f")))


def parted(batch: pa.RecordBatch) -> tuple[Held, Onward]:
    is_edge = np.asarray(batch.column(1).is_valid())
    e, v = np.flatnonzero(is_edge), np.flatnonzero(~is_edge)
    edge, mail = (batch.take(pa.array(x)) for x in (e, v))
    k, c = (mail.column(i).cast(pa.large_binary()) for i in (6, 7))
    return Held(*(ints(mail.column(i)) for i in (0, 3, 4, 5)), k, c), Onward(*(ints(edge.column(i)) for i in (0, 1, 2, 3, 4)))


def passed(mail: Held, onward: Onward) -> Iterator[pa.RecordBatch]:
    """Values of vertices all of whose rows are here, and the messages they send."""
    bounds = np.concatenate([[0], np.flatnonzero(mail.id[1:] != mail.id[:-1]) + 1, [len(mail.id)]])
    per_vertex = np.add.reduceat(mail.m, bounds[:-1])
    for at, to in slices(per_vertex, HELD):
        value = summed(mail.take(np.arange(bounds[at], bounds[to])))
        for a, b in slices(value.m, HANDED):
            part = value.take(np.arange(a, b))
            yield part.sent(np.full(b - a, DONE))
        low, high = mail.id[bounds[at]], mail.id[bounds[to] - 1]
        out = onward.take(slice(np.searchsorted(onward.id, low), np.searchsorted(onward.id, high, side="right")))
        order = np.argsort(value.id, kind="stable")
        from_row = order[np.searchsorted(value.id, out.id, sorter=order)] if len(out.id) else np.zeros(0, np.int64)
        for a, b in slices(value.m[from_row], HANDED):
            rows, e = from_row[a:b], out.take(slice(a, b))
            got = value.take(rows)
            yield Held(e.dst, got.base + e.base, e.f, got.m, got.k, got.c).sent(e.ahead)


def wave(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of ``ROW`` sorted by id; the last vertex of a batch waits for the next one, summed where it has grown."""
    mail = onward = None
    for batch in batches:
        if not batch.num_rows:
            continue
        came, edges = parted(batch)
        mail, onward = (came, edges) if mail is None else (mail.and_(came), onward.and_(edges))
        last = batch.column(0)[batch.num_rows - 1].as_py()
        n, e = np.searchsorted(mail.id, last), np.searchsorted(onward.id, last)
        if n:
            yield from passed(mail.take(np.arange(n)), onward.take(slice(0, e)))
        mail, onward = mail.take(np.arange(n, len(mail.id))), onward.take(slice(e, None))
        if mail.m.sum() > HELD:
            mail = summed(mail)
    if mail is not None and len(mail.id):
        yield from passed(mail, onward)


def several(begin: int, end: int):
    """Waves from ``begin`` up to ``end`` in one task, over rows of ``at`` and ``ROW`` in any order.

    Once the messages held exceed ``GATHERED``, they are handed on as they are, and the next job begins at the first wave among them.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mails: dict[int, list[Held]] = {}
        edges: dict[int, list[Onward]] = {}
        for batch in batches:
            at = ints(batch.column(0))
            rest = pa.RecordBatch.from_arrays(batch.columns[1:], names=batch.schema.names[1:])
            for d in np.unique(at):
                came, out = parted(rest.take(pa.array(np.flatnonzero(at == d))))
                mails.setdefault(int(d), []).append(came)
                edges.setdefault(int(d), []).append(out)
        held = sum(m.bytes() for parts in mails.values() for m in parts)
        for d in range(begin, end):
            if held > GATHERED and d > begin:
                break
            mail, onward = reduce(Held.and_, mails.pop(d)), reduce(Onward.and_, edges.pop(d, []) or [Onward(*[np.zeros(0, np.int64)] * 5)])
            held -= mail.bytes()
            for batch in passed(mail.take(np.argsort(mail.id, kind="stable")), onward.take(np.argsort(onward.id, kind="stable"))):
                at = ints(batch.column(0))
                here = (at != DONE) & (at < end)
                if not here.all():
                    yield batch.take(pa.array(np.flatnonzero(~here)))
                for a in np.unique(at[here]):
                    part = batch.take(pa.array(np.flatnonzero(at == a)))
                    k, c = (part.column(i).cast(pa.large_binary()) for i in (5, 6))
                    mails.setdefault(int(a), []).append(Held(*(ints(part.column(i)) for i in (1, 2, 3, 4)), k, c))
                    held += mails[int(a)][-1].bytes()
        for a, parts in mails.items():
            for part in parts:
                yield part.sent(np.full(len(part.id), a))

    return work


# --- the run --------------------------------------------------------------------------------------------
def depths(edges: DataFrame, s: int) -> DataFrame:
    """(id, at): edges of the longest path from s of every vertex it reaches, -1 for those at or behind a cycle. One task."""

    def one(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[list[np.ndarray]] = [[], []]
        for b in batches:
            for k, part in enumerate(parts):
                part.append(arrays.small(ints(b.column(k))))
        src, dst = (np.concatenate(p) if p else np.zeros(0, np.int64) for p in parts)
        parts.clear()
        near = arrays.Packed(src, dst, [], s)
        del src, dst
        n = len(near.ids)

        def distinct(found: list[np.ndarray]) -> np.ndarray:
            to = np.concatenate(found) if found else np.zeros(0, np.int64)
            if len(to) * 16 <= n:
                return np.unique(to)
            met = np.zeros(n, bool)
            met[to] = True
            return np.flatnonzero(met)

        need = np.zeros(n, np.int32)
        seen = np.zeros(n, bool)
        seen[near.source] = True
        front = np.array([near.source])
        while len(front):
            found = []
            for _, e in near.edges_of(front):
                to = near.dst[e]
                np.add.at(need, to, np.int32(1))
                found.append(to[~seen[to]])
            front = distinct(found)
            seen[front] = True
        at = np.full(n, -1, np.int32)
        front, hops = np.array([near.source]), 0
        front = front[need[front] == 0]
        while len(front):
            at[front] = hops
            found = []
            for _, e in near.edges_of(front):
                to = near.dst[e]
                np.subtract.at(need, to, np.int32(1))
                found.append(to[need[to] == 0])
            front = distinct(found)
            hops += 1
        v = np.flatnonzero(seen)
        for begin in range(0, len(v), HANDED):
            w = v[begin : begin + HANDED]
            yield pa.RecordBatch.from_arrays([pa.array(near.ids[w].astype(np.int64)), pa.array(at[w])], names=["id", "at"])

    return edges.select("src", "dst").coalesce(1).mapInArrow(one, "id bigint, at int")


def bounded(spark) -> None:
    """Have Spark hand Arrow batches of ``BATCH_BYTES`` to Python; smaller settings stay."""
    if spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch() > BATCH_BYTES:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def tasks(df: DataFrame) -> int:
    """By the bytes of the files that ``df`` reads."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(1, -(-size // TASK_BYTES), min(df.sparkSession.sparkContext.defaultParallelism, size // SHARED_BYTES))


def run(edges: DataFrame, s: int) -> tuple[PackedPolynomials, Stats] | None:
    """Values of the part that s reaches; ``edges`` has src, dst and ``w``, an array of monomials."""
    spark, started = edges.sparkSession, time.perf_counter()
    flat = edges.select("src", "dst", F.explode("w").alias("x")).groupBy("src", "dst", F.col("x.m").alias("m")).agg(F.sum("x.c").alias("f"))
    flat, got = cut_counted(flat, "monomials", odd=F.count_if(F.col("src").isNull() | F.col("dst").isNull() | F.col("m").isNull() | F.exists("m", lambda v: v.isNull())))
    if not got["n"] or got["n"] > arrays.ROWS or got["odd"]:
        return None
    met = flat.select(F.explode("m").alias("v")).distinct().limit(BITS + 1).collect()
    variables = sorted(r["v"] for r in met)
    if not variables or len(variables) > BITS:
        return None
    times = lambda v: F.size(F.filter("m", lambda x: x == v))
    most = flat.agg(*(F.max(times(v)).alias(str(k)) for k, v in enumerate(variables))).first()
    bounded(spark)
    found, got = cut_counted(depths(flat, s), "depths", top=F.max("at"), cyclic=F.count_if(F.col("at") < 0))
    if got["cyclic"]:
        raise ValueError("the reachable part has a cycle")
    top, fields, first = got["top"], [], 0
    for k, v in enumerate(variables):
        bits = max(1, (most[k] * top).bit_length())
        fields.append((v, first, bits))
        first += bits
    if first > BITS or top > WAVES:
        return None
    shift = sum((F.shiftleft(times(v).cast("bigint"), bit) for v, bit, _ in fields), F.lit(0).cast("bigint"))
    ways = flat.join(found.select(F.col("id").alias("src"), "at"), "src").join(found.select(F.col("id").alias("dst"), F.col("at").alias("ahead")), "dst")
    ways = ways.select("at", F.col("src").alias("id"), "dst", "ahead", shift.alias("base"), "f")
    root = folder(spark, "waves")
    ways.repartition("at", F.pmod(F.xxhash64("id"), F.lit(8))).write.partitionBy("at").parquet(f"{root}/edges")
    begin = spark.createDataFrame([(0, s, 0, 1, 1, bytearray(b"\0"), bytearray(b"\1"))], SENT)
    begin.write.partitionBy("at").parquet(f"{root}/wave=0")
    leaving = dict(spark.read.schema("at int").parquet(f"{root}/edges").groupBy("at").count().collect())
    arriving = dict(found.groupBy("at").count().collect())
    order = [x.split()[0] for x in f"at int, {ROW}".split(", ")]
    null = lambda names: [F.lit(None).cast(t).alias(n) for n, t in (x.split() for x in names.split(", "))]
    d = jobs = 0
    while d <= top:
        end, few = d, 0
        while end <= top and (few := few + arriving[end] + leaving.get(end, 0)) <= FEW:
            end += 1
        end = max(end, d + 1)
        named = ",".join(map(str, range(d, end)))
        rows = spark.read.option("basePath", root).schema(SENT).parquet(f"{root}/wave=*/at={{{named}}}").select("*", *null("dst bigint, ahead int")).select(*order)
        size = tasks(rows)
        if any(at in leaving for at in range(d, end)):
            out = spark.read.option("basePath", f"{root}/edges").schema("at int, id bigint, dst bigint, ahead int, base bigint, f bigint").parquet(f"{root}/edges/at={{{named}}}")
            rows = rows.unionByName(out.select("*", *null("m int, k binary, c binary")).select(*order))
        if end > d + 1 and size <= 2:
            sent = rows.coalesce(1).mapInArrow(several(d, end), SENT)
        else:
            end = d + 1
            rows = rows.filter(F.col("at") == d).drop("at")
            sent = rows.repartition(size, "id").sortWithinPartitions("id").mapInArrow(wave, SENT)
        seen = Observation()
        sent.observe(seen, F.min(F.when(F.col("at") != DONE, F.col("at"))).alias("next")).write.partitionBy("at").parquet(f"{root}/wave={jobs + 1}")
        for w in range(jobs + 1):
            for at in range(d, end):
                discard(spark, f"{root}/wave={w}/at={at}")
        ahead = seen.get["next"]
        d, jobs = end if ahead is None else min(end, ahead), jobs + 1
    discard(spark, f"{root}/edges")
    values = spark.read.schema(VALUE).parquet(f"{root}/wave=*/at={DONE}")
    stats = Stats("relax_topological", top + 1, attempted=sum(leaving.values()), seconds=time.perf_counter() - started)
    return PackedPolynomials(values, tuple(fields)), stats


__all__ = ["PackedPolynomials", "run"]
