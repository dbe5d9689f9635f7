"""MinHash near-duplicate detection with sequential Bayesian verification.

1. One pass over the texts makes each document's set of word shingles, its minhash signature and a
   128-bit name of the set. Equal sets collapse to one representative.
2. Banding deals representatives into buckets. The bands are chosen so that a pair at the threshold
   is missed with a probability below ``banding_miss``.
3. Every bucket is a star: its members pair with its least member only, so a bucket of m makes m - 1
   candidates; while it is in pieces, up to two more centers follow. Candidates meet in batches of signature values. After each batch a candidate goes
   if, by the posterior of its similarity, it reaches the threshold with a probability below ``batch_miss``.
   Survivors are compared on whole sets.
4. Components of the confirmed links follow. Documents of buckets that still span several components
   get an exact second look, as a pair not met through a center may link two components. Each
   document keeps its rarest shingles; of a linked pair the smaller set has one of its first
   n - ceil(2t / (1 + t) n) + 1 among the first n - ceil(t n) + 1 of the larger, whatever the
   global order. Pairs of different components that meet so, with sizes and positions that leave room for
   a link, take the same two tests. Near misses differ in more of their rare shingles than that,
   so common passages and large groups make few pairs.

Defined cases: null, empty or blank texts have no set, link with nothing and are kept; texts with
fewer words than a shingle are one shingle; repeated rows with one id behave as equal texts; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import cut, cut_counted
from .common import arrow_schema, bounded_batches, by_batch, give_back, pick
from .components import connected

#: Stars tried in every bucket before its documents get the exact look.
CENTERS = 3
#: Bytes that a task of a small table should have at least; rows that are broadcast at most, where they carry no payload.
TASK_BYTES = 16 << 20
FEW_ROWS = 1 << 18
#: Bytes that a set of shingles is taken to have where only the number of sets is known.
SET_BYTES = 4 << 10
MIX, MULTIPLY = 0x9E3779B97F4A7C15, 0xFF51AFD7ED558CCD


def packed(df: DataFrame, n_bytes: int) -> DataFrame:
    """``df`` in as few tasks as so many bytes fill, one a core at least: each task costs time and writes a file of its own.

    Larger tables keep the partitions that they have.
    """
    context = df.sparkSession.sparkContext
    tasks = max(context.defaultParallelism, -(-n_bytes // TASK_BYTES))
    return df.coalesce(tasks) if tasks < int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) else df


def if_few(df: DataFrame, n: int) -> DataFrame:
    """Marked for a broadcast if its rows, counted before, are few."""
    return F.broadcast(df) if n <= FEW_ROWS else df


def shingles(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of a text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    w = np.array(list(map(xxhash.xxh3_64_intdigest, words)), dtype=np.uint64)
    if len(w) < width:
        return np.array([xxhash.xxh3_64_intdigest(w.tobytes(), seed=len(w))], dtype=np.uint64)
    n = len(w) - width + 1
    h = w[:n].copy()
    for k in range(1, width):
        h *= np.uint64(MIX)
        h ^= h >> np.uint64(29)
        h += w[k : k + n]
    h *= np.uint64(MULTIPLY)
    h ^= h >> np.uint64(32)
    h *= np.uint64(MIX)
    h ^= h >> np.uint64(29)
    return np.unique(h)


def permutations(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240607)
    return rng.integers(0, 1 << 32, (n, 1), dtype=np.uint32), rng.integers(0, 1 << 31, (n, 1), dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def signature(hashes: np.ndarray, flip: np.ndarray, odd: np.ndarray) -> np.ndarray:
    x = (hashes >> np.uint64(32)).astype(np.uint32)
    least = np.full(len(flip), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(x), 2048):
        least = np.minimum(least, ((x[None, at : at + 2048] ^ flip) * odd).min(axis=1))
    return least


def bands_for(threshold: float, rows: int, miss: float) -> int:
    """Bands of so many rows that a pair at the threshold misses all of them with this probability."""
    return math.ceil(math.log(miss) / math.log1p(-(threshold**rows)))


def least_matches(compared: int, threshold: float, miss: float) -> int:
    """Fewest matches among the values compared that keep a candidate.

    With a flat prior the similarity after k matches of n is Beta(k + 1, n - k + 1), whose
    probability above the threshold is that of at most k successes in n + 1 trials at the threshold.
    """
    below = 0.0
    for k in range(compared + 1):
        below += math.comb(compared + 1, k) * threshold**k * (1 - threshold) ** (compared + 1 - k)
        if below >= miss:
            return k
    return compared


def set_table(docs: DataFrame, width: int, n_values: int) -> DataFrame:
    flip, odd = permutations(n_values)

    def work(ids: list, texts: list) -> dict:
        out: dict[str, list] = {k: [] for k in ("doc_id", "n_shingles", "s1", "s2", "sig")}
        for i, t in zip(ids, texts):
            h = shingles(t, width)
            s = np.frombuffer(xxhash.xxh3_128_digest(h.tobytes()), "<i8")
            out["doc_id"].append(i)
            out["n_shingles"].append(len(h))
            out["s1"].append(int(s[0]))
            out["s2"].append(int(s[1]))
            out["sig"].append(signature(h, flip, odd).astype("<u4").tobytes() if len(h) else None)
        return out

    return by_batch(docs, "doc_id long, n_shingles long, s1 long, s2 long, sig binary", work, "doc_id", "text")


def band_rows(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """(bucket, id, n) for every band of every representative."""

    def work(ids: list, sizes: list, sigs: list) -> dict:
        s = np.frombuffer(b"".join(sigs), "<u4").reshape(len(ids), bands, rows).astype(np.uint64)
        key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(MULTIPLY), s.shape[:2]).copy()
        for k in range(rows):
            key = (key ^ s[:, :, k]) * np.uint64(MIX)
            key ^= key >> np.uint64(31)
        return {"bucket": pa.array(key.astype(np.int64).ravel()), "id": pa.array(np.repeat(np.array(ids, np.int64), bands)), "n": pa.array(np.repeat(np.array(sizes, np.int64), bands))}

    return by_batch(reps, "bucket long, id long, n long", work, "id", "n", "sig")


def near_sizes(a: str, b: str, percent: int):
    """A link needs the smaller set to be this share of the larger one at least."""
    return 100 * F.least(F.col(a), F.col(b)) >= percent * F.greatest(F.col(a), F.col(b))


def similar_signatures(pairs: DataFrame, n_pairs: int, reps: DataFrame, threshold: float, n_values: int, batch: int, miss: float) -> DataFrame:
    """Those of so many pairs that no batch of their signatures rules out."""
    checks = [(n, least_matches(n, threshold, miss)) for n in range(batch, n_values + 1, batch)]

    def work(a: list, b: list, sa: list, sb: list) -> dict:
        x, y = (np.frombuffer(b"".join(s), "<u4").reshape(len(s), n_values) for s in (sa, sb))
        alive, got, before = np.arange(len(a)), np.zeros(len(a), np.int64), 0
        for n, least in checks:
            got = got + (x[alive, before:n] == y[alive, before:n]).sum(axis=1)
            alive, got, before = alive[got >= least], got[got >= least], n
        return {"a": [a[k] for k in alive], "b": [b[k] for k in alive]}

    sigs = reps.select("id", "sig")
    one = if_few(pairs, n_pairs).join(sigs.select(F.col("id").alias("a"), F.col("sig").alias("sa")), "a")
    both = one.join(sigs.select(F.col("id").alias("b"), F.col("sig").alias("sb")), "b")
    return by_batch(packed(both, n_pairs * 8 * n_values), "a long, b long", work, "a", "b", "sa", "sb")


class Verifier:
    """Exact comparison of survivors on the sets of the documents they name."""

    def __init__(self, docs: DataFrame, width: int, percent: int, broadcast_ids: int):
        self.docs, self.width, self.percent, self.broadcast_ids = docs, width, percent, broadcast_ids

    def sets_of(self, ids: DataFrame, most: int) -> DataFrame:
        """(id, items) of the documents named, ``most`` at most."""
        ids, seen = cut_counted(packed(ids.distinct(), most * 8), "ids")
        ids = F.broadcast(ids) if seen["n"] <= self.broadcast_ids else ids
        width = self.width

        def work(ids: list, texts: list) -> dict:
            return {"id": ids, "items": [shingles(t, width).astype(np.int64) for t in texts]}

        # rows that repeat an id carry equal texts or are not distinguishable; one of them stands
        found = by_batch(self.docs.join(ids, "doc_id", "left_semi"), "id long, items array<long>", work, "doc_id", "text").dropDuplicates(["id"])
        return packed(found, seen["n"] * SET_BYTES)

    def links(self, pairs: DataFrame, n: int) -> DataFrame:
        """Links (u, v) among so many pairs."""
        sets = cut(self.sets_of(pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))), 2 * n), "sets")
        x, y = F.col("xs"), F.col("ys")
        one = if_few(pairs, n).join(sets.select(F.col("id").alias("a"), F.col("items").alias("xs")), "a")
        both = packed(one.join(sets.select(F.col("id").alias("b"), F.col("items").alias("ys")), "b"), 2 * n * SET_BYTES)
        counted = both.select("a", "b", F.size(F.array_intersect(x, y)).cast("long").alias("common"), (F.size(x) + F.size(y)).cast("long").alias("total"))
        return counted.filter(F.col("common") * 100 >= (F.col("total") - F.col("common")) * self.percent).select(F.col("a").alias("u"), F.col("b").alias("v"))


def near_duplicates(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 80, rows: int = 5, banding_miss: float = 1e-7,
    batch: int = 40, batch_miss: float = 1e-8, broadcast_ids: int = 1 << 20,
) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept): links at a Jaccard similarity of ``percent`` or more."""
    docs = pick(docs, doc_id=id_col, text=text_col)
    bounded_batches(docs.sparkSession)
    bands = bands_for(percent / 100, rows, banding_miss)
    n_values = bands * rows
    base, seen = cut_counted(set_table(docs, width, n_values), "sigs")
    n_docs = seen["n"]
    groups = base.filter("n_shingles > 0").groupBy("s1", "s2").agg(F.min("doc_id").alias("id"), F.first("n_shingles").alias("n"), F.first("sig").alias("sig"))
    reps, seen = cut_counted(packed(groups, n_docs * 4 * n_values), "reps")
    n_rows = seen["n"] * bands

    buckets = band_rows(reps, bands, rows)
    groups = buckets.groupBy("bucket").agg(F.min("id").alias("center"), F.count("*").alias("members")).filter("members > 1")
    shared, seen = cut_counted(packed(groups, n_rows * 24), "buckets")
    members, seen = cut_counted(packed(buckets.join(if_few(shared, seen["n"]), "bucket"), n_rows * 24), "members")
    n_members = seen["n"]
    verifier = Verifier(docs, width, percent, broadcast_ids)

    def confirmed(pairs: DataFrame, n: int) -> tuple[DataFrame | None, int]:
        """Links among so many candidates, and how many they are."""
        if n:
            test = similar_signatures(pairs, n, reps, percent / 100, n_values, batch, batch_miss)
            pairs, seen = cut_counted(test, "survivors")
            n = seen["n"]
        if not n:
            return None, 0
        links, seen = cut_counted(verifier.links(pairs, n), "links")
        return links, seen["n"]

    def labelled(rows: DataFrame) -> DataFrame:
        return rows.join(if_few(found, 2 * n_links), "id", "left").withColumn("component", F.coalesce("component", "id"))

    def fresh(pairs: DataFrame, n_rows: int, tag: str) -> tuple[DataFrame, int]:
        """Pairs of those not tried before, written, and how many they are."""
        pairs, seen = cut_counted(packed(pairs.join(if_few(tried, n_tried), ["a", "b"], "left_anti"), n_rows * 16), tag)
        return pairs, seen["n"]

    stars = members.filter("id <> center").select(F.col("center").alias("a"), F.col("id").alias("b")).distinct()
    tried, seen = cut_counted(packed(stars, n_members * 16), "stars")
    n_tried = seen["n"]
    links, n_links = confirmed(tried, n_tried)
    if links is None:
        links = tried.select(F.col("a").alias("u"), F.col("b").alias("v")).limit(0)
    found = connected(links)

    for _ in range(CENTERS - 1):
        # a second center for buckets in pieces: again one candidate a member
        pieces = labelled(members)
        far = pieces.groupBy("bucket").agg(F.min("component").alias("low"), F.max(F.struct("component", "id")).alias("far")).filter("low < far.component")
        met = pieces.join(far, "bucket").filter(F.col("component") != F.col("far.component"))
        again, n = fresh(met.select(F.least("id", "far.id").alias("a"), F.greatest("id", "far.id").alias("b")).distinct(), n_members, "stars")
        new, n_new = confirmed(again, n)
        if not n_new:
            break
        tried, n_tried, links, n_links = tried.union(again), n_tried + n, links.union(new), n_links + n_new
        found = connected(links)

    pieces = labelled(members)
    mixed = pieces.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("bucket")
    rest, seen = cut_counted(packed(pieces.join(mixed, "bucket").select("id", "component").distinct(), n_members * 16), "mixed")
    if n_rest := seen["n"]:
        rows_ = prefix_rows(verifier, rest, n_rest, percent)
        for one_each in (True, False):
            # first one document a component and shingle: what that links needs no pairs of all its members
            again, n = fresh(prefix_pairs(rows_, percent, one_each), n_rest * SET_BYTES // 16, "rare")
            new, n_new = confirmed(again, n)
            tried, n_tried = tried.union(again), n_tried + n
            if n_new:
                links, n_links = links.union(new), n_links + n_new
                found = connected(links)
                if one_each:
                    rows_ = cut(labelled(rows_.drop("component")), "prefix")
    roots = reps.select("s1", "s2", "id").join(if_few(found, 2 * n_links), "id", "left").select("s1", "s2", F.coalesce("component", "id").alias("component_id"))
    out = packed(base.select("doc_id", "n_shingles", "s1", "s2").join(roots, ["s1", "s2"], "left"), n_docs * 64)
    component = F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), (F.col("doc_id") == component).alias("kept"))


def rarity(sets: DataFrame, bits: int) -> np.ndarray:
    """How many items fall into each of a fixed number of cells; its order over items is the same everywhere."""

    def count(batches):
        table = np.zeros(1 << bits, np.int64)
        for batch in batches:
            items = batch.column("items").flatten().to_numpy(zero_copy_only=False)
            table += np.bincount(cell(items, bits), minlength=1 << bits)
        at = np.flatnonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(table[at])], names=["cell", "n"])

    parts = sets.select("items").mapInArrow(count, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()  # at most 2^bits rows
    table = np.zeros(1 << bits, np.int64)
    table[parts.column("cell").to_numpy()] = parts.column("n").to_numpy()
    return table


def cell(items: np.ndarray, bits: int) -> np.ndarray:
    return (items.astype(np.uint64) >> np.uint64(64 - bits)).astype(np.int64)


def prefix_rows(verifier: Verifier, rest: DataFrame, n_rest: int, percent: int, bits: int = 18) -> DataFrame:
    """(item, id, n, component, at, indexed): the rarest shingles of each of so many documents, from whole texts."""
    sets = cut(verifier.sets_of(rest.select(F.col("id").alias("doc_id")), n_rest).join(if_few(rest, n_rest), "id"), "mixed-sets")
    common = sets.sparkSession.sparkContext.broadcast(rarity(sets, bits))

    types = arrow_schema("item long, id long, n long, component long, at long, indexed boolean")

    def prefixes(batches):
        for batch in batches:
            # sets stay Arrow buffers: as Python numbers they would take several times the room
            column = batch.column("items")
            values, edges = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
            ids, components = batch.column("id").to_numpy(), batch.column("component").to_numpy()
            parts: list[list[np.ndarray]] = [[np.zeros(0, np.int64)] for _ in range(5)] + [[np.zeros(0, bool)]]
            for k in range(batch.num_rows):
                x = values[edges[k] : edges[k + 1]]
                n = len(x)
                probe = n + (-percent * n) // 100 + 1
                index = n + (-2 * percent * n) // (100 + percent) + 1
                first = x[np.lexsort((x, common.value[cell(x, bits)]))][:probe]
                at = np.arange(len(first))
                full = lambda v: np.full(len(first), v, np.int64)  # noqa: B023, E731
                for out, v in zip(parts, (first, full(ids[k]), full(n), full(components[k]), at, at < index)):
                    out.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v)) for v in parts], schema=types)
        give_back()

    return cut(sets.select("id", "component", "items").mapInArrow(prefixes, "item long, id long, n long, component long, at long, indexed boolean"), "prefix")

def prefix_pairs(rows: DataFrame, percent: int, one_each: bool) -> DataFrame:
    """(a, b) of different components that share a rare shingle and leave room for a link.

    ``one_each`` takes the least document of a component at each shingle, else all of them.
    """
    mixed = rows.groupBy("item").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("item")
    rows = rows.join(mixed, "item")
    side = lambda p: [F.col(c).alias(p + c) for c in ("id", "n", "component", "at")]
    one = lambda df: df.groupBy("item", "component").agg(F.min(F.struct("id", "n", "at")).alias("r")).select("item", "component", "r.*") if one_each else df
    x, y = one(rows.filter("indexed")).select("item", *side("x_")), one(rows).select("item", *side("y_"))
    ordered = (F.col("x_n") < F.col("y_n")) | ((F.col("x_n") == F.col("y_n")) & (F.col("x_id") < F.col("y_id")))
    room = 1 + F.least(F.col("x_n") - F.col("x_at"), F.col("y_n") - F.col("y_at")) - 1
    enough = room * (100 + percent) >= percent * (F.col("x_n") + F.col("y_n"))
    met = x.join(y, "item").filter(ordered & (F.col("x_component") != F.col("y_component")) & near_sizes("x_n", "y_n", percent) & enough)
    return met.select(F.least("x_id", "y_id").alias("a"), F.greatest("x_id", "y_id").alias("b")).distinct()
