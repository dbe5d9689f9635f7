"""Line deduplication by a sharded minimal perfect hash.

A pass over the documents emits a 128-bit hash of each distinct long line key; a grouped count keeps
the keys found in enough documents together with the largest document that holds them. Those keys
are dealt into shards and each shard becomes a minimal perfect hash with two aligned arrays, a
64-bit fingerprint and the keeping document. A second pass over the documents probes the arrays,
so texts are neither joined nor shuffled.

The arrays travel as one broadcast while they fit ``broadcast_bytes`` (20.5 bytes a key, known before
anything is gathered). Beyond that the probes, not the texts, are routed to their shard by a salted
cogroup, and documents meet the hashes they lose again by a join of texts with drop lists.

Whether a line goes depends on its key and its row's id alone, so both ways treat every row alike.

Defined cases: a null or empty text is one empty line; rows that share an id are one document where
documents are counted, and each gives a row; a row without an id counts as none and keeps no repeated line;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import cut
from .common import WHITE, by_batch, pick

KEYS_PER_SHARD = 1 << 16
BYTES_PER_KEY = 20.5
BROADCAST_IDS = 1 << 20
STRIP = WHITE.encode()


def long_keys(text: str | None, min_chars: int) -> tuple[list[bytes], list[int], list[bytes]]:
    """The lines of a text; numbers and 16-byte hashes of those with a key long enough."""
    lines = (text or "").encode("utf-8", "surrogatepass").split(b"\n")
    at, hashes = [], []
    for i, line in enumerate(lines):
        if len(line) >= min_chars:
            key = line.strip(STRIP).lower()
            if len(key) >= min_chars and (len(key) >= 4 * min_chars or len(key.decode("utf-8", "replace")) >= min_chars):
                at.append(i)
                hashes.append(xxhash.xxh3_128_digest(key))
    return lines, at, hashes


def halves(hashes: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    both = np.frombuffer(b"".join(hashes), dtype="<i8").reshape(-1, 2)
    return both[:, 0], both[:, 1]


def spread(x: np.ndarray, seed: np.ndarray | int) -> np.ndarray:
    """A 64-bit finaliser over x and a seed."""
    with np.errstate(over="ignore"):
        z = x.astype(np.uint64) + np.asarray(seed).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


class PerfectHash:
    """A minimal perfect hash per shard, all shards laid end to end so that one probe serves all.

    Keys fall into buckets of four on average. The fullest buckets go first: each takes the least
    seed that sends all its keys to free slots. A bucket of one key stores its slot outright
    (a negative seed), which fills the last slots without a search.
    """

    def __init__(self, shards: list[dict]):
        shards = sorted(shards, key=lambda s: s["shard"])
        self.n = np.array([len(s["fingerprint"]) for s in shards], dtype=np.int64)
        self.slots_from = np.concatenate([[0], np.cumsum(self.n)[:-1]]).astype(np.int64) if shards else self.n
        sizes = np.array([len(s["seeds"]) for s in shards], dtype=np.int64)
        self.buckets = sizes
        self.buckets_from = np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64) if shards else sizes
        join = lambda k, t: np.concatenate([s[k] for s in shards]) if shards else np.zeros(0, t)
        self.seeds, self.fingerprint, self.keeper = join("seeds", np.int32), join("fingerprint", np.int64), join("keeper", np.int64)

    @staticmethod
    def build(shard: int, h1: np.ndarray, h2: np.ndarray, keeper: np.ndarray) -> dict:
        n = len(h1)
        n_buckets = n // 4 + 1
        bucket = (spread(h1, 1) % np.uint64(n_buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        edges = np.searchsorted(bucket[order], np.arange(n_buckets + 1))
        sizes = np.diff(edges)
        seeds, taken, place = np.zeros(n_buckets, np.int32), np.zeros(n, bool), np.zeros(n, np.int64)
        free = None
        for b in np.argsort(-sizes, kind="stable"):
            rows = order[edges[b] : edges[b + 1]]
            if len(rows) == 0:
                break
            if len(rows) == 1:
                if free is None:
                    free = list(np.flatnonzero(~taken))
                slot = free.pop()
                seeds[b], place[rows[0]] = -slot - 1, slot
                continue
            keys, first = h2[rows], 0
            while True:
                tried = (spread(keys[None, :], np.arange(first, first + 64)[:, None] + 2) % np.uint64(n)).astype(np.int64)
                ok = ~taken[tried].any(axis=1)
                ok &= (np.diff(np.sort(tried, axis=1), axis=1) > 0).all(axis=1)
                if ok.any():
                    k = int(np.argmax(ok))
                    seeds[b], place[rows] = first + k, tried[k]
                    taken[tried[k]] = True
                    break
                first += 64
        fingerprint, kept = np.zeros(n, np.int64), np.zeros(n, np.int64)
        fingerprint[place], kept[place] = h1, keeper
        return {"shard": shard, "seeds": seeds, "fingerprint": fingerprint, "keeper": kept}

    def probe(self, h1: np.ndarray, h2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each key is held, and its keeping document."""
        if not len(self.fingerprint) or not len(h1):
            return np.zeros(len(h1), bool), np.zeros(len(h1), np.int64)
        shard = shard_of(h2, len(self.n))
        bucket = self.buckets_from[shard] + (spread(h1, 1) % self.buckets[shard].astype(np.uint64)).astype(np.int64)
        seed = self.seeds[bucket].astype(np.int64)
        n = self.n[shard]
        slot = np.where(seed < 0, -seed - 1, (spread(h2, np.maximum(seed, 0) + 2) % np.maximum(n, 1).astype(np.uint64)).astype(np.int64))
        slot = np.minimum(slot, np.maximum(n - 1, 0)) + self.slots_from[shard]
        slot = np.minimum(slot, len(self.fingerprint) - 1)
        return (self.fingerprint[slot] == h1) & (n > 0), self.keeper[slot]


def shard_of(h2: np.ndarray, n_shards: int) -> np.ndarray:
    return (h2.astype(np.uint64) >> np.uint64(8)).astype(np.int64) % n_shards


def repeated_keys(docs: DataFrame, min_docs: int, min_chars: int) -> DataFrame:
    """Hash, number of documents and largest document of every key found in enough documents."""

    def emit(ids: list, texts: list) -> dict:
        out_id, out = [], []
        for i, t in zip(ids, texts):
            found = set(long_keys(t, min_chars)[2])
            out += found
            out_id += [i] * len(found)
        h1, h2 = halves(out)
        return {"h1": pa.array(h1), "h2": pa.array(h2), "doc_id": out_id}

    keys = by_batch(docs, "h1 long, h2 long, doc_id long", emit, "doc_id", "text")
    again = cut(docs.groupBy("doc_id").agg(F.count("*").alias("n")).filter((F.col("n") > 1) & F.col("doc_id").isNotNull()).select("doc_id"), "again")
    if n_again := again.count():
        again = F.broadcast(again) if n_again <= BROADCAST_IDS else again
        keys = keys.join(again, "doc_id", "left_anti").unionByName(keys.join(again, "doc_id", "left_semi").distinct())
    return keys.groupBy("h1", "h2").agg(F.count("doc_id").alias("n_docs"), F.max("doc_id").alias("keeper")).filter(F.col("n_docs") >= min_docs)


def build_index(repeated: DataFrame, n_shards: int) -> DataFrame:
    """One row a shard: the shard's displacement seeds and its two arrays."""

    def one(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        made = PerfectHash.build(int(key[0]), pdf["h1"].to_numpy(), pdf["h2"].to_numpy(), pdf["keeper"].to_numpy())
        return pd.DataFrame([{"shard": made["shard"], "seeds": made["seeds"].tobytes(), "fingerprint": made["fingerprint"].tobytes(), "keeper": made["keeper"].tobytes()}])

    shard = F.shiftrightunsigned("h2", 8) % n_shards
    return repeated.groupBy(shard.alias("shard")).applyInPandas(one, "shard long, seeds binary, fingerprint binary, keeper binary")


def unpack(rows: list, n_shards: int) -> PerfectHash:
    """Shards as rows back into arrays; a shard without keys stands as an empty one."""
    empty = {s: {"shard": s, "seeds": np.zeros(1, np.int32), "fingerprint": np.zeros(0, np.int64), "keeper": np.zeros(0, np.int64)} for s in range(n_shards)}
    for r in rows:
        empty[r["shard"]] = {"shard": r["shard"], "seeds": np.frombuffer(r["seeds"], np.int32), "fingerprint": np.frombuffer(r["fingerprint"], np.int64), "keeper": np.frombuffer(r["keeper"], np.int64)}
    return PerfectHash(list(empty.values()))


def finish(doc_id: int, lines: list[bytes], drop: set[int]) -> tuple[int, int, bytes]:
    return len(lines), len(drop), b"\n".join(x for i, x in enumerate(lines) if i not in drop) if drop else b"\n".join(lines)


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_docs: int = 5, min_chars: int = 40, broadcast_bytes: int = 64 << 20, carry: tuple[str, ...] = ()) -> DataFrame:
    """Return (doc_id, n_lines, n_dropped, text): each document without the lines it loses.

    String columns named in ``carry`` pass through.
    """
    docs = pick(docs, doc_id=id_col, text=text_col, **{c: c for c in carry})
    schema = "doc_id long, n_lines long, n_dropped long, text string" + "".join(f", {c} string" for c in carry)
    repeated = cut(repeated_keys(docs, min_docs, min_chars), "lines")
    n_keys = repeated.count()
    n_shards = max(1, -(-n_keys // KEYS_PER_SHARD))
    index = build_index(repeated, n_shards)
    if n_keys * BYTES_PER_KEY > broadcast_bytes:
        return _routed(docs, repeated, cut(index, "line-index"), n_shards, min_chars, schema, carry)
    sent = docs.sparkSession.sparkContext.broadcast(unpack(index.collect(), n_shards))

    def probe(ids: list, texts: list, *carried: list) -> dict:
        split = [long_keys(t, min_chars) for t in texts]
        h1, h2 = halves([h for _, _, hs in split for h in hs])
        n = [len(hs) for _, _, hs in split]
        owner, nameless = np.repeat(np.array([i or 0 for i in ids], np.int64), n), np.repeat(np.array([i is None for i in ids], bool), n)
        held, keeper = sent.value.probe(h1, h2)
        lost, at, done = held & (nameless | (keeper != owner)), 0, []
        for i, (lines, nos, hs) in zip(ids, split):
            drop = {nos[k] for k in np.flatnonzero(lost[at : at + len(hs)])} if len(hs) else set()
            at += len(hs)
            done.append(finish(i, lines, drop))
        return finished(ids, done, dict(zip(carry, carried)))

    return by_batch(docs, schema, probe, "doc_id", "text", *carry)


def finished(ids: list, done: list, carried: dict) -> dict:
    return {"doc_id": ids, "n_lines": [d[0] for d in done], "n_dropped": [d[1] for d in done], "text": [d[2].decode("utf-8", "replace") for d in done], **carried}


def _routed(docs: DataFrame, repeated: DataFrame, index: DataFrame, n_shards: int, min_chars: int, schema: str, carry: tuple[str, ...], rows_per_task: int = 1 << 19) -> DataFrame:
    """For an index too large to send: probes go to their shard, salted by how often its keys occur."""

    def emit(ids: list, texts: list) -> dict:
        out_id, out = [], []
        for i, t in zip(ids, texts):
            found = set(long_keys(t, min_chars)[2])
            out += found
            out_id += [i] * len(found)
        h1, h2 = halves(out)
        return {"h1": pa.array(h1), "h2": pa.array(h2), "doc_id": out_id}

    def look(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if left.empty or right.empty:
            return pd.DataFrame({"doc_id": pd.Series(dtype="Int64"), "key": pd.Series(dtype="object")})
        r = right.iloc[0]
        own = PerfectHash([{"shard": 0, "seeds": np.frombuffer(r["seeds"], np.int32), "fingerprint": np.frombuffer(r["fingerprint"], np.int64), "keeper": np.frombuffer(r["keeper"], np.int64)}])
        held, keeper = own.probe(left["h1"].to_numpy(), left["h2"].to_numpy())
        owner = left["doc_id"].astype("Int64")
        lost = left[held & (owner.isna() | (owner.fillna(0).to_numpy() != keeper))]
        keys = np.ascontiguousarray(lost[["h1", "h2"]].to_numpy(dtype="<i8"))
        return pd.DataFrame({"doc_id": lost["doc_id"].astype("Int64"), "key": [k.tobytes() for k in keys]})

    shard = (F.shiftrightunsigned("h2", 8) % n_shards).alias("shard")
    salts = repeated.groupBy(shard).agg(F.greatest(F.lit(1), F.ceil(F.sum("n_docs") * 2 / rows_per_task)).cast("long").alias("n_salts"))
    probes = by_batch(docs, "h1 long, h2 long, doc_id long", emit, "doc_id", "text").withColumn("shard", F.shiftrightunsigned("h2", 8) % n_shards)
    probes = probes.join(salts, "shard").withColumn("salt", F.pmod(F.xxhash64("h1", "doc_id"), "n_salts")).drop("n_salts")
    copies = index.join(salts.select(F.col("shard").alias("s"), F.col("n_salts").alias("copies")), F.col("shard") == F.col("s"))
    copies = copies.select("shard", "seeds", "fingerprint", "keeper", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)).alias("salt"))
    lost = probes.groupBy("shard", "salt").cogroup(copies.groupBy("shard", "salt")).applyInPandas(look, "doc_id long, key binary")
    drops = lost.groupBy(F.col("doc_id").alias("owner")).agg(F.collect_set("key").alias("drops"))

    def apply(ids: list, texts: list, drops: list, *carried: list) -> dict:
        done = []
        for i, t, d in zip(ids, texts, drops):
            lines, at, hashes = long_keys(t, min_chars)
            gone = set(d or ())
            done.append(finish(i, lines, {n for n, h in zip(at, hashes) if h in gone}))
        return finished(ids, done, dict(zip(carry, carried)))

    return by_batch(docs.join(drops, F.col("doc_id").eqNullSafe(F.col("owner")), "left"), schema, apply, "doc_id", "text", "drops", *carry)


def digest(kept: DataFrame) -> DataFrame:
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))
