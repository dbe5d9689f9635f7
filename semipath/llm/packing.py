"""Packing token pieces into fixed windows by minimum bin slack.

Documents are cut into full windows and one remainder. Remainders have fewer lengths than a window
has tokens, so a histogram of them is all the driver sees. From it, windows are filled one pattern at
a time: the longest remaining length opens the window, and a subset-sum dynamic programme over
a bitset (bit s: a total of s is reachable) finds the multiset of remaining lengths that leaves the
least slack; counts come out by backtracking through the bitsets. A pattern is repeated as often
as the counts allow, so the work depends on the window and hardly on the number of documents.

Remainders then take their places by rank among those of equal length. Ranks come from a range
partitioned, written order of the pieces plus one small count for each partition and length; so a
length that a third of all documents share is spread over as many tasks as its rows fill.

Defined cases: a null or empty text still has its end token; repeated rows are packed once each; an
empty table gives no pieces; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import cut
from .common import by_batch, pick
from .word_bpe import codec, send_automaton

#: Bytes of texts encoded at a time: their chunks, codes and ids take a multiple of it in every worker.
TEXT_BYTES = 2 << 20
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def cut_pieces(docs: DataFrame, vocabulary: str, window: int, end_id: int, engine: str) -> DataFrame:
    """Pieces of every document's ids: full windows, then what remains."""
    tail = np.array([end_id], np.uint32)
    sent = send_automaton(docs.sparkSession, vocabulary, engine)

    def work(ids: pa.Array, texts: pa.Array) -> dict:
        flat, begins = codec(vocabulary, engine, sent).encode(texts)
        out: dict[str, list] = {k: [] for k in ("doc_id", "start", "length", "ids_crc32", "doc_tokens")}
        for k, i in enumerate(ids.to_pylist()):
            whole = np.concatenate([flat[begins[k] : begins[k + 1]], tail]).astype("<u4")
            for at in range(0, len(whole), window):
                part = whole[at : at + window]
                out["doc_id"].append(i)
                out["start"].append(at)
                out["length"].append(len(part))
                out["ids_crc32"].append(zlib.crc32(part))
                out["doc_tokens"].append(len(whole))
        return out

    return by_batch(docs, PIECES, work, "doc_id", "text", arrow=True, most_bytes=TEXT_BYTES)


def least_slack(lengths: list[int], counts: dict[int, int], window: int) -> dict[int, int]:
    """Counts of lengths (given in falling order) that fill a window best, the longest one among them.

    Each length enters the bitset in parts of 1, 2, 4, … copies up to what fits and remains. The
    search ends at once when the full window is reachable.
    """
    first = lengths[0]
    room = window - first
    mask, reach = (1 << (room + 1)) - 1, 1
    steps: list[tuple[int, int, int]] = []  # length, copies, bitset before
    for length in lengths:
        left = min(counts[length] - (length == first), room // length)
        part = 1
        while left > 0:
            copies = min(part, left)
            after = reach | (reach << (copies * length)) & mask
            if after != reach:
                steps.append((length, copies, reach))
                reach = after
            left -= copies
            part *= 2
        if reach >> room & 1:
            break
    total = reach.bit_length() - 1
    chosen = {first: 1}
    for length, copies, before in reversed(steps):
        if not before >> total & 1:
            chosen[length] = chosen.get(length, 0) + copies
            total -= copies * length
    return chosen


def patterns(histogram: dict[int, int], window: int) -> list[tuple[dict[int, int], int]]:
    """(counts by length, how many windows) until no length remains."""
    counts = {k: n for k, n in histogram.items() if n > 0}
    order = sorted(counts, reverse=True)
    found = []
    while order:
        chosen = least_slack(order, counts, window)
        times = min(counts[k] // n for k, n in chosen.items())
        found.append((chosen, times))
        for k, n in chosen.items():
            counts[k] -= n * times
        order = [k for k in order if counts[k]]
    return found


class Places:
    """Where the r-th piece of a length goes, as arrays sorted by rank for each length."""

    def __init__(self, found: list[tuple[dict[int, int], int]], first_id: int):
        per: dict[int, list[tuple[int, int, int, int]]] = {}
        given: dict[int, int] = {}
        at = first_id
        for chosen, times in found:
            offset = 0
            for length in sorted(chosen, reverse=True):
                per.setdefault(length, []).append((given.get(length, 0), at, chosen[length], offset))
                given[length] = given.get(length, 0) + chosen[length] * times
                offset += chosen[length] * length
            at += times
        self.per = {k: np.array(v, dtype=np.int64) for k, v in per.items()}
        self.next_id = at

    def look(self, length: int, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows = self.per[length]
        hit = rows[np.searchsorted(rows[:, 0], rank, side="right") - 1]
        within = rank - hit[:, 0]
        return hit[:, 1] + within // hit[:, 2], hit[:, 3] + within % hit[:, 2] * length


def pack(docs: DataFrame, vocabulary: str, window: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", engine: str = "prefix", rows_per_task: int = 1 << 18) -> DataFrame:
    """One row a piece with its sequence and place there."""
    pieces = cut(cut_pieces(pick(docs, doc_id=id_col, text=text_col), vocabulary, window, end_id, engine), "pieces")
    tasks = max(1, -(-pieces.count() // rows_per_task), int(pieces.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ordered = pieces.repartitionByRange(tasks, "length", "doc_id", "start").sortWithinPartitions("length", "doc_id", "start")
    place = F.monotonically_increasing_id()
    ordered = cut(ordered.withColumn("part", F.shiftright(place, 33)).withColumn("row", place.bitwiseAND((1 << 33) - 1)), "ordered")
    # one row for each partition and length that meet: at most partitions + lengths, as both are in order
    runs = ordered.groupBy("length", "part").agg(F.count("*").alias("n"), F.min("row").alias("first")).orderBy("length", "part").collect()
    histogram: dict[int, int] = {}
    begins: dict[tuple[int, int], int] = {}
    for r in runs:
        begins[r["part"], r["length"]] = histogram.get(r["length"], 0) - r["first"]
        histogram[r["length"]] = histogram.get(r["length"], 0) + r["n"]
    full = histogram.pop(window, 0)
    places = Places(patterns(histogram, window), full)

    def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            part, length, row = (pdf[k].to_numpy() for k in ("part", "length", "row"))
            sequence, offset = np.zeros(len(pdf), np.int64), np.zeros(len(pdf), np.int64)
            for p, k in {(int(a), int(b)) for a, b in zip(part, length)}:
                own = (part == p) & (length == k)
                rank = row[own] + begins[p, k]
                sequence[own], offset[own] = (rank, 0) if k == window else places.look(k, rank)
            yield pdf[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]].assign(sequence_id=sequence, offset=offset)

    return ordered.mapInPandas(assign, PIECES + ", sequence_id long, offset long")


def fill(packed: DataFrame, window: int = 2048) -> DataFrame:
    """Sequences, tokens and the share of padding."""
    used = packed.agg(F.countDistinct("sequence_id").alias("sequences"), F.sum("length").alias("tokens"))
    return used.withColumn("padding", 1 - F.col("tokens") / (F.col("sequences") * window))
