"""Encoding and decoding of a text column with a BPE word vocabulary (see word_bpe).

Defined cases: a null text is an empty one, with no ids and an empty decoded text; rows are
independent, so repeated rows repeat; other columns are ignored; an empty table stays empty.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import by_batch, pick
from .word_bpe import codec, send_automaton


def encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", engine: str = "prefix") -> DataFrame:
    """(doc_id, ids) for every text."""
    sent = send_automaton(docs.sparkSession, vocabulary, engine)

    def work(ids: pa.Array, texts: pa.Array) -> dict:
        found, begins = codec(vocabulary, engine, sent).encode(texts)
        return {"doc_id": ids, "ids": pa.ListArray.from_arrays(pa.array(begins.astype(np.int32)), pa.array(found.astype(np.int64)))}

    return by_batch(pick(docs, doc_id=id_col, text=text_col), "doc_id long, ids array<long>", work, "doc_id", "text", arrow=True)


def decode(encoded: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, text): token names joined by one space, special tokens kept; ids that name no token are left out."""
    sent = send_automaton(encoded.sparkSession, vocabulary)

    def work(ids: list, tokens: list) -> dict:
        rows = [[i for i in t or () if i is not None] for t in tokens]
        flat = np.array([i for r in rows for i in r], np.int64)
        return {"doc_id": ids, "text": codec(vocabulary, sent=sent).decode(flat, np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int64))}

    return by_batch(pick(encoded, doc_id=id_col, ids=ids_col), "doc_id long, text string", work, "doc_id", "ids")


def round_trip_digest(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts and digests of the ids of every text and of what these ids decode to, in one pass."""
    sent = send_automaton(docs.sparkSession, vocabulary)

    def digests(strings: pa.Array) -> list[str]:
        return [hashlib.sha256(x.as_buffer()).hexdigest() for x in strings]

    def work(ids: pa.Array, texts: pa.Array) -> dict:
        c = codec(vocabulary, sent=sent)
        found, begins = c.encode(texts)
        return {"doc_id": ids, "n_tokens": pa.array(np.diff(begins)), "ids_sha256": digests(c.printed(found, begins)), "decoded_sha256": digests(c.decode(found, begins))}

    return by_batch(pick(docs, doc_id=id_col, text=text_col), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", work, "doc_id", "text", arrow=True)
