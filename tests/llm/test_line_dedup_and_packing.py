import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from semipath.llm import bpe, line_dedup, packing, word_bpe
from semipath.llm.queries import vocabulary

from .fixtures import LINE, TEXTS, documents, rows

WHITE = " \t\n\x0b\x0c\r"


def key_of(line):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(WHITE))


def brute_dedup(docs):
    held = defaultdict(set)
    for i, t in docs:
        for line in (t or "").split("\n"):
            held[key_of(line)].update(() if i is None else (i,))
    out = []
    for i, t in docs:
        lines = (t or "").split("\n")
        lost = [len(k := key_of(x)) >= 40 and len(held[k]) >= 5 and max(held[k]) != i for x in lines]
        out.append((i, len(lines), sum(lost), hashlib.sha256("\n".join(x for x, gone in zip(lines, lost) if not gone).encode()).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("limit", [64 << 20, 0])
@pytest.mark.parametrize("source", ["small", "table"])
def test_line_dedup(spark, sf, source, limit):
    df = documents(spark) if source == "small" else spark.read.parquet(f"{sf}/documents.parquet")
    got = rows(line_dedup.digest(line_dedup.dedup_lines(df, broadcast_bytes=limit)), "doc_id", "n_lines", "n_dropped", "kept_sha256")
    assert got == brute_dedup([(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()])


@pytest.mark.parametrize("limit", [64 << 20, 0])
def test_line_dedup_counts_documents_and_drops_by_row(spark, limit):
    import random

    rng = random.Random(2)
    lines = [LINE, LINE.upper() + " ", "B" + LINE, "c" * 40, "short", "d" * 39 + "é", "only here " * 5]
    one_id = [(1, LINE)] * 5  # five rows of one document are one document
    other_text = [(i, LINE) for i in range(5)] + [(9, LINE), (1, "other one\nsecond\n" + LINE)]
    loose = [(rng.choice([None, 0, 1, 2, 3, 4, 5, 6, 7]), "\n".join(rng.choice(lines) for _ in range(rng.randint(0, 6)))) for _ in range(60)]
    for rows_in in (one_id, other_text, loose):
        df = spark.createDataFrame(rows_in, "doc_id long, text string")
        got = rows(line_dedup.digest(line_dedup.dedup_lines(df, broadcast_bytes=limit)), "doc_id", "n_lines", "n_dropped", "kept_sha256")
        assert got == brute_dedup(rows_in)


def test_line_dedup_empty_and_carried(spark):
    assert line_dedup.dedup_lines(documents(spark).limit(0)).count() == 0
    got = line_dedup.dedup_lines(documents(spark), carry=("lang", "source"))
    assert set(got.columns) == {"doc_id", "n_lines", "n_dropped", "text", "lang", "source"}


def test_perfect_hash_is_minimal_and_rejects_others():
    rng = np.random.default_rng(1)
    h1, h2 = rng.integers(-(1 << 63), 1 << 63, (2, 5000), dtype=np.int64)
    shards = line_dedup.shard_of(h2, 3)
    made = [line_dedup.PerfectHash.build(s, h1[shards == s], h2[shards == s], np.arange(5000)[shards == s]) for s in range(3)]
    whole = line_dedup.PerfectHash(made)
    held, keeper = whole.probe(h1, h2)
    assert held.all() and (keeper == np.arange(5000)).all() and len(whole.fingerprint) == 5000
    assert not whole.probe(h1 + 1, h2)[0].any()


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary())


def test_bpe_equals_the_library(spark, sf, tokenizer):
    for df in (documents(spark), spark.read.parquet(f"{sf}/documents.parquet")):
        want = []
        for r in df.select("doc_id", "text").collect():
            ids = tokenizer.encode(r["text"] or "", add_special_tokens=False).ids
            digests = (hashlib.sha256(x.encode()).hexdigest() for x in (" ".join(map(str, ids)), tokenizer.decode(ids, skip_special_tokens=False)))
            want.append((r["doc_id"], len(ids), *digests))
        assert rows(bpe.round_trip_digest(df, vocabulary()), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == sorted(want, key=repr)


def test_bpe_ids_and_text(spark, tokenizer):
    df = documents(spark)
    encoded = bpe.encode(df, vocabulary())
    texts = dict(df.select("doc_id", "text").collect())
    for r in encoded.collect():
        assert r["ids"] == tokenizer.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids
    for r in bpe.decode(encoded, vocabulary()).collect():
        assert r["text"] == tokenizer.decode(tokenizer.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids, skip_special_tokens=False)
    assert rows(bpe.encode(df, vocabulary(), engine="library"), "doc_id", "ids") == rows(encoded, "doc_id", "ids")


def test_packing_places_every_id_once(spark, sf, tokenizer):
    for df in (documents(spark), spark.read.parquet(f"{sf}/documents.parquet")):
        got = [r.asDict() for r in packing.pack(df, vocabulary()).collect()]
        by_doc, by_sequence = defaultdict(list), defaultdict(list)
        for r in got:
            by_doc[r["doc_id"]].append(r)
            by_sequence[r["sequence_id"]].append(r)
        for doc, text in df.select("doc_id", "text").collect():
            ids = tokenizer.encode(text or "", add_special_tokens=False).ids + [1]
            at = 0
            for r in sorted(by_doc[doc], key=lambda r: r["start"]):
                part = np.array(ids[at : at + r["length"]], "<u4").tobytes()
                assert (r["start"], r["doc_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(part))
                at += r["length"]
            assert at == len(ids)
        for parts in by_sequence.values():
            at = 0
            for r in sorted(parts, key=lambda r: r["offset"]):
                assert r["offset"] == at
                at += r["length"]
            assert at <= 2048
        total = sum(r["length"] for r in got)
        assert len(by_sequence) <= -(-total // 2048) + max(2, total // 2048 // 20)
    assert packing.pack(documents(spark).limit(0), vocabulary()).count() == 0


def test_least_slack_against_brute_force():
    import itertools
    import random

    rng = random.Random(3)
    for _ in range(60):
        window = rng.randint(5, 30)
        counts = Counter(rng.randint(1, window) for _ in range(rng.randint(1, 7)))
        items = sorted(counts.elements(), reverse=True)
        chosen = packing.least_slack(sorted(counts, reverse=True), counts, window)
        best = max(items[0] + sum(c) for n in range(len(items)) for c in itertools.combinations(items[1:], n) if items[0] + sum(c) <= window)
        assert sum(k * n for k, n in chosen.items()) == best and all(n <= counts[k] for k, n in chosen.items())
        found = packing.patterns(dict(counts), window)
        packed = Counter()
        for pattern, times in found:
            assert sum(k * n for k, n in pattern.items()) <= window
            packed.update({k: n * times for k, n in pattern.items()})
        assert packed == counts


def test_texts_cover_the_cases():
    assert None in TEXTS and "" in TEXTS and LINE in TEXTS


def ends_by_hand(spelled, text):
    return [sorted((k for k, s in enumerate(spelled) if s and text[:end][-len(s) :] == s), key=lambda k: -len(spelled[k])) for end in range(1, len(text) + 1)]


def test_suffix_automaton_lists_the_tokens_that_end_everywhere():
    import random

    rng = random.Random(7)
    for _ in range(40):
        spelled = sorted({tuple(rng.choice((1, 2, 300)) for _ in range(rng.randint(1, 5))) for _ in range(rng.randint(1, 25))} | {(1,), (2,), (300,)})
        auto = word_bpe.SuffixAutomaton.of(spelled)
        text = tuple(rng.choice((1, 2, 300)) for _ in range(40))
        state, matched, got = 0, 0, []
        for symbol in text:
            state, matched = auto.step(state, matched, symbol)
            got.append([k for k, _ in auto.endings(state, matched)])
        assert got == ends_by_hand(spelled, text)
        assert len(auto.link) <= max(2, 2 * sum(map(len, spelled)))


def test_codec_equals_the_library_on_odd_texts_and_when_its_tables_start_anew(tokenizer, monkeypatch):
    import random

    import pyarrow as pa

    rng = random.Random(5)
    odd = ["it's 42 don't !!'s 'tis <|endoftext|> x<|startoftext|>y <|ENDOFTEXT|>", "", "a'", "İstanbul ıſß ŉ", "x\x85y\xa0z\x0bq\x1cw", "a1b2 ½²³ª º", "Σ ΑΣ日本語 é K", "y" * 70_000]
    for _ in range(400):
        odd.append("".join(chr(rng.choice([rng.randrange(0x180), rng.randrange(32, 127), 39, 32, rng.choice([0x3B1, 0x301, 0x4E00, 0x1F600, 0x2028, 0x130])])) for _ in range(rng.randrange(80))))
    monkeypatch.setattr(word_bpe, "MOST_REMEMBERED", 50)
    monkeypatch.setattr(word_bpe, "MOST_BYTES", 2000)
    codec = word_bpe.WordCodec(vocabulary())
    want = [tokenizer.encode(t, add_special_tokens=False).ids for t in odd]
    for at in range(0, len(odd), 50):
        ids, begins = codec.encode(pa.array(odd[at : at + 50]))
        assert [list(ids[a:b]) for a, b in zip(begins, begins[1:])] == want[at : at + 50]
        assert codec.decode(ids, begins).to_pylist() == [tokenizer.decode(w, skip_special_tokens=False) for w in want[at : at + 50]]


def test_bpe_cases(spark):
    assert bpe.round_trip_digest(documents(spark).limit(0), vocabulary()).count() == 0
    assert bpe.encode(documents(spark).limit(0), vocabulary()).count() == 0
    strange = spark.createDataFrame([(1, [320, None, -4, 10**9, 49407]), (2, None), (3, [])], "doc_id long, ids array<long>")
    got = dict(bpe.decode(strange, vocabulary()).collect())
    assert got[2] == got[3] == "" and got[1].endswith(" <|endoftext|>") and got[1].count(" ") == 1


def test_packing_encodes_small_pieces():
    import pyarrow as pa

    from semipath.llm import packing
    from semipath.llm.common import pieces

    batch = pa.RecordBatch.from_arrays([pa.array(range(60)), pa.array(["x" * 100_000] * 60)], names=["doc_id", "text"])
    found = list(pieces(batch, 1 << 30, packing.TEXT_BYTES))
    assert max(p.nbytes for p in found) <= packing.TEXT_BYTES == 2 << 20
    assert [i for p in found for i in p.column(0).to_pylist()] == list(range(60))


def test_workers_give_memory_back_after_every_piece(monkeypatch):
    import pyarrow as pa

    from semipath.llm import common

    seen = []
    monkeypatch.setattr(common, "give_back", lambda: seen.append("back"))
    batch = pa.RecordBatch.from_arrays([pa.array(range(40)), pa.array(["x" * 100_000] * 40)], names=["doc_id", "text"])
    work = lambda ids, texts: seen.append("piece") or {"doc_id": ids, "n": pa.array([len(t) for t in texts.to_pylist()])}
    out = list(common.worked(iter([batch]), common.arrow_schema("doc_id long, n long"), work, ("doc_id", "text"), True, packing.TEXT_BYTES))
    assert seen == ["piece", "back"] * (len(seen) // 2) and len(seen) >= 4
    assert [i for b in out for i in b.column(0).to_pylist()] == list(range(40))
