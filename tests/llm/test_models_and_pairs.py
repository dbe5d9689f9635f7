import hashlib
import itertools
import random
import re
import zlib
from collections import defaultdict
from html import unescape

import numpy as np
import pytest
from pyspark.sql import functions as F

from semipath.llm import components, html_extract, language_id, minhash, mpeg_audio, quality_qda
from semipath.llm.boosting import Boosted
from semipath.llm.dom import Page

from .fixtures import documents, rows

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def brute_groups(docs, width):
    sets, root = {}, {}
    for i, t in docs:
        w = WORD.findall(lower(t))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()
        root[i] = i

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    holders = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            holders[x].append(i)
    for a, b in {p for h in holders.values() for p in itertools.combinations(sorted(h), 2)}:
        common = len(sets[a] & sets[b])
        if 100 * common >= 80 * (len(sets[a]) + len(sets[b]) - common):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return sorted(((i, len(sets[i]), find(i), find(i) == i) for i in sets), key=repr)


NAMES = ("doc_id", "n_shingles", "component_id", "kept")


@pytest.mark.parametrize("source", ["small", "table"])
def test_near_duplicates(spark, sf, source):
    df = documents(spark) if source == "small" else spark.read.parquet(f"{sf}/documents.parquet")
    assert rows(minhash.near_duplicates(df, width=4), *NAMES) == brute_groups(df.select("doc_id", "text").collect(), 4)


def test_chained_near_copies_without_a_common_center(spark):
    rng = random.Random(2)
    base = [f"w{rng.randrange(10**6)}" for _ in range(220)]
    texts = []
    for k in range(24):  # neighbours are linked, ends of the chain are not
        texts.append(" ".join([f"e{j}" if j < 5 * k else w for j, w in enumerate(base)]))
    texts += [" ".join(rng.sample(base, 150) + [f"u{k}x{j}" for j in range(60)]) for k in range(6)]
    rng.shuffle(texts)
    df = documents(spark, texts)
    # few rows a band make many buckets with several components
    got = rows(minhash.near_duplicates(df, width=4, rows=2, banding_miss=1e-4), *NAMES)
    assert got == brute_groups(df.select("doc_id", "text").collect(), 4)


def test_near_duplicates_of_small_tables_take_few_tasks(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held = {"spark.sql.shuffle.partitions": "24", "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        found = minhash.near_duplicates(docs, width=4)
        assert found.rdd.getNumPartitions() <= spark.sparkContext.defaultParallelism < 24
        assert rows(found, *NAMES) == brute_groups(docs.select("doc_id", "text").collect(), 4)
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def test_near_duplicates_beyond_broadcasts(spark, sf, monkeypatch):
    monkeypatch.setattr(minhash, "FEW_ROWS", 0)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert rows(minhash.near_duplicates(docs, width=4, broadcast_ids=0), *NAMES) == brute_groups(docs.select("doc_id", "text").collect(), 4)


def test_components_at_once_and_by_rounds(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(140)] + [(1000 - k, 999 - k) for k in range(40)]
    df = spark.createDataFrame(edges, "u bigint, v bigint")
    by_rounds = {tuple(r) for r in components.connected(df, at_once=0).collect()}
    assert {tuple(r) for r in components.connected(df).collect()} == by_rounds and len(by_rounds) > 100
    assert components.connected(df.limit(0)).count() == 0


def test_least_matches_follow_the_posterior():
    assert minhash.least_matches(40, 0.8, 0.0) == 0
    assert 10 < minhash.least_matches(40, 0.8, 1e-8) < minhash.least_matches(200, 0.8, 1e-8) < 160
    assert minhash.bands_for(0.8, 5, 1e-7) == 41


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + k, 101 + k) for k in range(12)]
    root = {v: v for e in edges for v in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = components.connected(spark.createDataFrame(edges, "u bigint, v bigint")).collect()
    assert {tuple(r) for r in got} == {(v, find(v)) for e in edges if e[0] != e[1] for v in e}


def test_media_round_trip(spark, sf):
    for df in (documents(spark), spark.read.parquet(f"{sf}/documents.parquet")):
        want = []
        for r in df.select("doc_id", "text").collect():
            raw = (r["text"] or "").encode()
            padded = raw + bytes(max(1, -(-len(raw) // 64)) * 64 - len(raw))
            want.append((r["doc_id"], len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:])))
        media = mpeg_audio.store(df)
        assert rows(mpeg_audio.digest(media), "doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32") == sorted(want, key=repr)
    assert mpeg_audio.inspect(media).filter("bad_checksums > 0 OR frames <> table_frames OR resyncs > 0").count() == 0


def test_media_reader_on_damaged_streams():
    payload = bytes(range(251)) * 40
    good = mpeg_audio.write_stream(payload)
    s = mpeg_audio.read_stream(good)
    assert mpeg_audio.stored_payload(good, s) == payload and s.duration == s.samples / mpeg_audio.Fraction(48000)
    assert all(mpeg_audio.header(good, o) for o in s.offsets) and s.table["frames"] == len(s.offsets) and len(s.table["points"]) == 100
    noise = mpeg_audio.read_stream(b"\x00\xff\xff junk" + good[10 + 40 :] + b"TAG" + bytes(125))
    assert noise.skipped and len(noise.offsets) == len(s.offsets) and "ID3v1" in noise.tags
    at = s.offsets[3]
    cut = good[:at] + b"\x00" * 7 + good[at:]
    again = mpeg_audio.read_stream(cut)
    assert again.resyncs == 1 and again.skipped == 7 and len(again.offsets) == len(s.offsets)
    bad = bytearray(good)
    bad[at + 10] ^= 1
    assert mpeg_audio.read_stream(bytes(bad)).bad_checksums == 1
    assert mpeg_audio.read_stream(b"").offsets == [] and mpeg_audio.read_stream(b"").duration == 0
    vbri = mpeg_audio.SILENT[64].ljust(36, b"\0") + b"VBRI" + bytes(6) + (7 * 192).to_bytes(4, "big") + (6).to_bytes(4, "big") + (0).to_bytes(8, "big")
    stream = vbri + bytes(192 - len(vbri)) + mpeg_audio.SILENT[64].ljust(192, b"\0") * 6
    assert mpeg_audio.read_stream(stream).table["kind"] == "VBRI" and len(mpeg_audio.read_stream(stream).offsets) == 6


def test_quality_classifier(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    out = quality_qda.classify(docs, labels)
    assert out.count() == docs.count() and out.filter("score < 0 OR score > 1 OR score IS NULL").count() == 0
    held = out.join(labels, "doc_id").filter("held_out")
    assert held.filter("predicted = quality").count() >= 0.97 * held.count()
    assert out.filter(F.col("held_out") != (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0)).count() == 0
    flipped = labels.withColumn("quality", F.when(quality_qda.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    assert rows(quality_qda.classify(docs, flipped), "doc_id", "score") == rows(out, "doc_id", "score")
    small = quality_qda.classify(documents(spark), labels)
    assert small.count() == documents(spark).count() and small.filter("score IS NULL").count() == 0
    assert {r["score"] for r in quality_qda.classify(documents(spark), labels.limit(0)).collect()} == {0.5}
    assert quality_qda.classify(documents(spark).limit(0), labels).count() == 0


def test_language_id(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = language_id.identify(docs)
    assert out.filter("language <> declared OR NOT kept").count() == 0
    mislabelled = docs.withColumn("lang", F.when(F.col("doc_id") % 25 == 0, F.lit("fr")).otherwise(F.col("lang")))
    wrong = language_id.identify(mislabelled).join(docs.select("doc_id", "lang"), "doc_id")
    assert wrong.filter("language = lang").count() >= 0.97 * docs.count()
    pages = language_id.page_columns(spark.read.parquet("/root/testdata/sf0.01/pages.parquet"))
    found = language_id.identify(pages, id_col="page_id", declared_col="declared", suffix=pages["suffix"], host="host")
    assert found.filter("language = declared").count() >= 0.97 * pages.count()
    # a join beyond the broadcast limit gives the same answers
    assert rows(language_id.identify(docs, broadcast_hosts=0), "doc_id", "language", "kept") == rows(out, "doc_id", "language", "kept")


def test_language_id_odd_rows(spark):
    out = {r["doc_id"]: r for r in language_id.identify(documents(spark)).collect()}
    assert len(out) == documents(spark).count()
    assert not out[1]["kept"] and out[1]["language"] == "und" and not out[0]["kept"]
    assert language_id.identify(documents(spark).limit(0)).count() == 0


def test_language_id_has_no_caps(spark):
    def words(lang, n):  # an alphabet of its own for each language
        pick = random.Random(f"{lang}/{n}")
        return " ".join("".join(chr(0x4E00 + 40 * lang + pick.randrange(12)) for _ in range(4)) for _ in range(30))

    # 70 languages of 6 rows beside one of 6000, one declared twice, and a row without letters that declares the latter
    docs = [(n, words(70, n), "l70", "a") for n in range(6000)] + [(10_000 + 10 * k + n, words(k, n), f"l{k:02}", "b") for k in range(70) for n in range(6)]
    docs += [(20_000 + n, words(71, n), "rare", "b") for n in range(2)] + [(30_000, "12 34", "rare", "b")]
    out = language_id.identify(spark.createDataFrame(docs, "doc_id long, text string, lang string, source string"), rows_per_language=100)
    assert [r["doc_id"] for r in out.filter("language <> declared OR NOT kept").collect()] == [30_000]


def test_language_id_counts_every_declaration(spark):
    """1500 declarations a row, beyond the 1000 once counted: each has its own share."""
    rows_ = [(n, f"d{n:04}", "en" if n % 2 else "de") for n in range(1500)]
    found = language_id.log_shares(spark.createDataFrame(rows_, "doc_id long, declared string, by_text string"), "declared", ["de", "en"], 1.0).collect()
    want = [np.log(2 / (750 + 1501)), np.log(1 / (750 + 1501))]
    assert len(found) == 1500 and all(np.allclose(sorted(r["declared_share"], reverse=True), want) for r in found)


@pytest.fixture(scope="module")
def extractor():
    return html_extract.Extractor.train(200)


def article_of(html):
    inner = re.search(r"<article>(.*?)(?:</article>|\Z)", html, re.S)[1]
    blocks = (" ".join(unescape(re.sub(r"<br[^>]*>", " ", re.sub("</?b>", "", x))).split()) for x in re.split("</?(?:p|h1)[^>]*>", inner))
    return "\n".join(x for x in blocks if x)


def test_main_text_of_the_pages(spark, sf, extractor):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r for r in html_extract.main_text(pages, model=extractor).collect()}
    for r in pages.collect():
        assert got[r["page_id"]]["text"] == article_of(r["html"]) and got[r["page_id"]]["n_chars"] == len(got[r["page_id"]]["text"])


def test_main_text_of_made_pages(extractor):
    rng, right = random.Random(77), 0
    for _ in range(150):
        html = html_extract.made_page(rng)
        page = Page(html)
        want = {k for k, y in enumerate(html_extract.node_labels(page)) if y == html_extract.CONTENT}
        right += page.blocks(want) == extractor.extract([html])[0]
    assert right >= 0.95 * 150


def test_decoding_has_no_contradictions(extractor):
    rng = random.Random(8)
    for _ in range(40):
        page = Page(html_extract.made_page(rng))
        scores = np.log(np.random.default_rng(len(page.nodes)).dirichlet((1, 1, 1), len(page.nodes))).tolist()
        chosen = html_extract.decode(page, scores)
        for k in chosen:
            node, out = page.nodes[k].parent, False
            while node:
                # between a content node and a content ancestor lies nothing but content
                out |= node.at not in chosen
                assert not (node.at in chosen and out)
                node = node.parent


def test_main_text_odd_pages(spark, extractor):
    pages = spark.createDataFrame([(0, "u", None), (1, None, ""), (2, "u", "no tags &amp; more"), (3, "u", "<p>a<b>c</p></div></p><script>var x"), (4, "u", "<" * 3000)], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_extract.main_text(pages, model=extractor).collect()}
    assert len(got) == 5 and got[0] == "" and got[1] == ""
    assert html_extract.main_text(pages.limit(0), model=extractor).count() == 0


def test_reading_is_linear_and_keeps_what_follows_open_things():
    import time

    odd = ['<a x="', "<a '''", "<", "<div>", "</p>", "<button>x", "<a b='\"", "<li>a", "<p><b>", "<a", "<script", '<x =  "', "<svg><p>"]
    for part in odd:
        begin = time.process_time()
        Page(part * (200_000 // len(part)))
        assert time.process_time() - begin < 5
    all_of = lambda html: (p := Page(html)).blocks(set(range(len(p.nodes))))
    assert all_of("<p>one</p><button>x<p>two</p><svg><p>three") == "one\nx\ntwo\nthree"
    assert all_of("<p>Let <math>x=1</math> be it</p><title>t</title>a<!-- b -->c<a title='it's'>d</a>") == "Let x=1 be it\nacd"
    assert all_of('<p class="a>b">x</p><textarea>q</textarea><p>y') == "x\ny"
    assert all_of("<style>p</style ><p>a</p><script>'</p>'") == "a"


def test_features_cover_all_pieces_and_children():
    few, many = (Page("<div><p>" + "Some words. <br>" * n + "</p></div>") for n in (60, 70))
    a, b = html_extract.features(few)[2], html_extract.features(many)[2]
    assert a[-3] > 0 and b[-3] > 0 and b[-2] > a[-2]
    wide = Page("<div>" + "<p>a b</p>" * 250 + "<ul></ul>" * 250 + "</div>")
    assert html_extract.features(wide)[2][-4] == 0.5


def test_main_text_of_long_repeated_and_clashing_rows(spark, extractor):
    long = "<html><body><nav><ul><li><a href='/a'>menu</a></li></ul></nav><article>" + "<p>A sentence of several words stands here, as others do.</p>" * 18_000 + "</article></body></html>"
    rows_in = [(1, "u", long, "x", 1), (1, "u", long, "x", 1), (2, "u", "<article><p>One text. It is short.</p></article>", None, None)]
    pages = spark.createDataFrame(rows_in, "page_id long, url string, html string, text string, n_chars int")
    got = sorted((r["page_id"], r["text"]) for r in html_extract.main_text(pages, model=extractor).collect())
    assert [g[0] for g in got] == [1, 1, 2] and got[0] == got[1]
    assert got[0][1] == "\n".join(["A sentence of several words stands here, as others do."] * 18_000)


def test_boosting_learns_an_interaction():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.3)).astype(float)
    assert ((Boosted.fit(x, y).probability(x) > 0.5) == y).mean() > 0.97


def test_cached_factors_give_the_log_densities():
    rng = np.random.default_rng(4)
    data = [rng.normal(size=(300, 5)) @ rng.normal(size=(5, 5)) + c for c in (0, 1)]
    n = np.array([300.0, 300.0])
    model = quality_qda.Discriminant.fit(n, np.stack([d.sum(axis=0) for d in data]), np.stack([d.T @ d for d in data]), 0.1, 0.05)
    x = rng.normal(size=(20, 5))
    log = []
    for c in (0, 1):
        precision = model.whiten[c].T @ model.whiten[c]
        z = x / model.scale - model.mean[c]
        log.append(0.5 * np.linalg.slogdet(precision)[1] - 0.5 * np.einsum("ij,jk,ik->i", z, precision, z))
    assert np.allclose(model.scores(x), 1 / (1 + np.exp(log[0] - log[1])))
