import math
import re

import pytest
from pyspark.sql import functions as F

from semipath.llm import licenses, quality_rules

from .fixtures import documents, rows

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_counts(text):
    text = text or ""
    words = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    windows = [tuple(words[k : k + 3]) for k in range(len(words) - 2)]
    seen = {}
    for k, w in enumerate(windows):
        seen.setdefault(w, []).append(k)
    covered = {p + j for at in seen.values() if len(at) > 1 for p in at for j in range(3)}
    symbols = sum(c in "#*$%&|<>" for c in text)
    return len(words), sum(map(len, words)), symbols, len(lines) - len(set(lines)), len(covered), len(words) < 50 or 100 * len(covered) > 50 * len(words)


@pytest.fixture(params=["small", "table"])
def docs(request, spark, sf):
    return documents(spark) if request.param == "small" else spark.read.parquet(f"{sf}/documents.parquet")


def test_counts_equal_brute_force(spark, docs, sf):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    names = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")
    got = rows(quality_rules.apply_rules(docs, labels), *names)
    assert got == sorted(((r["doc_id"], *brute_counts(r["text"])) for r in docs.select("doc_id", "text").collect()), key=repr)


def test_kept_follows_base_and_cutoffs(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    out = quality_rules.apply_rules(docs, labels, risk=0.05)
    assert out.filter("base_failed and kept").count() == 0
    judged = out.join(labels, "doc_id").filter("not base_failed")
    good, bad = judged.filter("quality = 1"), judged.filter("quality = 0")
    assert good.filter("kept").count() >= 0.98 * good.count()
    assert bad.filter("not kept").count() > 0


@pytest.mark.parametrize("n,k,p", [(100, 0, 0.05), (100, 3, 0.05), (5000, 12, 0.005), (300, 40, 0.2), (20000, 60, 0.005), (50, 50, 0.1), (7, 0, 0.5)])
def test_binomial_tail(spark, n, k, p):
    got = spark.range(1).select(quality_rules.binomial_tail(F.lit(k), F.lit(n), p).alias("t")).first()["t"]
    exact = sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)) if k < n * p else 1.0
    assert got == pytest.approx(exact, rel=1e-6)
    short = spark.range(1).select(quality_rules.binomial_tail(F.lit(k), F.lit(n), p, terms=2).alias("t")).first()["t"]
    assert short >= exact * (1 - 1e-9)


def brute_rates(text):
    """Rates per thousand in the order of the rules."""
    text = text or ""
    n_words, word_chars, symbols, dup, covered, _ = brute_counts(text)
    lines = sum(1 for x in text.split("\n") if WORD.search(x))
    parts = [(symbols, word_chars), (text.count("!"), word_chars), (sum("A" <= c <= "Z" for c in text), word_chars), (covered, n_words), (dup, lines)]
    return [1000.0 * a / b if b else 0.0 for a, b in parts]


def brute_cutoffs(docs, labels, risk, delta, cost):
    """{(stratum, rule): cutoff} by plain fixed-sequence tests; docs are (id, text, stratum)."""
    quality = {}
    for i, q in labels:
        if q in (0, 1):
            quality.setdefault(i, []).append(q)
    held = [(st or "", brute_rates(t), q) for i, t, st in docs for q in quality.get(i, [])]
    strata = {st for st, _, _ in held}
    n_tests = max(1, len(strata) * len(quality_rules.RULES))
    chosen = {}
    for st in strata:
        for k, rule in enumerate(quality_rules.RULES):
            rows_ = [(r[k], q) for s, r, q in held if s == st]
            n, best = sum(q for _, q in rows_), None
            for cutoff in reversed(quality_rules.CUTOFFS):
                lost = sum(q for x, q in rows_ if x > cutoff)
                caught = sum(1 - q for x, q in rows_ if x > cutoff)
                tail = 1.0 if lost >= n * risk else sum(math.comb(n, j) * risk**j * (1 - risk) ** (n - j) for j in range(lost + 1))
                if tail > delta / n_tests:
                    break
                gain = caught - cost * lost
                if gain > 0 and (best is None or gain > best[0]):
                    best = (gain, cutoff)
            if best:
                chosen[st, rule] = best[1]
    return chosen


@pytest.mark.parametrize("risk,delta,cost", [(0.05, 0.05, 4.0), (0.2, 0.2, 1.0)])
def test_cutoffs_and_kept_equal_brute_force(spark, risk, delta, cost):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    texts = [(r["doc_id"], r["text"], r["lang"]) for r in docs.collect()]
    cutoffs = brute_cutoffs(texts, [(r["doc_id"], r["quality"]) for r in labels.collect()], risk, delta, cost)
    found = quality_rules.thresholds(quality_rules.measures(docs), labels, risk, delta, cost)
    assert {(r["stratum"], r["rule"]): r["cutoff"] for r in found.collect()} == cutoffs
    assert cutoffs
    kept = []
    for i, t, st in texts:
        broken = any(x > cutoffs.get((st or "", rule), math.inf) for rule, x in zip(quality_rules.RULES, brute_rates(t)))
        kept.append((i, not brute_counts(t)[5] and not broken))
    assert rows(quality_rules.apply_rules(docs, labels, risk, delta, cost), "doc_id", "kept") == sorted(kept, key=repr)


def test_empty_tables(spark, sf):
    docs, labels = documents(spark).limit(0), spark.read.parquet(f"{sf}/labels.parquet")
    assert quality_rules.apply_rules(docs, labels).count() == 0
    assert licenses.scan(docs).count() == 0
    assert quality_rules.apply_rules(documents(spark), labels.limit(0)).count() == documents(spark).count()


LICENSE_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)


def brute_licenses(text, threshold=0.9):
    text = lower(text or "")
    words = LICENSE_WORD.findall(text)
    at, base = [], set()
    for phrase, label in licenses.PHRASES.items():
        parts = phrase.split()
        starts = [k for k in range(len(words) - len(parts) + 1) if words[k : k + len(parts)] == parts]
        at += starts
        base |= {label} if starts else set()
    more, best = set(), 0.0
    for line in text.split("\n"):
        held = set(LICENSE_WORD.findall(line))
        for label, t in licenses.TEMPLATES.items():
            own = set(t.split())
            if len(own & held) >= math.ceil(threshold * len(own) - 1e-9):
                more.add(label)
                best = max(best, len(own & held) / len(own))
    return len(words), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(base)), ",".join(sorted(base | more)), max(best, 1.0 if at else 0.0)


@pytest.mark.parametrize("threshold", [0.9, 0.6])
def test_licenses_equal_brute_force(docs, threshold):
    names = ("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
    got = rows(licenses.scan(docs, threshold=threshold), *names)
    assert got == sorted(((r["doc_id"], *brute_licenses(r["text"], threshold)) for r in docs.select("doc_id", "text").collect()), key=repr)


def test_native_plans(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    for df in (quality_rules.measures(docs), quality_rules.apply_rules(docs, labels), licenses.scan(docs)):
        assert not re.search("Python|Pandas|Arrow", df._jdf.queryExecution().executedPlan().toString())
