"""Quality rules with risk-controlled thresholds, in DataFrame functions only.

Base counts are taken inside each row (no words are exploded). Each rule rejects a document whose
rate lies above a cutoff. Cutoffs come from labelled holdouts: for each stratum and rule the cutoffs
are tested from the loosest to the strictest, and a cutoff passes while the exact binomial tail
P(X <= rejected good documents | n good documents, risk) stays below ``delta`` divided by the
number of strata times rules. That is fixed-sequence testing within a rule and a Bonferroni share
across them, so with probability 1 - delta no accepted cutoff rejects more than ``risk`` of the good
documents of its stratum. Among the accepted ones the one that rejects most bad documents is used,
counting each good one lost as ``cost`` bad ones; a stratum with too few labels gets no cutoff.

Defined cases: a null text has no words and fails the base rule; documents without a label count
only in the result; a label that repeats counts each time; null strata form one stratum; empty
tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import cut
from .common import UPPER, WHITE, let, pick

SYMBOLS = "#*$%&|<>"
#: Rates per thousand that the rules look at, and the cutoffs tried for each.
RULES = ("symbol_rate", "bang_rate", "upper_rate", "repeat_rate", "dup_line_rate")
CUTOFFS = (0, 1, 2, 5, 10, 15, 20, 30, 40, 50, 60, 80, 100, 125, 150, 175, 200, 250, 300, 350, 400, 450, 500, 600, 700, 800, 900)


def chars_of(text: Column, chars: str) -> Column:
    return (F.length(text) - F.length(F.translate(text, chars, ""))).cast("long")


def words_of(text: Column) -> Column:
    spaced = F.btrim(F.translate(text, WHITE, " " * len(WHITE)), F.lit(" "))
    return F.when(spaced == "", F.array().cast("array<string>")).otherwise(F.split(spaced, " +"))


def repeat_words(words: Column) -> Column:
    """Words inside 3-word windows that stand twice or more in the text.

    Hashes of the windows, sorted, name the windows that may repeat; only those are compared as text.
    """

    def window(w: Column, p: Column) -> Column:
        return F.concat_ws(" ", F.get(w, p), F.get(w, p + 1), F.get(w, p + 2))

    def covered(positions: Column) -> Column:
        return F.size(F.array_distinct(F.flatten(F.transform(positions, lambda p: F.array(p, p + 1, p + 2)))))

    def exact(w: Column, positions: Column) -> Column:
        ordered = F.sort_array(F.transform(positions, lambda p: F.struct(window(w, p).alias("g"), p.alias("p"))))
        twice = lambda s: F.filter(s, lambda x, i: (x["g"] == F.get(s, i - 1)["g"]) | (x["g"] == F.get(s, i + 1)["g"]))
        return covered(F.transform(let(ordered, twice), lambda x: x["p"]))

    def marked(w: Column, h: Column, twice: Column) -> Column:
        few = F.filter(F.sequence(F.lit(0), F.size(h) - 1), lambda p: F.array_contains(twice, F.get(h, p)))
        pairs = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("p"))))
        many = let(pairs, lambda s: F.transform(F.filter(s, lambda x, i: (x["h"] == F.get(s, i - 1)["h"]) | (x["h"] == F.get(s, i + 1)["h"])), lambda x: x["p"]))
        return F.when(F.size(twice) == 0, F.lit(0)).otherwise(exact(w, F.when(F.size(twice) <= 24, few).otherwise(many)))

    def over(w: Column) -> Column:
        hashes = F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))
        return let(hashes, lambda h: let(let(F.sort_array(h), lambda s: F.array_distinct(F.filter(s, lambda x, i: x == F.get(s, i - 1)))), lambda twice: marked(w, h, twice)))

    return let(words, lambda w: F.when(F.size(w) < 4, F.lit(0)).otherwise(over(w))).cast("long")


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """Base counts and rule rates of every document."""
    docs = pick(docs, doc_id=id_col, text=text_col, stratum=stratum_col)
    text = F.coalesce("text", F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(F.translate(x, WHITE, "")) > 0)
    words = words_of(text)
    counts = docs.select(
        "doc_id", F.coalesce(F.col("stratum").cast("string"), F.lit("")).alias("stratum"),
        let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), repeat_words(w).alias("n_repeat_words"))).alias("w"),
        F.length(F.translate(text, WHITE, "")).cast("long").alias("word_chars"), chars_of(text, SYMBOLS).alias("n_symbols"),
        let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup"))).alias("l"),
        chars_of(text, "!").alias("n_bangs"), chars_of(text, UPPER).alias("n_upper"),
    )
    rate = lambda part, whole: F.when(whole > 0, 1000.0 * part / whole).otherwise(F.lit(0.0))
    return counts.select(
        "doc_id", "stratum", F.col("w.n_words").alias("n_words"), "word_chars", "n_symbols", F.col("l.dup").alias("n_dup_lines"), F.col("w.n_repeat_words").alias("n_repeat_words"),
        rate(F.col("n_symbols"), F.col("word_chars")).alias("symbol_rate"), rate(F.col("n_bangs"), F.col("word_chars")).alias("bang_rate"), rate(F.col("n_upper"), F.col("word_chars")).alias("upper_rate"),
        rate(F.col("w.n_repeat_words"), F.col("w.n_words")).alias("repeat_rate"), rate(F.col("l.dup"), F.col("l.n")).alias("dup_line_rate"),
    )


def log_gamma(x: Column) -> Column:
    """ln Γ for x >= 1: Stirling's series eight places up, brought down by the recurrence."""
    y = x + 8
    series = (y - 0.5) * F.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y * y * y)
    down = x
    for k in range(1, 8):
        down = down * (x + k)
    return series - F.log(down)


def binomial_tail(k: Column, n: Column, p: float, terms: int = 4096) -> Column:
    """P(X <= k) for X ~ Bin(n, p), at most a rounding below the exact value and never less beyond ``terms``.

    Terms are summed from k downwards in units of the first one. Where more than ``terms`` would be
    needed, the rest is bounded by a geometric series, which can only reject a cutoff. From the mean
    upwards the tail is over a third, and 1 stands for it.
    """
    k, n = k.cast("double"), n.cast("double")
    first = log_gamma(n + 1) - log_gamma(k + 1) - log_gamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p)

    def add(state: Column, j: Column) -> Column:
        i = k - j + 1  # the term for i - 1 from the one for i
        term = state["term"] * i * (1 - p) / ((n - i + 1) * p)
        return F.struct(term.alias("term"), (state["sum"] + term).alias("sum"))

    steps = F.least(k, F.lit(terms)).cast("int")
    summed = F.aggregate(F.when(steps >= 1, F.sequence(F.lit(1), steps)).otherwise(F.array().cast("array<int>")), F.struct(F.lit(1.0).alias("term"), F.lit(1.0).alias("sum")), add)
    ratio = F.greatest(k - steps, F.lit(0.0)) * (1 - p) / ((n - k + steps + 1) * p)
    rest = let(summed, lambda s: s["sum"] + F.when(k > steps, s["term"] * ratio / (1 - ratio)).otherwise(F.lit(0.0)))
    return F.when(k >= n * p, F.lit(1.0)).otherwise(F.least(F.lit(1.0), F.exp(first + F.log(rest))))


def thresholds(measured: DataFrame, labels: DataFrame, risk: float, delta: float, cost: float, id_col: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """(stratum, rule, cutoff, tested, good, good_lost, bad_lost, tail) for each cutoff in use."""
    labels = pick(labels, doc_id=id_col, label=label_col).filter(F.col("label").isin(0, 1))
    rows = measured.select("doc_id", "stratum", *RULES).join(labels, "doc_id")
    bins = F.array(*(F.lit(float(c)) for c in CUTOFFS))
    # how many cutoffs a rate exceeds names its bin
    over = lambda rate: F.size(F.filter(bins, lambda c: F.col(rate) > c))
    rates = rows.select("stratum", "label", F.explode(F.array(*(F.struct(F.lit(r).alias("rule"), over(r).alias("over")) for r in RULES))).alias("x"))
    counted = rates.groupBy("stratum", F.col("x.rule").alias("rule"), F.col("x.over").alias("over")).agg(F.sum("label").cast("long").alias("good"), F.sum(1 - F.col("label")).cast("long").alias("bad"))
    per = counted.groupBy("stratum", "rule").agg(F.sum("good").alias("n_good"), F.collect_list(F.struct("over", "good", "bad")).alias("bins"))  # at most one row a bin
    beyond = lambda i, what: F.aggregate(F.filter("bins", lambda b: b["over"] > i), F.lit(0).cast("long"), lambda s, b: s + b[what])
    steps = F.transform(F.sequence(F.lit(0), F.lit(len(CUTOFFS) - 1)), lambda i: F.struct(F.get(bins, i).alias("cutoff"), beyond(i, "good").alias("good_lost"), beyond(i, "bad").alias("bad_lost")))
    tests = F.broadcast(per.agg(F.greatest(F.lit(1), F.count("*")).alias("n_tests")))  # one row
    tried = per.select("stratum", "rule", "n_good", F.explode(steps).alias("s")).select("stratum", "rule", "n_good", "s.*").join(tests)
    tried = tried.withColumn("tail", binomial_tail(F.col("good_lost"), F.col("n_good"), risk))
    fails = F.max(F.when(F.col("tail") > delta / F.col("n_tests"), F.col("cutoff"))).over(Window.partitionBy("stratum", "rule"))
    accepted = tried.withColumn("failed", fails).filter(F.col("failed").isNull() | (F.col("cutoff") > F.col("failed")))
    gain = F.col("bad_lost") - cost * F.col("good_lost")
    best = accepted.filter(gain > 0).groupBy("stratum", "rule").agg(F.max_by(F.struct("cutoff", "n_good", "good_lost", "bad_lost", "tail"), F.struct(gain.alias("gain"), F.col("cutoff"))).alias("b"))
    return best.select("stratum", "rule", "b.*")


def judge(measured: DataFrame, cutoffs: DataFrame, broadcast_rows: int = 10_000) -> DataFrame:
    """Base verdict and the rules' verdict for every measured document."""
    wide = cut(cutoffs.groupBy("stratum").pivot("rule", list(RULES)).agg(F.first("cutoff")), "cutoffs")
    wide = wide.select("stratum", *(F.col(r).alias(f"{r}_cutoff") for r in RULES))
    if wide.count() <= broadcast_rows:
        wide = F.broadcast(wide)
    joined = measured.join(wide, "stratum", "left")
    broken = F.array_compact(F.array(*(F.when(F.col(r) > F.col(f"{r}_cutoff"), F.lit(r)) for r in RULES)))
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return joined.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"),
        (~base & (F.size(broken) == 0)).alias("kept"), F.concat_ws(",", broken).alias("broken_rules"),
    )


def apply_rules(docs: DataFrame, labels: DataFrame, risk: float = 0.005, delta: float = 0.05, cost: float = 4.0, stratum_col: str = "lang") -> DataFrame:
    measured = cut(measures(docs, stratum_col=stratum_col), "measures")
    return judge(measured, cut(thresholds(measured, labels, risk, delta, cost), "thresholds"))
