"""Language identification by fusing text, declaration, address and host evidence.

* Text: log-likelihood of hashed character trigrams for each language, and for ``und``, a flat model of
  text in no known language. The tables come from a bounded sample of documents of each declaration.
* Declared language: how often each declaration goes with each language, counted over all rows.
* Address suffix: the same for the last label of the host name.
* Host prior: counts of languages by host, smoothed towards those of its suffix, these towards all rows.

The counts are grouped aggregations of the text-only decisions over all rows, so a hot host is one
row by the time it is shuffled. Host priors and the shares of declarations and suffixes join by broadcast
up to a checked number of values, and by a salted join beyond. A document is rejected when ``und`` has the highest posterior or the best
language stays below ``least``, unless its declared language is too rare to have a model.

Defined cases: a null, empty or letterless text has no text evidence and is ``und``; null hosts,
suffixes and declarations are categories of their own; repeated rows repeat; with no declaration in
the table all is ``und``; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import cut
from .common import by_batch, pick

UND = "und"
CELLS = 1 << 15
NOT_LETTERS = re.compile(r"[\W\d_]+")


def trigram_cells(text: str | None) -> np.ndarray:
    """Cells of the trigrams over letters and single spaces."""
    flat = " " + NOT_LETTERS.sub(" ", text or "").strip().lower() + " "
    if len(flat) < 3:
        return np.zeros(0, np.int64)
    c = np.frombuffer(flat.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    h = (c[:-2] * np.uint64(0x9E3779B97F4A7C15)) ^ (c[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F)) ^ (c[2:] * np.uint64(0x165667B19E3779F9))
    h ^= h >> np.uint64(29)
    return ((h * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(49)).astype(np.int64)


def text_model(docs: DataFrame, rows_per_language: int, least_rows: int) -> tuple[list[str], np.ndarray]:
    """Languages declared in ``least_rows`` rows or more, and their log-probabilities of cells, the flat model last.

    Every language trains on its documents with the lowest hashes. Hashes are first cut at about twice what a
    language needs, so no task sorts all rows of a frequent one.
    """
    order = F.xxhash64("doc_id", F.length("text"))
    named = docs.filter(F.length(F.trim("declared")) > 0).withColumn("o", order)
    sizes = cut(named.groupBy("declared").agg(F.count("*").alias("n"), F.approx_count_distinct("o").alias("d")).filter(F.col("n") >= least_rows), "languages")
    languages = sorted(r["declared"] for r in sizes.select("declared").collect())
    below = F.least(F.lit(1.0), 2.0 * rows_per_language / F.greatest("d", F.lit(1)))
    near = named.select("declared", "o").join(F.broadcast(sizes), "declared").filter(F.col("o") / 2.0**64 + 0.5 <= below).select("declared", "o").distinct()
    place = F.row_number().over(Window.partitionBy("declared").orderBy("o"))
    last = near.withColumn("place", place).filter(F.col("place") <= rows_per_language).groupBy("declared").agg(F.max("o").alias("last"))
    sample = named.join(F.broadcast(last), "declared").filter("o <= last").groupBy("declared", "doc_id", "o").agg(F.min("text").alias("text"))

    at = {name: k for k, name in enumerate(languages)}

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tables = defaultdict(lambda: np.zeros(CELLS))
        for pdf in batches:
            for name, text in zip(pdf["declared"], pdf["text"]):
                cells = trigram_cells(text)
                # a document weighs by the square root of its length: no long one rules its language
                np.add.at(tables[name], cells, 1 / np.sqrt(max(1, len(cells))))
        for name, table in tables.items():
            cell = np.nonzero(table)[0]
            yield pd.DataFrame({"k": np.full(len(cell), at[name]), "cell": cell, "v": table[cell]})

    parts = sample.select("declared", "text").mapInPandas(count, "k long, cell long, v double")
    table = np.zeros((len(languages), CELLS))
    for r in parts.groupBy("k", "cell").agg(F.sum("v").alias("v")).toLocalIterator():  # at most languages * cells rows
        table[r["k"], r["cell"]] = r["v"]
    smooth = table + 0.05 * (table.sum(axis=1, keepdims=True) + 1) / CELLS
    log = np.log(smooth / smooth.sum(axis=1, keepdims=True))
    return [*languages, UND], np.vstack([log, np.full((1, CELLS), np.log(1 / CELLS) + 1.0)])


def evidence(docs: DataFrame, languages: list[str], model: np.ndarray, text_weight: float) -> DataFrame:
    """Text evidence of every row: weighted log-likelihoods and the language best by text alone."""

    def work(ids: list, declared: list, suffix: list, host: list, texts: list) -> dict:
        logs, best, lettered = [], [], []
        for t in texts:
            cells = trigram_cells(t)
            # neighbouring trigrams overlap, so each counts for less than a full observation
            log = text_weight * model[:, cells].sum(axis=1) if len(cells) else np.where(np.arange(len(languages)) == len(languages) - 1, 0.0, -20.0)
            lettered.append(len(cells) > 0)
            logs.append((log - log.max()).tolist())
            best.append(languages[int(np.argmax(log))])
        return {"doc_id": ids, "declared": declared, "suffix": suffix, "host": host, "logs": logs, "by_text": best, "lettered": lettered}

    return by_batch(docs, "doc_id long, declared string, suffix string, host string, logs array<double>, by_text string, lettered boolean", work, "doc_id", "declared", "suffix", "host", "text")


def tallies(cells: DataFrame, by: list[str], languages: list[str]) -> DataFrame:
    """(by, n, c): rows and counts of every language, from rows (by, by_text, count)."""
    each = cells.groupBy(*by, "by_text").agg(F.sum("count").alias("k")).groupBy(*by)
    found = each.agg(F.sum("k").alias("n"), F.map_from_entries(F.collect_list(F.struct("by_text", "k"))).alias("m"))
    names = F.array(*(F.lit(x) for x in languages))
    return found.select(*by, "n", F.transform(names, lambda x: F.coalesce(F.element_at("m", x), F.lit(0)).cast("double")).alias("c"))


def log_shares(scored: DataFrame, name: str, languages: list[str], prior: float) -> DataFrame:
    """(name, n, share): ln P(value | language) of every value in the column, with additive smoothing."""
    cells = cut(scored.groupBy(name, "by_text").count(), name)
    values = tallies(cells, [name], languages)
    total = tallies(cells, [], languages).select(F.col("c").alias("t"))  # one row
    room = prior * (cells.select(name).distinct().count() + 1)
    return cut(values.join(F.broadcast(total)).select(name, "n", F.zip_with("c", "t", lambda c, t: F.log((c + prior) / (t + room))).alias(f"{name}_share")), name)


def joined_by(rows: DataFrame, values: DataFrame, by: list[str], broadcast_rows: int) -> DataFrame:
    """``rows`` with what ``values`` (by, n, ...) has for them: broadcast, or beyond ``broadcast_rows`` salted by n."""
    if values.count() <= broadcast_rows:
        return rows.join(F.broadcast(values.drop("n")), by)
    salts = F.least(F.lit(1023), F.floor(F.col("n") / 1_000_000)).cast("int")
    salted = values.withColumn("salt", F.explode(F.sequence(F.lit(0), salts))).drop("n")
    size = values.filter("n > 1000000").select(*by, salts.alias("salts"))
    with_salt = rows.join(F.broadcast(size), by, "left").withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.coalesce("salts", F.lit(0)) + 1).cast("int"))
    return with_salt.join(salted, [*by, "salt"]).drop("salt", "salts")


def host_priors(scored: DataFrame, languages: list[str], strength: float) -> DataFrame:
    """(suffix, host, n, prior): smoothed shares of every language, hosts towards suffixes towards all."""
    cells = cut(scored.groupBy("suffix", "host", "by_text").count(), "hosts")
    k = len(languages)
    shares = lambda by: tallies(cells, by, languages)
    overall = shares([]).select(F.transform("c", lambda x: (x + 1.0 / k) / (F.coalesce("n", F.lit(0)) + 1.0)).alias("p0"))  # one row
    suffixes = shares(["suffix"]).join(F.broadcast(overall)).select("suffix", F.zip_with("c", "p0", lambda c, p: (c + strength * p) / (F.col("n") + strength)).alias("p1"))
    hosts = shares(["suffix", "host"]).alias("h").join(suffixes.alias("s"), F.col("h.suffix").eqNullSafe(F.col("s.suffix")))
    return cut(hosts.select("h.suffix", "h.host", "n", F.zip_with("c", "p1", lambda c, p: (c + strength * p) / (F.col("n") + strength)).alias("prior")), "priors")


def identify(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", declared_col: str | Column = "lang", suffix: Column | None = None, host: str | Column = "source",
    rows_per_language: int = 1000, least_rows: int = 5, text_weight: float = 0.25, strength: float = 20.0, least: float = 0.5, broadcast_hosts: int = 100_000,
) -> DataFrame:
    """(doc_id, declared, by_text, language, posterior, kept) for every row.

    Every language declared in ``least_rows`` rows or more has a text model, fitted on at most ``rows_per_language``
    of its documents; all counts cover all rows and all values. Up to ``broadcast_hosts`` hosts, declarations or
    suffixes join by broadcast. A document with letters whose declared language has no model is not rejected: where
    no modelled language wins, its language is the declared one, and ``posterior`` is that of ``und``.
    """
    column = lambda c: F.col(f"`{c}`") if isinstance(c, str) else c
    clean = lambda c: F.coalesce(F.lower(F.trim(c.cast("string"))), F.lit(""))
    docs = docs.select(column(id_col).alias("doc_id"), column(text_col).alias("text"), clean(column(declared_col)).alias("declared"), clean(suffix if suffix is not None else F.lit("")).alias("suffix"), clean(column(host)).alias("host"))
    languages, model = text_model(docs, rows_per_language, least_rows)
    scored = cut(evidence(docs, languages, model, text_weight), "evidence")

    joined = scored
    for values, by in ((log_shares(scored, "declared", languages, 1.0), ["declared"]), (log_shares(scored, "suffix", languages, 1.0), ["suffix"]), (host_priors(scored, languages, strength), ["suffix", "host"])):
        joined = joined_by(joined, values, by, broadcast_hosts)
    modelled = {"", *languages}

    def fuse(ids: list, said: list, by_text: list, lettered: list, logs: list, by_said: list, by_end: list, prior: list) -> dict:
        log = np.array(logs) + np.array(by_said) + np.array(by_end) + np.log(np.array(prior))
        post = np.exp(log - log.max(axis=1, keepdims=True))
        post /= post.sum(axis=1, keepdims=True)
        best = post.argmax(axis=1)
        top = post[np.arange(len(ids)), best]
        kept = [languages[b] != UND and bool(p >= least) for b, p in zip(best, top)]
        trusted = [not k and has and d not in modelled for k, has, d in zip(kept, lettered, said)]
        language = [d if t else languages[b] for t, d, b in zip(trusted, said, best)]
        posterior = np.where(trusted, post[:, -1], top)
        return {"doc_id": ids, "declared": said, "by_text": by_text, "language": language, "posterior": posterior.tolist(), "kept": [k or t for k, t in zip(kept, trusted)]}

    return by_batch(joined, "doc_id long, declared string, by_text string, language string, posterior double, kept boolean", fuse, "doc_id", "declared", "by_text", "lettered", "logs", "declared_share", "suffix_share", "prior")


def page_columns(pages: DataFrame) -> DataFrame:
    """(page_id, text, declared, suffix, host) of raw web pages, for ``identify``."""
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/:?#]+)", 1))
    text = F.regexp_replace(F.regexp_replace(F.coalesce("html", F.lit("")), r"(?is)<(script|style)\b.*?</\1\s*>", " "), r"<[^>]*>", " ")
    return pages.select("page_id", text.alias("text"), F.regexp_extract(F.coalesce("html", F.lit("")), r"(?i)<html[^>]*\blang\s*=\s*[\"']?([a-zA-Z]+)", 1).alias("declared"), F.regexp_extract(host, r"([^.]+)$", 1).alias("suffix"), host.alias("host"))
