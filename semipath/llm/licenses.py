"""License scan by an exact set-similarity join of text blocks with templates, in DataFrame functions only.

A block is a line. Templates and blocks are sets of words ordered by how many documents hold a
word, rarest first. A template of n words is contained at the threshold t in a block that holds at
least m = ceil(t n) of its words, so the block must hold one of the template's n - m + 1 rarest
(prefix filter), have m words (length filter) and, from the first common word on, still have room for
m on both sides (positional filter). What passes is counted exactly. Only words of templates enter the
blocks' sets: others cannot add to an overlap. The index of prefixes is as large as the templates.

Base phrases are found as consecutive words over the whole text.

Defined cases: a null text is empty, with no words, labels or places and a score of 0; rows are
independent, so repeated rows repeat; other columns are ignored.
"""

from __future__ import annotations

import math
from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import cut
from .common import LOWER, UPPER, let, pick

# The contract's phrases, and opening statements of common public licenses.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
TEMPLATES = {
    "gpl-notice": "this work is licensed under the gnu general public license version 3",
    "gpl-program": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation",
    "lgpl-notice": "licensed under the gnu lesser general public license",
    "agpl-notice": "licensed under the gnu affero general public license",
    "apache-2.0": "licensed under the apache license version 2 0",
    "mit-notice": "released under the mit license",
    "mit-grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction",
    "bsd-grant": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "mpl-2.0": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "cc-by-4.0": "licensed under cc by 4 0",
    "cc-by-nc-4.0": "licensed under cc by nc 4 0",
    "cc-by-sa-4.0": "licensed under cc by sa 4 0",
    "cc-attribution": "this work is licensed under a creative commons attribution 4 0 international license",
    "public-domain": "this work is dedicated to the public domain",
    "all-rights-reserved": "all rights reserved",
}
OTHER = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def normal(text: Column) -> Column:
    """Lower-cased words joined by one space."""
    return F.btrim(F.regexp_replace(F.translate(text, UPPER, LOWER), OTHER, " "), F.lit(" "))


def words_in(norm: Column) -> Column:
    return F.when(norm == "", F.array().cast("array<string>")).otherwise(F.split(norm, " "))


def places(norm: Column, phrase: str) -> Column:
    """Starts of a phrase among the words; texts without it as a string are not split."""
    parts = phrase.split(" ")

    def at(w: Column) -> Column:
        starts = F.sequence(F.lit(0), F.size(w) - len(parts))
        return F.filter(starts, lambda i: reduce(and_, (F.get(w, i + k) == part for k, part in enumerate(parts))))

    held = F.contains(F.concat(F.lit(" "), norm, F.lit(" ")), F.lit(f" {phrase} "))
    return F.when(held, let(F.split(norm, " "), at)).otherwise(F.array().cast("array<int>"))


def needs(templates: dict[str, str], threshold: float) -> dict[str, tuple[set[str], int]]:
    """Word set of every template and how many of them a block must hold."""
    sets = {label: set(t.split()) for label, t in templates.items()}
    return {label: (s, math.ceil(threshold * len(s) - 1e-9)) for label, s in sets.items()}


def read_once(docs: DataFrame, phrases: dict[str, str], templates: dict[str, str], threshold: float) -> DataFrame:
    """One pass over the texts: base places, the templates' words in each, and the text where a block may match.

    Words are normalised once a row. A block's words are among its document's, so only texts that
    hold enough words of some template as a whole are kept for the join.
    """
    wanted = needs(templates, threshold)
    known = F.array(*map(F.lit, sorted(set().union(*(s for s, _ in wanted.values())))))
    shapes = F.array(*(F.struct(F.array(*map(F.lit, sorted(s))).alias("words"), F.lit(n).alias("need")) for s, n in wanted.values()))

    def measured(norm: Column) -> Column:
        gaps = F.length(norm) - F.length(F.replace(norm, F.lit(" "), F.lit("")))
        return F.struct(
            F.when(norm == "", 0).otherwise(gaps + 1).cast("long").alias("n_words"), F.array_intersect(known, words_in(norm)).alias("present"),
            F.array(*(places(norm, p) for p in phrases)).alias("at"),
        )

    once = docs.select("doc_id", "text", let(normal(F.col("text")), measured).alias("m"))
    may = let(F.col("m.present"), lambda have: F.exists(shapes, lambda t: F.size(F.array_intersect(t["words"], have)) >= t["need"]))
    every = F.flatten("m.at")
    labels = [F.when(F.size(F.get("m.at", F.lit(k))) > 0, F.lit(label)) for k, label in enumerate(phrases.values())]
    return once.select(
        "doc_id", "m.n_words", F.size(every).cast("long").alias("n_base"), F.array_min(every).cast("long").alias("first_word"), F.array_max(every).cast("long").alias("last_word"),
        F.array_distinct(F.array_compact(F.array(*labels))).alias("base"), "m.present", F.when(may, F.col("text")).alias("text"),
    )


def word_order(read: DataFrame) -> dict[str, int]:
    """In how many documents each word of the templates stands; as many rows as the templates have words."""
    counted = read.select(F.explode("present").alias("word")).groupBy("word").count()
    return {r["word"]: r["count"] for r in counted.collect()}


def contained(read: DataFrame, templates: dict[str, str], threshold: float) -> DataFrame:
    """(doc_id, label, block, containment) for every block that contains a template at the threshold."""
    wanted = needs(templates, threshold)
    often = word_order(read)
    order = sorted(set().union(*(s for s, _ in wanted.values())), key=lambda w: (often.get(w, 0), w))
    index = []
    for label, (words, need) in wanted.items():
        ranked = [w for w in order if w in words]
        index += [(ranked[k], label, k, need, ranked) for k in range(len(ranked) - need + 1)]
    shared = sorted({i[0] for i in index})
    least = min(i[3] for i in index)
    table = F.broadcast(read.sparkSession.createDataFrame(index, "word string, label string, at int, need int, words array<string>"))
    ordered, prefixes = F.array(*map(F.lit, order)), F.array(*map(F.lit, shared))
    blocks = read.filter("text IS NOT NULL").select("doc_id", F.posexplode(F.split("text", "\n")).alias("block", "line"))
    held = blocks.select("doc_id", "block", F.array_intersect(ordered, words_in(normal(F.col("line")))).alias("held")).filter(F.size("held") >= least)
    probes = held.select("doc_id", "block", "held", F.explode(F.array_intersect(F.col("held"), prefixes)).alias("word"))
    met = probes.join(table, "word")
    j = F.array_position("held", F.col("word")) - 1
    room = 1 + F.least(F.size("words") - F.col("at") - 1, F.size("held") - j - 1)
    # a pair meets once for each common prefix word; the first common word of both bounds the overlap
    first = F.get(F.array_intersect("words", "held"), F.lit(0)) == F.col("word")
    passed = met.filter(first & (F.size("held") >= F.col("need")) & (room >= F.col("need")))
    overlap = F.size(F.array_intersect("words", "held"))
    return passed.filter(overlap >= F.col("need")).select("doc_id", "label", "block", (overlap / F.size("words")).alias("containment"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases: dict[str, str] = PHRASES, templates: dict[str, str] = TEMPLATES, threshold: float = 0.9) -> DataFrame:
    """Base places and labels, the join's labels and a score for every document."""
    docs = pick(docs, doc_id=id_col, text=text_col).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    read = cut(read_once(docs, phrases, templates, threshold), "licenses")
    hits = contained(read, templates, threshold).groupBy("doc_id").agg(F.collect_set("label").alias("more"), F.max("containment").alias("best"), F.count("*").alias("n_blocks"))
    out = read.drop("text", "present").join(hits, "doc_id", "left")
    none = F.array().cast("array<string>")
    return out.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.concat_ws(",", F.sort_array("base")).alias("base_labels"),
        F.concat_ws(",", F.sort_array(F.array_union("base", F.coalesce("more", none)))).alias("labels"),
        F.greatest(F.coalesce("best", F.lit(0.0)), F.when(F.col("n_base") > 0, 1.0).otherwise(0.0)).alias("score"), F.coalesce("n_blocks", F.lit(0)).cast("long").alias("n_blocks"),
    )
