"""License scans by an exact set-similarity join of text blocks with license templates.

A block is a line of a text, or, where a text has several lines and words enough of some template, a window of words over
its lines, so that wrapped notices count: windows are twice as long as the longest template and a half, and start at
each half, so every run of that many words lies in one. Tokens are ordered by how many texts of the corpus have them, rarest first. A template of
n distinct tokens meets a block when at least need = ceil(threshold * n) of them are in it, so one of its first
n - need + 1 tokens must be. Texts and lines that lack ``need`` of a template's words, sought as plain text, are passed
over before any is cut into words: the join runs on those prefix tokens. A block with fewer than ``need`` words goes by the
length filter, one with too few template tokens from the matched one on by the positional filter, and what is left is
verified. Base phrases, runs of words anywhere in the text, are found beside it.

All steps are DataFrame expressions. Blocks are never shuffled: the prefix table has a row for each prefix token of the
built-in templates and is broadcast; only texts with a hit meet the documents again.

Defined cases: null and empty texts have no words and no labels; repeated rows give repeated results; an empty table
gives an empty result; other columns don't travel; rows that share an id are told apart by their text.
"""

from __future__ import annotations

import math
import re
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii

# Phrases and their labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
# License notices, and the label of each.
TEMPLATES = [
    ("mit", "Released under the MIT License."),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("apache-2", "Licensed under the Apache License, Version 2.0."),
    ("apache-2", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0."),
    ("cc-by-nc", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("cc-by-sa", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("gpl-3", "This work is licensed under the GNU General Public License, version 3."),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
]
THRESHOLD = 0.85
NOT_WORD = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"


def tokens(text: str) -> list[str]:
    """Distinct words of a template."""
    low = "".join(c.lower() if c.isascii() else c for c in text)
    return sorted(set("".join(c if not c.isascii() or c.isdigit() or "a" <= c <= "z" else " " for c in low).split(" ")) - {""})


def normal(lowered: Column) -> Column:
    """Words of a lowered text joined by single spaces."""
    return F.trim(F.regexp_replace(lowered, NOT_WORD, " "))


def containment_join(blocks: DataFrame, keys: list[str], templates: list[tuple[str, str]], threshold: float = THRESHOLD, corpus: DataFrame | None = None) -> DataFrame:
    """(keys, label, containment) of every block and template that meet. ``blocks`` has keys and ``words``, an array of
    distinct words. Frequencies are counted over the rows of ``corpus`` (words), the blocks themselves by default."""
    spark = blocks.sparkSession
    sets = [(label, tokens(text)) for label, text in templates]
    vocabulary = sorted({w for _, ws in sets for w in ws})
    literal = lambda ws: F.array(*[F.lit(w) for w in ws])
    known = blocks.withColumn("_known", F.array_intersect("words", literal(vocabulary)))
    counted = (blocks if corpus is None else corpus).select(F.explode(F.array_intersect("words", literal(vocabulary))).alias("w"))
    # One row for each token of the templates comes back.
    frequency = {r["w"]: r["n"] for r in counted.groupBy("w").agg(F.count("*").alias("n")).collect()}
    order = sorted(vocabulary, key=lambda w: (frequency.get(w, 0), w))
    rank = {w: i for i, w in enumerate(order)}
    rows = []
    for label, ws in sets:
        ranks = sorted(rank[w] for w in ws)
        need = math.ceil(threshold * len(ranks) - 1e-9)
        prefix = ranks[: len(ranks) - need + 1]
        rows += [F.struct(F.lit(order[r]).alias("_token"), F.lit(r).alias("_rank"), F.lit(label).alias("label"), F.lit(need).alias("_need"), F.array(*map(F.lit, ranks)).alias("_ranks"), F.array(*map(F.lit, prefix)).alias("_prefix")) for r in prefix]
    table = spark.range(1).select(F.explode(F.array(*rows)).alias("r")).select("r.*")
    shortest = min(math.ceil(threshold * len(ws) - 1e-9) for _, ws in sets)
    prefixes = sorted({order[r] for label, ws in sets for r in sorted(rank[w] for w in ws)[: len(ws) - math.ceil(threshold * len(ws) - 1e-9) + 1]})
    long_enough = known.filter((F.size("words") >= shortest) & (F.size("_known") >= shortest) & F.arrays_overlap("_known", literal(prefixes)))
    ranked = long_enough.select(*keys, F.size("words").alias("_words"), F.array_sort(F.transform("_known", lambda w: F.array_position(literal(order), w).cast("int") - 1)).alias("_mine"), F.explode(F.array_intersect("_known", literal(prefixes))).alias("_token"))
    met = ranked.join(F.broadcast(table), "_token").filter(F.col("_words") >= F.col("_need"))
    first = F.array_min(F.array_intersect("_mine", "_prefix")) == F.col("_rank")
    enough = F.size(F.filter("_mine", lambda x: x >= F.col("_rank"))) >= F.col("_need")
    shared = F.size(F.array_intersect("_mine", "_ranks"))
    return met.filter(first & enough).filter(shared >= F.col("_need")).select(*keys, "label", (shared / F.size("_ranks")).alias("containment"))


def hopeful(rows: DataFrame, col: str, templates: list[tuple[str, str]], threshold: float = THRESHOLD) -> DataFrame:
    """The rows whose lowered text holds words enough of some template, within other words or by themselves: all that can
    meet one are among them. Of any n - need + 1 words of a template such a text has one, so the longest ones are sought
    first, as plain text."""
    sets = [tokens(text) for _, text in templates]
    need = [math.ceil(threshold * len(ws) - 1e-9) for ws in sets]
    sought = {w for ws, n in zip(sets, need, strict=True) for w in sorted(ws, key=lambda w: (-len(w), w))[: len(ws) - n + 1]}
    literal = lambda ws: F.array(*[F.lit(w) for w in ws])
    either = lambda cs: reduce(lambda a, b: a | b, cs)
    # A filter works an expression out again for each use; the lambda of an exists over one element has it once.
    once = lambda value, test: F.exists(F.array(value), test)
    enough = lambda held: either([F.size(F.array_intersect(held, literal(ws))) >= n for ws, n in zip(sets, need, strict=True)])
    held = lambda t: F.filter(literal(sorted({w for ws in sets for w in ws})), lambda w: F.contains(t, w))
    return rows.filter(once(F.col(col), lambda t: either([F.contains(t, F.lit(w)) for w in sorted(sought)]) & once(held(t), enough)))


def windows(texts: DataFrame, keys: list[str], templates: list[tuple[str, str]], threshold: float = THRESHOLD) -> DataFrame:
    """(keys, words) of windows over the words of ``texts`` (``_words``, in order)."""
    literal = lambda ws: F.array(*[F.lit(w) for w in ws])
    half = 3 * max(len(re.findall("\\w+", text)) for _, text in templates) // 2
    sets = [tokens(text) for _, text in templates]
    known = F.array_intersect("_words", literal(sorted({w for ws in sets for w in ws})))
    enough = [F.size(F.array_intersect("_known", literal(ws))) >= math.ceil(threshold * len(ws) - 1e-9) for ws in sets]
    some = texts.withColumn("_known", known).filter(reduce(lambda a, b: a | b, enough))
    start = F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("_words") - half), F.lit(half)))
    return some.select(*keys, "_words", start.alias("_at")).select(*keys, F.array_distinct(F.slice("_words", F.col("_at"), F.lit(2 * half))).alias("words"))


def license_scan(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score (best containment; 1 for a base phrase)."""
    t = F.coalesce(F.col(text), F.lit(""))
    key = [F.col(id_col), F.xxhash64(t).alias("_text")]
    lowered = docs.select(*key, lower_ascii(t).alias("_low"))
    padded = lowered.select(id_col, "_text", F.concat(F.lit(" "), normal(F.col("_low")), F.lit(" ")).alias("_t"))
    spaces = lambda c: F.length(c) - F.length(F.replace(c, F.lit(" "), F.lit("")))
    padded = padded.withColumn("n_words", F.when(F.col("_t") == "  ", 0).otherwise(spaces(F.col("_t")) - 1).cast("long"))
    places, firsts, lasts, labels = [], [], [], []
    for phrase, label in BASE_PHRASES.items():
        mark, has = f" {phrase} ", F.col("_t").contains(f" {phrase} ")
        places.append(F.when(has, F.regexp_count("_t", F.lit(f"(?<= ){phrase}(?= )"))).otherwise(0))
        firsts.append(F.when(has, spaces(F.substring_index("_t", mark, 1))))
        lasts.append(F.when(has, F.col("n_words") - spaces(F.substring_index("_t", mark, -1)) - len(phrase.split(" "))))
        labels.append(F.when(has, F.lit(label)))
    joined = lambda c: F.array_join(F.array_sort(F.array_distinct(c)), ",")
    base = padded.select(id_col, "_text", "n_words", sum(places[1:], places[0]).cast("long").alias("n_base"), F.least(*firsts).cast("long").alias("first_word"), F.greatest(*lasts).cast("long").alias("last_word"), F.array_compact(F.array(*labels)).alias("_base"))
    # Neither a line nor a window has words that its text lacks.
    some = hopeful(lowered, "_low", TEMPLATES)
    lines = hopeful(some.select(id_col, "_text", F.explode(F.split("_low", "\n")).alias("_line")), "_line", TEMPLATES)
    blocks = lines.select(id_col, "_text", F.array_distinct(F.array_remove(F.split(normal(F.col("_line")), " "), "")).alias("words"))
    corpus = lowered.select(F.split(normal(F.col("_low")), " ").alias("words"))
    wrapped = some.filter(F.col("_low").contains("\n")).select(id_col, "_text", F.split(normal(F.col("_low")), " ").alias("_words"))
    blocks = blocks.union(windows(wrapped, [id_col, "_text"], TEMPLATES))
    found = containment_join(blocks, [id_col, "_text"], TEMPLATES, corpus=corpus).groupBy(id_col, "_text").agg(F.collect_set("label").alias("_found"), F.max("containment").alias("_best"))
    found = found.withColumnRenamed(id_col, "_id").withColumnRenamed("_text", "_same")
    both = base.join(found, base[id_col].eqNullSafe(found["_id"]) & (base["_text"] == found["_same"]), "left")
    none = F.array().cast("array<string>")
    return both.select(id_col, "n_words", "n_base", "first_word", "last_word", joined(F.col("_base")).alias("base_labels"), joined(F.concat("_base", F.coalesce("_found", none))).alias("labels"), F.when(F.size("_base") > 0, 1.0).otherwise(F.coalesce("_best", F.lit(0.0))).alias("score"))


def oracle() -> str:
    """DuckDB SQL: every line against every template, every place against every phrase."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    words = lambda x: f"regexp_extract_all(translate({x}, '{upper}', '{upper.lower()}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
    phrases = ", ".join(f"({quote(label)}, {p.split(' ')!r}, {len(p.split(' '))})" for p, label in BASE_PHRASES.items())
    rows = []
    for i, (label, text) in enumerate(TEMPLATES):
        ws = tokens(text)
        rows.append(f"({i}, {quote(label)}, {ws!r}, {len(ws)}, {math.ceil(THRESHOLD * len(ws) - 1e-9)})")
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, {words("coalesce(text, '')")} AS w FROM documents),
p(label, ws, n) AS (VALUES {phrases}),
hit AS (SELECT rid, label, i - 1 AS i FROM (SELECT rid, w, unnest(range(1, len(w) + 1)) AS i FROM d) x JOIN p ON w[i] = ws[1] AND w[i:i + n - 1] = ws),
base AS (SELECT rid, count(*) AS n, min(i) AS lo, max(i) AS hi, list_distinct(list(label)) AS ls FROM hit GROUP BY rid),
tpl(k, label, ws, n, need) AS (VALUES {', '.join(rows)}),
b AS (SELECT rid, list_distinct({words('line')}) AS bw FROM (SELECT rid, unnest(string_split(t, chr(10))) AS line FROM d)),
met AS (SELECT rid, label, len(list_intersect(bw, ws)) / n AS c FROM b JOIN tpl ON len(bw) >= need AND len(list_intersect(bw, ws)) >= need),
own AS (SELECT rid, list_distinct(list(label)) AS ls, max(c) AS c FROM met GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(base.n, 0)::BIGINT AS n_base, base.lo::BIGINT AS first_word, base.hi::BIGINT AS last_word,
  coalesce(array_to_string(list_sort(base.ls), ','), '') AS base_labels,
  coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(base.ls, []), coalesce(own.ls, [])))), ','), '') AS labels,
  CASE WHEN base.n > 0 THEN 1.0 ELSE coalesce(own.c, 0.0) END::DOUBLE AS score
FROM d LEFT JOIN base USING (rid) LEFT JOIN own USING (rid)"""
