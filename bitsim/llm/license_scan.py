"""License scans by an exact set-similarity join (DataFrame functions only).

A block is any run of consecutive words of the whole text, across line ends, of at most twice the
template's length; a template (label, text) is a set of words. A block meets a template if it holds at
least ``alpha = ceil(num/den * |T|)`` of its words. The join is exact:
- global order: the templates' words are counted over all documents and ordered rarest first;
- length filter: only texts with at least the smallest alpha of template words go on;
- prefix filter: a text with a block that meets T shares one of T's first ``|T| - alpha + 1`` words in
  that order, so texts are joined on those words only (an equi-join with a table bounded by the templates);
- positional filter: the words left after the match on both sides must still allow alpha;
- what passes is decided by sliding the block over the text, word by word.
Fixed phrases are found beside it, as consecutive words of the whole text.

Defined results: null, empty and wordless texts have no words, no labels and score 0; repeated rows are
answered one by one; other columns are ignored; an empty table gives an empty result. The score is 1 if
a phrase stands in the text, else the largest containment of a template that a block meets, else 0.
Phrases must not overlap themselves (``ValueError``).
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Phrases and the labels they stand for.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
#: Public licence notices.
TEMPLATES = [
    ("mit", "Released under the MIT License"),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("apache", "Licensed under the Apache License, Version 2.0"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
]
MAX_TEMPLATE_WORDS = 20_000
_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: A block has at most so many template lengths of words.
BLOCK_LENGTHS = 2


def template_words(text: str) -> list[str]:
    return sorted(set(re.findall(_WORD, text.lower())))


def _flat(text: Column) -> Column:
    """Text with A-Z lower-cased, words separated by two blanks."""
    return F.trim(F.regexp_replace(F.translate(F.coalesce(text, F.lit("")), _UPPER, _UPPER.lower()), _GAP, "  "))


def _count(of: Column, part: str) -> Column:
    return ((F.length(of) - F.length(F.replace(of, F.lit(part), F.lit("")))) / F.lit(len(part))).cast("long")


def _words_before(padded: Column, at: Column) -> Column:
    prefix = F.substring(padded, F.lit(1), at - 1)
    return F.when(at <= 1, F.lit(0)).otherwise(_count(prefix, "  ") + 1).cast("long")


def _known(flat: Column, words: list[str]) -> Column:
    """The distinct template words of a text, in the order of ``words``."""
    return F.array_intersect(F.array(*map(F.lit, words)), F.split(flat, "  "))


def _most_in_a_block(flat: Column, words: Column, length: Column) -> Column:
    """The most distinct ``words`` that any ``length`` consecutive words of a text hold: one pass over its hits."""
    hits = F.filter(F.transform(F.split(flat, "  "), lambda w, i: F.struct(i.alias("at"), w.alias("word"))), lambda h: F.array_contains(words, h["word"]))

    def slide(state: Column, h: Column) -> Column:
        near = F.filter(F.concat(state["near"], F.array(h)), lambda g: g["at"] > h["at"] - length)
        return F.struct(near.alias("near"), F.greatest(state["best"], F.size(F.array_distinct(near["word"]))).alias("best"))

    start = F.struct(F.array().cast("array<struct<at:int,word:string>>").alias("near"), F.lit(0).alias("best"))
    return F.aggregate(hits, start, slide, lambda state: state["best"])


def frequency_order(docs: DataFrame, text_col: str, templates: list[tuple[str, str]]) -> list[str]:
    """The templates' words by the number of documents that hold them, rarest first."""
    words = sorted({w for _, t in templates for w in template_words(t)})
    if len(words) > MAX_TEMPLATE_WORDS:
        raise ValueError(f"templates have {len(words)} words; at most {MAX_TEMPLATE_WORDS} are dealt to executors")
    found = docs.select(F.explode(_known(_flat(F.col(text_col)), words)).alias("word")).groupBy("word").count()
    counts = {r.word: r["count"] for r in found.collect()}  # one row per template word
    return sorted(words, key=lambda w: (counts.get(w, 0), w))


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: list[tuple[str, str]] | None = None, phrases: dict[str, str] | None = None, num: int = 9, den: int = 10) -> DataFrame:
    """(id, n_words, n_base, first_word, last_word, base_labels, labels, score) for each row of ``docs``."""
    templates = TEMPLATES if templates is None else templates
    phrases = PHRASES if phrases is None else phrases
    for p in phrases:
        w = p.split(" ")
        if any(w[:i] == w[-i:] for i in range(1, len(w))):
            raise ValueError(f"phrase overlaps itself: {p!r}")
    spark = docs.sparkSession
    order = frequency_order(docs, text_col, templates)
    rank = {w: i for i, w in enumerate(order)}
    rows, smallest = [], 1 << 30
    for n, (label, text) in enumerate(templates):
        own = sorted(template_words(text), key=rank.__getitem__)
        alpha = -(-len(own) * num // den)
        smallest = min(smallest, alpha)
        length = BLOCK_LENGTHS * len(re.findall(_WORD, text.lower()))
        rows += [(own[i], n, label, own, i, alpha, length) for i in range(len(own) - alpha + 1)]
    prefixes = F.broadcast(spark.createDataFrame(rows, "word string, template int, label string, words array<string>, t_pos int, alpha int, length int"))
    first_words = F.array(*map(F.lit, sorted({r[0] for r in rows}))).cast("array<string>")

    text = docs.select(F.col(id_col), F.monotonically_increasing_id().alias("row"), _flat(F.col(text_col)).alias("flat"))
    text = text.select(id_col, "row", "flat", _known(F.col("flat"), order).alias("own"), F.when(F.col("flat") == "", F.lit("")).otherwise(F.concat(F.lit(" "), F.col("flat"), F.lit(" "))).alias("padded"))
    size = F.length("padded")
    starts, ends, labels, total = [], [], [], F.lit(0).cast("long")
    for p, label in phrases.items():
        here = " " + "  ".join(p.split(" ")) + " "
        hits = _count(F.col("padded"), here)
        total = total + hits
        first = F.locate(here, F.col("padded"))
        last = size - F.locate(here[::-1], F.reverse(F.col("padded"))) - len(here) + 2
        starts.append(F.when(first > 0, _words_before(F.col("padded"), first)))
        ends.append(F.when(first > 0, _words_before(F.col("padded"), last)))
        labels.append(F.when(first > 0, F.lit(label)))
    least = lambda cs: F.array_min(F.array(*cs))
    base = text.select(
        id_col, "row", "flat", "own",
        F.when(F.col("padded") == "", F.lit(0).cast("long")).otherwise(_count(F.col("padded"), "  ") + 1).alias("n_words"),
        total.alias("n_base"), least(starts).alias("first_word"), F.array_max(F.array(*ends)).alias("last_word"),
        F.array_sort(F.array_distinct(F.filter(F.array(*labels), lambda x: x.isNotNull()))).alias("base_set"),
    )
    kept = [id_col, "n_words", "n_base", "first_word", "last_word", "base_set"]
    # only words that begin a template are exploded, so a text is not repeated for the others
    placed = F.transform(F.slice("own", F.lit(1), F.greatest(F.size("own") - smallest + 1, F.lit(0))), lambda w, i: F.struct(i.alias("b_pos"), w.alias("word")))
    words = base.select("row", *kept, "flat", "own", F.explode_outer(F.filter(placed, lambda x: F.array_contains(first_words, x["word"]))).alias("at"))
    met = words.select("row", *kept, "flat", "own", "at.b_pos", "at.word").join(prefixes, "word", "left")
    room = F.least(F.size("words") - F.col("t_pos"), F.size("own") - F.col("b_pos"))
    possible = (F.size("own") >= F.col("alpha")) & (room >= F.col("alpha")) & (F.size(F.array_intersect("own", "words")) >= F.col("alpha"))
    met = met.select("row", *kept, "label", "words", "alpha", F.when(possible, _most_in_a_block(F.col("flat"), F.col("words"), F.col("length"))).alias("most"))
    share = F.when(F.col("most") >= F.col("alpha"), F.col("most") / F.size("words"))
    met = met.select("row", *kept, F.when(share.isNotNull(), F.col("label")).alias("label"), share.alias("share"))
    out = met.groupBy("row").agg(*(F.first(c).alias(c) for c in kept), F.collect_set("label").alias("found"), F.max("share").alias("share"))
    return out.select(
        id_col, "n_words", "n_base", "first_word", "last_word", F.array_join("base_set", ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_union("base_set", "found")), ",").alias("labels"),
        F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(F.coalesce("share", F.lit(0.0))).alias("score"),
    )


def oracle_sql(templates: list[tuple[str, str]] | None = None, num: int = 9, den: int = 10) -> str:
    """The result by comparing every line with every template: the same where notices stand on lines of their own."""
    listed = ", ".join(f"({n}, '{label}', {template_words(text)!r})" for n, (label, text) in enumerate(TEMPLATES if templates is None else templates))
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    lower = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    phrases = ", ".join(f"({p.split(' ')!r}, '{label}')" for p, label in PHRASES.items())
    return f"""
WITH d AS (SELECT row_number() OVER () AS n, doc_id, {lower} AS t, regexp_extract_all({lower}, '{word}') AS w FROM documents),
p(pw, label) AS (VALUES {phrases}),
b AS (SELECT n, label, i - 1 AS place FROM (SELECT n, w, unnest(range(1, len(w) + 1)) AS i FROM d) JOIN p ON w[i:i + len(pw) - 1] = pw),
bs AS (SELECT n, count(*) AS n_base, min(place) AS first_word, max(place) AS last_word FROM b GROUP BY n),
tm(k, label, tw) AS (VALUES {listed}),
l AS (SELECT n, regexp_extract_all(unnest(string_split(t, chr(10))), '{word}') AS lw FROM d),
m AS (SELECT n, label, len(list_intersect(lw, tw)) / len(tw) AS share FROM l, tm WHERE len(list_intersect(lw, tw)) * {den} >= len(tw) * {num}),
a AS (SELECT n, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM (SELECT n, label FROM b UNION ALL SELECT n, label FROM m) GROUP BY n),
bl AS (SELECT n, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM b GROUP BY n),
ms AS (SELECT n, max(share) AS share FROM m GROUP BY n)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, (CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(share, 0.0) END)::DOUBLE AS score
FROM d LEFT JOIN bs USING (n) LEFT JOIN bl USING (n) LEFT JOIN a USING (n) LEFT JOIN ms USING (n)
"""
