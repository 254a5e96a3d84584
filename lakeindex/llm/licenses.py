"""License scan: an exact set-similarity join of text blocks with license templates, in DataFrame functions alone."""

from __future__ import annotations

import math
import re
from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakeindex.llm.common import UPPER, LOWER, cut, unplaced

#: Phrases whose words must stand consecutively, and their labels.
BASE_PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}


@dataclass(frozen=True)
class Template:
    """A notice: its label, its words as published, those that decide, and those that make it another license's."""

    label: str
    text: str
    must: str
    never: str = ""


#: One notice of each public license, as their publishers word it, its label, the words without which it
#: is not that license, and the words of its relatives.
TEMPLATES = (
    Template("mit", "Released under the MIT License", "mit license"),
    Template("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files", "permission granted charge software"),
    Template("apache-2.0", "Licensed under the Apache License, Version 2.0", "apache license 2"),
    Template("gpl", "This work is licensed under the GNU General Public License, version 3", "general public license", "lesser library affero"),
    Template("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License", "general public license", "lesser library affero"),
    Template("lgpl", "under the terms of the GNU Lesser General Public License", "lesser general public license", "affero"),
    Template("agpl", "under the terms of the GNU Affero General Public License", "affero general public license", "lesser"),
    Template("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "redistribution source binary"),
    Template("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", "mozilla public license 2"),
    Template("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted", "permission granted fee software"),
    Template("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License", "creative commons attribution", "noncommercial noderivatives noderivs sharealike commercial derivatives share"),
    Template("cc-by", "Licensed under CC BY 4.0", "cc by", "nc nd sa"),
    Template("cc-by-nc", "Licensed under CC BY-NC 4.0", "cc by nc", "nd sa"),
    Template("cc-by-sa", "Licensed under CC BY-SA 4.0", "cc by sa", "nc nd"),
    Template("cc0", "To the extent possible under law, the author has waived all copyright and related rights, CC0 1.0 Universal", "waived copyright"),
    Template("public-domain", "This is free and unencumbered software released into the public domain", "unencumbered public domain"),
    Template("reserved", "All rights reserved", "all rights reserved"),
)
_BREAKS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: A template holds in a block that has at least this share of its distinct words, within this many times its words.
CONTAINMENT, STRETCH = 0.8, 1.25


def _norm(c: Column) -> Column:
    """The words of a text, lower-cased in A-Z, with one space before and after each; no words: one space.

    Lower-casing other letters as well changes no word's bounds, and none of them becomes an ASCII letter but the two
    signs for which the letters are folded one by one.
    """
    low = F.when(F.contains(c, F.lit("K")) | F.contains(c, F.lit("İ")), F.translate(c, UPPER, LOWER)).otherwise(F.lower(c))
    return F.concat(F.lit(" "), F.trim(F.regexp_replace(low, _BREAKS, " ")), F.lit(" "))


def _n_words(norm: Column) -> Column:
    """Words of a normal text: the spaces but one; the text without words is two spaces."""
    return F.when(norm == "  ", 0).otherwise(F.length(norm) - F.length(F.replace(norm, F.lit(" "), F.lit(""))) - 1).cast("long")


def sequence_of(text: str) -> list[str]:
    """The words of a template in their order."""
    low = "".join(chr(ord(x) + 32) if "A" <= x <= "Z" else x for x in text)
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def _base(norm: Column, n: Column, phrases: Mapping[str, str]) -> list[Column]:
    """n_base, first_word, last_word, base_labels."""
    count, first, last, labels = F.lit(0).cast("long"), [], [], []
    for phrase, label in phrases.items():
        spaced, long = F.lit(f" {phrase} "), len(phrase.split(" "))
        has = F.contains(norm, spaced)
        count = count + F.when(has, F.size(F.regexp_extract_all(norm, F.lit(f"(?= {phrase} )"), F.lit(0)))).otherwise(0)
        head = F.substring_index(norm, f" {phrase} ", 1)
        tail = F.substring_index(norm, f" {phrase} ", -1)
        spaces = lambda c: F.length(c) - F.length(F.replace(c, F.lit(" "), F.lit("")))
        first.append(F.when(has, spaces(head)))
        last.append(F.when(has, n - long - F.when(F.length(tail) > 0, spaces(tail)).otherwise(0)))
        labels.append(F.when(has, F.lit(label)))
    bound = lambda of, each: (of(*each) if len(each) > 1 else each[0]).cast("long")
    return [count.alias("n_base"), bound(F.least, first).alias("first_word"), bound(F.greatest, last).alias("last_word"), F.array_compact(F.array(*labels)).alias("base_set")]


def _strings(words: Sequence[str]) -> Column:
    return F.array(*map(F.lit, words)) if words else F.array().cast("array<string>")


def _best_window(words: Column, wanted: Column, must: Column, never: Column, span: Column) -> Column:
    """The most distinct template words in any run of ``span`` words that has all deciding words and no relative's."""

    def value(i: Column) -> Column:
        run = F.slice(words, i, span)
        fits = (F.size(F.array_except(must, run)) == 0) & ~F.arrays_overlap(never, run)
        return F.when(fits, F.size(F.array_intersect(run, wanted))).otherwise(0)

    places = F.filter(F.sequence(F.lit(1), F.size(words)), lambda i: F.array_contains(wanted, F.get(words, i - 1)))
    return F.coalesce(F.array_max(F.transform(places, value)), F.lit(0))


def scan_licenses(docs: DataFrame, templates: Sequence[Template] = TEMPLATES, containment: float = CONTAINMENT, phrases: Mapping[str, str] = BASE_PHRASES) -> DataFrame:
    """License phrases and template notices in ``docs`` (``doc_id``, ``text``; other columns are ignored).

    Returns a row for each row: ``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score``. A block
    is a line, or a paragraph of several lines (blank lines part them, so that wrapped notices count too). A template
    holds in a block when some run of words, ``STRETCH`` times as long as the template, has at least ``containment`` of
    its distinct words, all of those that decide which license it is, and none of a related license's. ``score`` is the
    greatest share that any holding template reaches, 1 where a phrase stands, 0 where nothing is found. A null text is empty:
    no words, no labels. Repeated rows and null ids get rows of their own. Extra columns cannot clash: none is read.

    One pass over the texts gives the phrases and the template words that each document has, and keeps the text of those
    that could hold a template. The join then orders template words from rare to frequent by their counts over all
    documents. A block and a template whose overlap reaches the needed size share a word among the first ones of both (prefix
    filter), the block has as many template words as needed (length filter), and what can follow the first shared word
    suffices (position filter). The template side is a constant and broadcast; the windows decide among what is left.
    """
    orders = [sequence_of(t.text) for t in templates]
    sets = [list(dict.fromkeys(s)) for s in orders]
    needs = [math.ceil(containment * len(s) - 1e-9) for s in sets]
    vocabulary = sorted({w for s in sets for w in s})

    rows = docs.select(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    normal = rows.select("doc_id", "text", F.xxhash64("text").alias("h"), F.length("text").alias("chars"), _norm(F.col("text")).alias("norm"))
    counted = normal.select("*", _n_words(F.col("norm")).alias("n_words"), F.array_intersect(_strings(vocabulary), F.split("norm", " ")).alias("has"))
    could = F.lit(False)
    for t, s, need in zip(templates, sets, needs, strict=True):
        decisive = [F.array_contains("has", w) for w in t.must.split()]
        could = could | F.when(decisive[0], F.forall(F.array(*decisive), lambda x: x) & (F.size(F.array_intersect("has", _strings(s))) >= need)).otherwise(False)
    kept = F.when(could, F.col("text")).alias("text")
    facts = cut(counted.select("doc_id", "h", "chars", "n_words", *_base(F.col("norm"), F.col("n_words"), phrases), "has", kept))

    often = {r["w"]: r["count"] for r in facts.select(F.explode("has").alias("w")).groupBy("w").count().collect()}  # at most the words of the templates
    order = sorted(vocabulary, key=lambda w: (often.get(w, 0), w))
    rank = {w: i for i, w in enumerate(order)}
    sides = []
    for k, (t, s, need) in enumerate(zip(templates, sets, needs, strict=True)):
        ids = sorted(rank[w] for w in s)
        span = math.ceil(STRETCH * len(orders[k]))
        sides += [(order[w], i, k, t.label, len(ids), need, span, [order[x] for x in ids], t.must.split(), t.never.split()) for i, w in enumerate(ids[: len(ids) - need + 1])]
    side = docs.sparkSession.createDataFrame(sides, "word string, t_at int, template int, label string, t_size int, need int, span int, t_words array<string>, must array<string>, never array<string>")

    hit = facts.where("text is not null").select("doc_id", "h", "chars", "text").distinct()
    paragraphs = F.filter(F.split("text", r"\n[ \t\r]*\n"), lambda p: F.contains(p, F.lit("\n")))
    block = hit.select("doc_id", "h", "chars", F.explode(F.array_distinct(F.concat(F.split("text", "\n"), paragraphs))).alias("block"))
    block = block.select("doc_id", "h", "chars", F.split(F.trim(_norm(F.col("block"))), " ").alias("words"))
    block = block.select("*", F.array_intersect(_strings(order), "words").alias("have"))
    at = block.where(F.size("have") >= min(needs)).select("doc_id", "h", "chars", "words", "have", F.posexplode("have").alias("b_at", "word"))
    pair = at.join(F.broadcast(side), "word")
    pair = pair.where((F.size("have") >= F.col("need")) & (F.col("b_at") <= F.size("have") - F.col("need")) & (1 + F.least(F.col("t_size") - F.col("t_at") - 1, F.size("have") - F.col("b_at") - 1) >= F.col("need")))
    pair = pair.where((F.size(F.array_intersect("have", "t_words")) >= F.col("need")) & (F.size(F.array_except("must", "have")) == 0))
    held = pair.select("doc_id", "h", "chars", "label", "t_size", "need", _best_window(F.col("words"), F.col("t_words"), F.col("must"), F.col("never"), F.col("span")).alias("best"))
    held = held.where(F.col("best") >= F.col("need")).select("doc_id", "h", "chars", "label", (F.col("best") / F.col("t_size")).alias("share"))
    per = cut(held.groupBy("doc_id", "h", "chars").agg(F.collect_set("label").alias("found"), F.max("share").alias("share")))
    per = per.select(F.col("doc_id").alias("d"), unplaced(F.col("h")).alias("g"), F.col("chars").alias("c"), "found", "share")
    out = facts.drop("has", "text").join(per, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("h") == F.col("g")) & (F.col("chars") == F.col("c")), "left")
    labels = F.array_sort(F.array_distinct(F.concat("base_set", F.coalesce("found", F.array().cast("array<string>")))))
    score = F.when(F.col("n_base") > 0, 1.0).otherwise(F.coalesce("share", F.lit(0.0)))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join(F.array_sort(F.array_distinct("base_set")), ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), score.alias("score"))
