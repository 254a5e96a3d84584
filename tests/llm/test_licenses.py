import math
import re
from collections import Counter

import pytest

from lakeindex.llm.licenses import BASE_PHRASES, CONTAINMENT, STRETCH, TEMPLATES, scan_licenses

FOLD = {i: i + 32 for i in range(65, 91)}
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def held(words, t):
    """The share of a template's words in its best run of words, or 0 where none fits."""
    own = WORD.findall(t.text.translate(FOLD))
    distinct, span, best = set(own), math.ceil(STRETCH * len(own)), 0
    for i in range(len(words)):
        run = set(words[i : i + span])
        if run >= set(t.must.split()) and not run & set(t.never.split()):
            best = max(best, len(run & distinct))
    return best / len(distinct) if best >= CONTAINMENT * len(distinct) - 1e-9 else 0


def brute(rows):
    out = []
    for d, t in rows:
        low = (t or "").translate(FOLD)
        words = WORD.findall(low)
        at, base = [], set()
        for phrase, label in BASE_PHRASES.items():
            p = phrase.split(" ")
            hits = [i for i in range(len(words)) if words[i : i + len(p)] == p]
            at += hits
            base |= {label} if hits else set()
        found, score = set(base), 1.0 if at else 0.0
        blocks = (t or "").split("\n") + [p for p in re.split(r"\n[ \t\r]*\n", t or "") if "\n" in p]
        for b in dict.fromkeys(blocks):
            have = WORD.findall(b.translate(FOLD))
            for t_ in TEMPLATES:
                if set(t_.must.split()) <= set(have) and (share := held(have, t_)):
                    found.add(t_.label)
                    score = max(score, share)
        out.append((d, len(words), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(base)), ",".join(sorted(found)), round(score, 9)))
    return Counter(out)


def result(df):
    return Counter((*r[:7], round(r[7], 9)) for r in scan_licenses(df).collect())


def test_whole_table_equals_brute_force(documents):
    got = result(documents)
    assert got == brute([tuple(r) for r in documents.select("doc_id", "text").collect()])
    assert any(r[6] for r in got)


def test_odd_rows(odd, nothing):
    assert result(odd) == brute([tuple(r) for r in odd.select("doc_id", "text").collect()])
    assert scan_licenses(nothing).count() == 0


#: Written by hand: a text and the labels that a reader would give it (a base phrase's label is always among them).
LABELLED = [
    ("Licensed under CC BY 4.0", "cc-by"),
    ("Licensed under CC BY-NC 4.0.", "cc-by,cc-by-nc"),
    ("licensed under cc by-sa 4.0 by the authors", "cc-by,cc-by-sa"),
    ("Licensed under CC BY-NC-SA 4.0", "cc-by"),
    ("This work is licensed under the GNU General Public License, version 3.", "gpl"),
    ("This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published", "gpl"),
    ("under the terms of the GNU Lesser General Public License", "gpl,lgpl"),
    ("under the terms of the GNU Affero General Public License", "agpl,gpl"),
    ("They said all the rights were given and the seats were reserved.", ""),
    ("(c) 2020 Somebody. All rights reserved.", "reserved"),
    ("All the rights reserved", "reserved"),
    ("Licensed under the Apache License, Version 2.0 (the License)", "apache-2.0"),
    ("Licensed under the Apache License, Version 1.1", ""),
    ("Released under the MIT License.", "mit"),
    ("Released under the BSD License", ""),
    ("Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted", "isc"),
    ("Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files", "mit"),
    ("a permit is granted by the office and the charge for any copy of this software is free to a person of the city who is obtaining documentation and associated files hereby", ""),
    ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "cc-by"),
    ("This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", ""),
    ("Released into the public domain", ""),
    ("This is free and unencumbered software released into the public domain.", "public-domain"),
    ("WorK under the MIT Lİcense released", ""),
    ("a plain line\n\nabout nothing at all", ""),
]


@pytest.mark.parametrize("pad", ["", " filler" * 300])
def test_labelled_lines(spark, pad):
    rows = [(i, f"{pad} {t} {pad}") for i, (t, _) in enumerate(LABELLED)]
    got = {r["doc_id"]: r for r in scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {t: got[i]["labels"] for i, (t, _) in enumerate(LABELLED)} == dict(LABELLED)
    assert all((got[i]["score"] > 0) == bool(x) for i, (_, x) in enumerate(LABELLED))


def test_places_overlap_and_wrapped_notices_count(spark):
    rows = [
        (1, "x cc by CC-BY all rights Reserved"),
        (2, "Redistribution and use in source and binary forms,\nwith or without modification, are permitted\nprovided that the following conditions are met"),
        (3, "accc by the cc, byte"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert result(df) == brute(rows)
    got = {r["doc_id"]: r for r in scan_licenses(df).collect()}
    assert got[1]["n_base"] == 3 and got[2]["labels"] == "bsd" and got[3]["labels"] == ""
