"""The licence scan: unseen wording, the scan against plain arithmetic on every line, odd rows."""

from __future__ import annotations

import math
import re

import pytest

from tallygrid.llm import licences

#: Notices as they stand in projects; none is a template.
REAL = [
    ("mit", "Distributed under the terms of the MIT license"),
    ("mit", "This project is licensed under the MIT License - see the LICENSE.md file for details"),
    ("mit", "MIT License\n\nCopyright (c) 2020 A. Person"),
    ("apache", 'Licensed to the foundation under one or more contributor license agreements.\nThe foundation licenses this file to you under the Apache License, Version 2.0'),
    ("apache", "   Licensed under the Apache License, Version 2.0 (the \"License\");\n   you may not use this file except in compliance with the License."),
    ("gpl", "Released under the GNU General Public License v3.0"),
    ("gpl", "This file is part of the editor. It is free software under the GNU General\nPublic License, and comes with no warranty."),
    ("bsd", "Use of this source code is governed by a BSD-style\nlicense that can be found in the LICENSE file."),
    ("bsd", " * Redistribution and use in source and binary forms, with or without\n * modification, are permitted provided that the following conditions\n * are met:"),
    ("cc", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("cc", "Text is available under CC BY-SA 3.0 unless stated otherwise"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla\nPublic License, v. 2.0."),
    ("proprietary", "Copyright (c) 2011 Example Corp. All rights reserved."),
    ("none", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted."),
    ("none", "This program is made available under the terms of the Eclipse Public License 2.0"),
    ("none", "She asked for permission and a license to drive, and all her rights were granted."),
    ("none", "The general public was free to use the library, and the license of the bar was renewed."),
    ("none", "He spoke at MIT about patents and a license that nobody wanted."),
    ("none", "The commons were open to all, and creative people met there under the trees."),
]


@pytest.fixture(scope="module")
def model(spark, sf):
    return licences.fit(spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"))


def test_unseen_wording(spark, model):
    docs = spark.createDataFrame([(k, f"Some prose stands before it.\n{t}\nAnd some prose after it.") for k, (_, t) in enumerate(REAL)], "doc_id long, text string")
    got = {r.doc_id: r.licence for r in licences.scan(docs, model).collect()}
    found = [(want, got[k]) for k, (want, _) in enumerate(REAL)]
    named = [x for x in found if x[1] != "none"]
    wanted = [x for x in found if x[0] != "none"]
    assert sum(a == b for a, b in named) >= 0.9 * len(named)  # precision
    assert sum(a == b for a, b in wanted) >= 0.9 * len(wanted)  # recall


def plain_words(text):
    return re.findall(r"[^\W_]+(?:[.'\-][^\W_]+)*", text.lower())


def plain_family(words, model):
    """(family or unknown, confirmed) of one paragraph by the definition alone."""
    grams = {" ".join(words[k : k + n]) for n in (1, 2, 3) for k in range(len(words) - n + 1)}
    scores = [(b + sum(model.weights[g][i] for g in grams if g in model.weights)) / model.temperature for i, b in enumerate(model.bias)]
    best = max(range(len(scores)), key=lambda i: scores[i])
    p = 1 / sum(math.exp(s - scores[best]) for s in scores)
    family = model.families[best] if p >= 0.8 else "unknown"
    similar = 0.0
    for template in map(plain_words, licences.TEMPLATES.get(family, ())):
        n = min(5, len(template))
        want = {tuple(template[k : k + n]) for k in range(len(template) - n + 1)}
        have = {tuple(words[k : k + n]) for k in range(len(words) - n + 1)}
        similar = max(similar, len(want & have) / len(want))
    return family, family != "unknown" and similar >= 0.8


def test_scan_equals_plain_arithmetic_on_every_line(spark, sf, model):
    """No gate: every line of every document is scored in plain Python."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = docs.collect()
    texts = {r.doc_id: r.text for r in rows} | {10**6 + k: t for k, (_, t) in enumerate(REAL)}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string").withColumnRenamed("doc_id", "tag")
    got = {}
    for r in licences.paragraph_families(df, model).where("paragraph = last").collect():
        got[r.tag, r.paragraph] = (r.family, r.confirmed)
    lines = 0
    for tag, text in texts.items():
        for n, line in enumerate((text or "").split("\n")):
            words, lines = plain_words(line), lines + 1
            if words:
                assert got.get((tag, n), ("unknown", False)) == plain_family(words, model), line
    assert lines > 1000 and sum(x[1] for x in got.values()) > 10


def test_odd_rows(odd, empty):
    got = licences.scan(odd).collect()
    assert len(got) == odd.count()
    assert sorted(str(r.doc_id) for r in got) == sorted(str(r.doc_id) for r in odd.collect())
    assert all(r.licence == "none" and r.licences == [] and r.probability == 0 for r in got if r.doc_id in (0, 1, 2, 3))
    assert licences.scan(empty).count() == 0
