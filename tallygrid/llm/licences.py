"""Licence scan: a trained paragraph classifier, confirmed by templates (native).

A paragraph is a line of a text, or a stretch of consecutive lines with words
that is no longer than a template can be wrapped to (a blank line ends it).
Its features are the word 1- to 3-grams that occur in the templates, but for
those made only of words that one line of the corpus in a hundred has; a
multinomial logistic regression over the licence families and ``unknown`` gives
probabilities; a family below ``CERTAIN`` is unknown.  ``unknown`` is trained on
lines of the corpus, on everyday uses of legal words and on licences of no
family.  The temperature that calibrates the probabilities is fitted on wordings
that the training does not see: other notices of each family, other licences of
none, other lines.  A prediction is confirmed where one of the family's
templates is contained in the paragraph: at least 0.8 of the template's
five-word shingles occur in it; a template of fewer than five words must occur
whole.

The driver fits the regression on the templates, on altered copies of them and
on at most ``NEGATIVES`` whole lines of the corpus, drawn by a hash, in which no
template is contained; the scan is DataFrame functions only.

Every text is classified, but most need no sum to be known as ``unknown``: a
word's reach is the sum of what all n-grams that are told by it can add to any
family's lead over ``unknown``; a paragraph, or a whole text, whose words'
reaches do not add up to the lead that ``CERTAIN`` asks for has no family.  That
follows from the fitted weights and drops nothing that the whole sum would find.

Of confirmed stretches of a family that overlap, the first to end, and of these
the shortest, stands; its number is that of its first line.  ``unconfirmed``
counts single lines outside the stretches that stand whose family was not confirmed.

Defined results: null or empty text has no paragraph of any family (licence
``none``); several families in a text are all listed, the most probable first,
ties in name order; null and repeated doc_ids are rows like others, each gets a
row; a text of any length is scanned whole; further columns are not looked at;
an empty table gives none.
"""

from __future__ import annotations

import json
import math
import random
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.shared import materialize, plain_text

#: Fixed texts: names of the public licences, and sentences by which they are granted.
TEMPLATES = {
    "apache": (
        "apache license, version 2.0",
        "apache license 2.0",
        "apache software license",
        "licensed under the apache license, version 2.0 (the license); you may not use this file except in compliance with the license.",
        "unless required by applicable law or agreed to in writing, software distributed under the license is distributed on an as is basis, without warranties or conditions of any kind, either express or implied.",
    ),
    "bsd": (
        "redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "governed by a bsd-style license that can be found in the license file.",
        "bsd license",
        "bsd 3-clause license",
    ),
    "cc": (
        "creative commons attribution",
        "creative commons zero",
        "creative commons license",
        "cc by",
        "cc by-nc",
        "cc by-sa",
        "cc by-nd",
        "cc by-nc-sa",
        "cc by-nc-nd",
        "to the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    ),
    "gpl": (
        "gnu general public license",
        "gnu lesser general public license",
        "gnu affero general public license",
        "gnu library general public license",
        "this program is free software: you can redistribute it and/or modify it under the terms of the gnu general public license as published by the free software foundation, either version 3 of the license, or (at your option) any later version.",
        "this library is free software; you can redistribute it and/or modify it under the terms of the gnu lesser general public license as published by the free software foundation.",
        "you should have received a copy of the gnu general public license along with this program.",
    ),
    "mit": (
        "mit license",
        "permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the software), to deal in the software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the software.",
        "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software.",
    ),
    "mpl": (
        "this source code form is subject to the terms of the mozilla public license, v. 2.0.",
        "mozilla public license",
    ),
    "proprietary": (
        "all rights reserved. no part of this publication may be reproduced without the prior written permission of the publisher.",
        "proprietary and confidential",
        "all rights reserved",
    ),
}
#: Fixed texts: notices as people write them, to calibrate on; none is a template.
NOTICES = {
    "apache": ("this module is made available under the apache license, version 2.0, a copy of which is in the file license.", "code is apache license 2.0 unless noted."),
    "bsd": ("distributed under the bsd license.", "see the bsd 3-clause license in the top directory for details of use."),
    "cc": ("except where noted, text is shared under a creative commons attribution share alike licence.", "photos: cc by-sa 3.0 by their authors."),
    "gpl": ("you may copy this manual under the gnu general public license, version 2 or later.", "parts are covered by the gnu lesser general public license."),
    "mit": ("available under the mit license, whose text follows below.", "mit license, see the file copying."),
    "mpl": ("the contents of this file are subject to the mozilla public license version 1.1.", "you may obtain a copy of the mozilla public license at its site."),
    "proprietary": ("copyright 1999 the company. all rights reserved.", "this document is proprietary and confidential and may not be copied."),
}
#: Fixed texts: licences of no family here; the first half to train on, the second to calibrate on.
OTHERS = (
    "permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "this software is provided as-is, without any express or implied warranty. in no event will the authors be held liable for any damages arising from the use of this software.",
    "this program and the accompanying materials are made available under the terms of the eclipse public license.",
    "the license granted hereunder will terminate if you fail to comply with its terms.",
    "everyone is permitted to copy and distribute verbatim or modified copies of this license document.",
    "by installing the product you agree to be bound by the terms of this end user license agreement.",
    "permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely.",
    "this is free and unencumbered software released into the public domain.",
    "licensed under the european union public licence, version 1.2 only.",
    "the package may be distributed under the terms of the artistic license.",
    "the licensee shall not reverse engineer the software or sublicense it to any third party.",
    "you may use this font software under the open font license.",
)
#: Fixed texts: what stands around a licence's name, whichever it is.
CARRIERS = ("licensed under the {}", "distributed under the terms of the {}", "see the {} for the terms", "this project uses the {} as its license", "copyright 2004 the authors, {}")
UNKNOWN, NOTHING = "unknown", "none"
#: Fixed texts: everyday uses of the words, which are no licence; halves as above.
EVERYDAY = (
    "he showed his driver's license to the officer and drove on.",
    "she asked her father for permission to go out that evening.",
    "the licensed physician saw the patient at the clinic.",
    "there is no warrant for such a claim in the evidence given.",
    "the license plate of the car was found by the road.",
    "she studied at mit and lost her license there.",
    "he got his license after three attempts and rejoiced.",
    "they were granted permission to build the house by the river.",
    "the city will redistribute the funds among the schools.",
    "the copyright office opened a new building in the capital.",
    "the artist took some license with the story of the king.",
    "the pilot lost a license after the incident over the bay.",
    "the general public was free to use the library and its rights of way.",
    "he reserved a table and the public garden was all theirs.",
)
NEGATIVES = 2_000
#: A word in this share of the corpus lines, and in ten of them at least, tells nothing by itself.
COMMON, COMMON_LINES = 0.01, 10
ALTERED = 12
CERTAIN = 0.8
SHINGLE, CONTAINED = 5, 0.8
WORD = r"[\p{L}\p{N}]+(?:[.'\-][\p{L}\p{N}]+)*"


def _words(text: str) -> list[str]:
    return re.findall(r"[^\W_]+(?:[.'\-][^\W_]+)*", text.lower())


#: Words between the first and last line of a stretch: the longest template, with a quarter more for foreign words.
LONGEST = max(len(_words(x)) for texts in TEMPLATES.values() for x in texts) * 5 // 4


def _grams(words: list[str]) -> set[str]:
    return {" ".join(words[i : i + n]) for n in (1, 2, 3) for i in range(len(words) - n + 1)}


def _contained(words: list[str]) -> bool:
    """Whether some template is contained."""
    for texts in TEMPLATES.values():
        for template in map(_words, texts):
            n = min(SHINGLE, len(template))
            have = {tuple(words[i : i + n]) for i in range(len(words) - n + 1)}
            want = {tuple(template[i : i + n]) for i in range(len(template) - n + 1)}
            if len(want & have) >= CONTAINED * len(want):
                return True
    return False


def _around(rng: random.Random, words: list[str], filler: list[str]) -> list[str]:
    return rng.choices(filler, k=rng.randint(1, 12)) + words + rng.choices(filler, k=rng.randint(0, 12))


def _examples(rng: random.Random, negatives: list[str]) -> tuple[list[tuple[set[str], str]], list[tuple[set[str], str]], dict[str, int]]:
    """To train on, to calibrate on, and in how many corpus lines each word is: texts as they are, and with words dropped, foreign words put in, or neighbours before and after."""
    lines = [w for w in map(_words, negatives) if not _contained(w)]
    held: dict[str, int] = {}
    for words in lines:
        for w in set(words):
            held[w] = held.get(w, 0) + 1
    filler = [w for x in EVERYDAY for w in _words(x)] + [w for x in lines[:200] for w in x[:20]]
    train, calibrate = [], []
    for family, texts in TEMPLATES.items():
        for words in map(_words, texts):
            train.append((_grams(words), family))
            for _ in range(ALTERED):
                kept = [w for w in words if len(words) < SHINGLE or rng.random() > 0.06] or words
                kept = [w for x in kept for w in ([x, rng.choice(filler)] if len(words) >= SHINGLE and rng.random() < 0.03 else [x])]
                if len(words) < SHINGLE and rng.random() < 0.5:
                    kept = _words(rng.choice(CARRIERS).format(" ".join(words)))
                train.append((_grams(_around(rng, kept, filler) if rng.random() < 0.5 else kept), family))
    for family, texts in NOTICES.items():
        for words in map(_words, texts):
            calibrate += [(_grams(words), family)] + [(_grams(_around(rng, words, filler)), family) for _ in range(ALTERED // 2)]
    for texts in (OTHERS, EVERYDAY):
        for k, words in enumerate(map(_words, texts)):
            into = train if k < len(texts) // 2 else calibrate
            into += [(_grams(words), UNKNOWN)] + [(_grams(_around(rng, words, filler)), UNKNOWN) for _ in range(ALTERED // 2)]
    for k, words in enumerate(lines):
        into = train if k % 5 else calibrate
        into.append((_grams(words), UNKNOWN))
        if words and rng.random() < 0.5:  # a word of the trade alone makes no licence
            lone = rng.choice(["license", "licensed", "copyright", "permission", "warranty", "public", "free", "rights"])
            into.append((_grams([*words[: len(words) // 2], lone, *words[len(words) // 2 :]]), UNKNOWN))
    rng.shuffle(train)
    return train, calibrate, held


class Regression:
    """Sparse multinomial logistic regression by stochastic gradient; a temperature from other examples calibrates it."""

    def __init__(
        self, train: list[tuple[set[str], str]], calibrate: list[tuple[set[str], str]], lines: dict[str, int], rounds: int = 25, rate: float = 0.5, decay: float = 1e-4
    ) -> None:
        self.families, self.lines = [*sorted(TEMPLATES), UNKNOWN], lines
        common = {w for w, n in lines.items() if n >= max(COMMON_LINES, COMMON * NEGATIVES)}
        place = {f: k for k, f in enumerate(self.families)}
        known = {g for texts in TEMPLATES.values() for x in texts for g in _grams(_words(x)) if not common.issuperset(g.split(" "))}
        rows = [(sorted(grams & known), place[f]) for grams, f in train]
        held = [(sorted(grams & known), place[f]) for grams, f in calibrate]
        self.weights = {g: [0.0] * len(self.families) for g in sorted(known)}
        self.bias = [0.0] * len(self.families)
        for step in range(rounds):
            pace = rate / math.sqrt(1 + step)
            for grams, label in rows:
                p = self.softmax(self.scores(grams))
                scale = pace / math.sqrt(len(grams) + 1)
                for k in range(len(p)):
                    slope = scale * (p[k] - (k == label))
                    self.bias[k] -= slope
                    if abs(slope) > 1e-5:
                        for g in grams:
                            w = self.weights[g]
                            w[k] -= slope + decay * w[k]
        scored = [(self.scores(g), label) for g, label in held]
        loss = lambda t: sum(-math.log(max(self.softmax([x / t for x in s])[label], 1e-12)) for s, label in scored)
        self.temperature = min((0.2 * 1.15**k for k in range(30)), key=loss)

    def probabilities(self, text: str) -> dict[str, float]:
        """By family, of one paragraph: what the scan computes, without Spark."""
        return dict(zip(self.families, self.softmax([x / self.temperature for x in self.scores(_grams(_words(text)))])))

    def needed(self) -> float:
        """The sum of reaches without which no family's probability is ``CERTAIN``."""
        lead = max(b - self.bias[-1] for b in self.bias[:-1]) / self.temperature
        return math.log(CERTAIN / (1 - CERTAIN)) - lead - 1e-9

    def reaches(self) -> dict[str, float]:
        """Per word the sum of the leads over unknown that n-grams told by it can add; each is told by its least common word."""
        out: dict[str, float] = {}
        for g, w in self.weights.items():
            lead = max(x - w[-1] for x in w[:-1]) / self.temperature
            if lead > 0:
                word = min(g.split(" "), key=lambda x: (self.lines.get(x, 0), x))
                out[word] = out.get(word, 0.0) + lead
        return out

    def scores(self, grams) -> list[float]:
        rows = [self.weights[g] for g in grams if g in self.weights]
        return [b + sum(x) for b, x in zip(self.bias, zip(*rows))] if rows else list(self.bias)

    @staticmethod
    def softmax(scores: list[float]) -> list[float]:
        top = max(scores)
        parts = [math.exp(x - top) for x in scores]
        return [x / sum(parts) for x in parts]

    def table(self) -> list[tuple[str, list[float]]]:
        return [(g, [x / self.temperature for x in w]) for g, w in self.weights.items() if any(w)]


def _literal(words: list[str]) -> Column:
    return F.split(F.lit(" ".join(words)), " ")


def reach(words: Column, model: Regression) -> Column:
    """What the distinct words can add to a family's lead at most."""
    reaches = model.reaches()
    known, of = _literal(sorted(reaches) or ["\0"]), F.from_json(F.lit(json.dumps(reaches)), "map<string,double>")
    return F.aggregate(F.array_intersect(words, known), F.lit(0.0), lambda acc, w: acc + F.coalesce(F.try_element_at(of, w), F.lit(0.0)))


def may_have_family(text: Column, model: Regression) -> Column:
    """Whether the reach of all words of a text is enough, as that of any of its paragraphs must be."""
    return reach(F.regexp_extract_all(F.lower(text), F.lit(WORD), 0), model) >= model.needed()


def stretches(docs: DataFrame, model: Regression) -> DataFrame:
    """(tag, paragraph, last, words): lines, and stretches of lines with words, whose reach is enough for a family."""
    low = F.lower(plain_text())
    texts = docs.select("tag", low.alias("t"))
    lines = texts.select("tag", F.transform(F.split("t", "\n"), lambda x: F.regexp_extract_all(x, F.lit(WORD), 0)).alias("lines"))
    # a line between has a word at least, so no stretch has more lines; ends of long lines are enough
    each = lines.select(
        "tag", F.posexplode("lines").alias("paragraph", "words"), F.col("lines")
    ).where(F.size("words") > 0).select("tag", "paragraph", "words", F.slice("lines", F.col("paragraph") + 2, LONGEST + 1).alias("ahead"))
    head = lambda x: F.slice(x, 1, LONGEST)
    tail = F.when(F.size("words") > LONGEST, F.slice("words", -LONGEST, LONGEST)).otherwise(F.col("words"))
    start = F.struct(F.lit(0).alias("between"), tail.alias("words"), F.array().cast("array<array<string>>").alias("got"))

    def further(acc: Column, line: Column) -> Column:
        longer = F.struct(
            (acc["between"] + F.size(line)).alias("between"),
            F.concat(acc["words"], head(line)).alias("words"),
            F.concat(acc["got"], F.array(F.concat(acc["words"], head(line)))).alias("got"),
        )
        closed = F.struct(F.lit(LONGEST + 1).alias("between"), acc["words"].alias("words"), acc["got"].alias("got"))
        return F.when(acc["between"] > LONGEST, acc).when(F.size(line) == 0, closed).otherwise(longer)

    wrapped = F.aggregate("ahead", start, further, lambda acc: acc["got"])
    all_words = F.concat(F.array("words"), wrapped)
    found = each.select("tag", "paragraph", F.posexplode(all_words).alias("more", "words"))
    return found.where(reach(F.col("words"), model) >= model.needed()).select("tag", "paragraph", (F.col("paragraph") + F.col("more")).alias("last"), "words")


def fit(docs: DataFrame, negatives: int = NEGATIVES, seed: int = 7) -> Regression:
    """Train on the templates and a bounded sample of whole lines in which no template is contained."""
    # documents by hash, some more than the bound, and then lines by hash: few rows, and so is what a task sends
    n = docs.count()
    share = min(1.0, negatives / max(n, 1))
    mark = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    lines = docs.where(F.coalesce(mark < share * float(1 << 30), F.lit(False))).select(F.explode(F.split(F.lower(plain_text()), "\n")).alias("line"))
    drawn = lines.where(F.length(F.trim("line")) > 0).select(F.xxhash64("line").alias("mark"), "line").orderBy("mark", "line").limit(negatives)
    return Regression(*_examples(random.Random(seed), [x.line for x in drawn.collect()]))


def paragraph_families(docs: DataFrame, model: Regression) -> DataFrame:
    """Per candidate paragraph: tag, paragraph (first line), last, family (or unknown), probability, similarity, confirmed."""
    spark = docs.sparkSession
    families = model.families
    # a few thousand rows of fixed vocabulary
    weights = spark.createDataFrame(model.table(), "gram string, w array<double>")
    def grams(n: int) -> Column:
        count = F.greatest(F.size("words") - (n - 1), F.lit(0))
        return F.when(count > 0, F.transform(F.sequence(F.lit(1), count), lambda i: F.array_join(F.slice(F.col("words"), i, n), " "))).otherwise(
            F.array().cast("array<string>")
        )

    lines = materialize(stretches(docs, model), "licence-lines")
    scored = (
        lines.select("tag", "paragraph", "last", F.explode(F.array_distinct(F.concat(grams(1), grams(2), grams(3)))).alias("gram"))
        .join(F.broadcast(weights), "gram")
        .groupBy("tag", "paragraph", "last")
        .agg(*(F.sum(F.col("w")[k]).alias(f"s{k}") for k in range(len(families))))
    )
    score = [F.col(f"s{k}") + F.lit(model.bias[k] / model.temperature) for k in range(len(families))]
    top = F.greatest(*score)
    total = sum((F.exp(x - top) for x in score[1:]), F.exp(score[0] - top))
    named = F.coalesce(*(F.when(x == top, F.lit(f)) for x, f in zip(score, families)))
    judged = scored.select("tag", "paragraph", "last", named.alias("named"), (F.lit(1.0) / total).alias("probability"))
    templates = spark.createDataFrame(
        [(f, sorted({" ".join(w[i : i + SHINGLE]) for i in range(max(1, len(w) - SHINGLE + 1))})) for f, texts in TEMPLATES.items() for w in map(_words, texts)],
        "named string, template array<string>",
    )
    # a short template is one shingle of its own width
    widths = sorted({min(SHINGLE, len(_words(x))) for texts in TEMPLATES.values() for x in texts})
    shingles = F.array_distinct(F.concat(*map(grams, widths)))
    contained = F.size(F.array_intersect("template", "shingles")) / F.size("template")
    likeness = (
        lines.join(judged.where(F.col("named") != UNKNOWN).select("tag", "paragraph", "last", "named"), ["tag", "paragraph", "last"])
        .select("tag", "paragraph", "last", "named", shingles.alias("shingles"))
        .join(F.broadcast(templates), "named")
        .groupBy("tag", "paragraph", "last")
        .agg(F.max(contained).alias("similarity"))
    )
    certain = F.col("probability") >= CERTAIN
    return judged.join(likeness, ["tag", "paragraph", "last"], "left").select(
        "tag",
        "paragraph",
        "last",
        F.when(certain, F.col("named")).otherwise(UNKNOWN).alias("family"),
        "probability",
        F.coalesce("similarity", F.lit(0.0)).alias("similarity"),
        (certain & (F.col("named") != UNKNOWN) & (F.coalesce("similarity", F.lit(0.0)) >= CONTAINED)).alias("confirmed"),
    )


def scan(docs: DataFrame, model: Regression | None = None) -> DataFrame:
    """doc_id, licence, licences (all confirmed families), probability, paragraphs, unconfirmed per document."""
    model = model or fit(docs)
    text = F.when(may_have_family(plain_text(), model), F.col("text"))  # the others are unknown throughout
    rows = materialize(docs.select("doc_id", F.monotonically_increasing_id().alias("tag"), text.alias("text")), "licence-texts")
    families = paragraph_families(rows.where("text IS NOT NULL"), model).where(F.col("family") != UNKNOWN)
    families = materialize(families, "licence-families")
    stretch = F.struct("last", (-F.col("paragraph")).alias("back"), "paragraph", "probability")
    by_end = families.where("confirmed").groupBy("tag", "family").agg(F.array_sort(F.collect_list(stretch)).alias("all"))

    def apart(acc: Column, x: Column) -> Column:
        over = F.coalesce(F.try_element_at(acc, F.lit(-1))["last"] >= x["paragraph"], F.lit(False))
        return F.when(over, acc).otherwise(F.concat(acc, F.array(x)))

    none = F.slice("all", 1, 0)
    stand = materialize(by_end.select("tag", "family", F.explode(F.aggregate("all", none, apart)).alias("x")).select("tag", "family", "x.*"), "licence-stand")
    hits = F.array_sort(F.collect_list(F.struct((-F.col("probability")).alias("p"), "family", "paragraph")))
    covered = F.collect_list(F.struct("paragraph", "last")).alias("covered")
    listed = stand.groupBy("tag").agg(hits.alias("hits"), covered)
    single = families.where("NOT confirmed AND paragraph = last").select("tag", F.col("paragraph").alias("line"))
    left_over = single.join(listed.select("tag", "covered"), "tag", "left").where(
        ~F.coalesce(F.exists("covered", lambda x: (x["paragraph"] <= F.col("line")) & (F.col("line") <= x["last"])), F.lit(False))
    )
    counted = left_over.groupBy("tag").agg(F.count("*").alias("unconfirmed"))
    found = listed.drop("covered").join(counted, "tag", "full")
    best = F.try_element_at("hits", F.lit(1))
    return rows.select("tag", "doc_id").join(found, "tag", "left").select(
        "doc_id",
        F.coalesce(best["family"], F.lit(NOTHING)).alias("licence"),
        F.coalesce(F.array_distinct(F.col("hits.family")), F.array().cast("array<string>")).alias("licences"),
        F.coalesce(-best["p"], F.lit(0.0)).alias("probability"),
        F.coalesce(F.array_sort(F.col("hits.paragraph")), F.array().cast("array<int>")).alias("paragraphs"),
        F.coalesce("unconfirmed", F.lit(0)).cast("long").alias("unconfirmed"),
    )
