"""Licence notices of few words, and notices wrapped over several lines."""

from __future__ import annotations

from tallygrid.llm import licences

SHORT = {
    "All rights reserved.": "proprietary",
    "Copyright 2020 X. All rights reserved.": "proprietary",
    "Licensed under the MIT License.": "mit",
    "Released under the MIT License.": "mit",
    "This work is licensed under the GNU General Public License, version 3.": "gpl",
    "Licensed under CC BY-NC 4.0.": "cc",
    "Licensed under the Apache License, Version 2.0.": "apache",
    "She asked for permission and a license to drive.": "none",
}


def test_every_short_notice_has_its_family(spark):
    texts = [f"Some words of prose come first.\n\n{x}\n\nAnd some after it." for x in SHORT]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.licence for r in licences.scan(docs).collect()}
    assert [got[k] for k in range(len(texts))] == list(SHORT.values())


def test_licence_lines_of_the_given_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet")
    want = {r.doc_id: {f for x, f in SHORT.items() if x in r.text.split("\n")} - {"none"} for r in docs.collect()}
    got = {r.doc_id: set(r.licences) for r in licences.scan(docs).collect()}
    assert "proprietary" in set().union(*want.values())
    assert all(want[k] <= got[k] for k in want)


def test_wrapped_notices(spark):
    import textwrap

    mit, bsd, gpl = licences.TEMPLATES["mit"][-2], licences.TEMPLATES["bsd"][0], licences.TEMPLATES["gpl"][-2]
    texts = ["Prose before.\n\n" + "\n".join("# " + y for y in textwrap.wrap(x, 72)) + "\n\nProse after." for x in (mit, bsd, gpl)]
    texts.append("This book is sold as it is, all rights\n   reserved.")
    texts.append("It was released\n\nunder the\n\nMIT\n\nlicense.")
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in licences.scan(docs).collect()}
    assert [got[k].licence for k in range(5)] == ["mit", "bsd", "gpl", "proprietary", "none"]
    assert all(len(got[k].paragraphs) == 1 and got[k].unconfirmed == 0 for k in (0, 1, 3))
