"""The mix reaches its target however many documents follow one that does not fit."""

from __future__ import annotations

import hashlib

from tallygrid.llm import mixing


def u(k: int) -> float:
    return int(hashlib.md5(str(k).encode()).hexdigest()[:15], 16) / (1 << 60)


def test_long_document_at_the_edge(spark):
    long = next(k for k in range(10_000, 20_000) if 0.42 < u(k) < 0.421)
    docs = [(k, "a " * 10, "s") for k in range(2_000)] + [(long, "b " * 6_000, "s")]
    df = spark.createDataFrame(docs, "doc_id long, text string, source string").repartition(3)
    got = mixing.mixed_sizes(df).collect()
    assert len(got) == len(docs)
    # half of 26,000 words once more; the head stops at some 8,400 words, and 460 documents are missing then
    left = got[0].target - sum(r.taken for r in got)
    assert 0 <= left < 10
    assert next(r.taken for r in got if r.doc_id == long) == 6_000


def test_texts_are_not_shuffled(spark, odd):
    mixed = mixing.mixed_documents(odd)
    plan = mixed._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan and "SortMergeJoin" not in plan
    assert mixed.columns == odd.columns
