"""Fuzzy lines: what is looked up and shuffled, at equal results."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from tallygrid.llm import lines


class Docs:
    def select(self, *columns):
        return self

    def mapInArrow(self, run, schema):
        return run


def test_words_of_some_megabytes_are_looked_up_once(spark, monkeypatch):
    words = [f"{chr(97 + a)}{chr(97 + b)}{chr(97 + c)}é" for a in range(20) for b in range(10) for c in range(10)]
    text = "\n".join(" ".join(words[k : k + 40]) for k in range(0, len(words), 40))
    texts = [(text + "\n") * (2_400_000 // len(text.encode()))] * 3
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3]), pa.array([0, 1, 2]), pa.array(texts)], names=["doc_id", "tag", "text"])
    asked, plain = [], xxhash.xxh3_128_digest
    monkeypatch.setattr(xxhash, "xxh3_128_digest", lambda x: (asked.append(x) if len(x) < 10 else None, plain(x))[1])
    got = pa.Table.from_batches(lines.line_rows(Docs())(iter([batch])))
    assert len(asked) == len(words)
    assert got.num_rows == sum(t.count("\n") + 1 for t in texts) and got["norm"].null_count == 3


def test_lines_without_a_relative_are_not_shuffled(spark, monkeypatch):
    plans, plain = {}, lines.materialize

    def kept(df, label):
        plans[label] = df._jdf.queryExecution().optimizedPlan().toString()
        return plain(df, label)

    monkeypatch.setattr(lines, "materialize", kept)
    docs = spark.createDataFrame([(1, "one two three four five\nquite another line of words"), (2, "one two three four five"), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r.removed for r in lines.removed_lines(docs).collect()}
    assert got == {1: [], 2: [0], 3: []}
    assert "_bits" in plans["lines-repeated"]  # the filter of fixed size, below the join


@pytest.mark.parametrize("tile", [3, lines.TILE])
def test_keys_are_not_sorted_row_by_row(spark, monkeypatch, tile):
    """Keys of one line, of two and of many; several tasks; the clusters of plain comparison."""
    monkeypatch.setattr(lines, "DEALT", 200)
    monkeypatch.setattr(lines, "SAMPLED", 1)
    held, plain = [], lines.components
    monkeypatch.setattr(lines, "components", lambda edges: (held.append(edges._jdf.queryExecution().executedPlan().toString()), plain(edges))[1])
    rng = np.random.default_rng(3)
    given = [(k, int(rng.integers(0, 1 << 22)), [int(rng.integers(0, 400)), 1_000 + k, 7 if k % 9 == 0 else 2_000 + k]) for k in range(300)]
    docs = lines.materialize(spark.createDataFrame(given, "id long, f long, blocks array<long>"), "test-lines")
    want = list(range(300))

    def root(x):
        while want[x] != x:
            x = want[x]
        return x

    for a, fa, keys in given:
        for b, fb, others in given[:a]:
            if set(keys) & set(others) and (fa ^ fb).bit_count() <= lines.RADIUS:
                x, y = root(a), root(b)
                want[max(x, y)] = min(x, y)
    got = {r.u: r.v for r in lines.clusters(docs, tile).collect()}
    assert got == {k: root(k) for k in range(300) if root(k) != k} and got
    assert "MapInArrow" in held[0] and " Sort [" not in held[0]


def test_edit_distance_ends_above_its_bound():
    def plain(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            left, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                left, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, left + (x != y))
        return row[-1]

    rng = np.random.default_rng(4)
    for _ in range(400):
        a, b = ("".join(rng.choice(list("abcé"), rng.integers(0, 25))) for _ in range(2))
        d = plain(a, b)
        assert lines.edit_distance(a, b) == d
        for most in (0, 3, d - 1, d, d + 1):
            got = lines.edit_distance(a, b, most)
            assert got == d if d <= most else most < got <= d
