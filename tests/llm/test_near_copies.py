"""Near copies of texts: every pair of Jaccard 0.8 or more over five-word shingles, and no other."""

from __future__ import annotations

import random
import tracemalloc

import numpy as np
import xxhash

import corpus_pipeline
from tallygrid.llm import bpe, near_copies, queries, simhash
from tallygrid.llm.components import components


def plain_set(text):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def brute_kept(docs):
    """Ids that stay: the least of each component of pairs of similarity 0.8 or more."""
    sets = [plain_set(t) for _, t in docs]
    up = list(range(len(docs)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for j in range(len(docs)):
        for i in range(j):
            both, either = len(sets[i] & sets[j]), len(sets[i] | sets[j])
            if both >= 0.8 * either - 1e-9:
                up[max(root(i), root(j))] = min(root(i), root(j))
    return {docs[k][0] for k in range(len(docs)) if root(k) == k}


def test_stage_keeps_one_of_each_component(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(4))
    texts = []
    for _ in range(40):
        base = [word() for _ in range(rng.randint(60, 160))]
        texts.append(" ".join(base))
        for _ in range(rng.randint(0, 3)):  # similarities on both sides of 0.8
            copy = list(base)
            for _ in range(rng.randint(1, 3)):
                copy[rng.randrange(len(copy))] = word()
            texts.append(" ".join(copy))
    texts += ["", None, "one", "ONE", "two words", texts[0].upper().replace(" ", "  ")]
    docs = list(enumerate(texts))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    want = brute_kept(docs)
    assert 45 < len(want) < len(docs) - 10
    got = corpus_pipeline.STAGES[2][1](spark, df, "")
    assert got.columns == df.columns
    assert {r.doc_id for r in got.collect()} == want


def test_large_cluster_goes_through_tiles(spark):
    rng = random.Random(3)
    base = [f"w{k}" for k in range(200)]
    docs = []
    for k in range(60):
        copy = list(base)
        copy[rng.randrange(200)] = f"x{k}"
        docs.append((k, " ".join(copy)))
    df = spark.createDataFrame([*docs, (99, "another text of some words")], "doc_id long, text string").repartition(4)
    assert {r.doc_id for r in near_copies.drop_near_copies(df, tile=8).collect()} == {0, 99}


def test_no_rows(empty):
    assert near_copies.drop_near_copies(empty).count() == 0


def test_wide_fingerprints_link_all_within_the_radii(spark):
    rng = np.random.default_rng(4)
    base = rng.integers(0, 1 << 64, (30, simhash.WORDS), np.uint64)
    rows = []
    for k in range(240):
        bits = rng.random((simhash.WORDS, 64)) < rng.choice([0.02, 0.1, 0.2])
        rows.append((k, int(rng.integers(10, 40)), base[k % 30] ^ np.packbits(bits, axis=1).view(">u8").ravel().astype(np.uint64)))
    up = list(range(len(rows)))
    root = lambda x: x if up[x] == x else root(up[x])
    for j, m, b in rows:
        for i, n, a in rows[:j]:
            apart = [int(x ^ y).bit_count() for x, y in zip(a, b)]
            if apart[0] <= simhash.FIRST_RADIUS and sum(apart) <= simhash.WIDE_RADIUS and 5 * min(m, n) >= 4 * max(m, n):
                up[max(root(i), root(j))] = min(root(i), root(j))
    want = [root(k) for k in range(len(rows))]
    df = spark.createDataFrame([(k, n, x.tobytes()) for k, n, x in rows], "id long, size int, print binary").repartition(3).localCheckpoint()
    for tile in (16, simhash.WIDE_TILE):
        found = {r.u: r.v for r in components(simhash.wide_edges(df, 0.8, tile)).collect()}
        assert [found.get(k, k) for k in range(len(rows))] == want
    assert 30 < len(set(want)) < 200


def test_the_stage_links_by_simhash(spark, monkeypatch):
    """The named method: without SimHash links nothing is dropped but equal shingle sets."""
    words = [f"w{k}" for k in range(100)]
    texts = [" ".join(words), " ".join([*words, "more"]), " ".join(words).upper()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    stage = corpus_pipeline.STAGES[2][1]
    assert [r.doc_id for r in stage(spark, df, "").collect()] == [0]
    print64 = simhash.wide_fingerprint(near_copies.shingle_set(texts[0]))[0]
    sets = np.array([[xxhash.xxh64_intdigest(x, 42) >> b & 1 for b in range(63, -1, -1)] for x in plain_set(texts[0])])
    assert int(print64) == int("".join(map(str, (2 * sets.sum(axis=0) > len(sets)).astype(int))), 2)
    monkeypatch.setattr(near_copies.simhash, "wide_edges", lambda sets, least: sets.selectExpr("id AS u", "id AS v").limit(0))
    assert sorted(r.doc_id for r in stage(spark, df, "").collect()) == [0, 1]


def test_smaller_parts_encode_the_same(odd):
    path = queries.vocabulary(queries.WORD_VOCABULARY)
    few, all_at_once = (sorted(map(str, df.collect())) for df in (bpe.encode_decode(odd, path, 100), bpe.encode_decode(odd, path)))
    assert few == all_at_once


def test_comparisons_held_at_once_are_bounded():
    """A row that reaches one other one must not let all the next ones, which reach all, into its block."""
    n = 4_000
    prints = np.random.default_rng(2).integers(0, 1 << 64, (2 * n + 2, simhash.WORDS), np.uint64)
    prints[n] = prints[2 * n + 1]
    a, b = prints[: n + 1], prints[n + 1 :]
    tracemalloc.start()
    u, v = simhash.wide_links(a, np.array([80, *[100] * n]), b, np.array([100, *[125] * n]), 0.8)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert (u.tolist(), v.tolist()) == ([2 * n + 1], [n])
    assert peak < 20e6
