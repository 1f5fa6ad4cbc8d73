"""Mixing, sharding, exact dedup, licences: brute force on odd documents, and empty tables."""

from __future__ import annotations

import hashlib
import re
import zlib
from collections import Counter, defaultdict

from tallygrid.llm import exact_dedup, licences, mixing, sharding

SPACE = re.compile(r"[\x20\x09-\x0D]+")


def rows_of(df):
    return [tuple(r) for r in df.collect()]


def test_exact_dedup_keeps_the_least_id_once(odd):
    docs = odd.collect()
    norm = lambda t: SPACE.sub(" ", t or "")
    sizes = Counter(norm(r.text) for r in docs)
    least = {}
    for r in docs:
        n = norm(r.text)
        key = (r.doc_id is None, r.doc_id or 0)
        least[n] = min(least.get(n, key), key)
    got = exact_dedup.exact_duplicates(odd).collect()
    assert len(got) == len(docs)
    want = Counter((r.doc_id, hashlib.sha256(norm(r.text).encode()).hexdigest()) for r in docs)
    assert Counter((g.doc_id, g.text_sha256) for g in got) == want
    by_hash = defaultdict(list)
    for g in got:
        by_hash[g.text_sha256].append(g)
    for n, k in sizes.items():
        group = by_hash[hashlib.sha256(n.encode()).hexdigest()]
        none, first = least[n]
        assert all(g.group_size == k and g.keep_id == (None if none else first) for g in group)
        assert sum(g.kept for g in group) == 1
        assert next(g.doc_id for g in group if g.kept) == (None if none else first)


def test_exact_dedup_result_does_not_depend_on_runs(odd):
    one = sorted(map(str, rows_of(exact_dedup.exact_duplicates(odd.coalesce(1)).drop("tag"))))
    many = sorted(map(str, rows_of(exact_dedup.exact_duplicates(odd.repartition(40), fan_in=3).drop("tag"))))
    assert one == many


def test_dropping_keeps_columns(odd):
    kept = exact_dedup.drop_exact_duplicates(odd)
    assert kept.columns == odd.columns
    assert kept.count() == len({SPACE.sub(" ", r.text or "") for r in odd.collect()})


def test_shards_are_contiguous_and_gapless(odd):
    got = sharding.balanced_shards(odd, 4).collect()
    docs = odd.collect()
    want = Counter((r.doc_id, len((r.text or "").encode()) + 1, zlib.crc32((r.text or "").encode())) for r in docs)
    assert Counter((g.doc_id, g["size"], g.text_crc32) for g in got) == want
    slots = defaultdict(list)
    for g in got:
        slots[g.shard].append(g.slot)
    assert all(sorted(x) == list(range(len(x))) for x in slots.values())
    ordered = sorted(got, key=lambda g: (g.shard, g.slot))
    ids = [(g.doc_id is not None, g.doc_id or 0) for g in ordered]
    assert ids == sorted(ids)


def test_mix_takes_near_the_targets(odd):
    got = mixing.mixed_sizes(odd).collect()
    assert len(got) == odd.count()
    sizes, taken, target = Counter(), Counter(), {}
    for g in got:
        assert g.taken % max(g["size"], 1) == 0 and g.taken <= 2 * g["size"]
    joined = mixing.mix(mixing.sized_rows(odd)).collect()
    for g in joined:
        sizes[g.source] += g["size"]
        taken[g.source] += g["size"] * g.copies
        target[g.source] = g.target
    total = sum(sizes.values())
    assert abs(sum(target.values()) - 1.5 * total) < 1e-6 * total
    for source, words in target.items():
        assert words <= 2 * sizes[source] + 1e-9
        assert abs(taken[source] - words) <= max(r["size"] for r in joined if r.source == source)
    again = mixing.mix(mixing.sized_rows(odd.repartition(7))).collect()
    key = lambda rows: Counter((r.doc_id, r["size"], r.copies) for r in rows)
    assert key(again) == key(joined)


def test_mixed_documents_repeat_rows(odd):
    mixed = mixing.mixed_documents(odd)
    assert mixed.columns == odd.columns
    wanted = sum(r.copies for r in mixing.mix(mixing.sized_rows(odd)).collect())
    assert mixed.count() == wanted


def test_licences_are_found_and_confirmed(spark):
    texts = [
        "Some words.\nReleased under the MIT License.\nMore words.",
        "this work is licensed under the GNU General Public License, version 3.",
        "She lost her driver's license on the way.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software.",
        None,
        "",
        "Licensed under the Apache License, Version 2.0.\nLicensed under CC BY-NC 4.0.",
    ]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in licences.scan(docs).collect()}
    assert [got[k].licence for k in (0, 1, 2, 3, 4, 5)] == ["mit", "gpl", "none", "mit", "none", "none"]
    assert set(got[6].licences) == {"apache", "cc"} and got[6].paragraphs == [0, 1]
    assert got[0].paragraphs == [1]


def test_plans_are_native(odd):
    for df in (mixing.mixed_sizes(odd), sharding.balanced_shards(odd), exact_dedup.exact_duplicates(odd), licences.scan(odd)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_empty_tables(empty):
    assert mixing.mixed_sizes(empty).count() == 0
    assert sharding.balanced_shards(empty).count() == 0
    assert exact_dedup.exact_duplicates(empty).count() == 0
    assert licences.scan(empty).count() == 0
    assert exact_dedup.drop_exact_duplicates(empty).count() == 0
    assert mixing.mixed_documents(empty).count() == 0


def test_runs_are_merged_at_every_level(spark):
    """Counts and least identifiers over many runs, rounds and buckets."""
    rows = [(k % 97 * 1000 + k, f"text {k % 97}" if k % 3 else None) for k in range(2_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(23)
    digests = exact_dedup.materialize(exact_dedup.digest_rows(docs), "digests")
    sizes, least = Counter(), {}
    for k, t in rows:
        key = hashlib.sha256((t or "").encode()).digest()
        sizes[key] += 1
        least[key] = min(least.get(key, k), k)
    for fan_in, bucket_rows in ((2, 50), (16, 10_000), (64, 1)):
        got = exact_dedup.merge_runs(digests, 23, fan_in, bucket_rows).collect()
        assert {bytes(r.digest): r.n for r in got} == sizes
        assert {bytes(r.digest): r.best.doc_id for r in got} == least and len(got) == len(sizes)


def test_shards_are_near_equal_in_bytes(spark, sf):
    """No shard is further from its part than the largest document."""
    docs = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet")
    got = sharding.balanced_shards(docs, 16).collect()
    total, largest, held = sum(g["size"] for g in got), max(g["size"] for g in got), Counter()
    for g in got:
        held[g.shard] += g["size"]
    assert sorted(held) == list(range(16))
    assert all(abs(x - total / 16) <= largest for x in held.values())


def test_groups_of_equal_texts_over_shards(odd):
    got = {(r.text_crc32, r["size"]): (r.docs, r.shards) for r in sharding.shard_groups(sharding.balanced_shards(odd, 4)).collect()}
    sizes = Counter((zlib.crc32((r.text or "").encode()), len((r.text or "").encode()) + 1) for r in odd.collect())
    assert {k: n for k, (n, _) in got.items()} == {k: n for k, n in sizes.items() if n > 1}
    assert all(1 <= shards <= docs for docs, shards in got.values())


def test_inclusion_odds_are_unequal(spark):
    """Expected words fill the room, short documents are likelier, and many draws come near their odds."""
    docs = spark.createDataFrame([(k, "a " * (4 << (k % 6)), "s") for k in range(4_000)], "doc_id long, text string, source string").repartition(3)
    got = mixing.mix(mixing.sized_rows(docs)).collect()
    room = got[0].target - sum(r["size"] for r in got)
    assert abs(sum(r.p * r["size"] for r in got) - room) < 1e-6 * room
    by_size = {}
    for r in got:
        by_size.setdefault(r["size"], []).append((r.p, r.copies - 1))
    odds = [by_size[k][0][0] for k in sorted(by_size)]
    assert odds == sorted(odds, reverse=True) and odds[0] > 2 * odds[-1]
    for draws in by_size.values():
        assert abs(sum(x for _, x in draws) / len(draws) - draws[0][0]) < 0.08
    # the order ends when no document that it may still take fits
    assert 0 <= got[0].target - sum(r["size"] * r.copies for r in got) < min(r["size"] for r in got if r.p < 1)
