"""Fuzzy lines: a plain version of the whole definition, recall against edit similarity alone, odd rows, both ways of every plan choice."""

from __future__ import annotations

import random
import re
from collections import Counter

import pytest
import xxhash

from tallygrid.llm import components, lines


def plain_normal(line: str) -> str:
    return " ".join(re.sub(r"[\W_]+", " ", re.sub(r"\d+", "0", line.lower())).split())


def majority(hashes: list[int]) -> int:
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_prints(norm: str) -> tuple[int, set]:
    """The line's fingerprint, and its blocks as (block, fingerprint)."""
    words = norm.split()
    long = [w for w in words if len(w) >= 4]
    words = long if len(long) >= 3 else words
    digests = [xxhash.xxh3_128_digest(w) for w in words]
    votes = [int.from_bytes(d[:8], "big") for d in digests]
    whole = majority(votes)
    if len(words) <= 6:
        keys = {(8, whole)}
        if len(words) > 1:
            keys |= {(8, majority(votes[:k] + votes[k + 1 :])) for k, w in enumerate(words) if len(w) <= 0.3 * len(norm)}
        return whole, keys
    dealt = [[v for v, d in zip(votes, digests) if d[8] % 8 == b] for b in range(8)]
    keys = set()
    for b in range(8):
        if dealt[b]:
            joined, step = list(dealt[b]), 1
            while len(joined) < 4 and step < 8:
                joined += dealt[(b + step) % 8]
                step += 1
            keys.add((b, majority(joined)))
    return whole, keys


def alike(a: str, b: str) -> bool:
    allowed = int(max(len(a), len(b)) * 0.2 + 1e-9)
    if abs(len(a) - len(b)) > allowed:
        return False
    one, other = Counter(a), Counter(b)
    if max(sum((one - other).values()), sum((other - one).values())) > allowed:
        return False
    return lines.edit_distance(a, b) <= allowed  # has a test of its own


class Sets:
    def __init__(self, n):
        self.up = list(range(n))

    def root(self, x):
        while self.up[x] != x:
            x = self.up[x]
        return x

    def join(self, x, y):
        x, y = self.root(x), self.root(y)
        self.up[max(x, y)] = min(x, y)


def plain_groups(distinct: list[str]) -> Sets:
    prints = [plain_prints(x) for x in distinct]
    near = lambda i, j: (prints[i][0] ^ prints[j][0]).bit_count() <= 14
    clusters, groups = Sets(len(distinct)), Sets(len(distinct))
    for i in range(len(distinct)):
        for j in range(i):
            if prints[i][1] & prints[j][1] and near(i, j):
                clusters.join(i, j)
    for i in range(len(distinct)):
        for j in range(i):
            if clusters.root(i) == clusters.root(j) and near(i, j) and alike(distinct[i], distinct[j]):
                groups.join(i, j)
    return groups


def removed(texts: list[str | None]) -> dict[int, list[int]]:
    """Line numbers that go, per text, in the order of the texts."""
    occurrences = [(k, n, plain_normal(x)) for k, t in enumerate(texts) for n, x in enumerate((t or "").split("\n"))]
    distinct = list(dict.fromkeys(x for _, _, x in occurrences if x))
    groups, number = plain_groups(distinct), {x: k for k, x in enumerate(distinct)}
    seen, out = set(), {k: [] for k in range(len(texts))}
    for k, n, x in occurrences:
        if x and groups.root(number[x]) in seen:
            out[k].append(n)
        elif x:
            seen.add(groups.root(number[x]))
    return out


@pytest.fixture(scope="module")
def some_texts():
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(3, 8)))
    base = [" ".join(word() for _ in range(rng.randint(4, 30))) for _ in range(60)]

    def near(x):
        w = x.split()
        for _ in range(rng.randint(1, 3)):
            w[rng.randrange(len(w))] = rng.choice([word(), "x", w[0].upper() + "!!"])
        return " ".join(w)

    texts = ["\n".join(rng.choice([rng.choice(base), near(rng.choice(base)), "", "Short.", word()]) for _ in range(rng.randint(0, 8))) for _ in range(120)]
    return [*texts, None, "", "the the the the " * 300, "7 words " * 4_000]


def test_brute_force(spark, some_texts):
    docs = spark.createDataFrame(list(enumerate(some_texts)), "doc_id long, text string").repartition(3)
    want = removed(some_texts)
    assert sum(map(len, want.values())) > 100
    got = {r.doc_id: list(r.removed) for r in lines.removed_lines(docs).collect()}
    assert got == want
    clean = {r.doc_id: r.text for r in lines.dedup_lines(docs).collect()}
    for k, t in enumerate(some_texts):
        assert clean[k] == (None if t is None else "\n".join(x for n, x in enumerate(t.split("\n")) if n not in want[k]))


def test_plan_choices_change_nothing(spark, some_texts, monkeypatch):
    """No broadcast, no single-partition components, tiles of a few rows."""
    docs = spark.createDataFrame(list(enumerate(some_texts)), "doc_id long, text string").repartition(4)
    monkeypatch.setattr(components, "SMALL", -1)
    monkeypatch.setattr(lines, "SAMPLED", 1)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        rows = lines.materialize(lines.line_rows(docs), "lines")
        repeated = lines.repeated_lines(rows, tile=4, text_tile=3)
        gone = rows.join(repeated, "key").where("tag <> first.tag OR line <> first.line").select("doc_id", "line").collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    got = {k: [] for k in range(len(some_texts))}
    for r in gone:
        got[r.doc_id].append(r.line)
    assert {k: sorted(v) for k, v in got.items()} == removed(some_texts)


def test_recall_against_edit_similarity_alone(spark, sf):
    """Links of 0.8 or more between all distinct lines of the smallest table, whatever their fingerprints."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    distinct = sorted({y for r in docs.collect() for x in (r.text or "").split("\n") if (y := plain_normal(x))}, key=len)
    letters = [Counter(x) for x in distinct]
    links = []
    for i, a in enumerate(distinct):
        for j in range(i + 1, len(distinct)):
            b = distinct[j]
            allowed = int(len(b) * 0.2 + 1e-9)
            if len(b) - len(a) > allowed:
                break
            if sum((letters[j] - letters[i]).values()) <= allowed and alike(a, b):
                links.append((a, b))
    assert len(links) > 10
    one = spark.createDataFrame([(k, x) for k, x in enumerate(distinct)], "doc_id long, text string")
    rows = lines.materialize(lines.line_rows(one), "lines")
    found, groups = lines.line_groups(rows)
    root = {r.u: r.v for r in groups.collect()}
    of = {distinct[r.first.doc_id]: root.get(r.id, r.id) for r in found.select("id", "first").collect()}
    assert sum(of[a] == of[b] for a, b in links) >= 0.9 * len(links)


def test_odd_rows(odd):
    """Null ids and texts, repeated rows, clashing columns: a row each, and of each group one occurrence stays."""
    got = lines.removed_lines(odd).collect()
    docs = odd.collect()
    assert Counter((r.doc_id, r.n_lines) for r in got) == Counter((r.doc_id, len((r.text or "").split("\n"))) for r in docs)
    assert all(r.n_removed == len(r.removed) for r in got)
    distinct = list(dict.fromkeys(y for r in docs for x in (r.text or "").split("\n") if (y := plain_normal(x))))
    groups = plain_groups(distinct)
    occurrences = sum(bool(plain_normal(x)) for r in docs for x in (r.text or "").split("\n"))
    assert occurrences - sum(r.n_removed for r in got) == len({groups.root(k) for k in range(len(distinct))})
    clean = lines.dedup_lines(odd)
    assert clean.columns == odd.columns and clean.count() == odd.count()
