"""The pipeline stage by stage against plain versions, on odd documents and on an empty table."""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import pytest

import corpus_pipeline
from tallygrid.llm import language, mixing, queries
from tallygrid.llm.shared import materialize
from test_near_copies import brute_kept

SPACE = re.compile(r"[\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def stages(spark, odd):
    """Each stage's input and output."""
    out, docs = {}, odd
    for name, stage in corpus_pipeline.STAGES:
        given, docs = docs, materialize(stage(spark, docs, ""), f"test-{name}")
        out[name] = given, docs
    return out


def ids(rows):
    return Counter((r.doc_id, r.text) for r in rows)


def test_columns_stay(stages, odd):
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "exact_dedup", "near_dedup", "mix_sources", "bpe_encode"]
    assert all(stages[n][1].columns == odd.columns for n in names[:-1])


def test_language_stage(stages):
    given, got = stages["language_id"]
    model = language.learn(given)
    want = [r for r in given.collect() if (p := model.predict(r.text))[0] != "und" and p[1] >= 0.35]
    assert ids(got.collect()) == ids(want)
    assert all(re.search(r"[^\W\d_]", r.text) for r in got.collect())


def test_exact_stage(stages):
    given, got = stages["exact_dedup"]
    norm = lambda t: SPACE.sub(" ", t or "")
    least = {}
    for r in given.collect():
        key = (r.doc_id is None, r.doc_id or 0)
        least[norm(r.text)] = min(least.get(norm(r.text), key), key)
    rows = got.collect()
    assert sorted(norm(r.text) for r in rows) == sorted(least)
    assert all(least[norm(r.text)] == (r.doc_id is None, r.doc_id or 0) for r in rows)


def test_near_stage(stages):
    given, got = stages["near_dedup"]
    rows = sorted(given.collect(), key=lambda r: (r.doc_id is None, r.doc_id or 0))
    want = brute_kept([(k, r.text) for k, r in enumerate(rows)])
    assert ids(got.collect()) == ids(rows[k] for k in want)


def test_mix_stage(stages):
    given, got = stages["mix_sources"]
    copies = Counter()
    for r in mixing.mix(mixing.sized_rows(given, given["text"])).collect():
        copies[r.doc_id, r.text] += r.copies
    assert ids(got.collect()) == Counter({k: n for k, n in copies.items() if n})
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))
    rows, taken = given.collect(), Counter()
    for r in got.collect():
        taken[r.source] += size(r)
    targets = {r.source: r.target for r in mixing.mix(mixing.sized_rows(given)).collect()}
    assert sum(targets.values()) == pytest.approx(1.5 * sum(map(size, rows)))
    for source, target in targets.items():  # one document may be most of a source here
        assert abs(taken[source] - target) <= max(size(r) for r in rows if r.source == source)


def test_encode_stage(stages):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(queries.vocabulary(queries.WORD_VOCABULARY))
    given, got = stages["bpe_encode"]

    def want(r):
        found = library.encode(r.text or "", add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        return r.doc_id, len(found), sha(" ".join(map(str, found))), sha(library.decode(found, skip_special_tokens=False))

    assert Counter(map(tuple, got.collect())) == Counter(map(want, given.collect()))


def test_whole_run(spark, odd, stages, tmp_path):
    odd.write.parquet(str(tmp_path / "documents.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path))
    assert Counter(map(tuple, got.collect())) == Counter(map(tuple, stages["bpe_encode"][1].collect()))


def test_empty_table(spark, empty, tmp_path):
    empty.write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
