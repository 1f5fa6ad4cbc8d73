"""SimHash, token files, BPE, language, media, lines: brute force, round trips and held-out accuracy."""

from __future__ import annotations

import hashlib
import os
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from tallygrid.llm import bpe, language, lines, media, queries, simhash, token_files

os.environ["TOKENIZERS_PARALLELISM"] = "false"


@pytest.fixture(scope="module")
def byte_library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary(queries.BYTE_VOCABULARY))


@pytest.fixture(scope="module")
def word_library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary(queries.WORD_VOCABULARY))


def plain_fingerprint(text):
    import xxhash

    low = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode())
    words = re.findall(rb"[^\x20\x09-\x0D]+", low)
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(x, 42) for x in shingles]
    return sum(1 << k for k in range(64) if 2 * sum(h >> k & 1 for h in hashes) > len(hashes))


def brute_components(prints, ids, radius=3):
    up = list(range(len(prints)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(prints):
        for j in range(i):
            if (a ^ prints[j]).bit_count() <= radius:
                up[root(i)] = root(j)
    least = {}
    for k, i in enumerate(ids):
        r = root(k)
        if i is not None:
            least[r] = min(least.get(r, i), i)
    return [least.get(root(k)) for k in range(len(prints))]


def test_simhash_components(odd):
    docs = odd.collect()
    prints = [plain_fingerprint(r.text) for r in docs]
    want = Counter((r.doc_id, f"{p:016x}", c) for r, p, c in zip(docs, prints, brute_components(prints, [r.doc_id for r in docs])))
    got = simhash.component_rows(odd, tile=4)
    assert Counter(map(tuple, got.collect())) == want
    kept = simhash.drop_near_duplicates(odd)
    assert kept.columns == odd.columns


def test_tiles_find_every_link(spark):
    rng = random.Random(3)
    centres = [rng.getrandbits(64) for _ in range(40)]
    prints = {c ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 4))) for c in centres for _ in range(8)} | {0, (1 << 64) - 1, 7}
    prints = sorted(prints)
    signed = np.array(prints, np.uint64).view(np.int64).tolist()
    fps = spark.createDataFrame([(x,) for x in signed], "fp long").repartition(3)
    from tallygrid.llm.components import components

    found = {r.u: r.v for r in components(simhash.near_edges(fps)).collect()}
    groups = Counter()
    want = brute_components(prints, list(range(len(prints))))
    label = {}
    for s, w in zip(signed, want):
        label.setdefault(w, set()).add(found.get(s, s))
        groups[found.get(s, s)] += 1
    assert all(len(x) == 1 for x in label.values()) and len(groups) == len(set(want))
    # pairs of small tiles, compared with themselves and with each other
    sample = np.array(sorted(prints, key=lambda x: simhash._counts(np.array([x], np.uint64)).tolist()), np.uint64)
    a, b = sample[:100], sample[100:]
    links = {(int(x), int(y)) for x, y in zip(*simhash.compare_tiles(a, b))}
    assert all(x != y for x, y in links)


def test_long_components_settle(spark):
    from tallygrid.llm.components import components

    n = 300
    edges = spark.createDataFrame([(k, k + 1) for k in range(n)] + [(1000 + k, 1000) for k in range(1, 50)], "u long, v long").repartition(5)
    got = {r.u: r.v for r in components(edges).collect()}
    assert all(got[k] == 0 for k in range(1, n + 1)) and all(got[1000 + k] == 1000 for k in range(1, 50))
    assert components(edges.limit(0)).count() == 0


def test_token_files_round_trip(odd, byte_library):
    docs = sorted(odd.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    got = token_files.token_rows(odd, queries.vocabulary(queries.BYTE_VOCABULARY)).orderBy("start").collect()
    assert len(got) == len(docs)
    start = 0
    by_id = {}
    for r in docs:
        by_id.setdefault(r.doc_id, []).append(np.array([*byte_library.encode(r.text or "", add_special_tokens=False).ids, 0], "<u4"))
    for g in got:
        options = by_id[g.doc_id]
        at = next(k for k, ids in enumerate(options) if len(ids) == g.n_tokens and zlib.crc32(ids.tobytes()) == g.ids_crc32)
        options.pop(at)
        assert g.start == start
        start += g.n_tokens
    assert [g.doc_id for g in got] == [r.doc_id for r in docs]


def test_one_document_is_read_alone_and_damage_is_seen(tmp_path):
    path = str(tmp_path / "x.ids.zst")
    sink = open(path, "wb")
    writer = token_files.FrameWriter(sink, np.dtype("<u2"))
    parts = [np.arange(k, dtype="<u2") for k in (0, 5, 3000, 1)]
    for k, ids in enumerate(parts):
        writer.add(None if k == 1 else k, ids.tobytes())
    writer.close()
    reader = token_files.FrameReader(path)
    assert all((reader.read(k) == ids).all() for k, ids in enumerate(parts))
    assert reader.doc_ids.tolist() == [0, token_files.NO_ID, 2, 3]
    import zstandard

    whole = zstandard.ZstdDecompressor().decompressobj(read_across_frames=True).decompress(open(path, "rb").read())
    assert whole == b"".join(x.tobytes() for x in parts)  # any reader of the format passes over index and table
    data = bytearray(open(path, "rb").read())
    data[int(reader.starts[2]) + 20] ^= 0xFF
    open(path, "wb").write(data)
    with pytest.raises(Exception):
        token_files.FrameReader(path).read(2)
    assert (token_files.FrameReader(path).read(3) == parts[3]).all()


def test_word_bpe_equals_the_library(odd, word_library):
    docs = odd.collect()
    got = bpe.encode_decode(odd, queries.vocabulary(queries.WORD_VOCABULARY)).collect()

    def want(r):
        ids = word_library.encode(r.text or "", add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        return r.doc_id, len(ids), sha(" ".join(map(str, ids))), sha(word_library.decode(ids, skip_special_tokens=False))

    assert Counter(map(tuple, got)) == Counter(map(want, docs))


def test_backtracking_equals_merging_on_random_words(word_library):
    coder = bpe.word_bpe(queries.vocabulary(queries.WORD_VOCABULARY))
    rng = random.Random(9)
    for _ in range(1500):
        word = "".join(rng.choice("aeinorstlhdé中'.x") for _ in range(rng.randint(1, 40)))
        ids = word_library.encode(word, add_special_tokens=False).ids
        assert coder.encode(word)[0] == " ".join(map(str, ids))


def test_language_held_out(spark, sf):
    docs = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet")
    got = language.languages(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r.lang_pred == r.lang for r in got) / len(got) > 0.97
    mixed = language.learn(docs).predict(" ".join(r.text[:600] for r in docs.where("lang = 'fr'").limit(1).collect() + docs.where("lang = 'de'").limit(1).collect()))
    assert set(x.split(":")[0] for x in mixed[2].split(",")) == {"de", "fr"}


def test_language_of_odd_texts(odd):
    got = language.languages(odd).collect()
    assert len(got) == odd.count()
    assert all(0 <= r.score <= 1 for r in got)
    by_id = {r.doc_id: r for r in got}
    assert by_id[0].lang_pred == by_id[2].lang_pred == by_id[6].lang_pred == "und"
    crc = lambda i: zlib.crc32(str(i).encode()) % 3 == 1
    assert all(r.held_out == (r.doc_id is not None and crc(r.doc_id)) for r in got)


def test_media_round_trip(odd):
    def want(r):
        data = (r.text or "").encode()
        payload = data + bytes(-len(data) % 64 if data else 64)
        return r.doc_id, len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])

    got = media.text_media(odd).collect()
    assert Counter(tuple(g)[:5] for g in got) == Counter(map(want, odd.collect()))
    same = {}
    for g in got:
        same.setdefault((g.payload_sha256, g.n_bytes), set()).add((g.media_sha256, g.feature))
    assert all(len(x) == 1 for x in same.values())


def test_media_columns_by_plain_means(odd):
    """Stored form and features from a decoder of the test's own."""
    import math
    import struct

    seen = {}
    for r in odd.collect():
        data = (r.text or "").encode()
        image = media.gray_image(data)
        assert image[:8] == b"\x89PNG\r\n\x1a\n"
        at, parts = 8, {}
        while at < len(image):
            size, kind = struct.unpack(">I4s", image[at : at + 8])
            parts[kind] = parts.get(kind, b"") + image[at + 8 : at + 8 + size]
            at += size + 12
        width, lines, depth = struct.unpack(">IIB", parts[b"IHDR"][:9])
        raw = zlib.decompress(parts[b"IDAT"])
        payload = b"".join(raw[k * (width + 1) + 1 : (k + 1) * (width + 1)] for k in range(lines))
        assert (width, depth) == (64, 8) and payload == data + bytes(len(payload) - len(data))
        n, mean = len(payload), sum(payload) / len(payload)
        counts = Counter(payload)
        entropy = -sum(c / n * math.log2(c / n) for c in counts.values())
        spread = math.sqrt(max(0.0, sum(c * x * x for x, c in counts.items()) / n - mean * mean))
        steps = sum(abs(a - b) > 32 for a, b in zip(payload, payload[1:]))
        bins = [sum(c for x, c in counts.items() if x // 32 == k) for k in range(8)]
        told = (mean, spread, abs(entropy), steps, bins)
        seen.setdefault((r.doc_id, hashlib.sha256(payload).hexdigest()), (len(image), hashlib.sha256(image).hexdigest(), told))
    for g in media.text_media(odd).collect():
        size, sha, (mean, spread, entropy, steps, bins) = seen[g.doc_id, g.payload_sha256]
        assert (g.media_bytes, g.media_sha256) == (size, sha)
        got = dict(x.split("=") for x in g.feature.split(";"))
        assert abs(float(got["mean"]) - mean) < 1e-3 and abs(float(got["std"]) - spread) < 1e-2 and abs(float(got["entropy"]) - entropy) < 1e-3
        assert int(got["steps"]) == steps and [int(x) for x in got["hist"].split(",")] == bins


def test_archives_and_token_files_are_cut(odd, tmp_path):
    docs = odd.coalesce(1)
    rows = docs.selectExpr("concat(coalesce(doc_id, -1), '_', monotonically_increasing_id()) AS name", "cast(coalesce(text, '') AS binary) AS payload")
    spark = odd.sparkSession
    spark.dataSource.register(media.MediaArchives)
    rows.write.format("media_archives").option("archiveBytes", 2_000).mode("append").save(str(tmp_path / "a"))
    assert len(list((tmp_path / "a").glob("*.zip"))) > 3
    back = spark.read.format("media_archives").load(str(tmp_path / "a"))
    assert Counter(bytes(r.payload) for r in back.collect()) == Counter((r.text or "").encode() for r in odd.collect())
    vocabulary = queries.vocabulary(queries.BYTE_VOCABULARY)
    whole = token_files.token_rows(odd, vocabulary)
    small = token_files.write_token_files(docs, vocabulary, most_docs=7, most_bytes=3_000)
    assert small.count() > odd.count() // 7
    assert Counter(map(tuple, token_files.read_token_files(small).collect())) == Counter(map(tuple, whole.collect()))


def plain_mixture(model, codes, n):
    """Proportions of all languages by expectation-maximisation, in plain numbers."""
    share = [1 / len(model.langs)] * len(model.langs)
    for _ in range(language.ROUNDS):
        new = [0.0] * len(share)
        for c, k in zip(codes, n):
            parts = [s * float(p[c]) for s, p in zip(share, model.p)]
            for i, x in enumerate(parts):
                new[i] += k * x / sum(parts)
        share = [x / sum(n) for x in new]
    return share


def test_language_inference_by_plain_means(spark, sf):
    """The chosen set and its proportions, from loops over trigrams."""
    import math

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = language.learn(docs)
    texts = [r.text for r in docs.orderBy("doc_id").limit(12).collect()]
    texts.append(texts[0][:300] + " " + next(t for t in texts if model.predict(t)[0] != model.predict(texts[0])[0])[:300])
    for text in texts:
        codes, n = (x.tolist() for x in language.trigrams(text))
        if not codes:
            continue
        total, every = sum(n), plain_mixture(model, codes, n)
        fit = lambda some: language.Mixture._fit(model.p[list(some)][:, codes], np.array(n, np.float32), float(total))
        singles = [sum(k * math.log(float(p[c])) for c, k in zip(codes, n)) for p in model.p]
        chosen, best = [singles.index(max(singles))], max(singles)
        for k in sorted((k for k in range(len(every)) if k != chosen[0]), key=lambda k: -every[k]):
            if every[k] * total < 1:
                break
            gain = fit([*chosen, k])[1] - best
            if gain <= language.PENALTY * 0.5 * math.log(total + 1):
                break
            chosen, best = [*chosen, k], best + gain
        told = {x.split(":")[0]: float(x.split(":")[1]) for x in model.predict(text)[2].split(",")}
        assert set(told) == {model.langs[k] for k in chosen}
        one = language.Mixture._fit(model.p[:, codes], np.array(n, np.float32), float(total))[0]
        assert max(abs(a - b) for a, b in zip(one.tolist(), every)) < 1e-3


def test_ranges_cover_members_once_and_members_are_retried(odd, tmp_path, monkeypatch):
    folder = media.store_texts(odd, str(tmp_path / "archives"))
    spark = odd.sparkSession
    small = spark.read.format("media_archives").option("rangeBytes", 700).option("batchBytes", 100).load(folder)
    assert small.count() == odd.count() == small.select("name").distinct().count()
    reader = media.ArchiveReader({"path": folder, "retries": "2", "broken": "row"})
    whole = reader._member
    failed = []

    def flaky(file, member):
        if member.header_offset not in failed:
            failed.append(member.header_offset)
            raise OSError("gone")
        return whole(file, member)

    monkeypatch.setattr(reader, "_member", flaky)
    rows = [x for p in reader.partitions() for b in reader.read(p) for x in b.to_pylist()]
    assert len(rows) == odd.count() and all(r["error"] is None for r in rows)
    monkeypatch.setattr(reader, "_member", lambda *a: (_ for _ in ()).throw(OSError("broken")))
    assert all(r["payload"] is None and r["error"] for p in reader.partitions() for b in reader.read(p) for r in b.to_pylist())


def test_edit_distance():
    def plain(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, old = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (x != y)))
        return row[-1]

    rng = random.Random(4)
    for _ in range(400):
        a, b = ("".join(rng.choice("abc") for _ in range(rng.randint(0, 12))) for _ in range(2))
        assert lines.edit_distance(a, b) == plain(a, b)


def test_empty_tables(empty):
    assert simhash.component_rows(empty).count() == 0
    assert token_files.token_rows(empty, queries.vocabulary(queries.BYTE_VOCABULARY)).count() == 0
    assert bpe.encode_decode(empty, queries.vocabulary(queries.WORD_VOCABULARY)).count() == 0
    assert language.languages(empty).count() == 0
    assert media.text_media(empty).count() == 0
    assert lines.removed_lines(empty).count() == 0
