"""Fuzzy line deduplication: SimHash, pigeonhole blocks, edit similarity, connected groups.

A line is normalised (lower case, each run of digits one 0, words of letters
and digits joined by single spaces); lines without a word are left alone.  Its
words of four letters or more (all words where there are fewer than three
such) are dealt to eight blocks by a hash of the word.  A block's fingerprint
is the 64-bit SimHash of its words, joined by those of the next blocks until
there are three; the line's own fingerprint is that of all its words.  Changing
a word touches the two blocks of the old word and the new one, so a few edits
leave a block as it was: lines that share a block, and whose whole fingerprints
lie within ``RADIUS`` = 14 of 64 bits, are candidates.  Lines of six words or
fewer have in place of blocks the SimHash of all words, and of all but one
(those of at most three tenths of the line).  A key has four words as a rule,
so candidates grow with the number of lines, not with its square.

A key that many lines share is cut into tiles, and each pair of tiles is a unit
of work; how many tiles is read off a sample of one line in ``SAMPLED``, which
moves work between tasks and changes no result.

What is within the radius forms clusters; within a cluster the pairs in the
radius are verified by edit similarity of the normalised lines (0.8 or more),
closest first, and a pair that verified links have already joined need not be
computed.  Clusters of any size go through tiles likewise.  A group is a
component of verified links; its first occurrence by (doc_id, place) is kept.

Defined results: null text counts as empty (one empty line); null doc_ids come
after all others; repeated rows are different rows, so the first keeps its
lines; a line of any length is one line, compared whole; further columns of the
input are not looked at, whatever their names; an empty table gives an empty
result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.chunks import slices
from tallygrid.llm.components import components
from tallygrid.llm.shared import free_name, marked, materialize, only_maybe, with_row_tags

RADIUS, BLOCKS = 14, 8
#: Words a key has at least, words up to which single ones are left out, and the share of a line such a word may have.
KEY_WORDS, SHORT, LEFT_OUT = 4, 6, 0.3
SIMILAR = 0.8
LONG, FEW = 4, 3
TILE, TEXT_TILE = 2_048, 256
#: Kinds that pairs of neighbouring bytes are counted by.
BAG = 128
#: Text bytes whose words are looked up together: the more, the fewer are new.
SLICE = 8 << 20
#: Keys of lines that a task gets on average when they are dealt out.
DEALT = 1 << 18
#: One line in so many tells which keys are shared by more than a tile.
SAMPLED = 64

DIGITS, GAP = re.compile(r"\d+"), re.compile(r"[\W_]+")
LINES = "tag long, doc_id long, line int, key binary, f long, blocks array<long>, norm string"


#: The same for ASCII bytes: letters to lower case, digits to 0, all else but the line end to spaces.
ASCII = bytes(48 if chr(b).isdigit() else ord(chr(b).lower()) if chr(b).isalpha() else 10 if b == 10 else 32 for b in range(128)) + bytes(range(128, 256))
ZEROS = re.compile(b"0+")
#: Bytes of texts in ASCII and the Latin letters up to U+017F, in which only the two signs of U+00D7 and U+00F7 are no letters.
LETTERS = bytes(range(0xC0)) + b"\xc3\xc4\xc5"


def normalise(line: str) -> str:
    return GAP.sub(" ", DIGITS.sub("0", line.lower())).strip()


def normal_lines(text: str) -> list[str]:
    """``normalise`` of each line of a text."""
    plain = text.encode() if text.isascii() else text.lower().encode()
    if plain.translate(None, LETTERS) or b"\xc3\x97" in plain or b"\xc3\xb7" in plain:
        return [normalise(x) for x in text.split("\n")]
    plain = plain.translate(ASCII)
    if b"00" in plain:
        plain = ZEROS.sub(b"0", plain)
    while b"  " in plain:
        plain = plain.replace(b"  ", b" ")
    return plain.replace(b" \n", b"\n").replace(b"\n ", b"\n").strip(b" ").decode().split("\n")


def _prints(votes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """64-bit majorities of ``counts`` words' votes."""
    return np.packbits(2 * votes > counts[:, None], axis=1).view(">u8").ravel().astype(np.uint64)


def _keys(prints: np.ndarray, block: np.ndarray | int) -> np.ndarray:
    """One number of a block and its fingerprint."""
    salt = np.atleast_1d(np.asarray(block, np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    mixed = (prints ^ salt) * np.uint64(0xC2B2AE3D27D4EB4F)
    return mixed ^ (mixed >> np.uint64(29))


def simhashes(norms: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(fingerprint of each non-empty normalised line, line of each key, key): all unsigned 64-bit numbers but the lines."""
    import xxhash

    words = pc.split_pattern(pa.array(norms, pa.string()), " ")
    encoded = words.values.dictionary_encode()
    codes = encoded.indices.to_numpy()
    distinct = encoded.dictionary.cast(pa.binary()).to_numpy(zero_copy_only=False)
    digests = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, distinct)), np.uint8).reshape(-1, 16)
    votes, block = np.unpackbits(digests[:, :8], axis=1), (digests[:, 8] % BLOCKS).astype(np.int64)
    letters = pc.utf8_length(encoded.dictionary).to_numpy().astype(np.int64)
    long = (letters >= LONG)[codes]
    of_line = np.repeat(np.arange(len(norms)), np.diff(words.offsets.to_numpy()))
    few = np.bincount(of_line[long], minlength=len(norms)) < FEW
    kept = np.flatnonzero(long | few[of_line])
    codes, of_line = codes[kept].astype(np.int64), of_line[kept]
    counts = np.bincount(of_line, minlength=len(norms))
    most = LEFT_OUT * np.fromiter(map(len, norms), np.int64, len(norms))
    starts = np.concatenate([[0], np.cumsum(counts)])
    prints, lines, keys = np.zeros(len(norms), np.uint64), [], []
    line = 0
    while line < len(norms):  # some 100,000 words at a time
        upto = max(line + 1, int(np.searchsorted(starts, starts[line] + 100_000, "right")) - 1)
        lo, hi = starts[line], starts[upto]
        n, some = counts[line:upto], codes[lo:hi]
        here = of_line[lo:hi] - line
        place = here * BLOCKS + block[some]
        order = np.argsort(place, kind="stable")
        place = place[order]
        # eight byte counters to an addition; a counter holds 255, so larger blocks are summed in parts
        begins = np.flatnonzero(np.diff(place, prepend=-1))
        ends = np.append(begins[1:], len(place))
        parts = np.concatenate([begins, *(np.arange(b, e, 255)[1:] for b, e in zip(begins[ends - begins > 255], ends[ends - begins > 255]))])
        parts.sort()
        packed = np.add.reduceat(votes[some[order]].view(np.uint64), parts, axis=0).view(np.uint8)
        size = np.bincount(place, minlength=len(n) * BLOCKS)
        sums = np.zeros((len(n) * BLOCKS, 64), np.int32 if n.max() > 30_000 else np.int16)
        if len(parts) > len(begins):
            packed = np.add.reduceat(packed, np.searchsorted(parts, begins), axis=0, dtype=sums.dtype)
        sums[place[begins]] = packed
        whole = sums.reshape(len(n), BLOCKS, 64).sum(axis=1, dtype=sums.dtype)
        prints[line:upto] = _prints(whole, n)
        # blocks of few words go on into the next ones
        own = np.flatnonzero((size > 0) & np.repeat(n > SHORT, BLOCKS))
        votes_of, words_of = sums[own], size[own]
        for step in range(1, BLOCKS):
            lacking = np.flatnonzero(words_of < KEY_WORDS)
            if not len(lacking):
                break
            at = own[lacking]
            following = at - at % BLOCKS + (at + step) % BLOCKS
            votes_of[lacking] += sums[following]
            words_of[lacking] += size[following]
        lines.append(own // BLOCKS + line)
        keys.append(_keys(_prints(votes_of, words_of), own % BLOCKS))
        # short lines: all words, and all but one
        short = np.flatnonzero(n <= SHORT)
        lines.append(short + line)
        keys.append(_keys(prints[short + line], BLOCKS))
        out = np.flatnonzero((n[here] <= SHORT) & (n[here] > 1) & (letters[some] <= most[line:upto][here]))
        lines.append(here[out] + line)
        keys.append(_keys(_prints(whole[here[out]] - votes[some[out]], n[here[out]] - 1), BLOCKS))
        line = upto
    if not lines:
        return prints, np.zeros(0, np.int64), np.zeros(0, np.uint64)
    lines, keys = np.concatenate(lines), np.concatenate(keys)
    order = np.argsort(lines, kind="stable")
    return prints, lines[order], keys[order]


def line_rows(docs: DataFrame, tag: str | None = None) -> DataFrame:
    """One row per line: the document's place and id, line number, key of the normalised line, fingerprint, block keys, normalised line."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for whole in batches:
            for batch in slices(whole, 2, SLICE):
                lines = [normal_lines(x.as_py() or "") for x in batch.column(2)]
                sizes = np.fromiter(map(len, lines), np.int64, len(lines))
                norms = [x for part in lines for x in part]
                some = np.flatnonzero(np.fromiter(map(bool, norms), bool, len(norms)))
                prints, owned = np.zeros(len(norms), np.uint64), np.zeros(len(norms), np.int64)
                keys = np.zeros(0, np.uint64)
                if len(some):
                    prints[some], of_key, keys = simhashes([norms[k] for k in some])
                    owned[some] = np.bincount(of_key, minlength=len(some))
                ends = pa.array(np.concatenate([[0], np.cumsum(owned)]).astype(np.int32))
                of_doc = pa.array(np.repeat(np.arange(len(lines)), sizes))
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(1).take(of_doc),
                        batch.column(0).cast(pa.int64()).take(of_doc),
                        pa.array(np.concatenate([np.arange(n, dtype=np.int32) for n in sizes])),
                        pa.array([xxhash.xxh3_128_digest(x) if x else None for x in norms], pa.binary()),
                        pa.array(prints.view(np.int64)),
                        pa.ListArray.from_arrays(ends, pa.array(keys.view(np.int64))),
                        pa.array([x or None for x in norms], pa.string()),
                    ],
                    names=["tag", "doc_id", "line", "key", "f", "blocks", "norm"],
                )

    place = F.col(tag) if tag else F.monotonically_increasing_id()
    return docs.select("doc_id", place.alias("tag"), "text").mapInArrow(run, LINES)


def distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b)


class Groups:
    """Union-find over a few rows."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = i = up[up[i]]
        return i

    def join(self, i: int, j: int) -> None:
        i, j = self.root(i), self.root(j)
        self.up[max(i, j)] = min(i, j)

    def roots(self) -> np.ndarray:
        """The root of every row."""
        up = np.array(self.up, np.int64)
        while (up[up] != up).any():
            up = up[up]
        return up


def _runs(batches: Iterator[pa.RecordBatch], columns: int) -> Iterator[pa.RecordBatch]:
    """Batches cut between groups: rows with equal first ``columns`` columns stay together."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([*held, batch]).combine_chunks().to_batches()[0]
        keys = np.stack([table.column(k).to_numpy() for k in range(columns)], axis=1)
        cut = int(np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]).any(axis=1)]))[-1])
        if cut:
            yield table.slice(0, cut)
        held = [table.slice(cut)]
    yield from held


def near_in_groups(group: np.ndarray, prints: np.ndarray, other: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(i, j, distance) of rows of one group within the radius; ``other`` true where a pair needs one row of each tile.

    Rows are in group order.  All groups go through together, by offset.
    """
    n = len(group)
    ends = np.searchsorted(group, group, "right")
    tile = other
    left, step, found = np.arange(n), 1, []
    while True:
        left = left[left + step < ends[left]]
        if not len(left):
            break
        right = left + step
        d = distance(prints[left], prints[right])
        near = (d <= radius) & ((tile[left] < 0) | (tile[left] != tile[right]))
        if near.any():
            found.append((left[near], right[near], d[near]))
        step += 1
    if not found:
        empty = np.zeros(0, np.int64)
        return empty, empty, empty
    return tuple(np.concatenate(x) for x in zip(*found))


def _tiled(rows: DataFrame, key: str, sizes: DataFrame, tile: int) -> DataFrame:
    """``rows`` once for each pair of tiles of its group: columns lo, hi and side (-1: all pairs, else the row's tile)."""
    tiles = F.coalesce(F.col("tiles"), F.lit(1))
    own = F.pmod(F.xxhash64("id"), tiles).cast("int")
    spread = (
        rows.join(sizes, key, "left")
        .withColumn("own", own)
        .withColumn("with", F.explode(F.sequence(F.lit(0), (tiles - 1).cast("int"))))
        .withColumns({"lo": F.least("own", "with"), "hi": F.greatest("own", "with")})
    )
    return spread.withColumn("side", F.when(F.col("lo") == F.col("hi"), F.lit(-1)).otherwise(F.col("own"))).drop("tiles", "own", "with")


def clusters(lines: DataFrame, tile: int = TILE) -> DataFrame:
    """(u, v): lines (column id) that share a block with another one within the radius, by cluster; ``lines`` is a written table."""
    blocked = lines.select("id", "f", F.explode("blocks").alias("block"))
    seen = blocked.where(F.pmod(F.xxhash64("id"), F.lit(SAMPLED)) == 0)
    # far fewer rows than lines: only keys of which a sample of one in SAMPLED shows several
    sizes = materialize(
        seen.groupBy("block").agg(F.count("*").alias("n")).where(F.col("n") * SAMPLED * 2 > tile)
        .select("block", F.ceil(F.col("n") * SAMPLED / tile).cast("int").alias("tiles")),
        "line-tiles",
    )
    tiled = _tiled(blocked, "block", sizes, tile)
    # the id with a bit for the side
    pair = F.shiftleft(F.col("lo").cast("long"), 20).bitwiseOR(F.col("hi").cast("long"))
    dealt = tiled.select("block", pair.alias("tiles"), (F.col("id") * 2 + (F.col("side") == F.col("hi")).cast("long")).alias("id2"), "f")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [x for x in batches if x.num_rows]
        if not held:
            return
        block, pair, ids, f = (x.to_numpy() for x in pa.Table.from_batches(held).columns)
        del held
        order = np.lexsort((pair, block)) if pair.any() else np.argsort(block)
        block, pair = block[order], pair[order]
        first = np.concatenate([[True], (block[1:] != block[:-1]) | (pair[1:] != pair[:-1])])
        some = np.flatnonzero(~(first & np.append(first[1:], True)))  # most keys have one row
        group, pair, ids, f = np.cumsum(first)[some], pair[some], ids[order[some]], f[order[some]]
        side, ids = np.where(pair >> 20 == pair & 0xFFFFF, -1, ids & 1), ids >> 1
        i, j, _ = near_in_groups(group, f.view(np.uint64), side, RADIUS)
        groups = Groups(len(ids))
        for a, b in zip(i.tolist(), j.tolist()):
            groups.join(a, b)
        touched = np.unique(np.concatenate([i, j]))
        roots = np.array([groups.root(k) for k in touched.tolist()], np.int64)
        moved = touched != roots
        yield pa.RecordBatch.from_arrays([pa.array(ids[touched[moved]]), pa.array(ids[roots[moved]])], names=["u", "v"])

    # so many tasks that each holds its rows at once, as four numbers, and sorts them there
    tasks = lines.count() * BLOCKS // DEALT + 1
    return components(dealt.repartition(tasks, "block", "tiles").mapInArrow(run, "u long, v long"))


def edit_distance(a: str, b: str, most: int = 1 << 62) -> int:
    """Levenshtein distance, a column of the table as the bits of one number; above ``most``, some number between the two."""
    lead = 0
    for x, y in zip(a, b):
        if x != y:
            break
        lead += 1
    a, b = a[lead:], b[lead:]
    tail = 0
    for x, y in zip(reversed(a), reversed(b)):
        if x != y:
            break
        tail += 1
    a, b = a[: len(a) - tail], b[: len(b) - tail]
    if not a or not b:
        return len(a) + len(b)
    places: dict[str, int] = {}
    for k, x in enumerate(a):
        places[x] = places.get(x, 0) | 1 << k
    full, top = (1 << len(a)) - 1, 1 << (len(a) - 1)
    # the last row's value less the letters of b to come: it only grows
    up, down, score = full, 0, len(a) - len(b)
    for y in b:
        same = places.get(y, 0)
        flat = same | down
        across = (((same & up) + up) ^ up) | same
        rise, fall = down | (full & ~(across | up)), up & across
        if not fall & top:
            score += 2 if rise & top else 1
            if score > most:
                break
        rise, fall = (rise << 1 | 1) & full, fall << 1 & full
        up, down = fall | (full & ~(flat | rise)), rise & flat
    return score


def within_by_words(a: list[str], b: list[str], allowed: int) -> bool:
    """Whether replacing, dropping and adding whole words, found by looking a few words ahead, costs at most ``allowed`` letters.

    The true distance is no more than that, so most similar pairs need no other proof.
    """
    i, j, cost = 0, 0, 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            i, j = i + 1, j + 1
            continue
        for t in (1, 2, 3):
            if a[i + t : i + t + 1] == [b[j]]:
                cost += sum(map(len, a[i : i + t])) + t
                i += t
                break
            if b[j + t : j + t + 1] == [a[i]]:
                cost += sum(map(len, b[j : j + t])) + t
                j += t
                break
        else:
            cost += max(len(a[i]), len(b[j]))
            i, j = i + 1, j + 1
        if cost > allowed:
            return False
    rest = a[i:] or b[j:]
    return cost + sum(map(len, rest)) + len(rest) <= allowed


def similar(a: str, b: str, least: float = SIMILAR) -> bool:
    longest = max(len(a), len(b))
    allowed = int(longest * (1 - least) + 1e-9)
    if abs(len(a) - len(b)) > allowed:
        return False
    return within_by_words(a.split(" "), b.split(" "), allowed) or edit_distance(a, b, allowed) <= allowed


def maybe_similar(norms: list[str], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Whether pairs of lines pass two tests that similar ones pass: of length, and of pairs of neighbouring bytes.

    An edit of one letter takes out, and puts in, at most as many pairs as the
    letter has bytes, four at most, and one more.
    """
    bags = np.zeros((len(norms), BAG), np.int16)
    wide = np.zeros(len(norms), np.int64)
    for k, x in enumerate(norms):
        raw = np.frombuffer(x.encode(), np.uint8).astype(np.int64)
        wide[k] = len(raw) - len(x)
        if len(raw) < 30_000:
            bags[k] = np.bincount((raw[1:] * 31 + raw[:-1]) % BAG, minlength=BAG)
        else:
            wide[k] = -1  # too long for the counters: not tested
    size = np.fromiter(map(len, norms), np.int64, len(norms))
    allowed = (np.maximum(size[i], size[j]) * (1 - SIMILAR) + 1e-9).astype(np.int64)
    out = np.abs(size[i] - size[j]) <= allowed
    some = np.flatnonzero(out & (wide[i] >= 0) & (wide[j] >= 0))
    for k in range(0, len(some), 1 << 14):
        part = some[k : k + (1 << 14)]
        gone = bags[i[part]] - bags[j[part]]
        most = np.maximum(np.maximum(gone, 0).sum(axis=1), np.maximum(-gone, 0).sum(axis=1))
        plain = (wide[i[part]] == 0) & (wide[j[part]] == 0)
        out[part] = most <= np.where(plain, 2, 5) * allowed[part]
    return out


def verified(members: DataFrame, tile: int = TEXT_TILE) -> DataFrame:
    """Components (u, v) of verified links; ``members``: root (the cluster), id, f, norm."""
    sizes = members.groupBy("root").agg(F.ceil(F.count("*") / tile).cast("int").alias("tiles")).where("tiles > 1")
    dealt = _tiled(members, "root", sizes, tile).select("root", "lo", "hi", "side", "id", "f", "norm")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _runs(batches, 3):
            root, lo, hi, side, ids, f = (x.to_numpy() for x in part.columns[:6])
            norm = part.column(6).to_pylist()
            keys = np.stack([root, lo, hi], axis=1)
            group = np.cumsum(np.concatenate([[0], (keys[1:] != keys[:-1]).any(axis=1)]))
            i, j, d = near_in_groups(group, f.view(np.uint64), side, RADIUS)
            able = maybe_similar(norm, i, j)
            i, j, d = i[able], j[able], d[able]
            groups = Groups(len(ids))
            order = np.argsort(d, kind="stable")
            i, j = i[order], j[order]
            while len(i):  # the closest first; pairs that are joined by then go without being looked at
                now = max(256, len(i) // 32)
                for a, b in zip(i[:now].tolist(), j[:now].tolist()):
                    if groups.root(a) != groups.root(b) and similar(norm[a], norm[b]):
                        groups.join(a, b)
                roots = groups.roots()
                left = np.flatnonzero(roots[i[now:]] != roots[j[now:]]) + now
                i, j = i[left], j[left]
            roots = groups.roots()
            apart = roots != np.arange(len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(ids[apart]), pa.array(ids[roots[apart]])], names=["u", "v"])

    keys = ("root", "lo", "hi")
    return components(dealt.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "u long, v long"))


def labelled(found: DataFrame, node: str, label: str) -> DataFrame:
    """All nodes of components with the least node of theirs."""
    heads = found.select(F.col("v").alias(node), F.col("v").alias(label)).distinct()
    return found.select(F.col("u").alias(node), F.col("v").alias(label)).unionByName(heads)


def line_groups(rows: DataFrame, tile: int = TILE, text_tile: int = TEXT_TILE) -> tuple[DataFrame, DataFrame]:
    """(distinct lines with first occurrence and number, components of ids by verified links); ``rows`` of ``line_rows``, written.

    Joins by key shuffle what a filter of fixed size lets through; Spark broadcasts a side only below its own bound.
    """
    place = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "tag", "line")
    distinct = rows.where("key IS NOT NULL").groupBy("key").agg(
        F.min(place).alias("first"), F.count("*").alias("n"), F.first("f").alias("f"), F.first("blocks").alias("blocks")
    )
    distinct = materialize(distinct.withColumn("id", F.monotonically_increasing_id()), "lines-distinct")
    members = materialize(labelled(clusters(distinct.select("id", "f", "blocks"), tile), "id", "root"), "line-members")
    members = materialize(only_maybe(distinct.select("id", "key"), members, "id").join(members, "id").select("key", "id", "root"), "line-members")
    # the texts of members only
    texts = only_maybe(rows.where("key IS NOT NULL").select("key", "f", "norm"), members, "key").join(members, "key")
    texts = texts.groupBy("id", "root", "f").agg(F.first("norm").alias("norm"))
    return distinct, verified(materialize(texts, "line-texts"), text_tile)


def repeated_lines(rows: DataFrame, tile: int = TILE, text_tile: int = TEXT_TILE) -> DataFrame:
    """(key, first): lines that occur more than once or have a verified relative, and the occurrence that is kept."""
    distinct, links = line_groups(rows, tile, text_tile)
    distinct = distinct.select("id", "key", "first", "n")
    label = materialize(labelled(links, "id", "label"), "line-labels")
    heads = materialize(only_maybe(distinct, label, "id").join(label, "id").groupBy("label").agg(F.min("first").alias("head")), "line-heads")
    headed = materialize(label.join(heads, "label").select("id", "head"), "line-heads")
    some = marked(distinct, headed, "id").where("n > 1 OR _maybe").drop("_maybe")  # most lines are neither, and are not shuffled
    joined = some.join(headed, "id", "left").where("n > 1 OR head IS NOT NULL")
    return materialize(joined.select("key", F.coalesce("head", "first").alias("first")), "lines-repeated")


def removed_lines(docs: DataFrame, tag: str | None = None) -> DataFrame:
    """Per row of ``docs``: doc_id, tag, n_lines, n_removed, removed (line numbers from 0)."""
    rows = materialize(line_rows(docs, tag), "lines")
    repeated = repeated_lines(rows)
    again = (
        only_maybe(rows.where("key IS NOT NULL").select("tag", "line", "key"), repeated, "key").join(repeated, "key")
        .where("tag <> first.tag OR line <> first.line")
        .groupBy("tag").agg(F.array_sort(F.collect_list("line")).alias("removed"))
    )
    per_doc = rows.groupBy("tag", "doc_id").agg(F.count("*").alias("n_lines"))
    none = F.array().cast("array<int>")
    return per_doc.join(again, "tag", "left").select(
        "doc_id", "tag", "n_lines", F.coalesce(F.size("removed"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce("removed", none).alias("removed")
    )


def dedup_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with the lines of each group but its first taken out of the texts."""
    tagged, tag = with_row_tags(docs)
    out = free_name(tagged, "removed_lines")
    gone = removed_lines(tagged, tag).where("n_removed > 0").select(F.col("tag").alias(tag), F.col("removed").alias(out))
    kept = F.filter(F.split("text", "\n", -1), lambda x, i: ~F.array_contains(out, i))
    cut = F.when(F.col(out).isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    return tagged.join(gone, tag, "left").select(*(cut.alias("text") if c == "text" else F.col(c) for c in docs.columns))
