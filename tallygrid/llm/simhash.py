"""SimHash near-duplicates by tiled exact comparison.

Distinct fingerprints are range-partitioned by population count (of the whole,
then of each 16-bit quarter) and cut into tiles.  Two fingerprints within the
radius differ by at most the radius in the sum of the quarters' count
differences, so a pair of tiles whose count ranges lie further apart is never
formed, and inside a pair of tiles runs of equal counts are skipped likewise;
what remains is compared exactly, by exclusive-or and bit count in numpy.  A
pair of tiles gives a spanning star per local group, never the group's pairs;
the stars of all pairs are joined into components.

The work is exact and so grows with the square of the distinct fingerprints,
times the share of tile pairs within reach (about one in twenty for evenly
spread fingerprints); copies of a text, however many, are one fingerprint.

Defined results: null text counts as empty; no word gives fingerprint zero,
linked like any other; one or two words are one shingle; component_id is the
least non-null doc_id reachable (null if none); repeated rows share a fate; a
text of any length is hashed whole; columns beside doc_id and text are not
looked at; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.chunks import give_back
from tallygrid.llm.components import components
from tallygrid.llm.shared import materialize, with_row_tags, without_keys

SEED = 42
RADIUS = 3
SHINGLE = 3
#: Fingerprints of a tile: a thirty-second part of all, within these bounds.
LEAST_TILE, TILE = 1_024, 32_768
#: The quarters' masks, as signed 64-bit numbers.
QUARTERS = tuple(np.array([0xFFFF << (16 * k)], np.uint64).view(np.int64)[0].item() for k in range(4))
#: Comparisons held in memory at once.
BLOCK = 1 << 20


def fingerprint(text: str, width: int = SHINGLE) -> int:
    """The unsigned 64-bit SimHash of a text's word shingles."""
    from xxhash import xxh64_intdigest

    words = text.encode().lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) > width:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
        starts = np.concatenate([[0], ends[:-1] + 1])
        shingles = [joined[a:b] for a, b in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())]
    else:
        shingles = [joined]
    hashes = np.fromiter(map(xxh64_intdigest, shingles, repeat(SEED)), np.uint64, len(shingles))
    return majority(hashes[:, None])[0].item()


def majority(hashes: np.ndarray) -> np.ndarray:
    """SimHashes of the columns of 64-bit hashes: a bit is 1 if set in over half of them."""
    votes = np.zeros(64 * hashes.shape[1], np.int64)
    for k in range(0, len(hashes), 255):  # byte counters hold 255
        part = hashes[k : k + 255].astype(">u8").view(np.uint8)
        votes += np.add.reduce(np.unpackbits(part, axis=1), axis=0, dtype=np.uint8)
    return np.packbits(2 * votes > len(hashes)).view(">u8").astype(np.uint64)


def fingerprint_rows(docs: DataFrame, tag: str | None = None) -> DataFrame:
    """doc_id, tag (place in the input) and signed fingerprint per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = np.fromiter((fingerprint(x.as_py() or "") for x in batch.column(2)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), batch.column(1), pa.array(prints.view(np.int64))], names=["doc_id", "tag", "fp"]
            )

    place = F.col(tag) if tag else F.monotonically_increasing_id()
    rows = docs.select("doc_id", place.alias("tag"), "text")
    return rows.mapInArrow(run, "doc_id long, tag long, fp long")


def _counts(fps: np.ndarray) -> np.ndarray:
    """Population counts of the four quarters."""
    return np.stack([np.bitwise_count((fps >> np.uint64(16 * k)) & np.uint64(0xFFFF)) for k in range(4)], axis=1).astype(np.int16)


def tile_size(count: int, most: int = TILE, parts: int = 32) -> int:
    return min(most, max(LEAST_TILE, -(-count // parts)))


def cut_tiles(fps: DataFrame, most: int = TILE) -> DataFrame:
    """(tile, lo, hi, lows, highs, fps): sorted tiles with the ranges of their population counts."""

    count = fps.count()
    tile = tile_size(count, most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        first, held = TaskContext.get().partitionId() << 32, []

        def tiles(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, first
            have = np.concatenate(held) if held else np.zeros(0, np.int64)
            while len(have) >= tile or last and len(have):
                now, have = have[:tile].view(np.uint64), have[tile:]
                total, counts = np.bitwise_count(now), _counts(now)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([first]),
                        pa.array([int(total.min())], pa.int32()),
                        pa.array([int(total.max())], pa.int32()),
                        pa.array([counts.min(0).tolist()], pa.list_(pa.int32())),
                        pa.array([counts.max(0).tolist()], pa.list_(pa.int32())),
                        pa.array([now.tobytes()], pa.binary()),
                    ],
                    names=["tile", "lo", "hi", "lows", "highs", "fps"],
                )
                first += 1
            held = [have]

        for batch in batches:
            held.append(batch.column(0).to_numpy())
            yield from tiles(False)
        yield from tiles(True)

    order = [F.bit_count("fp"), *(F.bit_count(F.col("fp").bitwiseAND(F.lit(m))) for m in QUARTERS)]
    keyed = fps.select("fp", *(x.alias(f"k{i}") for i, x in enumerate(order)))
    keys = ["k0", "k1", "k2", "k3", "k4", "fp"]
    parts = max(1, -(-count // tile))
    # neighbouring ranges in one task where there are more ranges than tiles
    ranged = keyed.repartitionByRange(parts, *keys).sortWithinPartitions(*keys).select("fp").coalesce(parts)
    return ranged.mapInArrow(run, "tile long, lo int, hi int, lows array<int>, highs array<int>, fps binary")


def tile_pairs(tiles: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b), a <= b, of tiles whose population counts come within the radius."""
    near = tiles.select(
        F.col("tile").alias("a"), F.col("lo").alias("a_lo"), F.col("lows").alias("a_lows"), F.col("highs").alias("a_highs"),
        F.explode(F.sequence(F.col("lo") - radius, F.col("hi") + radius)).alias("count"),
    )
    own = tiles.select(
        F.col("tile").alias("b"), F.col("lo").alias("b_lo"), F.col("lows").alias("b_lows"), F.col("highs").alias("b_highs"),
        F.explode(F.sequence("lo", "hi")).alias("count"),
    )
    gap = sum(
        F.greatest(F.lit(0), F.col("a_lows")[k] - F.col("b_highs")[k], F.col("b_lows")[k] - F.col("a_highs")[k]) for k in range(4)
    )
    # each pair once: at the least count that both have
    return (
        near.join(own, "count")
        .where((F.col("a") <= F.col("b")) & (F.col("count") == F.greatest(F.col("a_lo") - radius, F.col("b_lo"))) & (gap <= radius))
        .select("a", "b")
    )


class Groups:
    """Union-find over a pair of tiles; ``label`` always holds roots."""

    def __init__(self, n: int) -> None:
        self.label = np.arange(n)

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        a, b = self.label[i], self.label[j]
        apart = a != b
        while apart.any():
            a, b = a[apart], b[apart]
            np.minimum.at(self.label, np.maximum(a, b), np.minimum(a, b))
            while (up := self.label[self.label]) is not None and (up != self.label).any():
                self.label = up
            a, b = self.label[a], self.label[b]
            apart = a != b


def compare_tiles(a: np.ndarray, b: np.ndarray | None, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Spanning stars (member, root) of the groups in two tiles; ``b`` None: a tile with itself."""
    right = a if b is None else b
    shift = 0 if b is None else len(a)
    groups = Groups(len(a) + (0 if b is None else len(b)))
    a_counts, b_counts = _counts(a), _counts(right)
    cut = lambda c: np.concatenate([[0], np.flatnonzero((c[1:] != c[:-1]).any(axis=1)) + 1, [len(c)]])
    a_cuts, b_cuts = cut(a_counts), cut(b_counts)
    b_runs = b_counts[b_cuts[:-1]]
    for n, (lo, hi) in enumerate(zip(a_cuts[:-1], a_cuts[1:])):
        from_run = n if b is None else 0  # with itself each pair of runs is looked at once
        close = np.flatnonzero(np.abs(b_runs[from_run:] - a_counts[lo]).sum(axis=1) <= radius) + from_run
        if not len(close):
            continue
        others = np.concatenate([np.arange(b_cuts[k], b_cuts[k + 1]) for k in close])
        values = right[others]
        step = max(1, BLOCK // len(others))
        for k in range(lo, hi, step):
            i, j = np.nonzero(np.bitwise_count(a[k : min(hi, k + step), None] ^ values[None, :]) <= radius)
            groups.link(i + k, others[j] + shift)
    member = np.flatnonzero(groups.label != np.arange(len(groups.label)))
    nodes = a if b is None else np.concatenate([a, b])
    return nodes[member], nodes[groups.label[member]]


def near_edges(fps: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """Edges (u, v) of signed fingerprints whose components are those of all links within the radius."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in zip(batch.column(0), batch.column(1)):
                one = np.frombuffer(a.as_py(), np.uint64)
                other = np.frombuffer(b.as_py(), np.uint64) if b.is_valid else None
                u, v = compare_tiles(one, other, radius)
                yield pa.RecordBatch.from_arrays([pa.array(u.view(np.int64)), pa.array(v.view(np.int64))], names=["u", "v"])

    tiles = materialize(cut_tiles(fps, tile), "tiles")
    pairs = materialize(tile_pairs(tiles, radius), "tile-pairs")
    left = tiles.select(F.col("tile").alias("a"), F.col("fps").alias("left"))
    right = tiles.select(F.col("tile").alias("b"), F.col("fps").alias("right"))
    work = pairs.join(left, "a").join(right, "b").select("left", F.when(F.col("a") != F.col("b"), F.col("right")).alias("right"))
    # rows are few bytes and much work: dealt by comparisons, not by size, and a pair of full tiles to a task
    n = pairs.count()
    size = tile_size(fps.count(), tile)
    tasks = max(1, min(n, max(32, n * size * size // (TILE * TILE // 4))))
    return work.repartition(tasks).mapInArrow(run, "u long, v long")


def near_duplicates(docs: DataFrame, radius: int = RADIUS, tile: int = TILE, tag: str | None = None) -> DataFrame:
    """doc_id, tag, fp, best (the row of the component that stays) per row of ``docs``."""
    rows = materialize(fingerprint_rows(docs, tag), "fingerprints")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "tag")).alias("best")
    fps = materialize(rows.groupBy("fp").agg(best), "distinct-fingerprints")
    found = components(near_edges(fps, radius, tile))
    rooted = fps.join(found.withColumnRenamed("u", "fp"), "fp", "left").select("fp", "best", F.coalesce("v", "fp").alias("root"))
    # only fingerprints of components of two or more change their row
    moved = rooted.join(found.select(F.col("v").alias("root")).distinct(), "root", "left_semi")
    least = moved.groupBy("root").agg(F.min("best").alias("root_best"))
    lead = rooted.join(least, "root", "left").select("fp", F.coalesce("root_best", "best").alias("best"))
    return rows.join(lead, "fp")


def component_rows(docs: DataFrame, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """doc_id, fingerprint, component_id per document."""
    return near_duplicates(docs, radius, tile).select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("best.doc_id").alias("component_id")
    )


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """One document of each component, with all columns of ``docs``."""
    tagged, tag = with_row_tags(docs)
    gone = materialize(near_duplicates(tagged, tag=tag).where("tag <> best.tag").select(F.col("tag").alias(tag)), "near-gone")
    return without_keys(tagged, gone, tag).select(*docs.columns)


#: Wide fingerprints: 64-bit words, and how many bits of the first and of all may differ.
WORDS, FIRST_RADIUS, WIDE_RADIUS = 4, 22, 72
#: Wide fingerprints of a tile: a sixteenth part of all, and so many (2.9 MB) at most; comparisons held in memory at once.
WIDE_PARTS, WIDE_TILE, WIDE_BLOCK = 16, 1 << 16, 1 << 17


def wide_fingerprint(hashes: np.ndarray) -> np.ndarray:
    """Four SimHashes of distinct shingles' hashes: of the hashes themselves, and of three mixings of them."""
    mixed = hashes[:, None] + np.arange(WORDS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    mixed[:, 1:] ^= mixed[:, 1:] >> np.uint64(30)
    mixed[:, 1:] *= np.uint64(0xBF58476D1CE4E5B9)
    mixed[:, 1:] ^= mixed[:, 1:] >> np.uint64(27)
    mixed[:, 1:] *= np.uint64(0x94D049BB133111EB)
    mixed[:, 1:] ^= mixed[:, 1:] >> np.uint64(31)
    return majority(mixed)


def wide_links(a: np.ndarray, a_sizes: np.ndarray, b: np.ndarray | None, b_sizes: np.ndarray | None, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Spanning stars (member, root: places in a, then b) of wide fingerprints within the radii whose sizes, in rising order, have a ratio of ``least`` or more."""
    shift = 0 if b is None else len(a)
    right, sizes = (a, a_sizes) if b is None else (b, b_sizes)
    groups = Groups(len(a) + (0 if b is None else len(b)))
    from_first = np.searchsorted(sizes, least * a_sizes - 1e-9, "left")
    to_last = np.searchsorted(sizes, a_sizes / least + 1e-9, "right")
    first, others = np.ascontiguousarray(a[:, 0]), np.ascontiguousarray(right[:, 0])
    k = 0
    while k < len(a):
        begin = max(from_first[k], k) if b is None else from_first[k]
        # rows as many as fit with the reach of the last one: the first may reach next to none of those that it reaches
        most = min(len(a) - k, max(1, int(WIDE_BLOCK // max(1, to_last[k] - begin))))
        upto = k + max(1, bisect_right(range(1, most + 1), WIDE_BLOCK, key=lambda m: m * (to_last[k + m - 1] - begin)))  # noqa: B023
        end = to_last[upto - 1]
        if end > begin:
            near = np.flatnonzero(np.bitwise_count(first[k:upto, None] ^ others[None, begin:end]) <= FIRST_RADIUS)
            i, j = np.divmod(near, end - begin)
            i, j = i + k, j + begin
            fits = np.minimum(a_sizes[i], sizes[j]) >= least * np.maximum(a_sizes[i], sizes[j]) - 1e-9
            if b is None:
                fits &= i < j
            i, j = i[fits], j[fits]
            close = np.bitwise_count(a[i] ^ right[j]).sum(axis=1) <= WIDE_RADIUS
            groups.link(i[close], j[close] + shift)
        k = upto
    member = np.flatnonzero(groups.label != np.arange(len(groups.label)))
    return member, groups.label[member]


def size_tiles(prints: DataFrame, most: int = WIDE_TILE) -> DataFrame:
    """(tile, lo, hi, ids, sizes, prints): tiles of a written table id, size, print, in order of size."""
    count = prints.count()
    tile = tile_size(count, most, WIDE_PARTS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        at, held = TaskContext.get().partitionId() << 32, pa.table({"id": pa.array([], pa.int64()), "size": pa.array([], pa.int32()), "print": pa.array([], pa.binary())})

        def made(now: pa.Table) -> pa.RecordBatch:
            ids, sizes = now["id"].to_numpy(), now["size"].to_numpy()
            row = {
                "tile": pa.array([at]), "lo": pa.array([sizes[0].item()], pa.int32()), "hi": pa.array([sizes[-1].item()], pa.int32()),
                "ids": pa.array([ids.tobytes()], pa.binary()), "sizes": pa.array([sizes.tobytes()], pa.binary()),
                "prints": pa.array([b"".join(now["print"].to_pylist())], pa.binary()),
            }
            return pa.RecordBatch.from_arrays(list(row.values()), names=list(row))

        for batch in batches:
            held = pa.concat_tables([held, pa.Table.from_arrays(list(batch.columns), names=["id", "size", "print"])])
            while held.num_rows >= tile:
                yield made(held.slice(0, tile))
                held, at = held.slice(tile), at + 1
        if held.num_rows:
            yield made(held)

    parts = max(1, -(-count // tile))
    ranged = prints.select("id", "size", "print").repartitionByRange(parts, "size", "id").sortWithinPartitions("size", "id").coalesce(parts)
    return ranged.mapInArrow(run, "tile long, lo int, hi int, ids binary, sizes binary, prints binary")


def wide_edges(prints: DataFrame, least: float, tile: int = WIDE_TILE) -> DataFrame:
    """Edges (u, v) of ids whose components are those of all links of wide fingerprints; ``prints``: a written table id, size, print.

    Exact as ``near_edges`` is: every pair of tiles whose sizes come within the ratio is compared.
    A pair of tiles is a partition of its own, so a task holds two tiles at a time, on either side of the pipe.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: dict[int, tuple[np.ndarray, ...]] = {}
        for batch in batches:
            for row in range(batch.num_rows):
                pair, alone = batch.column(0)[row].as_py(), batch.column(1)[row].as_py()
                raw = [batch.column(k)[row].as_buffer() for k in (2, 3, 4)]
                ids, sizes, words = np.frombuffer(raw[0], np.int64), np.frombuffer(raw[1], np.int32).astype(np.int64), np.frombuffer(raw[2], np.uint64).reshape(-1, WORDS)
                if alone:
                    u, v = wide_links(words, sizes, None, None, least)
                elif pair in waiting:
                    first, first_sizes, first_words = waiting.pop(pair)
                    u, v = wide_links(first_words, first_sizes, words, sizes, least)
                    ids = np.concatenate([first, ids])
                else:
                    waiting[pair] = ids, sizes, words
                    continue
                yield pa.RecordBatch.from_arrays([pa.array(ids[u]), pa.array(ids[v])], names=["u", "v"])
        del waiting
        give_back()

    tiles = materialize(size_tiles(prints, tile), "size-tiles")
    one = tiles.select(F.col("tile").alias("a"), F.col("lo").alias("a_lo"), F.col("hi").alias("a_hi"))
    two = tiles.select(F.col("tile").alias("b"), F.col("lo").alias("b_lo"), F.col("hi").alias("b_hi"))
    reach = (F.col("a_hi") >= F.col("b_lo") * least - 1e-9) & (F.col("b_hi") >= F.col("a_lo") * least - 1e-9)
    # a few rows for each tile; in one partition the numbers have no gaps
    pairs = one.join(two, (F.col("a") <= F.col("b")) & reach).select("a", "b").coalesce(1)
    pairs = materialize(pairs.withColumn("pair", F.monotonically_increasing_id().cast("int")), "size-tile-pairs")
    sides = pairs.select("pair", (F.col("a") == F.col("b")).alias("alone"), F.explode(F.array_distinct(F.array("a", "b"))).alias("tile"))
    work = tiles.join(F.broadcast(sides), "tile").select("pair", "alone", "ids", "sizes", "prints")
    return work.repartitionById(max(1, pairs.count()), "pair").mapInArrow(run, "u long, v long")
