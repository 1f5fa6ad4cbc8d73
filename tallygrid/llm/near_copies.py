"""Near copies of texts by SimHash: shingle sets of five words, linked at a Jaccard similarity of 0.8 or more.

Each distinct shingle set has a SimHash of four words (``simhash``), and all
pairs whose sizes allow the similarity are compared, exactly and in tiles.  At
a similarity of 0.8 a bit differs with chance 0.15, so 9.7 of the first 64 and
39 of all 256 are expected to; the radii, 22 and 72, lie more than four standard
deviations above both (sets of four and five shingles, where 0.19 of the bits
differ: more than three).  Links form clusters, by stars; within a cluster the shingle sets
of all pairs not yet joined are compared exactly, in tiles, so no link rests on
the fingerprints alone.  A component of verified links keeps its first row by
(doc_id, place).

The comparison of fingerprints is exact, and so grows with the square of the
distinct texts, times the share of pairs of fitting size.

Defined results: null text counts as empty; texts without a word are equal;
fewer than five words are one shingle; words are runs without white space,
ASCII letters in lower case, as in ``simhash``; null doc_ids come after others,
of repeated rows one stays; a text of any length is compared whole; further
columns, whatever their names, are kept as they are; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallygrid.llm import simhash
from tallygrid.llm.chunks import give_back, slices
from tallygrid.llm.components import components
from tallygrid.llm.lines import Groups, _runs, _tiled
from tallygrid.llm.shared import materialize, only_maybe, with_row_tags, without_keys

SHINGLE, SIMILAR = 5, 0.8
SEED = 42
TILE = 256


def shingle_set(text: str, width: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's word shingles."""
    from xxhash import xxh64_intdigest

    words = text.encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    shingles = [b" ".join(words[k : k + width]) for k in range(max(1, len(words) - width + 1))]
    return np.unique(np.fromiter(map(xxh64_intdigest, shingles, repeat(SEED)), np.uint64, len(shingles)))


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Of two sorted arrays of distinct values."""
    every = np.concatenate([a, b])
    every.sort()
    both = np.count_nonzero(every[1:] == every[:-1])
    return both / (len(every) - both) if len(every) else 1.0


def set_rows(docs: DataFrame, tag: str) -> DataFrame:
    """doc_id, tag, key of the shingle set, its size and its wide SimHash per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in (x for whole in batches for x in slices(whole, 2)):
            keys, sizes, prints = [], [], []
            for x in batch.column(2):
                shingles = shingle_set(x.as_py() or "")
                keys.append(xxhash.xxh3_128_digest(shingles.tobytes()))
                sizes.append(len(shingles))
                prints.append(simhash.wide_fingerprint(shingles).tobytes())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), batch.column(1), pa.array(keys, pa.binary()), pa.array(sizes, pa.int32()), pa.array(prints, pa.binary())],
                names=["doc_id", "tag", "key", "size", "print"],
            )
            give_back()

    return docs.select("doc_id", F.col(tag).alias("tag"), "text").mapInArrow(run, "doc_id long, tag long, key binary, size int, print binary")


def verified(members: DataFrame, tile: int = TILE) -> DataFrame:
    """Components (u, v) of the pairs of SIMILAR or more; ``members``: root (the cluster), id, text."""
    sizes = members.groupBy("root").agg(F.ceil(F.count("*") / tile).cast("int").alias("tiles")).where("tiles > 1")
    # a row for each cluster of more than a tile: sent to all, so that texts are shuffled once
    dealt = _tiled(members, "root", F.broadcast(sizes), tile).select("root", "lo", "hi", "side", "id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _runs(batches, 3):
            root, lo, hi, side, ids = (x.to_numpy() for x in part.columns[:5])
            keys = np.stack([root, lo, hi], axis=1)
            cuts = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]).any(axis=1), [True]])).tolist()
            u, v = [], []
            for begin, end in zip(cuts[:-1], cuts[1:]):
                sets = [shingle_set(part.column(5)[k].as_py() or "") for k in range(begin, end)]
                sizes = np.array([len(x) for x in sets])
                sides, groups = side[begin:end], Groups(end - begin)
                for j in range(1, end - begin):
                    fits = np.minimum(sizes[:j], sizes[j]) >= SIMILAR * np.maximum(sizes[:j], sizes[j]) - 1e-9
                    for i in np.flatnonzero(fits & ((sides[:j] < 0) | (sides[:j] != sides[j]))).tolist():
                        if groups.root(i) != groups.root(j) and jaccard(sets[i], sets[j]) >= SIMILAR:
                            groups.join(i, j)
                for k in range(end - begin):
                    if groups.root(k) != k:
                        u.append(ids[begin + k])
                        v.append(ids[begin + groups.root(k)])
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])
            give_back()

    keys = ("root", "lo", "hi")
    return components(dealt.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "u long, v long"))


def _labelled(found: DataFrame) -> DataFrame:
    """(id, root) of all nodes of components."""
    return found.select(F.col("u").alias("id"), F.col("v").alias("root")).unionByName(
        found.select(F.col("v").alias("id"), F.col("v").alias("root")).distinct()
    )


def drop_near_copies(docs: DataFrame, tile: int = TILE) -> DataFrame:
    """One document of each component, with all columns of ``docs``."""
    tagged, tag = with_row_tags(docs)
    rows = materialize(set_rows(tagged, tag), "shingle-sets")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "tag")).alias("best")
    sets = rows.groupBy("key").agg(best, F.first("size").alias("size"), F.first("print").alias("print"))
    sets = materialize(sets.withColumn("id", F.monotonically_increasing_id()), "shingle-sets-distinct")
    members = materialize(_labelled(components(simhash.wide_edges(sets, SIMILAR))), "near-members")
    placed = materialize(sets.select("id", F.col("best.tag").alias(tag)).join(members, "id"), "near-members")
    texts = materialize(only_maybe(tagged.select(tag, "text"), placed, tag).join(placed, tag).select("root", "id", "text"), "near-texts")
    linked = materialize(_labelled(verified(texts, tile)), "near-links")
    ranked = only_maybe(sets.select("id", "best"), linked, "id").join(linked, "id")
    least = ranked.groupBy("root").agg(F.min("best").alias("least"))
    gone = materialize(ranked.join(least, "root").where("best <> least").select("id"), "near-gone")
    stay = sets.join(gone, "id", "left_anti").select(F.col("best.tag").alias("tag"))
    # tags are shuffled, and texts only where a filter does not say at once that they stay
    dropped = materialize(rows.select("tag").join(stay, "tag", "left_anti").select(F.col("tag").alias(tag)), "near-dropped")
    return without_keys(tagged, dropped, tag).select(*docs.columns)
