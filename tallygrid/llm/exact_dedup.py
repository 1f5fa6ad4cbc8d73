"""Exact deduplication by a tree merge of sorted digest runs (native).

Each input partition is a run: its digests, once each with the least identifier
and the count, in sorted arrays by bucket of the digest's hash, so that an
array stays small however long the run.  In a round ``fan_in`` neighbouring
runs send their arrays to one task per bucket, where they are put one after
the other and merged: the array sort of the engine finds the ascending runs
and merges them, it does not sort anew.  Of equal keys, which then lie side by
side, the first stays with the sum of the counts.  Rounds go on until one run
is left; what a round sends is at most one entry per distinct text and run, so
a text that a third of all rows share is no hot key anywhere.

Identity is verified at every level: a second, independent 64-bit hash and the
length are part of the merge key, so texts whose digests collide never merge.

Defined results: null text counts as empty; a null doc_id is larger than any
number (keep_id is null only when all of a group's ids are); of repeated rows
with the smallest doc_id exactly one stays; a text of any length is hashed
whole; an empty table gives an empty result; further columns of the input are
not looked at, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.shared import SPACE, materialize, plain_text, with_row_tags, without_keys

KEY = ("digest", "proof", "length")
#: Entries of a bucket when all runs are merged, if no text repeats.
BUCKET_ROWS = 2_048


def digest_rows(docs: DataFrame, tag: str | None = None) -> DataFrame:
    """One narrow row per document: doc_id, tag (its place in the input, if no column says), digest, proof, run."""
    text = F.regexp_replace(plain_text(), SPACE, " ")
    place = F.col(tag) if tag else F.monotonically_increasing_id()
    return docs.select("doc_id", place.alias("tag"), text.alias("t")).select(
        "doc_id",
        "tag",
        F.spark_partition_id().alias("run"),
        F.unhex(F.sha2("t", 256)).alias("digest"),
        F.xxhash64("t").alias("proof"),
        F.octet_length("t").alias("length"),
    )


def _same(x: Column, y: Column) -> Column:
    return (x["digest"] == y["digest"]) & (x["proof"] == y["proof"]) & (x["length"] == y["length"])


def multiway(pieces: Column) -> Column:
    """The sorted entries of several runs as one sequence, run by run: the sort finds the runs in it and merges them."""
    return F.sort_array(F.flatten(pieces))


def _heads() -> Column:
    """Places in a merged run where a key begins: the entry there has the key's least identifier."""
    before = lambda k: F.element_at("all", F.greatest(k - 1, F.lit(1)))
    return F.filter(F.sequence(F.lit(1), F.size("all")), lambda k: (k == 1) | ~_same(F.element_at("all", k), before(k)))


def merge_runs(rows: DataFrame, runs: int, fan_in: int = 16, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """(digest, proof, length, best, n) of every distinct text, by rounds over ``runs`` sorted runs, until one is left."""
    n = rows.count()
    buckets = max(1, n // bucket_rows)
    bucket = F.pmod(F.col("proof"), F.lit(buckets))
    best = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "tag")
    # a text that a run holds many times is one entry of it before anything is collected
    once = rows.groupBy("run", bucket.alias("bucket"), *KEY).agg(F.min(best).alias("best"), F.count("*").alias("n"))
    entry = F.struct(*KEY, "best", "n")
    held = once.groupBy("run", "bucket").agg(F.sort_array(F.collect_list(entry)).alias("entries"))
    while runs > 1:
        merged = held.groupBy(F.expr(f"run div {fan_in}").alias("run"), "bucket").agg(multiway(F.collect_list("entries")).alias("all"))
        headed = merged.select("run", "bucket", "all", _heads().alias("heads"))
        held = headed.select("run", "bucket", _entries().alias("entries"))
        runs = -(-runs // fan_in)
    # outer: the filter that Spark derives from a plain explode would repeat the whole merge for every entry
    return held.select(F.explode_outer("entries").alias("x")).where("x IS NOT NULL").select("x.*")


def _entries() -> Column:
    """The entry at each head, with the counts of those up to the next one."""
    upto = lambda j: F.coalesce(F.try_element_at("heads", (j + 2).cast("int")), F.size("all") + 1)

    def one(k: Column, j: Column) -> Column:
        x = F.element_at("all", k)
        equal = F.slice("all", k, upto(j) - k)
        n = F.when(upto(j) - k == 1, x["n"]).otherwise(F.aggregate(equal, F.lit(0).cast("long"), lambda acc, y: acc + y["n"]))
        return F.struct(*(x[c].alias(c) for c in (*KEY, "best")), n.alias("n"))

    return F.transform("heads", one)


def exact_duplicates(docs: DataFrame, fan_in: int = 16, tag: str | None = None) -> DataFrame:
    """Per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256, tag."""
    rows = materialize(digest_rows(docs, tag), "digests")
    runs = (rows.agg(F.max("run")).first()[0] or 0) + 1
    # written, so that the join has exchanges of its own, which AQE can split at a hot digest
    groups = materialize(merge_runs(rows, runs, fan_in).where("n > 1").select(*KEY, "best", "n"), "digest-groups")
    return rows.join(groups, list(KEY), "left").select(
        "doc_id",
        F.when(F.col("n").isNull(), F.col("doc_id")).otherwise(F.col("best.doc_id")).alias("keep_id"),
        F.coalesce("n", F.lit(1).cast("long")).alias("group_size"),
        (F.col("n").isNull() | (F.col("best.tag") == F.col("tag"))).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
        "tag",
    )


def drop_exact_duplicates(docs: DataFrame, fan_in: int = 16) -> DataFrame:
    """The documents that stay, with all their columns, each text once."""
    tagged, tag = with_row_tags(docs)
    gone = materialize(exact_duplicates(tagged, fan_in, tag).where("NOT kept").select(F.col("tag").alias(tag)), "exact-gone")
    return without_keys(tagged, gone, tag).select(*docs.columns)


ORACLE = r"""
WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS h FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, h AS text_sha256
FROM t WINDOW w AS (PARTITION BY h)
"""
