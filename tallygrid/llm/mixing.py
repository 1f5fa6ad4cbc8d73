"""Mixing sources to target weights by Pareto order sampling (native).

A source's target over its size is the number of copies its documents should
get on average.  The whole part is allocated with certainty.  What remains of
the target, the room, goes to one more copy of some documents, at unequal odds:
a document's inclusion probability p falls with the root of its size class (the
power of two below its number of words), so that the words of one more copy
come from many documents, and scales so that the expected words fill the room.
Classes for which p reaches one get the copy for certain.  The others are drawn by
Pareto order sampling: with u a fixed pseudo-random number of the document,
documents are ranked by the random odds u / (1 - u) over the inclusion odds
p / (1 - p), and the sample is the head of that order.  The sample has a fixed
size in words: the order is gone through to its end, and a document is taken
where it still fits the remaining words.

No source is sorted as a whole.  Words per bucket of the rank r, by r / (1 + r)
(about 256 documents each near the end of the sample, at most 65,536 buckets a
source, combined before the shuffle) locate the first document that would pass
the remaining words, and only its bucket is ranked.  Documents larger than what
then remains can be passed over, and the next round sums the others after it.
What remains falls below the size of a document at each stop, so rounds are few.

Defined results: null text has size 0; null source is a source, last in order;
u of a null doc_id comes from the text; ties in rank are ordered by doc_id
(nulls first) and size; rows equal in both are interchangeable; the rule depends
on rows only, so reruns agree; a text of any length counts whole; columns beside
doc_id, source and text are not looked at; an empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tallygrid.llm.shared import NOT_SPACE, materialize, plain_text

#: Fixed values of the mix: weights by source order, share of all words, most copies.
WEIGHTS = (5, 2, 1)
SHARE_HALVES = 3
MOST = 2
BUCKET_ROWS = 256
MOST_BUCKETS = 65_536


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(NOT_SPACE)), F.lit(0)).cast("long")


def sized_rows(docs: DataFrame, *keep: Column) -> DataFrame:
    """doc_id, source, size and u (60 bits of the md5 of the id, or of the text where there is none), with ``keep`` columns beside."""
    named = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("-"), plain_text()))
    u = F.conv(F.substring(F.md5(named.cast("binary")), 1, 15), 16, 10)
    return docs.select(
        "doc_id", "source", word_count().alias("size"), u.cast("long").alias("u"), *keep
    ).withColumn("skey", F.when(F.col("source").isNull(), "-").otherwise(F.concat(F.lit("+"), "source")))


def size_class() -> Column:
    """The power of two below the number of words, as its exponent; -1 without words."""
    return F.when(F.col("size") > 0, F.length(F.bin("size")) - 1).otherwise(-1)


def class_weight(k: Column) -> Column:
    """What the inclusion probability is in proportion to."""
    return F.pow(F.lit(2.0), -k / 2.0)


def source_targets(rows: DataFrame) -> DataFrame:
    """Per source: words, target (water-filled under the cap), copies for all, words still to draw.

    One row per source; the windows run over that table only.
    """
    by_name = Window.orderBy(F.col("source").isNull(), "source")
    by_room = Window.orderBy("room", "nth")
    upto, rest = by_room.rowsBetween(Window.unboundedPreceding, -1), by_room.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy()
    big = "decimal(38,0)"
    weights = F.array(*map(F.lit, WEIGHTS))
    capped = (
        rows.groupBy("source", "skey")
        .agg(F.sum("size").alias("source_size"), F.count("*").alias("n"))
        .withColumn("nth", F.row_number().over(by_name))
        .withColumn("weight", F.element_at(weights, F.pmod(F.col("nth") - 1, len(WEIGHTS)) + 1).cast("long"))
        .withColumn("room", F.col("source_size").cast("double") / F.col("weight"))
        .withColumns(
            {
                "cap_before": F.coalesce(F.sum(F.col("source_size") * MOST).over(upto), F.lit(0)),
                "weight_rest": F.sum("weight").over(rest),
                "total": F.sum("source_size").over(everything),
            }
        )
        .withColumn(
            "full",
            F.col("source_size").cast(big) * 2 * MOST * F.col("weight_rest")
            <= F.col("weight").cast(big) * (F.col("total") * SHARE_HALVES - F.col("cap_before") * 2),
        )
        .withColumns(
            {
                "full_words": F.coalesce(F.sum(F.when(F.col("full"), F.col("source_size") * MOST)).over(everything), F.lit(0)),
                "free_weight": F.sum(F.when(~F.col("full"), F.col("weight"))).over(everything),
            }
        )
    )
    level = (F.col("total") * SHARE_HALVES - F.col("full_words") * 2).cast("double") / (F.col("free_weight") * 2)
    size, target = F.col("source_size"), F.col("target")
    return (
        capped.withColumn("target", F.when(F.col("full"), (size * MOST).cast("double")).otherwise(level * F.col("weight")))
        .withColumn(
            "whole", F.when(F.col("full") | (size == 0), F.lit(MOST)).otherwise(F.floor(target / F.greatest(size, F.lit(1))))
            .cast("long"),
        )
        .withColumn("room_words", F.when(F.col("full") | (size == 0), 0.0).otherwise(target - F.col("whole") * size))
        .withColumn("buckets", F.least(F.lit(MOST_BUCKETS), F.ceil(F.col("n") / BUCKET_ROWS)).cast("long"))
        .select("skey", "source_size", "target", "whole", "room_words", "buckets")
    )


def class_odds(rows: DataFrame, targets: DataFrame) -> DataFrame:
    """(skey, k, p): the inclusion probability of each size class; at most 64 rows a source.

    Classes of short documents have the largest weights; as long as the next one
    would reach p = 1 at the scale that fills the room, it is certain.
    """
    by_class = rows.where("size > 0").groupBy("skey", size_class().alias("k")).agg(F.sum("size").alias("words"))
    order = Window.partitionBy("skey").orderBy("k")
    before, rest = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    scaled = by_class.join(targets.where("room_words > 0").select("skey", "room_words"), "skey").withColumn(
        "scale",
        (F.col("room_words") - F.coalesce(F.sum("words").over(before), F.lit(0))) / F.sum(F.col("words") * class_weight(F.col("k"))).over(rest),
    )
    certain = F.col("scale") * class_weight(F.col("k")) >= 1
    # the scale of the first class that is not certain holds for all after it
    final = F.first(F.when(~certain, F.col("scale")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return scaled.select("skey", "k", "words", F.when(certain, 1.0).otherwise(final * class_weight(F.col("k"))).alias("p"))


def pareto_rank() -> Column:
    """Odds of the document's random number over the odds of its inclusion."""
    u = (F.col("u").cast("double") + 0.5) / float(1 << 60)
    return (u / (1 - u)) / (F.col("p") / (1 - F.col("p")))


def place() -> Column:
    """A document's place in the order of its source; nth parts repeated rows."""
    return F.struct("rank", "doc_id", "size", "nth")


def fill(dealt: DataFrame, left: DataFrame) -> DataFrame:
    """(skey, start, stop, fits): stretches of the order, from start on and before stop, whose documents of at most ``fits`` words are taken.

    ``left``: skey, left (words to draw), start (null: the beginning).  A round
    takes the documents that fit up to the first one that would pass what is
    left; what is larger than that is passed over for good, as less is left
    later.  Rounds go on until no document after the stop fits.
    """
    found = None
    while True:
        able = dealt.join(left, "skey").where((F.col("size") <= F.col("left")) & (F.col("start").isNull() | (place() > F.col("start"))))
        by_bucket = Window.partitionBy("skey").orderBy("bucket")
        summed = able.groupBy("skey", "bucket").agg(F.sum("size").alias("words"), F.first("left").alias("left")).withColumn(
            "upto", F.sum("words").over(by_bucket.rowsBetween(Window.unboundedPreceding, 0))
        )
        edges = materialize(
            summed.groupBy("skey").agg(
                F.max("upto").alias("all_words"),
                F.min(F.when(F.col("upto") > F.col("left"), F.struct("bucket", (F.col("upto") - F.col("words")).alias("before")))).alias("edge"),
            ),
            "mix-edges",
        )
        if not edges.head(1):
            break
        edge = able.join(edges.where("edge IS NOT NULL"), "skey").where("bucket = edge.bucket")
        order = Window.partitionBy("skey").orderBy(place()).rowsBetween(Window.unboundedPreceding, 0)
        stops = (
            edge.withColumn("upto", F.col("edge.before") + F.sum("size").over(order)).where(F.col("upto") > F.col("left"))
            .groupBy("skey").agg(F.min(F.struct(place().alias("stop"), (F.col("upto") - F.col("size")).alias("words"))).alias("at"))
        )
        stretch = left.join(edges, "skey").join(stops, "skey", "left").select(
            "skey", "start", F.col("at.stop").alias("stop"), F.col("left").alias("fits"),
            (F.col("left") - F.coalesce("at.words", "all_words")).alias("left"),
        )
        stretch = materialize(stretch, "mix-stretches")
        found = stretch if found is None else found.unionByName(stretch)
        left = stretch.where("stop IS NOT NULL").select("skey", "left", F.col("stop").alias("start"))
    return (left.selectExpr("skey", "start", "start AS stop", "left AS fits").limit(0) if found is None else found.select("skey", "start", "stop", "fits"))


class Rule:
    """What the mix takes, found from ``rows`` (of ``sized_rows``, written, with nth: a number per row), as a few rows per source."""

    def __init__(self, rows: DataFrame) -> None:
        # the tables of sources and of their classes are written: a few rows that all rounds share
        self.targets = materialize(source_targets(rows), "mix-targets")
        odds = materialize(class_odds(rows, self.targets), "mix-odds")
        by_class = odds.groupBy("skey").agg(F.map_from_entries(F.collect_list(F.struct("k", "p"))).alias("ps"))
        self.known = materialize(self.targets.join(by_class, "skey", "left"), "mix-known")
        drawn = odds.where("p < 1").select("skey").distinct()
        certain = odds.where("p >= 1").groupBy("skey").agg(F.sum("words").alias("certain"))
        # r / (1 + r) of the rank r, in whole buckets
        within = F.col("rank") / (1 + F.col("rank"))
        bucket = F.least(F.floor(within * F.col("buckets")), F.col("buckets") - 1)
        dealt = self.ranked(rows.select("doc_id", "size", "u", "skey", "nth")).where("rank IS NOT NULL").withColumn("bucket", bucket)
        dealt = materialize(dealt.select("skey", "bucket", "rank", "doc_id", "size", "nth"), "mix-dealt")
        start = F.lit(None).cast(dealt.select(place().alias("x")).schema["x"].dataType).alias("start")
        left = self.targets.join(drawn, "skey").join(certain, "skey", "left").select("skey", (F.col("room_words") - F.coalesce("certain", F.lit(0))).alias("left"), start)
        stretches = fill(dealt, materialize(left, "mix-left"))
        self.taken = materialize(stretches.groupBy("skey").agg(F.collect_list(F.struct("start", "stop", "fits")).alias("stretches")), "mix-taken")

    def ranked(self, rows: DataFrame) -> DataFrame:
        """``rows`` with what is known of their sources, p and rank; the rank is the same whenever it is computed."""
        p = F.when(F.col("size") > 0, F.coalesce(F.try_element_at("ps", size_class()), F.lit(0.0))).otherwise(0.0)
        joined = rows.join(F.broadcast(self.known), "skey").withColumn("p", p).drop("ps")
        return joined.withColumn("rank", F.when((F.col("p") > 0) & (F.col("p") < 1), pareto_rank()))

    def copies(self, rows: DataFrame) -> DataFrame:
        """``rows`` with source_size, target, p and copies: the sources' rows are joined, the rows themselves stay where they are."""

        def inside(x: Column) -> Column:
            first = x["start"].isNull()
            return (F.col("size") <= x["fits"]) & (first | (place() > x["start"])) & (x["stop"].isNull() | (place() < x["stop"]))

        more = (F.col("p") >= 1) | (F.col("rank").isNotNull() & F.coalesce(F.exists("stretches", inside), F.lit(False)))
        joined = self.ranked(rows).join(F.broadcast(self.taken), "skey", "left").withColumn("copies", F.col("whole") + more.cast("long"))
        return joined.select(*rows.columns, "source_size", "target", "p", "copies")


def mix(rows: DataFrame) -> DataFrame:
    """``rows`` (of ``sized_rows``) with source_size, target, p and copies."""
    numbered = materialize(rows.withColumn("nth", F.monotonically_increasing_id()), "mix-rows")
    return Rule(numbered).copies(numbered).select(*rows.columns, "source_size", "target", "p", "copies")


def mixed_sizes(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken per document."""
    return mix(sized_rows(docs)).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame) -> DataFrame:
    """The mix itself: each document as often as it is taken, with the columns of ``docs``.

    Sizes and numbers are written beside the documents, so that no text is shuffled.
    """
    document = F.struct(*(F.col(c) for c in docs.columns)).alias("document")
    rows = materialize(sized_rows(docs, document).withColumn("nth", F.monotonically_increasing_id()), "mix-rows")
    rule = Rule(rows.drop("document"))
    times = F.array_repeat(F.lit(0), F.col("copies").cast("int"))
    taken = rule.copies(rows).where("copies > 0").select("document", F.explode(times))
    return taken.select("document.*")


#: The definition: the order is gone through one document at a time.
ORACLE = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source,
         coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '-' || coalesce(text, ''))), 1, 15))::BIGINT AS u
  FROM documents),
s0 AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, row_number() OVER (ORDER BY source IS NULL, source) AS nth FROM s0),
s2 AS (SELECT *, CASE (nth - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM s1),
s3 AS (SELECT *,
         coalesce(sum(2 * source_size) OVER (ORDER BY source_size::DOUBLE / weight, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS cap_before,
         sum(weight) OVER (ORDER BY source_size::DOUBLE / weight, nth ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS weight_rest,
         sum(source_size) OVER () AS total FROM s2),
s4 AS (SELECT *, 4 * source_size * weight_rest <= weight * (3 * total - 2 * cap_before) AS is_full FROM s3),
s5 AS (SELECT *, coalesce(sum(CASE WHEN is_full THEN 2 * source_size END) OVER (), 0) AS full_words,
         sum(CASE WHEN NOT is_full THEN weight END) OVER () AS free_weight FROM s4),
s6 AS (SELECT source, source_size, is_full, CASE WHEN is_full THEN (2 * source_size)::DOUBLE
         ELSE (3 * total - 2 * full_words)::DOUBLE / (2 * free_weight) * weight END AS target FROM s5),
s7 AS (SELECT *, CASE WHEN is_full OR source_size = 0 THEN 2 ELSE floor(target / greatest(source_size, 1)) END::BIGINT AS whole FROM s6),
s AS (SELECT *, CASE WHEN is_full OR source_size = 0 THEN 0.0 ELSE target - whole * source_size END::DOUBLE AS room FROM s7),
k0 AS (SELECT s.source, s.room, length(bin(size)) - 1 AS k, sum(size) AS words FROM d JOIN s ON d.source IS NOT DISTINCT FROM s.source
       WHERE size > 0 AND s.room > 0 GROUP BY 1, 2, 3),
k1 AS (SELECT *, pow(2.0::DOUBLE, -k / 2.0::DOUBLE) AS w FROM k0),
k2 AS (SELECT *, (room - coalesce(sum(words) OVER (PARTITION BY source ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / sum(words * w) OVER (PARTITION BY source ORDER BY k ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS scale FROM k1),
k3 AS (SELECT *, min(k) FILTER (WHERE scale * w < 1) OVER (PARTITION BY source) AS k_free FROM k2),
p AS (SELECT a.source, a.k, a.words, CASE WHEN a.k < a.k_free THEN 1.0 ELSE b.scale * a.w END AS p
      FROM k3 a JOIN k3 b ON a.source IS NOT DISTINCT FROM b.source AND b.k = a.k_free),
r AS (SELECT source, sum(words) AS certain FROM p WHERE p >= 1 GROUP BY source),
q0 AS (SELECT d.*, s.source_size, s.target, s.whole, s.room - coalesce(r.certain, 0) AS room, coalesce(p.p, 0.0) AS p,
         (d.u::DOUBLE + 0.5) / 1152921504606846976.0::DOUBLE AS v
       FROM d JOIN s ON d.source IS NOT DISTINCT FROM s.source LEFT JOIN r ON r.source IS NOT DISTINCT FROM d.source
       LEFT JOIN p ON p.source IS NOT DISTINCT FROM d.source AND d.size > 0 AND p.k = length(bin(d.size)) - 1),
q AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY (v / (1 - v)) / (p / (1 - p)), doc_id, size) AS nth FROM q0 WHERE p > 0 AND p < 1),
f(source, nth, left_words, got, doc_id, size) AS (
  SELECT source, 0::BIGINT, max(room), false, NULL::BIGINT, NULL::BIGINT FROM q GROUP BY source
  UNION ALL
  SELECT f.source, q.nth, CASE WHEN q.size <= f.left_words THEN f.left_words - q.size ELSE f.left_words END, q.size <= f.left_words, q.doc_id, q.size
  FROM f JOIN q ON q.source IS NOT DISTINCT FROM f.source AND q.nth = f.nth + 1),
g AS (SELECT source, doc_id, size, count(*) FILTER (WHERE got) AS times FROM f WHERE nth > 0 GROUP BY 1, 2, 3),
e AS (SELECT *, row_number() OVER (PARTITION BY source, doc_id, size) AS again FROM q0)
SELECT e.doc_id, e.size, e.source_size, e.target,
       (e.size * (e.whole + CASE WHEN e.p >= 1 OR (e.p > 0 AND coalesce(g.times, 0) >= e.again) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM e LEFT JOIN g ON e.source IS NOT DISTINCT FROM g.source AND e.doc_id IS NOT DISTINCT FROM g.doc_id AND e.size = g.size
"""
