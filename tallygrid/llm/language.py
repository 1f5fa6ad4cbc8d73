"""Language identification by a mixture over languages.

Learned: per language the probabilities of hashed letter trigrams, over a
sample of at most about ``SAMPLE`` labelled documents of each language (the
bound is a parameter; rows are chosen by a hash of doc_id), counted by Spark
and brought to the driver as one table of fixed width per language.

Inferred, per document over its whole text: expectation-maximisation gives the
proportions of all languages that best explain the trigrams; the language set
grows in the order of those proportions while the gain in log-likelihood
exceeds a penalty that grows with the logarithm of the trigrams.  lang_pred is
the set's largest language, score its proportion.

Defined results: text that is null or has no letter gives ``und`` and 0.0, as
does everything when nothing could be learned; rows without a label or doc_id
teach nothing; ties go to the language first in code-point order; a null
doc_id is not held out; only text is looked at in a prediction; repeated rows
are rows like others; a text of any length is read whole; columns beside doc_id,
text and lang are not looked at; an empty table gives no row.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.chunks import give_back

SAMPLE = 2_000
BUCKETS = 1 << 16
SMOOTHING = 0.05
ROUNDS = 12
#: Overlapping trigrams of a word repeat each other's evidence.
PENALTY = 6.0
FOLDS, HELD_OUT = 3, 1
NONE = "und"

SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double, languages string"


@functools.cache
def _letters() -> np.ndarray:
    table = np.zeros(0x110000, bool)
    table[[k for k in range(0x110000) if chr(k).isalpha()]] = True
    return table


def trigrams(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Bucket numbers and counts of the letter trigrams; other signs are one gap."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le"), np.uint32)
    letter = _letters()[points]
    if not letter.any():
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    kept = np.where(letter, points, np.uint32(32))[letter | np.concatenate([[False], letter[:-1]])]
    padded = np.concatenate([[32], kept, [32]]).astype(np.uint32)
    mixed = padded[:-2] * np.uint32(0x9E3779B1) + padded[1:-1] * np.uint32(0x85EBCA77) + padded[2:] * np.uint32(0xC2B2AE3D)
    codes = ((mixed ^ (mixed >> np.uint32(15))) * np.uint32(0x2C1B3C6D) >> np.uint32(16)).astype(np.uint16)
    return np.unique(codes, return_counts=True)


class Mixture:
    """Log-probabilities of trigram buckets by language, and what they say of a text."""

    def __init__(self, langs: list[str], counts: np.ndarray) -> None:
        smooth = counts.astype(np.float64) + SMOOTHING
        self.langs = langs
        self.p = np.ascontiguousarray((smooth / smooth.sum(axis=1, keepdims=True)).astype(np.float32))

    @staticmethod
    def _fit(p: np.ndarray, n: np.ndarray, total: float) -> tuple[np.ndarray, float]:
        """Proportions and log-likelihood by expectation-maximisation."""
        share = np.full(len(p), 1 / len(p), np.float32)
        if len(p) > 1:
            for _ in range(ROUNDS):
                share = share * (p @ (n / (share @ p))) / total
        return share, float(np.log(share @ p) @ n)

    def predict(self, text: str | None) -> tuple[str, float, str]:
        """(language, score, the chosen set with proportions)."""
        codes, n = trigrams(text)
        if not len(codes) or not self.langs:
            return NONE, 0.0, ""
        p, n = self.p[:, codes], n.astype(np.float32)
        total = float(n.sum())
        every, _ = self._fit(p, n, total)
        order = np.argsort(-every, kind="stable")
        singles = np.log(p) @ n
        chosen = [int(np.argmax(singles))]
        share, best = np.ones(1, np.float32), float(singles[chosen[0]])
        price = PENALTY * 0.5 * np.log(total + 1)
        for k in (int(x) for x in order if int(x) != chosen[0]):
            if every[k] * total < 1:
                break
            trial, likelihood = self._fit(p[[*chosen, k]], n, total)
            if likelihood - best <= price:
                break
            chosen, share, best = [*chosen, k], trial, likelihood
        lead = max(range(len(chosen)), key=lambda i: (share[i], -chosen[i]))
        score = float(min(1.0, max(0.0, share[lead] * (every[chosen[lead]] if len(chosen) == 1 else 1.0))))
        told = ",".join(f"{self.langs[k]}:{share[i]:.3f}" for i, k in enumerate(chosen))
        return self.langs[chosen[lead]], score, told


def fold() -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(FOLDS))


def learn(docs: DataFrame, sample: int = SAMPLE) -> Mixture:
    """The mixture of the training folds' languages."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                codes, n = trigrams(text.as_py())
                table = tables.setdefault(lang, np.zeros(BUCKETS, np.int64))
                table[codes] += n
        for lang, table in tables.items():
            codes = np.flatnonzero(table)
            yield pa.RecordBatch.from_arrays(
                [pa.array([lang] * len(codes), pa.string()), pa.array(codes), pa.array(table[codes])], names=["lang", "bucket", "n"]
            )

    labelled = docs.where((fold() != HELD_OUT) & F.col("lang").isNotNull())
    # one row a language, as in the model: a literal, so that no text is shuffled for it
    numbers = labelled.groupBy("lang").count().collect()
    rate = F.create_map(*(F.lit(x) for row in numbers for x in (row["lang"], min(1.0, sample / row["count"]))))
    mark = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    drawn = labelled.where(mark < F.try_element_at(rate, F.col("lang")) * float(1 << 30)).select("lang", "text") if numbers else (
        labelled.select("lang", "text")
    )
    # at most BUCKETS rows a language
    counted = drawn.mapInArrow(run, "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    got = counted.toArrow()
    langs = sorted(set(got.column("lang").to_pylist()))
    counts = np.zeros((len(langs), BUCKETS), np.int64)
    place = {x: k for k, x in enumerate(langs)}
    counts[[place[x] for x in got.column("lang").to_pylist()], got.column("bucket").to_numpy()] = got.column("n").to_numpy()
    return Mixture(langs, counts)


def predict(docs: DataFrame, model: Mixture) -> DataFrame:
    """doc_id, held_out, lang_pred, score, languages (the set with proportions) per document."""
    held = docs.sparkSession.sparkContext.broadcast(model)  # fixed width per language

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [held.value.predict(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).cast(pa.int64()),
                    batch.column(1),
                    pa.array([x[0] for x in out], pa.string()),
                    pa.array([x[1] for x in out], pa.float64()),
                    pa.array([x[2] for x in out], pa.string()),
                ],
                names=["doc_id", "held_out", "lang_pred", "score", "languages"],
            )

    rows = docs.select("doc_id", F.coalesce(fold() == HELD_OUT, F.lit(False)).alias("held_out"), "text")
    return rows.mapInArrow(run, SCHEMA)


def languages(docs: DataFrame, sample: int = SAMPLE) -> DataFrame:
    return predict(docs, learn(docs, sample))


def keep_identified(docs: DataFrame, least_share: float = 0.35, sample: int = SAMPLE) -> DataFrame:
    """The documents in some language: not ``und``, and one language has ``least_share`` at least."""
    model = docs.sparkSession.sparkContext.broadcast(learn(docs, sample))
    names = docs.columns
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [model.value.predict(x.as_py()) for x in batch.column(at)]
            yield batch.filter(pa.array([x[0] != NONE and x[1] >= least_share for x in out], pa.bool_()))
            give_back()

    return docs.mapInArrow(run, docs.schema)
