"""Small documents that hold every odd case: nulls, empties, ties, repeats, long texts, clashing columns."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import types as T

SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("text", T.StringType()),
        T.StructField("lang", T.StringType()),
        T.StructField("source", T.StringType()),
        T.StructField("n_chars", T.LongType()),
        # names that operators use inside
        T.StructField("tag", T.StringType()),
        T.StructField("fp", T.StringType()),
        T.StructField("size", T.StringType()),
        T.StructField("row_tag", T.StringType()),
        T.StructField("times", T.StringType()),
    ]
)


def odd_rows() -> list[tuple]:
    rng = random.Random(5)
    word = lambda: rng.choice(["alpha", "beta", "gamma", "delta", "Omega", "été", "straße", "naïve", "x", "42", "don't", "A,B", "\U0001f600"])
    texts = [None, "", "   ", "\n\n", "one", "two words", "...", "a<|endoftext|>b", "tab\there there x\x1cy"]
    texts += [" ".join(word() for _ in range(rng.randint(3, 60))) for _ in range(40)]
    base = " ".join(f"word{k}" for k in range(120))
    texts += [base, base, base.replace("word7 ", "word7  "), base.replace("word60", "changed"), base + " tail"]
    texts.append(" ".join(word() for _ in range(20_000)))
    texts.append("line one of the text\n" * 3 + "another line with words")
    rows = [
        (k, t, rng.choice(["en", "fr", None]), rng.choice(["b", "a", "é", None]), None if t is None else len(t), "t", "f", "s", "r", "x")
        for k, t in enumerate(texts)
    ]
    rows += [rows[20], rows[20], rows[30]]  # repeated rows
    rows += [(None, "no id", "en", "a", 5, None, None, None, None, None), (None, "no id", None, None, None, None, None, None, None, None)]
    rng.shuffle(rows)
    return rows


@pytest.fixture(scope="session")
def odd(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("odd") / "documents.parquet")
    spark.createDataFrame(odd_rows(), SCHEMA).repartition(3).write.parquet(path)
    return spark.read.parquet(path)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
