"""Line ends part stretches as the library does, and words around them are encoded once, not once per pair."""

from __future__ import annotations

import random

import pyarrow as pa

from tallygrid.llm import queries
from tallygrid.llm.token_files import ByteBpe


def test_line_ends_equal_the_library():
    coder = ByteBpe(queries.vocabulary("byte_bpe_50k.json"))
    rng = random.Random(3)
    signs = ["a", "Word", "é", "22", ".", ",", "'s", '"', "\n", "\n", "\n\n", " ", " ", "\t", "\xa0", " ", "\x1c", "x\ny", "a.\nB", "-", "\r\n", "日本", "́", "²", "½"]
    texts = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 25))) for _ in range(3_000)]
    texts += ["one.\ntwo\nthree", "a\nb\nc\nd", " \nx y", "\nfoo \nfoo", "x \nfoo\nfoo"]
    assert coder.encode_many(pa.array(texts)) == [coder.whole(x) for x in texts]


def test_pairs_around_a_line_end_are_no_stretch():
    coder = ByteBpe(queries.vocabulary("byte_bpe_50k.json"))
    texts = [f"start word{'abc'[k % 3] * 3}.\n{'xyz'[k % 3] * 4} end" for k in range(9)] + ["go alpha.\nBeta on"]
    assert coder.encode_many(pa.array(texts)) == [coder.whole(x) for x in texts]
    assert not [x for x in [*coder.memory, *coder.of_piece] if "\n" in x and x != "\n"]
