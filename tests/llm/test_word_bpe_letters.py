"""Word BPE against the library: letters of every kind, also those that Python's tables do not have yet."""

from __future__ import annotations

import random
import unicodedata

import pytest

from tallygrid.llm import bpe, queries


@pytest.fixture(scope="module")
def library():
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary(queries.WORD_VOCABULARY))


@pytest.fixture(scope="module")
def coder():
    return bpe.word_bpe(queries.vocabulary(queries.WORD_VOCABULARY))


def ids(library, text):
    return " ".join(map(str, library.encode(text, add_special_tokens=False).ids))


def both_ways(coder, texts):
    import pyarrow as pa

    assert [coder.encode(t)[0] for t in texts] == list(coder.encode_many(pa.array(texts, pa.string()))[1])


def test_letters_python_does_not_know(library, coder):
    texts = ["Ᲊ", "\U00010d50a", "x \U00010d50\U00010d65 don't Ᲊy", "éᲉ Σ. <|endoftext|>Ᲊ", "\U0001ccd6\U0001ccd6 12 a", "͸ a͸b"]
    assert [coder.encode(t)[0] for t in texts] == [ids(library, t) for t in texts]
    both_ways(coder, texts)
    for t in texts:
        n = library.encode(t, add_special_tokens=False).ids
        assert coder.encode(t)[1] == library.decode(n, skip_special_tokens=False)


def test_single_code_points(library, coder):
    """All letters that have case or a normal form, and every kind of sign now and then."""
    some = [k for k in range(0x110000) if not 0xD800 <= k < 0xE000]
    picked = [k for k in some if chr(k).lower() != chr(k) or unicodedata.normalize("NFC", chr(k)) != chr(k) or k < 0x3000 or k % 211 == 0]
    for k in picked:
        text = f"a{chr(k)}b {chr(k)}"
        assert coder.encode(text)[0] == ids(library, text), hex(k)


def test_random_texts(library, coder):
    rng = random.Random(11)
    kinds = [(0x20, 0x7F), (0xC0, 0x250), (0x300, 0x370), (0x370, 0x600), (0x1C80, 0x1CC0), (0x1E00, 0x2030), (0x10D40, 0x10D90), (0x1F600, 0x1F640)]
    texts = ["".join(chr(rng.randrange(*rng.choice(kinds))) for _ in range(rng.randint(1, 40))) for _ in range(1_500)]
    for text in texts:
        assert coder.encode(text)[0] == ids(library, text), ascii(text)
    both_ways(coder, texts)
