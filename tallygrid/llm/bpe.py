"""Word BPE by backtracking, and decoding by an offset table.

Encoding a word in linear time: an Aho-Corasick automaton over the vocabulary
gives the longest token at every place; the encoder appends the longest one
that is compatible with the token before it, falls back to shorter prefixes,
and steps back where none fits, marking the place as a dead end.  Two tokens are
compatible if, undoing their merges from the latest, no merge across their
boundary would have come first; answers are kept in a table.  The result
equals that of applying merges by rank.

A word's last symbol differs from the same symbol inside a word, so symbols are
the 256 bytes twice over.  Decoding slices one string of all token texts by an
offset table.

Case, normal form and pieces of a text with letters that Python's own tables do
not know yet come from the public library's normaliser and pre-tokeniser, whose
tables are newer; its words are encoded here like all others.

Defined results: null text counts as empty (no tokens, hashes of the empty
string); the vocabulary's special strings in a text become their ids, as the
public library does by default; lone surrogates cannot occur in Arrow strings;
a text of any length is encoded whole; null and repeated doc_ids are rows like
others; further columns are not looked at; an empty table gives no row.
"""

from __future__ import annotations

import functools
import hashlib
import json
import re
import unicodedata
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from tallygrid.llm.chunks import SLICE, Chunked, Recent, give_back, slices

#: Distance of a word-ending symbol's code from that of the symbol inside words.
END = 0x1000
#: Texts that go the general way: special strings, and white space beyond ASCII's or that only Python's is.
ODD = r"<\|(?:start|end)oftext\|>|[\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
#: Distinct words a worker remembers, twice over.
MEMORY = 50_000

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


@functools.cache
def unknown_letters() -> Callable[[str], bool]:
    """Whether a text has code points without a meaning in Python's tables."""
    ranges: list[list[int]] = []
    for k in range(0x80, 0x110000):
        if unicodedata.category(chr(k)) == "Cn":
            if ranges and ranges[-1][1] == k - 1:
                ranges[-1][1] = k
            else:
                ranges.append([k, k])
    kind = lambda some: re.compile("[" + "".join(f"{chr(a)}-{chr(b)}" for a, b in some) + "]").search
    # long lists of ranges are fast below 2^16 only, and few texts have letters above
    maybe, surely = kind([x for x in ranges if x[1] < 1 << 16] + [[1 << 16, 0x10FFFF]]), kind(ranges)
    return lambda text: maybe(text) is not None and surely(text) is not None


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte: itself where printable, else the next code from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b if b in shown else spare))
        spare += b not in shown
    return out


class WordBpe:
    """A vocabulary file's byte-level BPE with word ends."""

    def __init__(self, path: str) -> None:
        import ahocorasick
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        vocab, suffix = model["vocab"], model["end_of_word_suffix"]
        splits = [x["pattern"]["Regex"] for x in spec["pre_tokenizer"]["pretokenizers"] if x["type"] == "Split"]
        self.pieces = regex.compile(splits[0]).findall
        self.space_run = regex.compile(r"\s+")
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.library = None
        self.path = path
        self.unknown = unknown_letters()
        self.special_split = re.compile("(" + "|".join(map(re.escape, self.special)) + ")").split

        symbols = byte_symbols()
        self.to_symbols = {b: s for b, s in enumerate(symbols)}
        form: dict[str, str] = {}  # a token's name in the file -> its symbols here
        for s in symbols:
            form[s], form[s + suffix] = s, chr(ord(s) + END)
        size = max(vocab.values(), default=0) + 1
        self.rank, self.parts = [-1] * size, [None] * size
        self.pair_rank: dict[tuple[int, int], int] = {}
        for rank, (left, right) in enumerate(x if isinstance(x, list) else x.split(" ") for x in model["merges"]):
            form[left + right] = form[left] + form[right]
            ids = vocab[left], vocab[right]
            self.pair_rank.setdefault(ids, rank)
            if self.parts[vocab[left + right]] is None:
                self.parts[vocab[left + right]], self.rank[vocab[left + right]] = ids, rank
        self.known: dict[tuple[int, int], bool] = {}

        self.length = [0] * size
        made, ids = ahocorasick.Automaton(), {}
        for name, symbols_of in sorted(form.items(), key=lambda x: len(x[1])):
            if (k := vocab.get(name)) is not None and self._reachable(k):
                self.length[k] = len(symbols_of)
                ids[symbols_of] = k
                made.add_word(symbols_of, k)
        made.make_automaton()
        self.matches = made.iter
        self.shorter = [-1] * size
        for symbols_of, k in ids.items():
            self.shorter[k] = next((ids[symbols_of[:n]] for n in range(len(symbols_of) - 1, 0, -1) if symbols_of[:n] in ids), -1)

        names = {k: name for name, k in vocab.items()} | {k: name for name, k in self.special.items()}
        last = max(names) + 1
        self.offsets, at = [0], 0
        for k in range(last):
            at += len(names.get(k, ""))
            self.offsets.append(at)
        self.text = "".join(names.get(k, "") for k in range(last))
        self.memory = Recent(self._piece, MEMORY)

    def _reachable(self, token: int) -> bool:
        """Whether encoding the token's own text gives the token."""
        parts = self.parts[token]
        return parts is None or self.length[parts[0]] > 0 < self.length[parts[1]] and self._boundary_holds(*parts, self.rank[token])

    def _boundary_holds(self, left: int, right: int, before: float) -> bool:
        """Whether no merge across the boundary comes before rank ``before`` or the merges it would undo."""
        rank, parts, pair_rank = self.rank, self.parts, self.pair_rank
        while True:
            if pair_rank.get((left, right), before) < before:
                return False
            if rank[left] > rank[right]:
                before, left = min(before, rank[left]), parts[left][1]
            elif rank[right] >= 0:  # of equal ranks the left merge is done first
                before, right = min(before, rank[right] + 1), parts[right][0]
            else:
                return True

    def compatible(self, left: int, right: int) -> bool:
        answer = self.known.get((left, right))
        if answer is None:
            if len(self.known) > 4 * MEMORY:
                self.known.clear()
            answer = self.known[left, right] = self._boundary_holds(left, right, float("inf"))
        return answer

    def encode_word(self, word: str) -> list[int]:
        """Ids of one pre-token."""
        return self.encode_symbols(word.encode().decode("latin-1").translate(self.to_symbols))

    def encode_symbols(self, inner: str) -> list[int]:
        """Ids of one pre-token whose bytes are symbols already."""
        symbols = inner[:-1] + chr(ord(inner[-1]) + END)
        length, n = self.length, len(symbols)
        longest = [-1] * n
        for end, token in self.matches(symbols):
            longest[end - length[token] + 1] = token  # later ends are longer tokens
        open_at, out, at, token = bytearray(b"\1" * (n + 1)), [], 0, longest[0]
        while True:
            end = at + length[token]
            if open_at[end] and (not out or self.compatible(out[-1], token)):
                out.append(token)
                if end == n:
                    return out
                at, token = end, longest[end]
            elif self.shorter[token] >= 0:
                token = self.shorter[token]
            else:
                open_at[at] = 0
                token = out.pop()
                at -= length[token]

    def decode(self, ids: list[int]) -> str:
        text, offsets = self.text, self.offsets
        return " ".join([text[offsets[k] : offsets[k + 1]] for k in ids])

    def _piece(self, piece: str) -> tuple[str, str]:
        ids = self.encode_word(piece)
        return " ".join(map(str, ids)), self.decode(ids)

    def chunk(self, chunk: str) -> tuple[str, str]:
        """(ids, decoded) of a lower-case stretch without white space."""
        if chunk.isalpha() and chunk.isascii():
            return self.memory[chunk]
        found = [self.memory[x] for x in self.pieces(chunk)]
        return " ".join([x[0] for x in found]), " ".join([x[1] for x in found])

    def lower(self, text: str) -> str:
        if text.isascii():
            return text.lower()
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()  # letter by letter: no final sigma

    def newer(self, text: str) -> list[tuple[str, str]]:
        """Ids and decoded text of the pieces of a stretch with letters unknown to Python."""
        if self.library is None:
            import os

            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        pieces = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        found = [self.encode_symbols(x) for x, _ in pieces if x]
        return [(" ".join(map(str, ids)), self.decode(ids)) for ids in found]

    def encode(self, text: str) -> tuple[str, str]:
        """The decimal ids joined by spaces, and what decoding them gives; any text."""
        found = []
        for x in self.special_split(text):
            if x in self.special:
                found.append((str(self.special[x]), self.decode([self.special[x]])))
            elif not x.isascii() and self.unknown(x):
                found += self.newer(x)
            else:
                found += [self.chunk(c) for c in self.space_run.split(self.lower(x)) if c]
        return " ".join([x[0] for x in found]), " ".join([x[1] for x in found])

    def encode_many(self, texts: pa.Array) -> tuple[np.ndarray, list[str], list[str]]:
        """Token counts, ids and decoded texts; ``texts`` is a string array without nulls."""
        odd = pc.match_substring_regex(texts, ODD).to_numpy(zero_copy_only=False)
        for k in np.flatnonzero(~odd & ~pc.string_is_ascii(texts).to_numpy(zero_copy_only=False)):
            odd[k] = self.unknown(texts[k].as_py())
        plain = [self.lower(x) for x in texts.filter(pa.array(~odd)).to_pylist()]
        chunked = Chunked(pc.ascii_split_whitespace(pc.ascii_trim_whitespace(pa.array(plain, pa.string()))))
        chunk = self.chunk
        found = [chunk(x) for x in chunked.distinct]
        ids = pa.array([x[0] for x in found], pa.string())
        words = pa.array([x[1] for x in found], pa.string())
        tokens = np.array([x[0].count(" ") + bool(x[0]) for x in found], np.int64)
        counts = np.zeros(len(texts), np.int64)
        if len(plain):
            counts[~odd] = chunked.summed(tokens)
        ids, words = iter(chunked.joined(ids, " ")), iter(chunked.joined(words, " "))
        out: list[tuple[str, str]] = []
        for k, is_odd in enumerate(odd):
            if is_odd:
                out.append(self.encode(texts[k].as_py()))
                counts[k] = out[-1][0].count(" ") + bool(out[-1][0])
            else:
                out.append((next(ids).as_py(), next(words).as_py()))
        return counts, [x[0] for x in out], [x[1] for x in out]


@functools.lru_cache(maxsize=2)
def word_bpe(path: str) -> WordBpe:
    return WordBpe(path)


def encode_decode(docs: DataFrame, vocabulary: str, part: int = SLICE) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 per document; texts stream through Arrow, ``part`` bytes at once, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = word_bpe(vocabulary)
        sha = hashlib.sha256
        for whole in batches:
            for batch in slices(whole, size=part):
                counts, ids, texts = coder.encode_many(pc.fill_null(batch.column(1), ""))
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).cast(pa.int64()),
                        pa.array(counts),
                        pa.array([sha(x.encode()).hexdigest() for x in ids], pa.string()),
                        pa.array([sha(x.encode()).hexdigest() for x in texts], pa.string()),
                    ],
                    names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )
                if part < SLICE:
                    del counts, ids, texts
                    give_back()
            give_back()

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)
