"""Token ids in independent zstandard frames with a trailing seek table.

A file holds one frame per document (its ids, little-endian, 16 bits where the
vocabulary allows), then a skippable frame with the documents' ids, then the
seek table of the public seekable format: a skippable frame with, per frame,
compressed size, decompressed size and the low 32 bits of the content's XXH64,
closed by frame count, descriptor and magic number.  A reader fetches the tail,
then only the byte ranges of the documents it wants, and checks each.

Encoding splits a text at single spaces between non-space characters and before
single line ends between letters, digits or punctuation, which the
pre-tokenizer's pattern never crosses, a distinct stretch into pre-tokens by
that pattern, and lets the tokenizers library's model encode each distinct
pre-token; texts with special strings go to the library whole.

A task ends a file at ``FILE_BYTES`` or ``FILE_DOCS`` and begins the next, so that
files, their tables and a writer's memory stay bounded however much a task
gets.  Files are named by partition and a random part, written in full before
the row that names them is returned: a lost executor leaves at most unnamed files.

Defined results: null text counts as empty (its only id is the end id); null
doc_ids come first, with no number in the file's index; ties of doc_id keep
the input's order; a text of any length is one frame; columns beside doc_id and
text are not looked at; an empty table gives no file and no row.
"""

from __future__ import annotations

import functools
import re
import struct
import uuid
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tallygrid.llm.bpe import byte_symbols
from tallygrid.llm.chunks import Chunked, Recent, slices
from tallygrid.llm.files import store
from tallygrid.llm.shared import fresh_path, materialize

#: Fixed values of the public formats: skippable frames, the seek table's end, its checksum flag.
INDEX_MAGIC, SEEK_MAGIC, FOOTER_MAGIC, CHECKSUM_FLAG = 0x184D2A50, 0x184D2A5E, 0x8F92EAB1, 0x80
#: White space other than the space, and the two ways a space can touch white space or another space.
SPACING = r"  |[\t-\r\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}] | [\t-\r\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]|^ | $|<\|"
INNER_SPACE = re.compile(r"(?<=\S) (?=\S)")
#: A line end between signs that are no white space: a pre-token of its own.  A space before it makes it begin a stretch.
LINE_END = r"([\pL\pN\pP])\n([\pL\pN\pP])"
#: The public pre-tokenizer's pattern.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Signs that often end a word.
PLAIN_ENDS = frozenset(".,;:!?")
#: Distinct stretches of no plain form, and distinct pre-tokens, that a worker remembers twice over.
MEMORY = 220_000
#: A file ends behind the document that reaches one of these.
FILE_BYTES, FILE_DOCS = 256 << 20, 1 << 20
#: No document: the index entry of a null doc_id.
NO_ID = -(1 << 63)

MANIFEST = "path string, part int, nth int, docs long, tokens long"
ROWS = "doc_id long, start long, n_tokens long, ids_crc32 long"


class ByteBpe:
    """The library's ids of whole texts, each distinct stretch encoded once."""

    def __init__(self, path: str) -> None:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        import regex

        self.library = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.library.get_vocab_size() <= 1 << 16 else "<u4")
        self.code = "H" if self.dtype.itemsize == 2 else "I"
        self.special = [x.content for x in self.library.get_added_tokens_decoder().values()]
        self.pieces = regex.compile(PIECES).findall
        self.shown = dict(enumerate(byte_symbols()))
        self.of_piece = Recent(self._piece, MEMORY)
        self.memory = Recent(self._irregular, MEMORY)

    def _piece(self, piece: str) -> bytes:
        """One pre-token, by the library's model."""
        tokens = self.library.model.tokenize(piece.encode().decode("latin-1").translate(self.shown))
        return array(self.code, [x.id for x in tokens]).tobytes()

    def _stretch(self, stretch: str) -> bytes:
        first, inner = stretch[:1], stretch[1:]
        if first == "\n" and inner[:1].isalnum():  # the line end is a pre-token of its own
            return self.of_piece["\n"] + self._stretch(inner)
        if first == " " or first.isalpha():
            if inner.isalpha():
                return self.of_piece[stretch]
            if stretch[-1] in PLAIN_ENDS and inner[:-1].isalpha():  # no pre-token spans letters and signs
                return self.of_piece[stretch[:-1]] + self.of_piece[stretch[-1]]
        return self.memory[stretch]

    def _irregular(self, stretch: str) -> bytes:
        return b"".join([self.of_piece[x] for x in self.pieces(stretch)])

    def values(self, stretches: list[str]) -> list[bytes]:
        return list(map(self._stretch, stretches))

    def whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def _split(self, text: str) -> bytes:
        """Texts with unusual spacing or special strings."""
        if any(x in text for x in self.special):
            return self.whole(text)
        first, *rest = INNER_SPACE.split(text)
        return b"".join(self.values([first, *(" " + x for x in rest)])) if text else b""

    def encode_many(self, texts: pa.Array) -> list[bytes]:
        """Little-endian ids of each text; ``texts`` is a string array without nulls."""
        odd = pc.match_substring_regex(texts, SPACING)
        odd = pc.or_(odd, pc.equal(pc.binary_length(texts), 0))
        plain = texts.filter(pc.invert(odd))
        joined: Iterator = iter(())
        if len(plain):
            plain = pc.replace_substring_regex(plain, LINE_END, "\\1 \n\\2")
            # the first stretch has no space before it: mark it by one that is taken off again
            chunked = Chunked(pc.split_pattern(pc.binary_join_element_wise("", plain, " "), " "))
            heads = chunked.offsets[:-1] + 1
            first, inverse = np.unique(chunked.codes[heads], return_inverse=True)
            values = self.values([x if x[:1] in ("", "\n") else " " + x for x in chunked.distinct])
            values += self.values([chunked.distinct[k] for k in first])
            chunked.codes[heads] = len(chunked.distinct) + inverse
            joined = iter(chunked.joined(pa.array(values, pa.binary()), b""))
        return [self._split(x.as_py()) if is_odd else next(joined).as_py() for x, is_odd in zip(texts, odd.to_pylist())]


@functools.lru_cache(maxsize=2)
def byte_bpe(path: str) -> ByteBpe:
    return ByteBpe(path)


class FrameWriter:
    """One file: frames as they come, index and seek table at the end."""

    def __init__(self, sink, dtype: np.dtype) -> None:
        import zstandard

        self.sink, self.dtype = sink, dtype
        self.compress = zstandard.ZstdCompressor(level=1, write_content_size=True).compress
        self.table, self.index, self.tokens, self.bytes = array("I"), array("q"), 0, 0

    def add(self, doc_id: int | None, ids: bytes) -> None:
        import xxhash

        frame = self.compress(ids)
        self.sink.write(frame)
        self.table.extend((len(frame), len(ids), xxhash.xxh64_intdigest(ids) & 0xFFFFFFFF))
        self.bytes += len(frame)
        self.index.append(NO_ID if doc_id is None else doc_id)
        self.tokens += len(ids) // self.dtype.itemsize

    def close(self) -> None:
        index = struct.pack("<I", self.dtype.itemsize) + np.array(self.index, "<i8").tobytes()
        self.sink.write(struct.pack("<II", INDEX_MAGIC, len(index)) + index)
        self.table.extend((len(index) + 8, 0, 0))
        body = np.array(self.table, "<u4").tobytes()
        self.sink.write(struct.pack("<II", SEEK_MAGIC, len(body) + 9) + body)
        self.sink.write(struct.pack("<IBI", len(self.table) // 3, CHECKSUM_FLAG, FOOTER_MAGIC))
        self.sink.close()


class FrameReader:
    """Random access by document: only the frames asked for are fetched and decompressed."""

    def __init__(self, uri: str) -> None:
        import zstandard

        files, path = store(uri)
        self.file = files.open_input_file(path)
        self.decompress = zstandard.ZstdDecompressor().decompress
        end = self.file.size()
        frames, flags, magic = struct.unpack("<IBI", self._at(end - 9, 9))
        if magic != FOOTER_MAGIC or not flags & CHECKSUM_FLAG:
            raise ValueError(f"{uri}: no seek table with checksums")
        self.table = np.frombuffer(self._at(end - 9 - 12 * frames, 12 * frames), "<u4").reshape(-1, 3).astype(np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.table[:, 0])])
        index = self._at(int(self.starts[-2]) + 8, int(self.table[-1, 0]) - 8)
        self.dtype = np.dtype(f"<u{struct.unpack('<I', index[:4])[0]}")
        self.doc_ids = np.frombuffer(index[4:], "<i8")
        self.docs = frames - 1
        self.n_tokens = self.table[:-1, 1] // self.dtype.itemsize

    def _at(self, start: int, length: int) -> bytes:
        self.file.seek(start)
        return self.file.read(length)

    def read(self, nth: int) -> np.ndarray:
        """The ids of the file's nth document, checked."""
        return self._checked(nth, self._at(int(self.starts[nth]), int(self.table[nth, 0])))

    def _checked(self, nth: int, frame: bytes) -> np.ndarray:
        import xxhash

        ids = self.decompress(frame)
        if xxhash.xxh64_intdigest(ids) & 0xFFFFFFFF != self.table[nth, 2]:
            raise ValueError(f"frame {nth}: the checksum differs")
        return np.frombuffer(ids, self.dtype)

    def scan(self, most: int = 4 << 20) -> Iterator[tuple[int, np.ndarray]]:
        """All documents in order, fetched some megabytes at a time."""
        nth = 0
        while nth < self.docs:
            upto = max(nth + 1, min(self.docs, int(np.searchsorted(self.starts, self.starts[nth] + most, "right")) - 1))
            block = self._at(int(self.starts[nth]), int(self.starts[upto] - self.starts[nth]))
            for k in range(nth, upto):
                lo = int(self.starts[k] - self.starts[nth])
                yield k, self._checked(k, block[lo : lo + int(self.table[k, 0])])
            nth = upto


def write_token_files(docs: DataFrame, vocabulary: str, end_id: int = 0, folder: str | None = None, most_bytes: int = FILE_BYTES, most_docs: int = FILE_DOCS) -> DataFrame:
    """Write the files in ascending doc_id order; one manifest row per file (path, part, nth, docs, tokens)."""
    folder = folder or fresh_path(docs.sparkSession, "token-files")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        coder, writer, path, nth = byte_bpe(vocabulary), None, "", 0
        end = np.array([end_id], coder.dtype).tobytes()

        def opened() -> FrameWriter:
            nonlocal path
            path = f"{folder}/{part:06d}-{nth:04d}-{uuid.uuid4().hex}.ids.zst"
            files, inner = store(path)
            files.create_dir(inner.rsplit("/", 1)[0], recursive=True)
            return FrameWriter(files.open_output_stream(inner, compression=None), coder.dtype)

        def closed(writer: FrameWriter) -> pa.RecordBatch:
            writer.close()
            told = (path, part, nth, len(writer.index), writer.tokens)
            kinds = (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(told, kinds)], names=["path", "part", "nth", "docs", "tokens"])

        for whole in batches:
            for batch in slices(whole):
                for doc_id, ids in zip(batch.column(0).to_pylist(), coder.encode_many(pc.fill_null(batch.column(1), ""))):
                    writer = writer or opened()
                    writer.add(doc_id, ids + end)
                    if writer.bytes >= most_bytes or len(writer.index) >= most_docs:
                        yield closed(writer)
                        writer, nth = None, nth + 1
        if writer is not None:
            yield closed(writer)

    # the place in the input parts rows that share a doc_id, or have none
    ordered = docs.select("doc_id", "text", F.monotonically_increasing_id().alias("ord"))
    ranged = ordered.repartitionByRange("doc_id", "ord").sortWithinPartitions("doc_id", "ord")
    return materialize(ranged.select("doc_id", "text").mapInArrow(run, MANIFEST), "token-manifest")


def with_starts(manifest: DataFrame) -> DataFrame:
    """The manifest with start: the ids in all files before.  One row per file."""
    before = Window.orderBy("part", "nth").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.withColumn("start", F.coalesce(F.sum("tokens").over(before), F.lit(0)))


def read_token_files(manifest: DataFrame) -> DataFrame:
    """Per document, read back: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                reader = FrameReader(path)
                crcs = [zlib.crc32(ids.astype("<u4").tobytes()) for _, ids in reader.scan()]
                counts = reader.n_tokens
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(reader.doc_ids, mask=reader.doc_ids == NO_ID),
                        pa.array(start + np.cumsum(counts) - counts),
                        pa.array(counts),
                        pa.array(crcs, pa.int64()),
                    ],
                    names=["doc_id", "start", "n_tokens", "ids_crc32"],
                )

    # one task per file: rows are a few bytes, so size-based coalescing would put all files in one task
    files = with_starts(manifest).select("path", "start")
    return files.repartition(max(1, manifest.count()), "path").mapInArrow(run, ROWS)


def token_rows(docs: DataFrame, vocabulary: str, end_id: int = 0) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 per document, from the files."""
    return read_token_files(write_token_files(docs, vocabulary, end_id))
