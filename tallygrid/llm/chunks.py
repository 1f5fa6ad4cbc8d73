"""Texts as codes into a batch's distinct stretches, with Arrow kernels.

A tokenizer's work repeats: a batch of a few megabytes holds far fewer distinct
stretches than stretches.  ``Chunked`` keeps the codes; ``joined`` puts one
value per distinct stretch back together per text.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Text bytes that are worked on at once.
SLICE = 4 << 20


def give_back() -> None:
    """Return memory that a finished batch no longer needs to the system; workers live on through many stages."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


class Recent(dict):
    """Values by key, made when first asked for; two generations of at most ``most`` keys bound the memory."""

    def __init__(self, make: Callable, most: int) -> None:
        super().__init__()
        self.make, self.most, self.old = make, most, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value


def slices(batch: pa.RecordBatch, text_column: int = 1, size: int = SLICE) -> Iterator[pa.RecordBatch]:
    """The batch in parts of about ``size`` text bytes, one row at least."""
    sizes = pc.fill_null(pc.binary_length(batch.column(text_column)), 0).to_numpy(zero_copy_only=False)
    group = np.cumsum(sizes, dtype=np.int64) // size
    cuts = np.flatnonzero(np.diff(group, prepend=-1, append=-1)) if len(sizes) else []
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        yield batch.slice(lo, hi - lo)


class Chunked:
    """Lists of stretches, one list per text: ``offsets``, ``codes``, ``distinct``."""

    def __init__(self, lists: pa.ListArray) -> None:
        self.offsets = np.array(lists.offsets.to_numpy(), dtype=np.int64)
        encoded = lists.values.slice(self.offsets[0], self.offsets[-1] - self.offsets[0]).dictionary_encode()
        self.offsets -= self.offsets[0]
        self.codes = encoded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        self.distinct: list[str] = encoded.dictionary.to_pylist()

    def joined(self, values: pa.Array, between: str | bytes) -> pa.Array:
        """Per text its stretches' values joined; ``values`` has one per code."""
        return pc.binary_join(pa.ListArray.from_arrays(pa.array(self.offsets, pa.int32()), values.take(pa.array(self.codes))), between)

    def summed(self, values: np.ndarray) -> np.ndarray:
        upto = np.concatenate([[0], np.cumsum(values[self.codes])])
        return upto[self.offsets[1:]] - upto[self.offsets[:-1]]
