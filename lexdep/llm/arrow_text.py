"""Shared numpy views of text batches: joined UTF-8 buffers, words, span hashes, ragged gathers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from lexdep.functions.shipping import ship

#: Bytes of text handled at once by one Python worker.
BLOCK_BYTES = 1_000_000

_SPACES = np.zeros(256, bool)
_SPACES[[0x20, *range(0x09, 0x0E)]] = True

_ROOT = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1
_BYTE_CODE = np.random.default_rng(20).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_powers: tuple[np.ndarray, np.ndarray] | None = None


def blocks(batches: Iterator[pa.RecordBatch], text: str, limit: int = BLOCK_BYTES) -> Iterator[pa.RecordBatch]:
    """Non-empty slices of the batches with about `limit` bytes of text each (one longer text makes its own slice)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0).to_numpy(zero_copy_only=False)
        block = np.cumsum(sizes, dtype=np.int64) // limit
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if b > a:
                yield batch.slice(a, b - a)


def map_arrow(df: DataFrame, run, schema) -> DataFrame:
    """mapInArrow, with this package at hand on every executor."""
    ship(df.sparkSession)
    return df.mapInArrow(run, schema)


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def as_bytes(array: pa.Array) -> list[bytes]:
    """UTF-8 of each text; null gives empty."""
    return pc.fill_null(array.cast(pa.binary()), b"").to_pylist()


def as_text(array: pa.Array) -> list[str]:
    return pc.fill_null(array, "").to_pylist()


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if _powers is None or len(_powers[0]) < n:
        size = max(n, BLOCK_BYTES * 5 // 4)
        forth = np.full(size, _ROOT, np.uint64)
        back = np.full(size, pow(_ROOT, -1, 1 << 64), np.uint64)
        forth[0] = back[0] = 1
        _powers = np.multiply.accumulate(forth), np.multiply.accumulate(back)
    return _powers


class Joined:
    """Texts of a block joined by newlines in one byte array, with words found and hashed."""

    def __init__(self, texts: list[bytes], inside: np.ndarray | None = None):
        """inside: whether each of the 256 bytes belongs to words, if these are not all but white space."""
        self.n = len(texts)
        lengths = np.fromiter(map(len, texts), np.int64, self.n)
        self.data = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
        self.starts = np.concatenate(([0], np.cumsum(lengths + 1)[:-1])) if self.n else np.zeros(0, np.int64)
        self.in_word = ~_SPACES[self.data] if inside is None else inside[self.data]
        edge = np.flatnonzero(np.diff(np.concatenate(([False], self.in_word, [False])).view(np.int8)))
        self.word_start, self.word_end = edge[::2], edge[1::2]
        self.word_doc = np.searchsorted(self.starts, self.word_start, "right") - 1
        self._prefix: np.ndarray | None = None

    def span_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """64-bit hash of the bytes of each span, by its content alone."""
        forth, back = _power_tables(len(self.data) + 1)
        if self._prefix is None:
            terms = _BYTE_CODE[self.data]
            terms *= forth[: len(terms)]
            self._prefix = np.concatenate((np.zeros(1, np.uint64), np.cumsum(terms, dtype=np.uint64)))
        return mix((self._prefix[end] - self._prefix[start]) * back[start] + (end - start).astype(np.uint64))

    def word_hash(self) -> np.ndarray:
        return self.span_hash(self.word_start, self.word_end)

    def per_doc(self, flags: np.ndarray) -> np.ndarray:
        """Number of set flags (one a byte) in each text."""
        return np.add.reduceat(flags, self.starts, dtype=np.int64) if self.n else np.zeros(0, np.int64)

    def count(self, docs: np.ndarray) -> np.ndarray:
        return np.bincount(docs, minlength=self.n).astype(np.int64)


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices of all elements of the runs that begin at `starts`, run after run."""
    total = int(lengths.sum())
    ends = np.cumsum(lengths)
    return np.arange(total) + np.repeat(starts - (ends - lengths), lengths)
