"""Vectorised word scanning over the raw UTF-8 bytes of Arrow string columns.

A batch of texts is scanned in pieces of about a quarter megabyte of whole texts; a single longer text is a
piece of its own.  Every word gets a 64-bit polynomial hash over randomised byte values, computed for the
whole piece by one prefix sum, so no Python object is made per word.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession

PIECE_BYTES = 1 << 18
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_SPACE = [32, *range(9, 14)]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words with full avalanche (the public splitmix64 finaliser)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _lowered() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def white_space_words() -> np.ndarray:
    """Byte table: a word is a run of anything but blank, tab, LF, VT, FF, CR."""
    table = np.ones(256, bool)
    table[_SPACE] = False
    return table


def letter_words() -> np.ndarray:
    """Byte table: a word is a run of ASCII letters and digits and of all non-ASCII bytes."""
    table = np.zeros(256, bool)
    table[48:58] = table[65:91] = table[97:123] = table[128:] = True
    return table


LOWER = _lowered()
_VALUES = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))[LOWER] | np.uint64(1)
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "up" not in _POWERS or len(_POWERS["up"]) < n:
        size = max(n, PIECE_BYTES + 64)
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _POWERS[name] = np.multiply.accumulate(steps)
    return _POWERS["up"], _POWERS["down"]


@dataclass
class Piece:
    """Whole texts ``first .. first + n`` of a batch: their bytes, text borders, and words."""

    first: int
    data: np.ndarray
    borders: np.ndarray  # n + 1 byte positions
    starts: np.ndarray  # of words, in bytes
    ends: np.ndarray
    first_word: np.ndarray  # n + 1 word positions
    hashes: np.ndarray

    @property
    def n(self) -> int:
        return len(self.borders) - 1

    def text_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.n), np.diff(self.first_word))


def byte_view(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of a string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    kind = np.dtype(np.int64 if wide else np.int32)
    if offsets is None or not len(column):
        return np.zeros(len(column) + 1, np.int64), np.zeros(0, np.uint8)
    offs = np.frombuffer(offsets, kind, len(column) + 1, column.offset * kind.itemsize).astype(np.int64)
    return offs, np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)


def pieces(column: pa.Array, table: np.ndarray, limit: int = PIECE_BYTES, hashed: bool = True) -> Iterator[Piece]:
    """Scan a column of texts into pieces of at most ``limit`` bytes, one text at least."""
    offs, data = byte_view(column)
    n, at = len(offs) - 1, 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offs, offs[at] + limit, "right")) - 1)
        yield scan(data[offs[at] : offs[to]], offs[at : to + 1] - offs[at], table, at, hashed)
        at = to


def scan(data: np.ndarray, borders: np.ndarray, table: np.ndarray, first: int = 0, hashed: bool = True) -> Piece:
    size = len(data)
    inside = table[data]
    head = np.zeros(size + 1, bool)  # a text begins here
    head[borders] = True
    before = np.empty(size, bool)
    before[1:] = inside[:-1]
    after = np.empty(size, bool)
    after[:-1] = inside[1:]
    if size:
        before[0] = after[-1] = False
    starts = np.flatnonzero(inside & (~before | head[:size]))
    ends = np.flatnonzero(inside & (~after | head[1:])) + 1
    first_word = np.searchsorted(starts, borders)
    hashes = np.zeros(0, np.uint64)
    if hashed and len(starts):
        hashes = _hash(data, starts, ends)
    return Piece(first, data, borders, starts, ends, first_word, hashes)


def _hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    up, down = _powers(len(data) + 1)
    total = np.empty(len(data) + 1, np.uint64)
    total[0] = 0
    np.cumsum(_VALUES[data] * up[: len(data)], out=total[1:])
    return mix64((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def shingles(piece: Piece, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``k`` words of each text and n + 1 borders of the texts in them.

    A text with fewer words but one at least has its whole word sequence as its only shingle.
    """
    w = piece.hashes
    counts = np.diff(piece.first_word)
    n_of = np.where(counts >= k, counts - k + 1, np.minimum(counts, 1))
    borders = np.concatenate([[0], np.cumsum(n_of)])
    if not len(w):
        return np.zeros(0, np.uint64), borders
    padded = np.concatenate([w, np.zeros(k, np.uint64)])
    factor = np.uint64(1)
    run = np.zeros(len(w), np.uint64)
    for j in range(k):
        run += padded[j : j + len(w)] * factor
        factor = np.uint64((int(factor) * 0xA0761D6478BD642F) & (2**64 - 1))
    left = np.repeat(np.maximum(counts, 0), counts) - (np.arange(len(w)) - np.repeat(piece.first_word[:-1], counts))
    whole = left >= k
    short = np.flatnonzero((counts > 0) & (counts < k))
    for t in short:
        at, m = piece.first_word[t], counts[t]
        value, factor = 0, 1
        for h in w[at : at + m]:
            value = (value + int(h) * factor) & (2**64 - 1)
            factor = (factor * 0xA0761D6478BD642F) & (2**64 - 1)
        run[at] = np.uint64((value + 0x51ED270B * int(m)) & (2**64 - 1))
        whole[at] = True
    return mix64(run[whole]), borders


def gapped(piece: Piece, places: tuple[int, ...]) -> np.ndarray:
    """Hashes of the words at ``places`` (the first is 0) of all runs that long of each text; without a gap those of ``shingles``."""
    w, span = piece.hashes, places[-1] + 1
    counts = np.diff(piece.first_word)
    padded = np.concatenate([w, np.zeros(span, np.uint64)])
    run, factor = np.zeros(len(w), np.uint64), np.uint64(1)
    for o in places:
        run += padded[o : o + len(w)] * factor
        factor = np.uint64((int(factor) * 0xA0761D6478BD642F) & (2**64 - 1))
    left = np.repeat(counts, counts) - (np.arange(len(w)) - np.repeat(piece.first_word[:-1], counts))
    return mix64(run[left >= span])


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def list_array(values: np.ndarray, borders: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(borders, pa.int32()), pa.array(values, kind))


#: Whole texts travel in batches of so many rows, and bytes where Spark has a bound for them: the default of 10,000
#: rows makes batches of any size when texts are long, several at once on either side of the pipe.
BATCH_ROWS, BATCH_BYTES = 1000, 8 << 20


def bound_batches(spark: SparkSession) -> None:
    """Set the session's Arrow batch bounds, unless it has smaller ones in plain numbers."""
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        now = spark.conf.get(key, "1000000000")
        if not (now.isdigit() and 0 < int(now) <= most):
            spark.conf.set(key, str(most))


def released(kernel: Callable) -> Callable:
    """A batch kernel that gives its task's memory back at the end: reused workers would hold on to it for the executor's life.

    Bounds the batches of the active session as well.
    """
    if session := SparkSession.getActiveSession():
        bound_batches(session)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from kernel(batches)
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # not every C library can trim
            ctypes.CDLL(None).malloc_trim(0)

    return run
