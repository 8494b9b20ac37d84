"""Vectorised text kernels over Arrow batches, shared by the operators.

A *word* is a maximal run of bytes other than 0x20 and 0x09-0x0D, which for
UTF-8 is the same as the pattern ``[^\\x20\\x09-\\x0D]+`` on code points.  All
kernels work on a *piece*: consecutive rows of a batch holding a few megabytes
of text, so that memory does not grow with the batch.  One text longer than a
piece forms a piece of its own.  A null text counts as an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

PIECE_BYTES = 1 << 20

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_S27, _S30, _S31 = np.uint64(27), np.uint64(30), np.uint64(31)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser that spreads every input bit over the word."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> _S30
    x *= _M1
    x ^= x >> _S27
    x *= _M2
    x ^= x >> _S31
    return x


def _series(seed: int, n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))


_BYTE_VALUE, _BYTE_VALUE_2 = _series(11, 256), _series(5003, 256)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_SEQ = np.uint64(0xD6E8FEB86659FD93)

IS_SPACE = np.zeros(256, bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


class _Powers:
    """Powers of an odd base modulo 2^64, grown on demand."""

    def __init__(self, base: np.uint64):
        self.base, self.known = base, np.ones(1, np.uint64)

    def upto(self, n: int) -> np.ndarray:
        if len(self.known) < n:
            m = max(n, 2 * len(self.known))
            factors = np.full(m, self.base)
            factors[0] = 1
            self.known = np.multiply.accumulate(factors)
        return self.known[:n]


_byte_powers, _byte_powers_2 = _Powers(_BASE), _Powers(np.uint64(0xC2B2AE3D27D4EB4F))
_seq_powers = _Powers(_SEQ)
_seq_inverse = _Powers(np.uint64(pow(int(_SEQ), -1, 1 << 64)))


@dataclass
class Piece:
    """Some rows of a batch: their texts in one buffer and the words in it."""

    first: int  # index of the first row in its batch
    data: np.ndarray  # uint8, all texts end to end
    offsets: np.ndarray  # int64, rows + 1
    start: np.ndarray | None = None  # of words, in data
    end: np.ndarray | None = None
    doc: np.ndarray | None = None  # row of each word, from 0

    @property
    def rows(self) -> int:
        return len(self.offsets) - 1

    def find_words(self) -> Piece:
        n = len(self.data)
        if not n:
            self.start = self.end = self.doc = np.zeros(0, np.int64)
            return self
        solid = ~IS_SPACE[self.data]
        edge = np.zeros(n + 1, bool)
        edge[self.offsets] = True
        first = solid.copy()
        first[1:] &= ~solid[:-1] | edge[1:-1]
        last = solid
        last[:-1] &= ~solid[1:] | edge[1:-1]
        self.start, self.end = np.flatnonzero(first), np.flatnonzero(last) + 1
        self.doc = np.searchsorted(self.offsets[1:], self.start, side="right")
        return self

    def counts(self) -> np.ndarray:
        return np.bincount(self.doc, minlength=self.rows)

    def word_hashes(self, lower: bool = False) -> np.ndarray:
        return span_hashes(LOWER[self.data] if lower else self.data, self.start, self.end)

    def text(self, row: int) -> str:
        return self.data[self.offsets[row] : self.offsets[row + 1]].tobytes().decode("utf-8", "replace")


def pieces(column: pa.Array, target: int = PIECE_BYTES, words: bool = True) -> Iterator[Piece]:
    """Cuts a string column into pieces."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    n = len(column)
    if not n:
        return
    _, where, body = column.buffers()
    offsets = np.frombuffer(where, np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(body, np.uint8) if body is not None and body.size else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        upto = int(np.searchsorted(offsets, offsets[row] + target, side="right")) - 1
        upto = min(max(upto, row + 1), n)
        piece = Piece(row, data[offsets[row] : offsets[upto]], offsets[row : upto + 1] - offsets[row])
        yield piece.find_words() if words else piece
        row = upto


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool = False) -> np.ndarray:
    """64-bit hashes of the non-empty byte spans, which may not overlap; the second kind does not follow from the first."""
    value, powers = (_BYTE_VALUE_2, _byte_powers_2) if second else (_BYTE_VALUE, _byte_powers)
    if not len(start):
        return np.zeros(0, np.uint64)
    size = end - start
    at = np.cumsum(size) - size
    inside = np.arange(int(at[-1] + size[-1])) - np.repeat(at, size)
    taken = data[inside + np.repeat(start, size)]
    values = value[taken] * powers.upto(int(size.max()))[inside]
    return mix(np.add.reduceat(values, at) + size.astype(np.uint64))


def run_hashes(words: np.ndarray, length: int) -> np.ndarray:
    """Hash of every run of so many consecutive word hashes; empty if there is none."""
    n = len(words)
    if n < length:
        return np.zeros(0, np.uint64)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(words * _seq_powers.upto(n), out=total[1:])
    return (total[length:] - total[:-length]) * _seq_inverse.upto(n)[: n - length + 1]


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Least value of every so many consecutive ones, by doubling."""
    have, out = 1, values
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[:-step], out[step:]) if len(out) > step else out[:0]
        have += step
    return out


def with_columns(batch: pa.RecordBatch, **new: pa.Array) -> pa.RecordBatch:
    """The batch with columns appended; those of the same name give way."""
    names = [n for n in batch.schema.names if n not in new]
    return pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), *new.values()], [*names, *new])
