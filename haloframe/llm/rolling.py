"""Vectorised hashes of words, windows and grams over Arrow batches of texts.

All hashes are polynomials modulo 2**64 over randomised byte values, read off prefix sums, then passed through a
finaliser. They depend on the hashed content alone: not on position, batch or worker.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text that are hashed at a time; a longer text is hashed alone.
CHUNK_BYTES = 1 << 20

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers = np.ones(1, _U)
_inverses = np.ones(1, _U)

BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on unsigned 64-bit numbers."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


BYTE_VALUES = mix64(np.arange(1, 257, dtype=_U) * _U(_BASE))
LOWER_VALUES = BYTE_VALUES.copy()
LOWER_VALUES[65:91] = BYTE_VALUES[97:123]


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least ``n`` of each."""
    global _powers, _inverses
    if len(_powers) < n:
        size = max(n, 2 * len(_powers), CHUNK_BYTES + 1)

        def table(base: int) -> np.ndarray:
            out = np.full(size, base, _U)
            out[0] = 1
            return np.multiply.accumulate(out)

        _powers, _inverses = table(_BASE), table(_INVERSE)
    return _powers, _inverses


class Spans:
    """Hashes of any [start, end) of a sequence of unsigned 64-bit values."""

    def __init__(self, values: np.ndarray):
        powers, self.inverses = _tables(len(values) + 1)
        self.sums = np.zeros(len(values) + 1, _U)
        np.cumsum(values * powers[: len(values)], out=self.sums[1:])

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.sums[end] - self.sums[start]) * self.inverses[start] + (end - start).astype(_U))

    def fixed(self, length: int) -> np.ndarray:
        """Hashes of all spans of one length, by start."""
        n = len(self.sums) - length
        if n <= 0:
            return np.zeros(0, _U)
        return mix64((self.sums[length:] - self.sums[:n]) * self.inverses[:n] + _U(length))


def texts(batch: pa.RecordBatch, column: str) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; null counts as empty."""
    col = batch.column(batch.schema.get_field_index(column))
    if col.null_count:
        col = col.fill_null(b"" if pa.types.is_binary(col.type) or pa.types.is_large_binary(col.type) else "")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    _, offs, data = col.buffers()
    offsets = np.frombuffer(offs, np.int64 if wide else np.int32, len(col) + 1 + col.offset)[col.offset :].astype(np.int64)
    body = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return body[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(batch: pa.RecordBatch, column: str) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole texts of about ``CHUNK_BYTES``."""
    if not batch.num_rows:
        return
    body, offsets = texts(batch, column)
    row = 0
    while row < batch.num_rows:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + CHUNK_BYTES, "right")) - 1)
        end = min(end, batch.num_rows)
        yield row, end, body[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


class Words:
    """Words (runs of bytes other than ASCII white space) of consecutive texts, with hashes and owners."""

    def __init__(self, body: np.ndarray, offsets: np.ndarray, values: np.ndarray = BYTE_VALUES):
        n = len(body)
        ink = np.zeros(n + 1, bool)
        np.logical_not(BLANK[body], out=ink[:n])
        first = ink[:n].copy()
        first[1:] &= ~ink[: n - 1]
        last = ink[:n] & ~ink[1:]
        cuts = offsets[1:-1]
        cuts = cuts[(cuts > 0) & (cuts < n)]
        first[cuts] = ink[cuts]
        last[cuts - 1] = ink[cuts - 1]
        self.start = np.flatnonzero(first)
        self.end = np.flatnonzero(last) + 1
        self.hash = Spans(values[body]).hash(self.start, self.end)
        self.doc = np.searchsorted(offsets, self.start, "right") - 1
        #: Index of each text's first word, and one more for the end.
        self.of_doc = np.searchsorted(self.start, offsets, "left")

    @property
    def count(self) -> np.ndarray:
        return np.diff(self.of_doc)


_INDEX_BITS = 28
_INDEX = _U((1 << _INDEX_BITS) - 1)


def window_minima(grams: np.ndarray, window: int) -> np.ndarray:
    """Position of the least gram in each run of ``window`` grams, the last one of equals; by start."""
    n = len(grams)
    if n < window:
        return np.zeros(0, np.int64)
    keys = (grams & ~_INDEX) | (_INDEX - np.arange(n, dtype=_U))
    span = 1
    while 2 * span <= window:
        keys = np.minimum(keys[: len(keys) - span], keys[span:])
        span *= 2
    rest = window - span
    if rest:
        keys = np.minimum(keys[: len(keys) - rest], keys[rest:])
    return (_INDEX - (keys & _INDEX)).astype(np.int64)


class Anchors:
    """Fixed-length windows of texts, each owned by the least gram inside it; equal windows have equal owners.

    ``unit`` counts words or bytes. A run is a stretch of consecutive windows [first, last] with one owner.
    """

    def __init__(self, values: np.ndarray, of_doc: np.ndarray, window: int, gram: int):
        grams = Spans(values).fixed(gram)
        owner = window_minima(grams, window - gram + 1)
        counts = np.diff(of_doc)
        docs = np.repeat(np.arange(len(counts)), counts)[: len(owner)]
        ok = np.arange(len(owner)) + window <= of_doc[docs + 1] if len(owner) else np.zeros(0, bool)
        starts = np.flatnonzero(ok)
        doc, own = docs[starts], owner[starts]
        new = np.ones(len(starts), bool)
        new[1:] = (own[1:] != own[:-1]) | (doc[1:] != doc[:-1])
        at = np.flatnonzero(new)
        self.first = starts[at]
        self.last = starts[np.append(at[1:], len(starts)) - 1] if len(at) else at
        self.doc = doc[at]
        self.gram = grams[own[at]].view(np.int64)
        #: Where the owning gram starts.
        self.at = own[at]
        #: Index of each text's first run, and one more for the end.
        self.of_doc = np.searchsorted(self.doc, np.arange(len(counts) + 1), "left")


def lists(values: np.ndarray, offsets: np.ndarray, kind: pa.DataType) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(values, kind))
