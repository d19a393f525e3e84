"""Vectorised word and n-gram hashing over the UTF-8 buffers of Arrow string columns.

Words are maximal runs of bytes other than space and 0x09-0x0D, which never occur inside a multi-byte UTF-8
character, so everything works on raw bytes and no Python string is built for a word. A word's hash is a
polynomial over its bytes modulo 2**64, finished with a bit mixer; an n-gram's hash is a polynomial over the
hashes of its words. Buffers are walked in slices, so memory follows the slice and the longest word, not the text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SEPARATORS = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
_IS_WORD = np.ones(256, dtype=bool)
_IS_WORD[list(SEPARATORS)] = False
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_SLICE = 1 << 20
_powers: dict[int, np.ndarray] = {}


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept for the process at power-of-two lengths."""
    have = _powers.get(int(base))
    if have is None or len(have) < n:
        size = 1 << max(10, int(n - 1).bit_length())
        have = np.full(size, base, dtype=np.uint64)
        have[0] = 1
        have = np.cumprod(have, dtype=np.uint64)
        _powers[int(base)] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit integers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows; a null counts as an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


@dataclass
class Words:
    """Words of a run of rows: byte spans, hashes, and where each row's words begin (rows + 1 entries)."""

    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray | None
    first: np.ndarray


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = False, hashed: bool = True) -> Words:
    inside = _IS_WORD[data]
    edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1 if len(inside) else np.zeros(0, dtype=np.int64)
    breaks = np.unique(np.concatenate([edge, offsets]))
    breaks = breaks[breaks < len(data)]
    keep = inside[breaks] if len(breaks) else np.zeros(0, dtype=bool)
    ends = np.append(breaks[1:], len(data))
    start, end = breaks[keep], ends[keep] if len(breaks) else breaks
    first = np.searchsorted(start, offsets, side="left")
    return Words(start, end, _hash_spans(data, start, end, lower) if hashed else None, first)


def _hash_spans(data: np.ndarray, start: np.ndarray, end: np.ndarray, lower: bool = False) -> np.ndarray:
    out = np.empty(len(start), dtype=np.uint64)
    i = 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(start, start[i] + _SLICE, side="left")))
        lo, hi = int(start[i]), int(end[j - 1])
        piece = data[lo:hi]
        if lower:
            piece = _LOWER[piece]
        n = hi - lo
        power, back = powers(_BASE, n + 1), powers(_INVERSE, n + 1)
        sums = np.empty(n + 1, dtype=np.uint64)
        sums[0] = 0
        np.cumsum((piece.astype(np.uint64) + np.uint64(1)) * power[:n], out=sums[1:])
        s, e = start[i:j] - lo, end[i:j] - lo
        out[i:j] = mix((sums[e] - sums[s]) * back[s] ^ (e - s).astype(np.uint64))
        i = j
    return out


def ngrams(hashes: np.ndarray, n: int, base: int = 0xD6E8FEB86659FD93) -> np.ndarray:
    """Hashes of the n consecutive items from each place on (len - n + 1 of them), by doubling."""
    count = len(hashes) - n + 1
    if count <= 0:
        return np.zeros(0, dtype=np.uint64)
    power, have = base | 1, 1  # base**have
    run, out, done = hashes, None, 0
    while True:
        if n & have:
            out = run[:count] if out is None else out * np.uint64(power) + run[done : done + count]
            done += have
        if done == n:
            return mix(out)
        run = run[:-have] * np.uint64(power) + run[have:]
        have *= 2
        power = power * power & 0xFFFFFFFFFFFFFFFF


def sliding(values: np.ndarray, width: int, best=np.minimum) -> np.ndarray:
    """The least (or greatest) of each `width` consecutive values."""
    count = len(values) - width + 1
    if count <= 0:
        return values[:0]
    run, have = values, 1
    while have * 2 <= width:
        run = best(run[:-have], run[have:])
        have *= 2
    return best(run[:count], run[width - have : width - have + count])


def rows_of(first: np.ndarray) -> np.ndarray:
    """The row of each word."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def whole(first: np.ndarray, n: int, count: int) -> np.ndarray:
    """Which of the `count` n-grams lie within one row."""
    row = rows_of(first)
    return row[:count] == row[n - 1 : n - 1 + count]


def slices(column: pa.Array, most: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about `most` bytes of text each; a longer text makes a range of its own."""
    _, offsets = utf8(column)
    i, rows = 0, len(offsets) - 1
    while i < rows:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, side="right")) - 1)
        yield i, j
        i = j
