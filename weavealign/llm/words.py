"""Vectorised word and window hashes over Arrow text, without a Python object per word.

A word's hash is a polynomial over its bytes modulo 2^64, read off prefix sums and finalised by mixing; windows of
words are hashed the same way over word hashes. Memory follows the chunk, not the batch; a text longer than a chunk
is hashed in parts cut at white space, so that a long text costs eight bytes a word.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

CHUNK = 1 << 18
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
U = np.uint64
_BYTE, _WORD = 0x9E3779B97F4A7C15 | 1, 0xC2B2AE3D27D4EB4F | 1
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base^i and base^-i modulo 2^64 for i < n at least."""
    have = _powers.get(base)
    if have is None or len(have[0]) < n:
        size = max(CHUNK, 1 << (n - 1).bit_length())
        inverse = pow(base, -1, 1 << 64)

        def table(b: int) -> np.ndarray:
            out = np.full(size, b, U)
            out[0] = 1
            return np.multiply.accumulate(out)

        have = _powers[base] = (table(base), table(inverse))
    return have


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (two rounds of multiply and shift)."""
    h = h ^ (h >> U(33))
    h = h * U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    h ^= h >> U(33)
    return h


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string or binary column and the row offsets into them; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    _, offsets, data = column.buffers()
    o = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    d = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return d, o


@dataclass
class Words:
    """Rows lo..hi of a batch: a hash, first byte and end byte (in the chunk) for each word; doff: row offsets."""

    lo: int
    hi: int
    data: np.ndarray
    h: np.ndarray
    start: np.ndarray
    end: np.ndarray
    doff: np.ndarray

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(self.hi - self.lo), np.diff(self.doff))

    def inside(self, width: int) -> np.ndarray:
        """For each of the windows of that width: do all its words lie in one row?"""
        d = self.doc
        return d[: max(0, len(d) - width + 1)] == d[width - 1 :]


def bounds(data: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and end byte of each word; rows: where rows begin and end."""
    ink = ~SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[rows] = True
    before = np.zeros(len(data), bool)
    before[1:] = ink[:-1]
    start = np.flatnonzero(ink & (~before | edge[:-1]))
    after = np.zeros(len(data), bool)
    after[:-1] = ink[1:]
    return start, np.flatnonzero(ink & (~after | edge[1:])) + 1


def hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    if not len(start):
        return np.zeros(0, U)
    up, down = powers(_BYTE, len(data))
    sums = np.zeros(len(data) + 1, U)
    np.cumsum((data.astype(U) + U(1)) * up[: len(data)], out=sums[1:])
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(U))


def iter_words(data: np.ndarray, offsets: np.ndarray, fold: bool | np.ndarray = False, hashed: bool = True) -> Iterator[Words]:
    """fold: a table of bytes to read instead of each byte, or True for lower case A-Z."""
    byte = FOLD if fold is True else fold
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + CHUNK, "right")) - 1)
        part = data[offsets[lo] : offsets[hi]]
        part = part if byte is False else byte[part]
        rows = (offsets[lo : hi + 1] - offsets[lo]).astype(np.int64)
        if len(part) <= 2 * CHUNK:
            s, e = bounds(part, rows)
            h = hashes(part, s, e) if hashed else np.zeros(0, U)
        else:  # one long text
            got, at = [], 0
            while at < len(part):
                cut = min(len(part), at + CHUNK)
                while cut < len(part) and not len(gap := np.flatnonzero(SPACE[part[at:cut]])):
                    cut = min(len(part), cut + CHUNK)
                if cut < len(part):
                    cut = at + int(gap[-1]) + 1
                s, e = bounds(piece := part[at:cut], np.array([0, cut - at]))
                got.append((hashes(piece, s, e) if hashed else np.zeros(0, U), s + at, e + at))
                at = cut
            h, s, e = (np.concatenate(x) for x in zip(*got, strict=True))
        yield Words(lo, hi, part, h, s, e, np.searchsorted(s, rows))
        lo = hi


def window_hashes(h: np.ndarray, width: int, salt: int = 0) -> np.ndarray:
    """A hash for every run of width words, whatever row they are in."""
    n = len(h)
    if n < width:
        return np.zeros(0, U)
    up, down = powers(_WORD + 2 * salt, n)
    sums = np.zeros(n + 1, U)
    np.cumsum((h ^ U(salt * 0x9E3779B9)) * up[:n], out=sums[1:])
    return mix((sums[width:] - sums[:-width]) * down[: n - width + 1] + U(width + salt))


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """min(x[i : i + width]) for each i, by doubling."""
    if len(x) < width:
        return x[:0]
    done, out = 1, x
    while done < width:
        step = min(done, width - done)
        out = np.minimum(out[: len(out) - step], out[step:])
        done += step
    return out


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def lists(values: np.ndarray, sizes: np.ndarray, kind: pa.DataType | None = None) -> pa.ListArray:
    """A list column from one flat array."""
    off = np.zeros(len(sizes) + 1, np.int32)
    np.cumsum(sizes, out=off[1:])
    return pa.ListArray.from_arrays(pa.array(off), pa.array(values, kind))
