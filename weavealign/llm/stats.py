"""Per-text counts that several operators share, vectorised over Arrow text."""

from __future__ import annotations

import numpy as np

from weavealign.llm.words import U, Words, mix, window_hashes

SYMBOL = np.zeros(256, bool)
SYMBOL[np.frombuffer(b"#*$%&|<>", np.uint8)] = True
UPPER, DIGIT = np.zeros(256, bool), np.zeros(256, bool)
UPPER[65:91], DIGIT[48:58] = True, True
LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = LETTER[128:] = True
PUNCT = np.zeros(256, bool)
PUNCT[np.frombuffer(b".,;:!?'\"()-", np.uint8)] = True


def per(counted: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Sums of a flag or number over byte ranges: rows are where ranges begin, and the end."""
    c = np.zeros(len(counted) + 1, np.int64)
    np.cumsum(counted, out=c[1:])
    return c[rows[1:]] - c[rows[:-1]]


def repeated_words(w: Words, width: int = 3) -> np.ndarray:
    """For each row: words in windows of that width which the row holds twice or more."""
    n = len(w.h)
    out = np.zeros(w.hi - w.lo, np.int64)
    if n < width:
        return out
    doc, ok = w.doc, w.inside(width)
    key = mix(window_hashes(w.h, width) ^ mix(doc[: n - width + 1].astype(U) + U(1)))
    at = np.flatnonzero(ok)
    order = at[np.argsort(key[at])]
    k = key[order]
    same = np.zeros(len(k) + 1, bool)
    same[1:-1] = k[1:] == k[:-1]
    twice = order[same[1:] | same[:-1]]
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, twice, 1)
    np.add.at(edge, twice + width, -1)
    covered = np.cumsum(edge)[:-1] > 0
    return np.bincount(doc[covered], minlength=w.hi - w.lo).astype(np.int64)


class Lines:
    """The lines (between newlines) with a word, of the rows of a chunk."""

    def __init__(self, w: Words, rows: np.ndarray):
        cut = np.flatnonzero(w.data == 10)
        edges = np.unique(np.concatenate([rows, cut + 1]))
        edges = edges[edges <= len(w.data)]
        lo = np.searchsorted(w.start, edges)  # first word at or after each edge
        self.row = np.searchsorted(rows, edges[:-1], "right") - 1
        some = lo[1:] > lo[:-1]
        self.row, self.first, self.last = self.row[some], lo[:-1][some], lo[1:][some]
        self.begin, self.end = edges[:-1][some], edges[1:][some]
        self.stop = self.end - (w.data[self.end - 1] == 10)

    def __len__(self) -> int:
        return len(self.row)


def line_hashes(w: Words, lines: Lines) -> np.ndarray:
    """A hash of each line's exact bytes and its row."""
    from weavealign.llm.words import hashes

    return mix(hashes(w.data, lines.begin, lines.stop) ^ mix(lines.row.astype(U) + U(7)))


def duplicate_flags(key: np.ndarray) -> np.ndarray:
    """True where an equal key stands earlier."""
    order = np.argsort(key, kind="stable")
    k = key[order]
    dup = np.zeros(len(key), bool)
    dup[order[1:]] = k[1:] == k[:-1]
    return dup


def row_bytes(w: Words, offsets: np.ndarray) -> np.ndarray:
    return (offsets[w.lo : w.hi + 1] - offsets[w.lo]).astype(np.int64)
