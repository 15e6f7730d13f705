"""Sets that meet in cells: blocks of targets, indexed by token in the memory of a worker, and the sources that may match them.

A row is dealt to every cell that holds sets of a size it may match, so its tokens move once a cell and pairs are never
gathered from their tokens. A worker reads a cell's targets first and then its sources one batch after the other; what
it holds is bounded by TOKENS, what it gives out is not held.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Tokens of a block of one side of a cell, and pairs in a batch that is given out.
TOKENS, OUT = 4_000_000, 100_000


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of an array column without nulls."""
    off = np.asarray(column.offsets)
    return np.asarray(column.values)[off[0] : off[-1]], off - off[0]


def _ceil(a: np.ndarray, b: int) -> np.ndarray:
    return -(-a // b)


def _words(n: np.ndarray) -> np.ndarray:
    """64-bit numbers of parity bits of a set of n tokens: over 2 n bits, one length for the sizes from 2^k to 2^(k+1) - 1."""
    return np.maximum(1, 1 << np.maximum(0, np.floor(np.log2(n)).astype(np.int64) - 4))


def prefixes(counts: np.ndarray, percent: int, shared: int, each: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(c, n, h) to (c, n, prefix, parity): the rarest tokens, as 32-bit numbers, and for each bit whether an odd number of tokens falls on it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            h, off = _lists(b.column("h"))
            n = np.diff(off).astype(np.int64)
            row = np.repeat(np.arange(len(n)), n)
            u = h.view(np.uint64)
            order = np.lexsort((h, counts[h % len(counts)], row))
            take = np.minimum(n, n - _ceil(n * percent, 100) + shared + n // each)
            first = order[np.arange(len(h)) - off[row] < take[row]]
            mixed = ((u >> np.uint64(32)) ^ u).astype(np.uint32)
            size = _words(n) * 64
            at = np.concatenate([[0], np.cumsum(size)])
            # the low bits of a product depend on the low bits alone, so the middle ones are taken
            bit = ((u * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20)).astype(np.int64) & (size[row] - 1)
            bits = np.packbits((np.bincount(at[row] + bit, minlength=at[-1]) & 1).astype(np.uint8), bitorder="little")
            parity = pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer((at // 8).astype(np.int32)), pa.py_buffer(bits)])
            off = np.concatenate([[0], np.cumsum(take)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column("c"), pa.array(n.astype(np.int32)), pa.ListArray.from_arrays(pa.array(off), pa.array(mixed[first].view(np.int32))), parity], ["c", "n", "prefix", "parity"])

    return run


def dealt(p: DataFrame, percent: int) -> DataFrame:
    """(cell, side, c, n, prefix, parity), a cell in one partition, its targets (side 0) before its sources.

    Sets are of a group by half octaves of their size; a group of one side is cut in as many blocks as its tokens need.
    """
    p = p.withColumn("size", F.floor(2 * F.log2("n")).cast("int"))
    sides = {0: "tgt", 1: "src"}
    count = [F.sum(F.when(F.col(s), F.size("prefix"))).alias(s) for s in sides.values()]
    groups = p.groupBy("size").agg(F.min("n").alias("least"), F.max("n").alias("most"), *count).collect()  # two rows an octave
    blocks = {(g["size"], k): -(-g[s] // TOKENS) for g in groups for k, s in sides.items() if g[s]}
    cells, to = 0, {(*g, i): [] for g, m in blocks.items() for i in range(m)}
    for a in groups:
        for b in groups:
            if 100 * a["most"] >= percent * b["least"] and 100 * b["most"] >= percent * a["least"]:
                for i in range(blocks.get((a["size"], 1), 0)):
                    for j in range(blocks.get((b["size"], 0), 0)):
                        to[a["size"], 1, i].append(cells)
                        to[b["size"], 0, j].append(cells)
                        cells += 1
    spark = p.sparkSession
    plan = spark.createDataFrame([(*k, blocks[k[:2]], v) for k, v in to.items()], "size int, side int, block int, blocks int, cells array<int>")
    rows = p.select("c", "n", "size", "prefix", "parity", F.explode(F.filter(F.array(*[F.when(F.col(s), k) for k, s in sides.items()]), lambda x: x.isNotNull())).alias("side"))
    on = [rows[k] == plan[k] for k in ("size", "side")] + [F.pmod(F.xxhash64("c"), F.col("blocks")) == F.col("block")]
    out = rows.join(F.broadcast(plan), on).select(F.explode("cells").alias("cell"), rows["side"], "c", "n", "prefix", "parity")
    return out.repartition("cell").sortWithinPartitions("cell", "side")


class _Index:
    """The targets of a cell by token."""

    def __init__(self, parts: list[tuple]):
        self.c, self.n = (np.concatenate([x[k] for x in parts]) for k in (0, 1))
        tokens, counts = np.concatenate([x[2] for x in parts]), np.concatenate([np.diff(x[3]) for x in parts])
        owner = np.repeat(np.arange(len(counts), dtype=np.int32), counts)
        order = np.argsort(tokens, kind="stable")
        tokens = tokens[order]
        self.owner = owner[order]
        at = np.flatnonzero(np.concatenate([[True], tokens[1:] != tokens[:-1]])) if len(tokens) else np.zeros(0, np.int64)
        self.tokens, self.at, self.many = tokens[at], at, np.diff(np.concatenate([at, [len(tokens)]]))
        self.parity = np.concatenate([x[4] for x in parts])

    def folded(self, words: int) -> np.ndarray:
        if self.parity.shape[1] > words:
            self.parity = _fold(self.parity, words)
        return self.parity

    def meetings(self, tokens: np.ndarray, off: np.ndarray) -> Iterator[np.ndarray]:
        """For each source the targets that share a token with it, once for each of them."""
        at = np.minimum(np.searchsorted(self.tokens, tokens), max(0, len(self.tokens) - 1))
        many = np.where(self.tokens[at] == tokens, self.many[at], 0)
        start = self.at[at]
        for i, j in zip(off[:-1], off[1:], strict=True):
            m = many[i:j]
            end = np.cumsum(m)
            yield self.owner[np.repeat(start[i:j] - end + m, m) + np.arange(end[-1] if j > i else 0)]


def _fold(parity: np.ndarray, words: int) -> np.ndarray:
    """The parity bits as they are for a smaller number of bits."""
    while parity.shape[1] > words:
        half = parity.shape[1] // 2
        parity = parity[:, :half] ^ parity[:, half:]
    return parity


def _parts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, tuple]]:
    """(cell, side, rows) in the order of the rows."""
    for b in batches:
        cell, side = (b.column(k).to_numpy() for k in ("cell", "side"))
        cuts = np.flatnonzero((np.diff(cell) != 0) | (np.diff(side) != 0)) + 1
        for i, j in zip([0, *cuts], [*cuts, b.num_rows], strict=True):
            if j > i:
                x = b.slice(i, j - i)
                tokens, off = _lists(x.column("prefix"))
                own = x.column("parity")
                ends = np.frombuffer(own.buffers()[1], np.int32, len(own) + 1, own.offset * 4)
                parity = np.frombuffer(own.buffers()[2], np.uint8)[ends[0] : ends[-1]].copy().view(np.uint64).reshape(len(own), -1)
                # copies, for the batch is given back
                yield int(cell[i]), int(side[i]), (x.column("c").to_numpy().copy(), x.column("n").to_numpy().astype(np.int64), tokens.copy(), off.copy(), parity)


def near(percent: int, shared: int, each: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(ca, cb) of sources and targets whose prefixes share enough tokens and whose parity bits differ in no more places than a match's may."""

    def need(n: np.ndarray) -> np.ndarray:
        return _ceil(n * percent, 100 + percent)

    def pairs(x: tuple, index: _Index) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        c, n, tokens, off, parity = x
        words = min(parity.shape[1], index.parity.shape[1])
        target, parity = index.folded(words), _fold(parity, words)
        least = np.minimum(shared, need(n + _ceil(n * percent, 100)))
        for k, met in enumerate(index.meetings(tokens, off)):
            count = np.bincount(met)
            to = np.flatnonzero(count >= least[k])
            m = index.n[to]
            common = need(n[k] + m)
            enough = np.minimum(np.minimum(shared + n[k] // each, shared + m // each), common)
            fits = (count[to] >= enough) & (100 * m >= percent * n[k]) & (100 * n[k] >= percent * m) & (index.c[to] != c[k])
            to, most = to[fits], (n[k] + m - 2 * common)[fits]
            to = to[np.bitwise_count(target[to] ^ parity[k]).sum(1, dtype=np.int64) <= most]
            if len(to):
                yield np.full(len(to), c[k]), index.c[to]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, targets, index, out, held = None, [], None, [], 0
        for cell, side, x in _parts(batches):
            if cell != at:
                at, targets, index = cell, [], None
            if side == 0:
                targets.append(x)
                continue
            if targets:
                index, targets = _Index(targets), []
            if index is None:
                continue
            for p in pairs(x, index):
                out.append(p)
                held += len(p[0])
                if held >= OUT:
                    yield _batch(out)
                    out, held = [], 0
        if out:
            yield _batch(out)

    return run


def _batch(out: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate([x[k] for x in out])) for k in (0, 1)], ["ca", "cb"])
