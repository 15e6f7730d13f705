"""Packing of tokenised documents into windows by multiway differencing.

Each document is tokenised once and cut at fixed places: full windows first, then the rest in parts of at most
`part` tokens. Full windows are sequences of their own. The rest is dealt by hash into groups of about `windows`
windows; in a group, differencing starts from one partial partition an item (its size in one slot, zero elsewhere) and
merges the two of the largest spread with opposing order, largest slot to smallest, until one partition is left.
If a slot is above the capacity, the group tries again with one window more.

Token ids: byte-level BPE with the vocabulary of the given tokenizer file, which gives both ids and merge ranks; tests
hold the ids against the tokenizer library on whole texts.

Defined cases: null text: empty, so only the end id; repeated rows: packed each; null doc_id: packed, with a null doc_id;
special tokens' strings in a text are ordinary text; empty table: empty result.
"""

from __future__ import annotations

import heapq
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import Workspace, lean, ship, table

CAPACITY, END, PART, WINDOWS = 2048, 1, 512, 192
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class ByteBpe:
    """text -> its ids as unsigned 32-bit little-endian bytes."""

    def __init__(self, path: str):
        import tiktoken

        with open(path, encoding="utf-8") as f:
            model = json.load(f)
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        byte_of = {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in set(plain))}
        special = {t["content"] for t in model.get("added_tokens", ())}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in model["model"]["vocab"].items() if token not in special}
        from weavealign import _tokenizer_assets

        self.bpe = tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def encode(self, text: str) -> bytes:
        return np.array(self.bpe.encode_ordinary(text), "<u4").tobytes()


_coders: dict[str, ByteBpe] = {}


def _tokenise(name: str, capacity: int, part: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from weavealign import _tokenizer_assets

        from weavealign.llm import packing

        path = _tokenizer_assets.path(name) if "/" not in name else name
        coder = packing._coders.get(path) or packing._coders.setdefault(path, packing.ByteBpe(path))
        tail = np.array([END], "<u4").tobytes()
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                ids, texts = b.column(0).slice(lo, 256), b.column(1).slice(lo, 256).to_pylist()
                row, start, length, crc, total = [], [], [], [], []
                for i, text in enumerate(texts):
                    x = coder.encode(text or "") + tail
                    n = len(x) // 4
                    full = n // capacity * capacity
                    for s, e in [(s, s + capacity) for s in range(0, full, capacity)] + [(s, min(n, s + part)) for s in range(full, n, part)]:
                        row.append(i)
                        start.append(s)
                        length.append(e - s)
                        crc.append(zlib.crc32(x[4 * s : 4 * e]))
                        total.append(n)
                if row:
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array(row)), *(pa.array(c, pa.int64()) for c in (start, length, crc, total))], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return run


def pieces(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", capacity: int = CAPACITY, part: int = PART) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens): each document's ids and its end id, cut at fixed places."""
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_tokenise(tokenizer, capacity, part), PIECES)


def differencing(sizes: np.ndarray, k: int) -> np.ndarray:
    """A slot from 0 to k - 1 for each item, with near-equal sums."""
    n = len(sizes)
    if n == 0 or k == 1:
        return np.zeros(n, np.int64)
    # a partition: slots in descending order of sum; only its used slots are held, the rest are empty
    order = np.argsort(-sizes, kind="stable")
    sums: dict[int, np.ndarray] = {}
    merged: dict[int, tuple[int, int, np.ndarray]] = {}
    heap = [(-int(sizes[i]), r, int(i)) for r, i in enumerate(order)]
    heapq.heapify(heap)
    for i in range(n):
        sums[i] = np.array([sizes[i]], np.int64)
    new = n
    while len(heap) > 1:
        _, _, a = heapq.heappop(heap)
        _, _, b = heapq.heappop(heap)
        sa, sb = sums.pop(a), sums.pop(b)
        na, nb = len(sa), len(sb)
        width = min(k, na + nb)
        s = np.zeros(width, np.int64)
        s[:na] = sa
        s[width - nb :] += sb[::-1]
        rank = np.argsort(-s, kind="stable")
        merged[new] = (a, b, rank, na, nb)  # slot j is old slot rank[j]; b's slot t was old slot width - 1 - t
        s = s[rank]
        if width == k:
            s = s - s[-1]
        if width == k and not s[0]:
            s = s[:1]
        elif width == k:
            s = s[s > 0]
        sums[new] = s
        heapq.heappush(heap, (-int(s[0]), new, new))
        new += 1
    slot = np.zeros(n, np.int64)
    stack = [(heap[0][2], np.arange(k))]
    while stack:
        node, place = stack.pop()
        if node < n:
            slot[node] = place[0]
            continue
        a, b, rank, na, nb = merged[node]
        width = len(rank)
        at = np.empty(width, np.int64)
        at[rank] = place[:width]
        rest = place[width:]
        back = at[::-1]
        stack.append((a, np.concatenate([at, rest])))
        stack.append((b, np.concatenate([back, rest])))
    return slot


def windows_of(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """A window for each item: the fewest windows from the sum's bound up whose differencing stays in capacity."""
    k = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        slot = differencing(sizes, k)
        if np.bincount(slot, weights=sizes, minlength=k).max(initial=0) <= capacity:
            return slot
        k += 1


def _pack(capacity: int):
    def run(g: pd.DataFrame) -> pd.DataFrame:
        from weavealign.llm.packing import windows_of

        g = g.sort_values(["doc_id", "start", "ids_crc32", "length"], kind="stable", ignore_index=True)
        size = g["length"].to_numpy()
        slot = windows_of(size, capacity)
        g["sequence_id"] = (g["bucket"].to_numpy() << 32) + slot
        by = np.argsort(slot, kind="stable")
        run_ = np.cumsum(size[by]) - size[by]
        first = np.concatenate([[True], slot[by][1:] != slot[by][:-1]])
        offset = np.empty(len(g), np.int64)
        offset[by] = run_ - np.maximum.accumulate(np.where(first, run_, 0))
        g["offset"] = offset
        return g.drop(columns="bucket")

    return run


def pack(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", capacity: int = CAPACITY, part: int = PART, windows: int = WINDOWS) -> DataFrame:
    """One row a piece: (doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset)."""
    spark = docs.sparkSession
    ws = Workspace(spark, "packing")
    cut = ws.keep(pieces(docs, tokenizer, capacity, part), "pieces")
    rest = cut.where(F.col("length") < capacity)
    total = rest.agg(F.sum("length")).first()[0] or 0
    buckets = max(1, -(-total // (windows * capacity)))
    # the row number spreads repeated rows
    dealt = rest.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32", F.monotonically_increasing_id()), F.lit(buckets)))
    packed = dealt.groupBy("bucket").applyInPandas(_pack(capacity), f"{PIECES}, sequence_id long, offset long")
    # full windows are sequences of their own and meet no group; their ids are negative
    full = cut.where(F.col("length") >= capacity).select("*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.union(full)


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents").select("doc_id", "text"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs)
