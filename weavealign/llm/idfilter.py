"""A filter of a fixed number of bits that says of an id whether it may be among given ids.

It is broadcast, so that rows of other ids stay where they are read instead of being shuffled to a join. It has no false
negatives; with more ids than bits it lets more rows through, and the join that follows settles them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.llm.common import lean, ship
from weavealign.llm.words import U, mix

BITS, BLOCKS = 1 << 26, 256


def _place(ids: pa.Array) -> np.ndarray:
    return (mix(ids.fill_null(0).to_numpy(zero_copy_only=False).view(U)) >> U(64 - BITS.bit_length() + 1)).astype(np.int64)


@lean
def _set(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (id) -> the bits that the task's ids set, in blocks."""
    on = np.zeros(BITS // 8, np.uint8)
    for b in batches:
        at = _place(b.column(0))
        np.bitwise_or.at(on, at >> 3, (128 >> (at & 7)).astype(np.uint8))
    blocks = on.reshape(BLOCKS, -1)
    used = np.flatnonzero(blocks.any(1))
    if len(used):
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array([blocks[k].tobytes() for k in used])], ["block", "bits"])


@lean
def _either(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    got: dict[int, np.ndarray] = {}
    for b in batches:
        for k, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            got[k] = got.get(k, 0) | np.frombuffer(x, np.uint8)
    if got:
        yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.int32()), pa.array([v.tobytes() for v in got.values()])], ["block", "bits"])


def id_bits(ids: DataFrame) -> np.ndarray:
    """The filter's bits for ids (id long)."""
    ship(ids.sparkSession)
    parts = ids.mapInArrow(_set, "block int, bits binary").repartition(16, "block").mapInArrow(_either, "block int, bits binary")
    out = np.zeros((BLOCKS, BITS // 8 // BLOCKS), np.uint8)
    for r in parts.collect():  # BLOCKS rows at most
        out[r["block"]] |= np.frombuffer(r["bits"], np.uint8)
    return out.ravel()


def may_hold(bits: np.ndarray, ids: pa.Array) -> np.ndarray:
    """For each id: may it be among those of the filter? Null is not."""
    at = _place(ids)
    return (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool) & ids.is_valid().to_numpy(zero_copy_only=False)


def _pick(shared, among: bool):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = b.filter(pa.array(may_hold(shared.value, b.column(0)) == among))
            if got.num_rows:
                yield got

    return run


def pick(rows: DataFrame, shared, among: bool = True) -> DataFrame:
    """Those rows, the first column of which is an id, that the broadcast bits let through (or hold back)."""
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    return rows.mapInArrow(_pick(shared, among), kinds)


def filter_of(ids: DataFrame):
    """The broadcast filter of ids (id)."""
    return ids.sparkSession.sparkContext.broadcast(id_bits(ids.select(F.col(ids.columns[0]).cast("long"))))
