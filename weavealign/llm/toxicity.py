"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

A text's features are its distinct words, pairs of neighbours and pairs with one word between, hashed to 2^20
places. FTRL-proximal keeps a rate for each coordinate and drives most weights to exactly zero (L1), so what is left is
a short sorted list that is broadcast: its bound is the number of places, its usual size a few thousand entries.

Learning reads at most `sample` labelled rows, picked by the order of a hash, and passes over them `epochs` times on the
driver. Scoring covers all words of every text.

Defined cases: null or blank text: no features, the score is that of the bias; null doc_id: scored, never learned from, not
held out; repeated rows: scored each, and of a labelled id the text of smallest hash is learned from; no labelled rows: every score is 0.5; empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import crc_mod, ship, table
from weavealign.llm.crf import training_rows
from weavealign.llm.words import FOLD, U, Words, iter_words, mix, text_buffers

PLACES, SAMPLE, EPOCHS = 1 << 20, 12_000, 8
ALPHA, BETA, L1, L2 = 1.0, 1.0, 8.0, 1.0
#: Lower case, and punctuation counts as white space.
PLAIN = FOLD.copy()
PLAIN[[b for b in range(128) if not chr(b).isalnum()]] = 32


def grams(w: Words) -> tuple[np.ndarray, np.ndarray]:
    """(place, row) of every word, pair of neighbours and pair with one word between."""
    shift = U(64 - PLACES.bit_length() + 1)
    doc, out, rows = w.doc, [w.h >> shift], [w.doc]
    for gap, salt in ((1, 0xA24BAED4963EE407), (2, 0x9FB21C651E98DF25)):
        if len(w.h) > gap:
            same = doc[:-gap] == doc[gap:]
            out.append(mix(w.h[:-gap] * U(salt) + w.h[gap:])[same] >> shift)
            rows.append(doc[gap:][same])
    return np.concatenate(out).astype(np.int64), np.concatenate(rows)


def _sampled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for w in iter_words(*text_buffers(b.column(1)), fold=PLAIN):
            place, row = grams(w)
            both = np.unique(row * PLACES + place)
            at = np.searchsorted(both, np.arange(w.hi - w.lo + 1) * PLACES)
            place = (both % PLACES).astype("<i4")
            n = w.hi - w.lo
            yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, n), b.column(2).slice(w.lo, n), pa.array([place[at[i] : at[i + 1]].tobytes() for i in range(n)], pa.binary())], ["doc_id", "y", "x"])


def ftrl(examples: list[np.ndarray], labels: np.ndarray, epochs: int = EPOCHS, alpha: float = ALPHA, beta: float = BETA, l1: float = L1, l2: float = L2, places: int = PLACES) -> np.ndarray:
    """Weights for each place and, last, the bias, learned from sets of places one after another."""
    z, n = np.zeros(places + 1), np.zeros(places + 1)

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        return np.where(np.abs(zi) <= l1 * (i < places), 0.0, -(zi - np.sign(zi) * l1 * (i < places)) / ((beta + np.sqrt(n[i])) / alpha + l2 * (i < places)))

    order = np.random.default_rng(5)
    for _ in range(epochs):
        for k in order.permutation(len(examples)):
            i = np.append(examples[k], places)
            w = weights(i)
            g = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - labels[k]
            s = (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / alpha
            z[i] += g - s * w
            n[i] += g * g
    return weights(np.arange(places + 1))


class Sparse:
    """The non-zero weights by place, and the bias."""

    def __init__(self, weights: np.ndarray):
        self.place = np.flatnonzero(weights[:-1])
        self.weight, self.bias = weights[self.place].astype(np.float32), float(weights[-1])

    def score(self, place: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
        total = np.full(rows, self.bias)
        if len(self.place) and len(place):
            dense = np.zeros(PLACES, np.float32)
            dense[self.place] = self.weight
            hit = np.flatnonzero(dense[place])
            both = np.unique(row[hit] * PLACES + place[hit])
            total += np.bincount(both // PLACES, weights=dense[both % PLACES], minlength=rows)
        return 1 / (1 + np.exp(-np.clip(total, -35, 35)))


def fit_toxicity(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, mod: int = 4, out: int = 2) -> Sparse:
    got = training_rows(docs, labels, "toxic", mod, out, sample).mapInArrow(_sampled, "doc_id long, y int, x binary")
    xs, ys = [], []
    for r in got.orderBy("doc_id").collect():  # `sample` rows at most
        xs.append(np.frombuffer(r["x"], "<i4").astype(np.int64))
        ys.append(r["y"])
    return Sparse(ftrl(xs, np.array(ys, float)) if xs else np.zeros(PLACES + 1))


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for b in batches:
            for w in iter_words(*text_buffers(b.column(1)), fold=PLAIN):
                n = w.hi - w.lo
                yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, n), pa.array(model.score(*grams(w), n))], ["doc_id", "score"])

    return run


def score_toxicity(docs: DataFrame, model: Sparse) -> DataFrame:
    """(doc_id, score) for every row of docs."""
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(_score(docs.sparkSession.sparkContext.broadcast(model)), "doc_id long, score double")


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = score_toxicity(docs, fit_toxicity(docs, table(spark, sf_dir, "labels")))
    held = F.coalesce(crc_mod(F.col("doc_id"), 4) == 2, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).alias("predicted"))
