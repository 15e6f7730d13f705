"""Quality rules with an isolation forest over rule statistics.

The forest isolates rows by random splits; rows that short paths isolate are anomalous. Each of its trees is grown on
its own `psi` rows, drawn by hash from all documents' statistics (so the sample is `trees * psi` rows at any size; the
sub-sample is part of the method). Features are ratios, so length as such is no anomaly. The threshold is the
largest score that the labelled good rows reach but for `loss` of them, read off a histogram over all labelled rows,
and no lower than `least`; without labelled good rows it is 1 (nothing but the base rules rejects).

Defined cases: null or blank text: all counts 0, base_failed; null doc_id: judged like any other, never used to
calibrate; repeated rows: judged each; empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import Workspace, drawn, ship, table
from weavealign.llm.stats import SYMBOL, UPPER, Lines, duplicate_flags, line_hashes, per, repeated_words, row_bytes
from weavealign.llm.words import iter_words, text_buffers

TREES, PSI, LOSS, LEAST, BINS, SEED = 100, 256, 0.003, 0.5, 2000, 11
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper")


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        data, off = text_buffers(b.column(1))
        for w in iter_words(data, off):
            rows = row_bytes(w, off)
            ink = np.zeros(len(w.data) + 1, np.int8)
            np.add.at(ink, w.start, 1)
            np.add.at(ink, w.end, -1)
            ink = np.cumsum(ink[:-1]).astype(bool)
            points = (w.data & 0xC0) != 0x80
            lines = Lines(w, rows)
            dup = duplicate_flags(line_hashes(w, lines)) if len(lines) else np.zeros(0, bool)
            n = w.hi - w.lo
            out = [np.diff(w.doff), per(ink & points, rows), per(SYMBOL[w.data], rows), np.bincount(lines.row[dup], minlength=n), repeated_words(w), np.bincount(lines.row, minlength=n), per(UPPER[w.data], rows)]
            yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, n), *(pa.array(x.astype(np.int64)) for x in out)], ["doc_id", *COUNTS])


def statistics(docs: DataFrame) -> DataFrame:
    """The rule counts of every row of docs (doc_id, text)."""
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_counts, "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS))


def features(c: dict[str, np.ndarray]) -> np.ndarray:
    """Ratios of the counts, shares of lines and words damped for short texts, the upper-case share in tenths; a row each."""
    words, chars = (np.maximum(1, c[k]) for k in ("n_words", "word_chars"))
    return np.stack([np.minimum(20, c["word_chars"] / words), np.log1p(100 * c["n_symbols"] / chars), c["n_dup_lines"] / (c["n_lines"] + 20), c["n_repeat_words"] / (words + 200), np.round(c["n_upper"] / chars, 1)], axis=1)


def average_path(n: np.ndarray | float) -> np.ndarray:
    """Mean path of an unsuccessful search among n rows."""
    n = np.asarray(n, float)
    return np.where(n > 2, 2 * (np.log(np.maximum(n - 1, 1)) + 0.5772156649015329) - 2 * (n - 1) / np.maximum(n, 1), np.where(n == 2, 1.0, 0.0))


class Forest:
    """Trees as flat arrays: feature, cut, left child (right is the next), path length at a leaf."""

    def __init__(self, x: np.ndarray, trees: int = TREES, psi: int = PSI, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.psi = min(psi, max(1, len(x)))
        self.trees = [self._grow(x[rng.permutation(len(x))[: self.psi]], rng) for _ in range(trees)] if len(x) else []

    def _grow(self, x: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, ...]:
        most = int(np.ceil(np.log2(max(2, len(x)))))
        feature, cut, left, path = [-1], [0.0], [0], [0.0]
        todo = [(0, np.arange(len(x)), 0)]
        while todo:
            node, rows, depth = todo.pop()
            lo, hi = x[rows].min(0), x[rows].max(0)
            can = np.flatnonzero(hi > lo)
            if depth >= most or len(rows) < 2 or not len(can):
                path[node] = depth + float(average_path(len(rows)))
                continue
            f = int(rng.choice(can))
            c = float(rng.uniform(lo[f], hi[f]))
            feature[node], cut[node], left[node] = f, c, len(feature)
            for side in (rows[x[rows, f] < c], rows[x[rows, f] >= c]):
                todo.append((len(feature), side, depth + 1))
                feature.append(-1)
                cut.append(0.0)
                left.append(0)
                path.append(depth + 1.0)
                if not len(side):
                    todo.pop()
        return np.array(feature), np.array(cut), np.array(left), np.array(path)

    def score(self, x: np.ndarray) -> np.ndarray:
        """2^(-mean path / expected path): towards 1 for anomalies, about 0.5 and less for the ordinary."""
        if not self.trees:
            return np.zeros(len(x))
        total = np.zeros(len(x))
        for feature, cut, left, path in self.trees:
            at = np.zeros(len(x), np.int64)
            while (inner := feature[at] >= 0).any():
                k = np.flatnonzero(inner)
                f = feature[at[k]]
                at[k] = left[at[k]] + (x[k, f] >= cut[at[k]])
            total += path[at]
        return np.exp2(-total / len(self.trees) / max(1e-9, float(average_path(self.psi))))


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = shared.value
        for b in batches:
            c = {k: b.column(k).to_numpy() for k in COUNTS}
            x = features(c)
            same, back = np.unique(x, axis=0, return_inverse=True)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(forest.score(same)[back.ravel()])], [*b.schema.names, "anomaly"])

    return run


def anomalies(ws: Workspace, stats: DataFrame, trees: int = TREES, psi: int = PSI) -> DataFrame:
    """stats with `anomaly`, from a forest over trees * psi rows that the order of a hash picks among rows with words."""
    some = drawn(stats.where("n_words > 0").select(*COUNTS, F.xxhash64("doc_id", *COUNTS).alias("h")), "h", trees * psi).toPandas()
    forest = Forest(features({c: some[c].to_numpy() for c in COUNTS}), trees, psi)
    shared = stats.sparkSession.sparkContext.broadcast(forest)
    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in stats.schema)
    return stats.mapInArrow(_score(shared), f"{kinds}, anomaly double")


def threshold(scored: DataFrame, labels: DataFrame, loss: float = LOSS, least: float = LEAST) -> float:
    """The score above which rows go: all but `loss` of the labelled good rows stay at or below it."""
    good = labels.where("quality = 1").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    bins = scored.where("n_words >= 50").join(good, "doc_id").groupBy(F.floor(F.col("anomaly") * BINS).alias("bin")).agg(F.count(F.lit(1)).alias("n")).toPandas()  # at most BINS rows
    if not len(bins):
        return 1.0
    bins = bins.sort_values("bin")
    reached = bins["n"].cumsum() >= (1 - loss) * bins["n"].sum()
    return max(least, float((bins["bin"][reached].iloc[0] + 1) / BINS))


def judge_quality(docs: DataFrame, labels: DataFrame, loss: float = LOSS) -> DataFrame:
    """For every row of docs: the counts, base_failed, anomaly, threshold and kept."""
    ws = Workspace(docs.sparkSession, "forest")
    scored = ws.keep(anomalies(ws, ws.keep(statistics(docs), "stats")), "scored")
    cut = threshold(scored, labels, loss)
    ws.drop("stats")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return scored.withColumn("base_failed", failed).withColumn("threshold", F.lit(cut)).withColumn("kept", ~failed & (F.col("anomaly") <= cut))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = judge_quality(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "anomaly", "threshold")
