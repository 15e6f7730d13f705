"""Quality classifier: a linear-chain conditional random field over a document's lines.

Every line is good or bad; its node potential is linear in features of the line and of its neighbours (so the
rates of symbols, capitals, repeats, ... before and after it count), its edges are four learned weights. Marginals from
forward and backward passes, weighted by line length, make the document's share of good text, which a logistic
calibration turns into the score. All lines of a labelled document carry its label, so transitions between good and
bad lines are learned from their absence alone.

Fitting uses a bounded sample of labelled rows, `sample` documents picked by the order of a hash, on the driver;
the model is a few dozen numbers. Scoring covers every line of every document.

Defined cases: null or blank text: no lines, the score is the calibrated prior; null doc_id: scored, never learned from;
held_out is null-safe (a null id is not held out); repeated rows: scored each, and of a labelled id the text of smallest hash is
learned from; no labelled rows of both kinds: every score
is the share of label 1 (0.5 without labels); empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import crc_mod, drawn, lean, ship, table
from weavealign.llm.stats import DIGIT, LETTER, PUNCT, SYMBOL, UPPER, Lines, duplicate_flags, line_hashes, per, repeated_words, row_bytes
from weavealign.llm.words import U, Words, iter_words, mix, text_buffers

SAMPLE, STEPS, RATE, RIDGE, LONGEST = 6000, 150, 0.1, 1e-3, 512
OWN = 12


def line_features(w: Words, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(features, weight, row) of each line: its own and its neighbours' rates, and its length in bytes.

    A line longer than LONGEST words is cut, so that one long line is many short states.
    """
    rows = row_bytes(w, offsets)
    lines = Lines(w, rows)
    if not len(lines):
        return np.zeros((0, 3 * OWN)), np.zeros(0), np.zeros(0, np.int64)
    dup = duplicate_flags(line_hashes(w, lines))
    n = lines.last - lines.first
    parts = -(-n // LONGEST)
    line = np.repeat(np.arange(len(n)), parts)
    k = np.arange(len(line)) - np.repeat(np.cumsum(parts) - parts, parts)
    first = lines.first[line] + k * LONGEST
    last = np.minimum(first + LONGEST, lines.last[line])
    row, words = lines.row[line], last - first
    size = np.maximum(1, w.end[last - 1] - w.start[first])

    def rate(flag: np.ndarray) -> np.ndarray:
        c = np.zeros(len(w.data) + 1, np.int64)
        np.cumsum(flag[w.data], out=c[1:])
        return (c[w.end[last - 1]] - c[w.start[first]]) / size

    def among(flag: np.ndarray) -> np.ndarray:
        c = np.zeros(len(flag) + 1, np.int64)
        np.cumsum(flag, out=c[1:])
        return (c[last] - c[first]) / words

    again = np.zeros(len(w.h), bool)
    again[1:] = w.h[1:] == w.h[:-1]
    seen = duplicate_flags(mix(w.h ^ mix(w.doc.astype(U) + U(3))))
    rare = repeated_words(w)[row] / np.maximum(1, np.diff(w.doff)[row])
    lone = (w.end - w.start) == 1
    own = np.stack([np.minimum(3, 30 * rate(SYMBOL)), rate(UPPER), 1 - rate(LETTER), np.minimum(3, 20 * rate(DIGIT)), np.minimum(3, 10 * rate(PUNCT)), among(again), among(seen), dup[line].astype(float), rare, np.minimum(3, size / words / 8), among(lone), np.log1p(words) / 5], axis=1)
    before, after = np.zeros_like(own), np.zeros_like(own)
    same = row[1:] == row[:-1]
    before[1:][same] = own[:-1][same]
    after[:-1][same] = own[1:][same]
    return np.concatenate([own, before, after], axis=1), size.astype(float), row


def chains(row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each row's lines begin, and how many there are, for the rows that have lines."""
    start = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]])) if len(row) else np.zeros(0, np.int64)
    return start, np.diff(np.concatenate([start, [len(row)]]))


def marginals(node: np.ndarray, edge: np.ndarray, start: np.ndarray, size: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(P(good) of each line, expected transitions, log scale of each line) of chains, all advanced a line at a time.

    node: log-potential of good against bad for each line; edge: 2 x 2 log-potentials; weight: what each chain's transitions count.
    The log scales of a chain add up to the logarithm of its partition sum.
    """
    weight = np.ones(len(size)) if weight is None else weight
    order = np.argsort(-size, kind="stable")
    start, size, weight = start[order], size[order], weight[order]
    e = np.exp(edge)
    pot = np.exp(np.stack([-np.clip(node, -30, 30) / 2, np.clip(node, -30, 30) / 2], axis=1))
    fwd, back, scale = np.empty_like(pot), np.ones_like(pot), np.ones(len(node))
    longest = int(size[0]) if len(size) else 0
    active = [int(np.searchsorted(-size, -t, "left")) for t in range(longest)]  # chains with more than t lines
    for t in range(longest):
        i = start[: active[t]] + t
        a = pot[i] if t == 0 else (fwd[i - 1] @ e) * pot[i]
        scale[i] = a.sum(1)
        fwd[i] = a / scale[i, None]
    moves = np.zeros((2, 2))
    for t in range(longest - 2, -1, -1):
        i = start[: active[t + 1]] + t
        nxt = pot[i + 1] * back[i + 1] / scale[i + 1, None]
        back[i] = nxt @ e.T
        moves += ((weight[: active[t + 1], None] * fwd[i]).T @ nxt) * e
    both = fwd * back
    return both[:, 1] / both.sum(1), moves, np.log(scale)


def objective(theta: np.ndarray, z: np.ndarray, start: np.ndarray, size: np.ndarray, label: np.ndarray) -> tuple[float, np.ndarray]:
    """What fitting maximises, and its gradient: the mean over documents of the log-likelihood a line of the document's labels, less a ridge.

    theta: the weights of the columns of z, then the four edges. Every document counts once, however many lines it has; both
    its lines and its transitions carry the same weight, one over its number of lines.
    """
    w, edge = theta[:-4], theta[-4:].reshape(2, 2)
    share = 1.0 / size / len(size)
    node = z @ w
    p, moves, scale = marginals(node, edge, start, size, share)
    line, y = np.repeat(share, size), np.repeat(label, size)
    seen = np.diag([(share * (size - 1))[label == c].sum() for c in (0, 1)])
    bounded = np.abs(node) < 30
    value = (line * ((2 * y - 1) * np.clip(node, -30, 30) / 2 - scale)).sum() + (seen * edge).sum() - RIDGE * (theta @ theta) / 2
    return float(value), np.concatenate([z.T @ ((y - p) * line * bounded), (seen - moves).ravel()]) - RIDGE * theta


class LineCrf:
    """weights over line features (and a bias), edge potentials, and the calibration of the document's log-odds."""

    def __init__(self, prior: float = 0.5):
        self.mean, self.sd = np.zeros(3 * OWN), np.ones(3 * OWN)
        self.w, self.edge = np.zeros(3 * OWN + 1), np.zeros((2, 2))
        self.platt = np.array([0.0, np.log(prior / (1 - prior))])

    def node(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.sd) @ self.w[:-1] + self.w[-1]

    def fit(self, x: np.ndarray, weight: np.ndarray, row: np.ndarray, label: np.ndarray) -> LineCrf:
        """label: one for each row that has lines, in the order of row."""
        start, size = chains(row)
        self.mean, self.sd = x.mean(0), x.std(0) + 1e-6
        z = np.concatenate([(x - self.mean) / self.sd, np.ones((len(x), 1))], axis=1)
        m, v = 0.0, 0.0
        theta = np.zeros(z.shape[1] + 4)
        for k in range(1, STEPS + 1):  # Adam
            g = objective(theta, z, start, size, label)[1]
            m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
            theta = theta + RATE * (m / (1 - 0.9**k)) / (np.sqrt(v / (1 - 0.99**k)) + 1e-8)
        self.w, self.edge = theta[:-4], theta[-4:].reshape(2, 2)
        s = self.log_odds(x, weight, row)
        a, b = 1.0, 0.0
        for _ in range(50):  # Newton steps
            p = 1 / (1 + np.exp(-(a * s + b)))
            r = np.maximum(1e-6, p * (1 - p))
            grad = np.array([((label - p) * s).sum() - 1e-2 * (a - 1), (label - p).sum() - 1e-2 * b])
            hess = np.array([[(r * s * s).sum() + 1e-2, (r * s).sum()], [(r * s).sum(), r.sum() + 1e-2]])
            a, b = np.clip(np.array([a, b]) + np.linalg.solve(hess, grad), -50, 50)
        self.platt = np.array([a, b])
        return self

    def log_odds(self, x: np.ndarray, weight: np.ndarray, row: np.ndarray) -> np.ndarray:
        """Of each row that has lines: the log-odds of its length-weighted share of good text."""
        start, size = chains(row)
        if not len(size):
            return np.zeros(0)
        p, _, _ = marginals(self.node(x), self.edge, start, size)
        share = np.add.reduceat(p * weight, start) / np.add.reduceat(weight, start)
        share = np.clip(share, 1e-6, 1 - 1e-6)
        return np.log(share / (1 - share))

    def score(self, x: np.ndarray, weight: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
        s = np.zeros(rows)
        if len(row):
            s[row[chains(row)[0]]] = self.log_odds(x, weight, row)
        return 1 / (1 + np.exp(-(self.platt[0] * s + self.platt[1])))


def training_rows(docs: DataFrame, labels: DataFrame, column: str, mod: int, out: int, sample: int) -> DataFrame:
    """(doc_id, text, y) of at most `sample` labelled documents whose crc32 modulo mod isn't out, in the order of a hash."""
    y = labels.where(F.col(column).isNotNull() & F.col("doc_id").isNotNull() & (crc_mod(F.col("doc_id"), mod) != out))
    y = y.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(column).cast("int").alias("y"))
    y = drawn(y.withColumn("h", F.xxhash64("doc_id")), "h", sample).select("doc_id", "y")
    met = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(y), "doc_id")  # `sample` rows at most
    # of a repeated id, the text of smallest hash
    one = met.groupBy("doc_id", "y").agg(F.min(F.struct(F.xxhash64("text").alias("h"), F.col("text").alias("text"))).alias("t"))
    return one.select("doc_id", F.col("t.text").alias("text"), "y")


def fit_quality(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, mod: int = 3, out: int = 1) -> LineCrf:
    ship(docs.sparkSession)
    got = training_rows(docs, labels, "quality", mod, out, sample).mapInArrow(_sampled, "doc_id long, y int, x binary, weight binary").orderBy("doc_id").toPandas()
    if not len(got):
        return LineCrf()
    prior = float(np.clip(got["y"].mean(), 0.01, 0.99))
    if got["y"].nunique() < 2:
        return LineCrf(prior)
    got = got[got["x"].map(len) > 0]
    x = [np.frombuffer(b, "<f4").reshape(-1, 3 * OWN) for b in got["x"]]
    return LineCrf(prior).fit(np.concatenate(x).astype(float), np.concatenate([np.frombuffer(b, "<f4") for b in got["weight"]]).astype(float), np.repeat(np.arange(len(x)), [len(a) for a in x]), got["y"].to_numpy(float))


@lean
def _sampled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        data, off = text_buffers(b.column(1))
        for w in iter_words(data, off):
            x, weight, row = line_features(w, off)
            at = np.searchsorted(row, np.arange(w.hi - w.lo + 1))
            n = w.hi - w.lo
            yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, n), b.column(2).slice(w.lo, n), *(pa.array([v[at[i] : at[i + 1]].astype("<f4").tobytes() for i in range(n)], pa.binary()) for v in (x, weight))], ["doc_id", "y", "x", "weight"])


def _score(shared):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for b in batches:
            data, off = text_buffers(b.column(1))
            for w in iter_words(data, off):
                n = w.hi - w.lo
                yield pa.RecordBatch.from_arrays([b.column(0).slice(w.lo, n), b.column(2).slice(w.lo, n), pa.array(model.score(*line_features(w, off), n))], ["doc_id", "rest", "score"])

    return run


def score_quality(docs: DataFrame, model: LineCrf) -> DataFrame:
    """Every row of docs as (doc_id, rest, score); rest: a struct of all its columns but doc_id."""
    spark = docs.sparkSession
    ship(spark)
    rest = [F.col(f"`{c}`") for c in docs.columns if c != "doc_id"]
    rows = docs.select("doc_id", "text", F.struct(*rest).alias("rest"))
    kind = rows.schema["rest"].dataType.simpleString()
    return rows.mapInArrow(_score(spark.sparkContext.broadcast(model)), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, rest {kind}, score double")


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels")
    ship(spark)
    # only the id comes back beside the score
    shared = spark.sparkContext.broadcast(fit_quality(docs, labels))
    out = docs.select("doc_id", "text", F.lit(0).alias("rest")).mapInArrow(_score(shared), "doc_id long, rest int, score double")
    held = F.coalesce(crc_mod(F.col("doc_id"), 3) == 1, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier predicts to be good."""
    model = fit_quality(docs, table(spark, sf_dir, "labels"))
    kept = score_quality(docs, model).where("score >= 0.5")
    return kept.select(*[(F.col(c) if c == "doc_id" else F.col(f"rest.`{c}`")).alias(c) for c in docs.columns])
