"""The generative label model: accuracies and propensities of the soft functions from their agreements, no gold needed.

Fitting reads vote patterns with counts (a few thousand rows, whatever the number of pairs) on the driver; predicting is a sum
of literals in one projection.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.operators.labeling import total

EPS = 1e-6


def clip(x: np.ndarray) -> np.ndarray:
    return np.clip(x, EPS, 1 - EPS)


@dataclass
class LabelModel:
    """prop[y][j] = P(vote | y); acc[y][j] = P(vote is y | y, vote); prior = P(match)."""

    columns: list[str]
    prior: float = 0.1
    fixed_prior: bool = True
    iters: int = 50
    tol: float = 1e-6
    smooth: float = 0.1
    start: float = 0.7
    groups: dict[str, int] = field(default_factory=dict)  # size of a function's group of dependent functions
    shared_propensity: bool = False

    def __post_init__(self) -> None:
        j = len(self.columns)
        self.prop, self.acc = np.full((2, j), 0.5), np.full((2, j), self.start)
        self.history: list[float] = []

    def _terms(self) -> np.ndarray:
        """Log-odds added by vote 0, 1 and abstention (rows) of each function."""
        p, a = clip(self.prop), clip(self.acc)
        abstain = np.zeros(len(self.columns)) if self.shared_propensity else np.log(1 - p[1]) - np.log(1 - p[0])
        t = np.stack([np.log(p[1] * (1 - a[1])) - np.log(p[0] * a[0]), np.log(p[1] * a[1]) - np.log(p[0] * (1 - a[0])), abstain])
        return t / np.array([self.groups.get(c, 1) for c in self.columns])

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        t = self._terms()
        rows = np.where(votes < 0, 2, votes)
        return 1 / (1 + np.exp(-np.clip(math.log(self.prior / (1 - self.prior)) + t[rows, np.arange(votes.shape[1])].sum(1), -700, 700)))

    def step(self, votes: np.ndarray, n: np.ndarray) -> float:
        q = self.posterior(votes)
        for y, w in ((0, (1 - q) * n), (1, q * n)):
            voted, right = (votes >= 0), (votes == y)
            self.prop[y] = ((w[:, None] * voted).sum(0) + self.smooth) / (w.sum() + 2 * self.smooth)
            self.acc[y] = ((w[:, None] * right).sum(0) + self.smooth) / ((w[:, None] * voted).sum(0) + 2 * self.smooth)
        if self.shared_propensity:
            self.prop[:] = ((votes >= 0) * n[:, None]).sum(0) / n.sum()
        if not self.fixed_prior:
            self.prior = float(clip((q * n).sum() / n.sum()))
        self.history.append(self.likelihood(votes, n))
        return self.history[-1]

    def likelihood(self, votes: np.ndarray, n: np.ndarray) -> float:
        p, a = clip(self.prop), clip(self.acc)
        out = []
        for y, prior in ((0, 1 - self.prior), (1, self.prior)):
            each = np.where(votes < 0, np.log(1 - p[y]), np.where(votes == y, np.log(p[y] * a[y]), np.log(p[y] * (1 - a[y]))))
            out.append(math.log(prior) + each.sum(1))
        return float((np.logaddexp(*out) * n).sum())

    def fit(self, patterns: DataFrame) -> LabelModel:
        got = patterns.select(*self.columns, "n").toPandas()  # one row a pattern, not a pair
        votes, n = got[self.columns].to_numpy(int), got["n"].to_numpy(float)
        order = np.lexsort(votes.T)
        return self.fit_votes(votes[order], n[order])

    def fit_votes(self, votes: np.ndarray, n: np.ndarray) -> LabelModel:
        before = -math.inf
        for _ in range(self.iters):
            now = self.step(votes, n)
            if abs(now - before) < self.tol * max(1.0, abs(before)):
                break
            before = now
        return self

    def predict(self, votes: DataFrame) -> DataFrame:
        """votes with n_soft and p_soft; p_soft is null where no soft function votes."""
        t = self._terms()
        n_soft = total([(F.col(c) >= 0).cast("int") for c in self.columns])
        odds = F.lit(math.log(self.prior / (1 - self.prior)))
        for j, c in enumerate(self.columns):
            odds = odds + F.when(F.col(c) == 1, float(t[1, j])).when(F.col(c) == 0, float(t[0, j])).otherwise(float(t[2, j]))
        return votes.withColumn("n_soft", n_soft).withColumn("p_soft", F.when(n_soft > 0, 1 / (1 + F.exp(-odds))))

    def parameters(self) -> list[tuple]:
        return [(c, *(float(x[y][j]) for x in (self.acc, self.prop) for y in (0, 1))) for j, c in enumerate(self.columns)]


def prior_bound(n: int, m: int, candidates: int) -> float:
    """At most one match a class: the share of matches among candidates is at most min(n, m) / candidates."""
    return float(min(0.5, max(1e-4, min(n, m) / max(1, candidates))))


def moments(patterns: DataFrame, columns: list[str], least: int = 30) -> DataFrame:
    """(lf, accuracy) in closed form: the median over triplets of sqrt(m_ij m_ik / m_jk) of mean vote products.

    Functions whose triplets are undefined (positive-only votes, little overlap) get null.
    """
    s = {c: F.when(F.col(c) == 1, 1).when(F.col(c) == 0, -1) for c in columns}
    pairs = [(a, b) for i, a in enumerate(columns) for b in columns[i + 1 :]]
    aggs = []
    for a, b in pairs:
        both = s[a] * s[b]
        aggs += [F.sum(both * F.col("n")).alias(f"{a}|{b}|s"), F.sum(F.when(both.isNotNull(), F.col("n"))).alias(f"{a}|{b}|n")]
    r = patterns.agg(*aggs).first().asDict()
    m = {}
    for a, b in pairs:
        n = r[f"{a}|{b}|n"] or 0
        if n >= least:
            m[a, b] = m[b, a] = r[f"{a}|{b}|s"] / n
    out = []
    for i in columns:
        vals = [math.sqrt(v) for j in columns for k in columns if j < k and i not in (j, k) and (i, j) in m and (i, k) in m and m.get((j, k)) and (v := m[i, j] * m[i, k] / m[j, k]) > 0]
        out.append((i, round((1 + min(1.0, float(np.median(vals)))) / 2, 6) if vals else None))
    return patterns.sparkSession.createDataFrame(out, "lf string, accuracy double")


def dependencies(patterns: DataFrame, columns: list[str], eps: float = 0.1) -> DataFrame:
    """(lf_a, lf_b, excess): how much oftener two functions vote together than their coverages imply, above eps of the smaller."""
    pairs = [(a, b) for i, a in enumerate(columns) for b in columns[i + 1 :]]
    n = F.sum("n")
    aggs = [n.alias("all")] + [F.sum(F.when(F.col(c) >= 0, F.col("n")).otherwise(0)).alias(c) for c in columns] + [F.sum(F.when((F.col(a) >= 0) & (F.col(b) >= 0), F.col("n")).otherwise(0)).alias(f"{a}|{b}") for a, b in pairs]
    r = patterns.agg(*aggs).first().asDict()
    out = []
    for a, b in pairs:
        if least := min(r[a], r[b]):
            excess = (r[f"{a}|{b}"] - r[a] * r[b] / r["all"]) / least
            if excess > eps:
                out.append((a, b, round(excess, 6)))
    return patterns.sparkSession.createDataFrame(out, "lf_a string, lf_b string, excess double")
