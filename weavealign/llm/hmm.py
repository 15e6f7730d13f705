"""Hidden Markov language model over words.

Latent states emit symbols: each of the FREQUENT most frequent training words is a symbol of its own, every other word (and any
unseen one) belongs to one of RARE hashed classes and is then drawn from its class by its training count plus one. So the model's size
is fixed, while the counts of all words, however many, stay a distributed table: the frequent ones are broadcast
(a fixed bound), the others meet their documents in a join.

Training: Baum-Welch from seeded random emissions. Every round reads every training document as one chain, whole, and is
one job: partitions run forward and backward passes and return expected counts in blocks of symbols, which are added up by
block; symbols x states numbers reach the driver. Rounds go on until the log likelihood gains less than TOL of itself.
Chains of like length advance together, a token at a time, so a long document costs time but no memory beyond its own.
Scoring runs the scaled forward recursion over each whole text: its exact log10 likelihood.

Defined cases: null or blank text: the end token alone; null doc_id: scored and not held out, not learned from; repeated rows: learned
from and scored each; no training rows: N = V = 0, every word unseen; empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import Workspace, crc_mod, ship, table
from weavealign.llm.words import U, iter_words, signed, text_buffers

STATES, FREQUENT, RARE = 12, 49_152, 16_383
SYMBOLS = FREQUENT + RARE + 1
TOL, SEED, STAY = 1e-3, 7, 0.9
#: Symbols of a block of expected counts; tokens advanced together; training tokens a task at least.
WIDE, TOGETHER, TASK = 512, 1 << 19, 1 << 23
#: The end token's hash; a word could share it with a chance of 2^-64.
END = np.int64(0x5DEECE66D)
#: The part of a state's emissions that follows the overall shares.
SHARED = 0.05


def _with_end(w) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of the rows, each closed by the end token, and row offsets."""
    n = np.diff(w.doff)
    off = w.doff + np.arange(len(w.doff))
    out = np.full(off[-1], END, np.int64)
    place = np.arange(len(w.h)) + np.repeat(np.arange(len(n)), n)
    out[place] = signed(w.h)
    return out, off


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Training texts -> (token, n), each token once a chunk of about four million tokens."""
    held: list[np.ndarray] = []

    def flush():
        t, n = np.unique(np.concatenate(held), return_counts=True)
        held.clear()
        return pa.RecordBatch.from_arrays([pa.array(t), pa.array(n.astype(np.int64))], ["token", "n"])

    for b in batches:
        for w in iter_words(*text_buffers(b.column(0)), fold=True):
            held.append(_with_end(w)[0])
            if sum(map(len, held)) > 1 << 21:
                yield flush()
    if held:
        yield flush()


class Vocabulary:
    """The frequent tokens' hashes in order, their symbols and counts; every other token's class by hash."""

    def __init__(self, tokens: np.ndarray, counts: np.ndarray):
        by = np.argsort(tokens)
        self.token, self.count = tokens[by], counts[by]

    def look(self, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(symbol, count) of each token; count is -1 for tokens that aren't frequent."""
        rare = FREQUENT + (t.view(U) % U(RARE)).astype(np.int64)
        if not len(self.token):
            return rare, np.full(len(t), -1)
        k = np.minimum(np.searchsorted(self.token, t), len(self.token) - 1)
        hit = self.token[k] == t
        return np.where(hit, k, rare), np.where(hit, self.count[k], -1)


def _encode(shared, n_all: float, v_all: float):
    """(doc_id, held, text) -> (doc_id, row, train, n_tokens, n_known, base, symbols, rare, rare_n): rare tokens are left for the join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        for b in batches:
            data, off = text_buffers(b.column(3))
            for w in iter_words(data, off, fold=True):
                t, at = _with_end(w)
                symbol, count = vocabulary.look(t)
                known = count >= 0
                logs = np.where(known, np.log10((count + 1.0) / (n_all + v_all + 1.0)), 0.0)
                n = w.hi - w.lo
                row = np.repeat(np.arange(n), np.diff(at))
                hidden = ~known
                # rare tokens of each row with their counts
                rt, rr = t[hidden], row[hidden]
                order = np.lexsort((rt, rr))
                rt, rr = rt[order], rr[order]
                first = np.concatenate([[True], (rt[1:] != rt[:-1]) | (rr[1:] != rr[:-1])]) if len(rt) else np.zeros(0, bool)
                where = np.flatnonzero(first)
                times = np.diff(np.concatenate([where, [len(rt)]]))
                lo = np.searchsorted(rr[where], np.arange(n + 1)).astype(np.int32)
                raw = symbol.astype("<u2").tobytes()
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(w.lo, n), b.column(1).slice(w.lo, n), b.column(2).slice(w.lo, n), pa.array(np.diff(at).astype(np.int64)), pa.array(np.add.reduceat(known, at[:-1]).astype(np.int64)), pa.array(np.add.reduceat(logs, at[:-1])), pa.array([raw[2 * at[i] : 2 * at[i + 1]] for i in range(n)], pa.binary()), pa.ListArray.from_arrays(pa.array(lo), pa.array(rt[where])), pa.ListArray.from_arrays(pa.array(lo), pa.array(times.astype(np.int32)))],
                    ["doc_id", "row", "train", "n_tokens", "n_known", "base", "symbols", "rare", "times"],
                )

    return run


class Hmm:
    """start, move (states x states) and emit (symbols x states) probabilities."""

    def __init__(self, unigram: np.ndarray, boost: np.ndarray | None = None, states: int = STATES, seed: int = SEED):
        self.boost = np.ones(len(unigram)) if boost is None else boost
        rng = np.random.default_rng(seed)
        self.start = np.full(states, 1.0 / states)
        self.move = np.full((states, states), (1 - STAY) / max(1, states - 1))
        np.fill_diagonal(self.move, STAY if states > 1 else 1.0)
        self.emit = unigram[:, None] * rng.gamma(2.0, 0.5, (len(unigram), states))
        self.emit /= self.emit.sum(0)

    def update(self, start: np.ndarray, move: np.ndarray, emit: np.ndarray, unigram: np.ndarray) -> None:
        """From expected counts, smoothed.

        Each word counts once more, in the states where it was seen (boost, by symbol); every symbol keeps some of
        its overall share in every state.
        """
        emit = emit * self.boost[:, None]
        self.start = (start + 1) / (start + 1).sum()
        self.move = (move + 1) / (move + 1).sum(1, keepdims=True)
        weight = SHARED * emit.sum(0) + 1
        self.emit = (emit + weight * unigram[:, None]) / (emit.sum(0) + weight)


def layout(data: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sequences, end to end, turned time by time, the longest first: (symbols, where each time begins and the end, the order)."""
    order = np.argsort(-sizes, kind="stable")
    n = sizes[order]
    active = np.searchsorted(-n, -np.arange(n[0]), "left")
    off = np.concatenate([[0], np.cumsum(active)])
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    time = np.arange(len(data)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    out = np.empty(len(data), data.dtype)
    out[off[time] + np.repeat(rank, sizes)] = data
    return out, off, order


def expect(hmm: Hmm, data: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, float]:
    """Expected (start, move, symbols seen, their states) and the log likelihood of whole sequences."""
    x, off, _ = layout(data, sizes)
    e = np.take(hmm.emit.T.astype(np.float32), x, axis=1)  # states x tokens
    move, fwd, scale = hmm.move.astype(np.float32), np.empty_like(e), np.empty(len(x), np.float32)
    for t in range(len(off) - 1):
        lo, hi = off[t], off[t + 1]
        at = fwd[:, lo:hi]
        if t:
            np.matmul(move.T, fwd[:, off[t - 1] : off[t - 1] + hi - lo], out=at)
            at *= e[:, lo:hi]
        else:
            np.multiply(e[:, lo:hi], hmm.start.astype(np.float32)[:, None], out=at)
        s = at.sum(0)
        scale[lo:hi] = s
        at /= s
    moves, back = np.zeros(move.shape), np.ones((len(move), off[-1] - off[-2]), np.float32)
    for t in range(len(off) - 2, 0, -1):
        lo, hi = off[t], off[t + 1]
        before, n = off[t - 1], hi - lo
        nxt = e[:, lo:hi] * back
        nxt /= scale[lo:hi]
        fwd[:, lo:hi] *= back  # the posterior from here on
        moves += fwd[:, before : before + n] @ nxt.T
        back = np.ones((len(move), lo - before), np.float32)
        np.matmul(move, nxt, out=back[:, :n])
    fwd[:, : off[1]] *= back
    seen = np.flatnonzero(np.bincount(x))
    by_symbol = np.stack([np.bincount(x, weights=post)[seen] for post in fwd], axis=1)
    return fwd[:, : off[1]].sum(1, dtype=float), moves * hmm.move, seen, by_symbol, float(np.log(scale).sum(dtype=float))


def log10_likelihood(hmm: Hmm, data: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The scaled forward recursion over whole sequences, all advanced a token at a time."""
    x, off, order = layout(data, sizes)
    total, emit, move = np.zeros(len(sizes)), np.ascontiguousarray(hmm.emit.T), np.ascontiguousarray(hmm.move.T)
    a = hmm.start[:, None]
    for t in range(len(off) - 1):
        n = off[t + 1] - off[t]
        a = (a if t == 0 else move @ a[:, :n]) * emit[:, x[off[t] : off[t + 1]]]
        s = a.sum(0)
        total[:n] += np.log10(s)
        a /= s
    out = np.empty(len(sizes))
    out[order] = total
    return out


def like_lengths(batches: Iterator[pa.RecordBatch], column: int, together: int = TOGETHER) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(symbols end to end, sizes) of chains whose lengths differ by a factor of two at most, about `together` tokens at a time."""
    held: dict[int, list[np.ndarray]] = {}
    count: dict[int, int] = {}
    for b in batches:
        for raw in b.column(column).to_pylist():
            x = np.frombuffer(raw, "<u2")
            if k := len(x).bit_length():
                held.setdefault(k, []).append(x)
                count[k] = count.get(k, 0) + len(x)
                if count[k] >= together:
                    yield np.concatenate(held[k]), np.array([len(y) for y in held.pop(k)])
                    count[k] = 0
    for rest in held.values():
        yield np.concatenate(rest), np.array([len(y) for y in rest])


def _expectations(shared):
    """Training rows (symbols) -> (key, counts): WIDE symbols' states a row as floats; row -1: starts, moves and log likelihood."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hmm = shared.value
        states = len(hmm.start)
        begin, moves, by_symbol, ll = np.zeros(states), np.zeros((states, states)), np.zeros((SYMBOLS, states)), 0.0
        for x, sizes in like_lengths(batches, 0):
            s, m, seen, c, own = expect(hmm, x, sizes)
            begin += s
            moves += m
            by_symbol[seen] += c
            ll += own
        if ll:
            blocks = by_symbol.reshape(-1, WIDE * states)
            used = np.flatnonzero(blocks.any(1))
            yield pa.RecordBatch.from_arrays([pa.array([-1, *used.tolist()], pa.int32()), pa.array([np.concatenate([begin, moves.ravel(), [ll]]).tobytes(), *(blocks[k].astype("<f4").tobytes() for k in used)])], ["key", "counts"])

    return run


def _add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, counts) -> a row a key; key -1 holds doubles, the others floats."""
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for k, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            sums[k] = sums.get(k, 0) + np.frombuffer(c, "<f8" if k < 0 else "<f4").astype(float)
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([v.tobytes() for v in sums.values()])], ["key", "counts"])


def _batches(column: pa.Array, tokens: int = 1 << 21) -> Iterator[tuple[int, int]]:
    size = np.cumsum(np.diff(np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]).astype(np.int64))
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + 2 * tokens, "right")))
        yield lo, hi
        lo = hi


def _forward(shared):
    """(doc_id, row, n_tokens, n_known, base, symbols) -> the same with the log10 likelihood for the symbols."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hmm = shared.value
        for b in batches:
            for lo, hi in _batches(b.column(5)):
                x = b.column(5).slice(lo, hi - lo)
                data, off = text_buffers(x)
                got = log10_likelihood(hmm, data[off[0] : off[-1]].view("<u2"), np.diff(off) // 2)
                yield pa.RecordBatch.from_arrays([*(b.column(k).slice(lo, hi - lo) for k in range(5)), pa.array(got)], ["doc_id", "row", "n_tokens", "n_known", "base", "ll"])

    return run


def train(coded: DataFrame, unigram: np.ndarray, boost: np.ndarray | None = None, states: int = STATES, tol: float = TOL, tasks: int = 1 << 30) -> tuple[Hmm, list[float]]:
    """The model and the log likelihood (natural) of all training rows before each round; rounds end where it gains less than tol of itself."""
    spark = coded.sparkSession
    hmm, likelihoods = Hmm(unigram, boost, states), []
    texts = coded.where("train").select("symbols").coalesce(tasks)
    while len(likelihoods) < 2 or likelihoods[-1] - likelihoods[-2] >= tol * abs(likelihoods[-2]):
        shared = spark.sparkContext.broadcast(hmm)
        part = texts.mapInArrow(_expectations(shared), "key int, counts binary")
        got = {r["key"]: np.frombuffer(r["counts"], "<f8") for r in part.repartition(8, "key").mapInArrow(_add, "key int, counts binary").collect()}  # SYMBOLS / WIDE + 1 rows at most
        shared.destroy()
        if not got:
            break
        emit = np.zeros((SYMBOLS // WIDE, WIDE * states))
        own = got.pop(-1)
        for k, c in got.items():
            emit[k] = c
        likelihoods.append(float(own[-1]))
        hmm = Hmm(unigram, boost, states)
        hmm.update(own[:states], own[states:-1].reshape(states, states), emit.reshape(SYMBOLS, states), unigram)
    return hmm, likelihoods


def frequent(counts: DataFrame, n: int = FREQUENT):
    """The n most frequent tokens of counts (token, n), as pandas; a histogram of logarithmic steps shuts out the others first."""
    step = F.floor(F.log2("n") * 64)
    have, least = 0, 0
    for r in sorted(counts.groupBy(step.alias("step")).agg(F.count(F.lit(1)).alias("k")).collect(), reverse=True):  # 64 x 64 rows at most
        have, least = have + r["k"], r["step"]
        if have >= n:
            break
    return counts.where(step >= least).orderBy(F.desc("n"), "token").limit(n).toPandas()


def score_texts(docs: DataFrame, mod: int = 7, out: int = 2, states: int = STATES) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) for every row of docs (doc_id, text)."""
    spark = docs.sparkSession
    ship(spark)
    ws = Workspace(spark, "hmm")
    held = F.coalesce(crc_mod(F.col("doc_id"), mod) == out, F.lit(False))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), (~held & F.col("doc_id").isNotNull()).alias("train"), "text")
    counts = ws.keep(rows.where("train").select("text").mapInArrow(_count, "token long, n long").groupBy("token").agg(F.sum("n").alias("n")), "counts")
    sums = counts.agg(F.sum("n"), F.count(F.lit(1))).first()
    n_all, v_all = int(sums[0] or 0), int(sums[1])
    top = frequent(counts)
    vocabulary = Vocabulary(top["token"].to_numpy(np.int64), top["n"].to_numpy(np.int64))
    least = spark.sparkContext.broadcast(vocabulary)
    rare = counts.join(spark.createDataFrame(top[["token"]].assign(f=True), "token long, f boolean") if len(top) else counts.limit(0).select("token", F.lit(True).alias("f")), "token", "left_anti")
    kind = F.lit(FREQUENT) + F.expr(f"CAST(CAST((CAST(token AS DECIMAL(20, 0)) + CASE WHEN token < 0 THEN 18446744073709551616 ELSE 0 END) AS DECIMAL(20, 0)) % {RARE} AS INT)")
    rare = ws.keep(rare.select("token", "n", kind.alias("class")), "rare")
    by_class = rare.groupBy("class").agg(F.sum("n").alias("cn"), F.count(F.lit(1)).alias("cv"))
    sizes = {r["class"]: (r["cn"], r["cv"]) for r in by_class.collect()}  # RARE rows at most
    plain, unigram = np.zeros(SYMBOLS), np.zeros(SYMBOLS)
    plain[: len(vocabulary.token)] = vocabulary.count
    unigram[: len(vocabulary.token)] = vocabulary.count + 1
    unigram[FREQUENT : FREQUENT + RARE] = 1
    for c, (cn, cv) in sizes.items():
        plain[c] = cn
        unigram[c] = cn + cv + 1
    boost = np.where(plain > 0, unigram / np.maximum(plain, 1), 1.0)
    unigram = np.maximum(unigram, 1e-12) / unigram.sum()

    coded = rows.mapInArrow(_encode(least, n_all, v_all), "doc_id long, row long, train boolean, n_tokens long, n_known long, base double, symbols binary, rare array<long>, times array<int>")
    coded = ws.keep(coded, "coded")
    hmm, _ = train(coded, unigram, boost, states, tasks=max(2 * spark.sparkContext.defaultParallelism, n_all // TASK))

    # rare words: their counts, and their share of their class, come by a join on the word
    each = coded.select("row", F.explode(F.arrays_zip("rare", "times")).alias("x")).select("row", F.col("x.rare").alias("token"), F.col("x.times").alias("times"))
    each = each.withColumn("class", (F.lit(FREQUENT) + F.expr(f"CAST(CAST((CAST(token AS DECIMAL(20, 0)) + CASE WHEN token < 0 THEN 18446744073709551616 ELSE 0 END) AS DECIMAL(20, 0)) % {RARE} AS INT)")))
    weights = F.log10((F.coalesce("n", F.lit(0)) + 1) / F.lit(float(n_all + v_all + 1)))
    met = each.join(rare.select("token", "n"), "token", "left").join(F.broadcast(by_class), "class", "left")  # RARE rows at most
    inner = F.log10((F.coalesce("n", F.lit(0)) + 1) / (F.coalesce("cn", F.lit(0)) + F.coalesce("cv", F.lit(0)) + 1))
    extra = met.groupBy("row").agg(F.sum(F.when(F.col("n").isNotNull(), F.col("times")).otherwise(0)).alias("more_known"), F.sum(F.col("times") * weights).alias("more_base"), F.sum(F.col("times") * inner).alias("inner"))
    scored = coded.select("doc_id", "row", "n_tokens", "n_known", "base", "symbols").mapInArrow(_forward(spark.sparkContext.broadcast(hmm)), "doc_id long, row long, n_tokens long, n_known long, base double, ll double")
    both = scored.join(extra, "row", "left")
    zero = F.lit(0)
    return both.select(
        "doc_id",
        F.coalesce(crc_mod(F.col("doc_id"), mod) == out, F.lit(False)).alias("held_out"),
        "n_tokens",
        (F.col("n_known") + F.coalesce("more_known", zero)).alias("n_known"),
        F.lit(n_all).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more_base", zero)).alias("base_score"),
        (F.col("ll") + F.coalesce("inner", zero)).alias("score"),
    )


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_texts(table(spark, sf_dir, "documents").select("doc_id", "text"))
