"""Substring dedup by level-wise doubling over word windows.

A window of `width` words that repeats contains windows of half, a quarter, ... of that length that repeat. So level 1
looks at windows of the shortest of these lengths (7 words for 50); only where one repeats across documents, windows of the next
length (13, 25, 50) are formed and judged, until the full width is reached or no candidate survives. A level keeps, for
each full window, the smallest hash among the level's windows in it (equal full windows keep the equal one): every repeated
window is found, and about one short window in twenty has to be shuffled. From level 2 on only the surviving runs of
words are read, as hashes. `repeat_lengths` carries the doubling on from the full width until no candidates survive.

Whole-text copies are settled by a 128-bit fingerprint first, so that thousands of copies cost one row each. What repeats is
aggregated first and written, so that a passage of very many documents is a skewed join that can be split, and no group.
Texts without a hit, or without a word to remove, are told by a filter of a fixed size and are not shuffled.

Defined cases: null or empty text has no words and is kept as an empty text; a text shorter than the window loses
nothing; rows with a null doc_id lose nothing and take words from nobody; repeated rows of one doc_id are equal in
rank, so they take nothing from each other; other columns pass through whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import Workspace, lean, ship, table
from weavealign.llm.idfilter import filter_of, pick
from weavealign.llm.words import U, iter_words, mix, signed, sliding_min, text_buffers, window_hashes

WIDTH = 50


def lengths(width: int, least: int = 7) -> list[int]:
    """The window lengths of the levels: each twice the one before (rounded down where a half was rounded up), the last the width."""
    out = [width]
    while out[0] > least:
        out.insert(0, -(-out[0] // 2))
    return out


def _anchored(h: np.ndarray, width: int, length: int) -> np.ndarray:
    """For each full window over word hashes h: its anchor, the smallest hash of its windows of that length."""
    return sliding_min(window_hashes(h, length), width - length + 1)


def _survey(width: int, length: int):
    """Rows (doc_id, th, text) -> (doc_id, th, n_words, fp1, fp2, anchors)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, off = text_buffers(b.column(2))
            for w in iter_words(data, off):
                n, size = w.hi - w.lo, np.diff(w.doff)
                place = (np.arange(len(w.h)) - np.repeat(w.doff[:-1], size)).astype(U) * U(0x9E3779B97F4A7C15)
                fp = []
                for salt in (1, 2):
                    c = np.zeros(len(w.h) + 1, U)
                    np.cumsum(mix(w.h * U(2 * salt + 1) + place), out=c[1:])
                    fp.append(signed(c[w.doff[1:]] - c[w.doff[:-1]]))
                a, ok = _anchored(w.h, width, length), w.inside(width)
                d = w.doc[: len(ok)]
                first = ok.copy()
                if len(ok) > 1:
                    first[1:] &= (a[1:] != a[:-1]) | (d[1:] != d[:-1])
                own = d[first]
                off32 = np.searchsorted(own, np.arange(n + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(w.lo, n), b.column(1).slice(w.lo, n), pa.array(size.astype(np.int64)), pa.array(fp[0]), pa.array(fp[1]), pa.ListArray.from_arrays(pa.array(off32), pa.array(signed(a[first])))],
                    ["doc_id", "th", "n_words", "fp1", "fp2", "anchors"],
                )

    return run


def _flat(lists: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    return lists.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))]).astype(np.int64)


def _runs_of(h: np.ndarray, width: int, length: int, hits: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """(place, word hashes) of the runs of full windows whose anchors are among the sorted hits."""
    if len(h) < width or not len(hits):
        return []
    a = signed(_anchored(h, width, length))
    on = np.concatenate([[False], hits[np.minimum(np.searchsorted(hits, a), len(hits) - 1)] == a, [False]])
    edge = np.flatnonzero(on[1:] != on[:-1])
    return [(int(p), h[p : q - 1 + width]) for p, q in zip(edge[::2], edge[1::2], strict=True)]


RUN = "doc_id long, th long, at int, words binary"


def _emit(b: pa.RecordBatch, rows: list[int], at: list[int], words: list[np.ndarray]) -> pa.RecordBatch:
    take = pa.array(rows, pa.int64())
    return pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), pa.array(at, pa.int32()), pa.array([x.tobytes() for x in words], pa.binary())], ["doc_id", "th", "at", "words"])


def _first_runs(width: int, length: int):
    """Rows (doc_id, th, text, hits) -> runs (doc_id, th, at, words)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hits, off = _flat(b.column(3))
            for w in iter_words(*text_buffers(b.column(2))):
                rows, at, words = [], [], []
                for i in range(w.hi - w.lo):
                    for p, x in _runs_of(w.h[w.doff[i] : w.doff[i + 1]], width, length, np.sort(hits[off[w.lo + i] : off[w.lo + i + 1]])):
                        rows.append(w.lo + i)
                        at.append(p)
                        words.append(x)
                if rows:
                    yield _emit(b, rows, at, words)

    return run


def _next_runs(width: int, length: int):
    """Runs (doc_id, th, at, words, hits) -> the runs that are left of them."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hits, off = _flat(b.column(4))
            place = b.column(2).to_numpy()
            rows, at, words = [], [], []
            for i in range(b.num_rows):
                for p, x in _runs_of(np.frombuffer(b.column(3)[i].as_buffer(), U), width, length, np.sort(hits[off[i] : off[i + 1]])):
                    rows.append(i)
                    at.append(int(place[i]) + p)
                    words.append(x)
            if rows:
                yield _emit(b, rows, at, words)

    return run


def _anchors(width: int, length: int):
    """Runs -> (doc_id, th, at, a): a run's distinct anchors."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in filter(len, batches):
            a = [np.unique(signed(_anchored(np.frombuffer(x.as_buffer(), U), width, length))) for x in b.column(3)]
            rows = pa.array(np.repeat(np.arange(len(a)), [len(x) for x in a]))
            yield pa.RecordBatch.from_arrays([*(b.column(k).take(rows) for k in range(3)), pa.array(np.concatenate(a))], ["doc_id", "th", "at", "a"])

    return run


def _windows(width: int):
    """Runs -> a row (doc_id, th, g1, g2, at) for each full window."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                part = b.slice(lo, 1024)
                h = [np.frombuffer(x.as_buffer(), U) for x in part.column(3)]
                n = np.array([len(x) - width + 1 for x in h])
                rows = pa.array(np.repeat(np.arange(len(h)), n))
                at = np.repeat(part.column(2).to_numpy(), n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                g = [pa.array(signed(np.concatenate([window_hashes(x, width, salt) for x in h]))) for salt in (1, 2)]
                yield pa.RecordBatch.from_arrays([part.column(0).take(rows), part.column(1).take(rows), *g, pa.array(at.astype(np.int32))], ["doc_id", "th", "g1", "g2", "at"])

    return run


def _cut(width: int, as_is: bool):
    """Rows (doc_id, text, rest, is_copy, starts) -> (doc_id, rest, n_words, n_removed, kept_text)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            starts, off = _flat(b.column(4))
            copies = b.column(3).to_pylist()
            for lo in range(0, b.num_rows, 64):  # few texts at a time are Python objects
                kept, total, gone = [], [], []
                for i, text in enumerate(b.column(1).slice(lo, 64).cast(pa.large_binary()).to_pylist(), lo):
                    words = (text or b"").split()
                    total.append(len(words))
                    if copies[i]:
                        gone.append(len(words))
                        words = []
                    elif off[i + 1] > off[i]:
                        edge = np.zeros(len(words) + 1, np.int64)
                        np.add.at(edge, starts[off[i] : off[i + 1]], 1)
                        np.add.at(edge, starts[off[i] : off[i + 1]] + width, -1)
                        covered = np.cumsum(edge)[:-1] > 0
                        gone.append(int(covered.sum()))
                        words = [words[k] for k in np.flatnonzero(~covered)]
                    else:
                        gone.append(0)
                    kept.append((text or b"") if as_is and not gone[-1] else b" ".join(words))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, 64), b.column(2).slice(lo, 64), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())], ["doc_id", "rest", "n_words", "n_removed", "kept_text"])

    return run


def _repeated(ws: Workspace, each: DataFrame, name: str) -> DataFrame | None:
    """The anchors (a) that two documents of each (doc_id, a) hold; None where there are none."""
    out = ws.keep(each.groupBy("a").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("a"), name)
    return out if out.limit(1).count() else None


def _candidates(ws: Workspace, rows: DataFrame, survey: DataFrame, width: int) -> DataFrame:
    """Written full windows (doc_id, th, g1, g2, at) on runs that pass every level below the width."""
    levels = lengths(width)[:-1] or [width]
    each = survey.select("doc_id", "th", F.explode("anchors").alias("a"))
    nothing = rows.sparkSession.createDataFrame([], "doc_id long, th long, g1 long, g2 long, at int")
    runs = None
    for k, length in enumerate(levels):
        if runs is not None:
            each = runs.mapInArrow(_anchors(width, length), "doc_id long, th long, at int, a long")
        repeated = _repeated(ws, each, f"level{k}")
        if repeated is None:
            return nothing
        key = ["doc_id", "th"] if runs is None else ["doc_id", "th", "at"]
        hits = each.join(repeated, "a").groupBy(*key).agg(F.collect_set("a").alias("hits"))
        if runs is None:
            hits = ws.keep(hits, "hits")
            texts = pick(rows.select("doc_id", "th", "text"), filter_of(hits.select("doc_id")))
            met = texts.join(hits, key).select("doc_id", "th", "text", "hits")
            runs = ws.keep(met.mapInArrow(_first_runs(width, length), RUN), f"runs{k}")
        else:
            met = runs.join(hits, key).select("doc_id", "th", "at", "words", "hits")
            runs = ws.keep(met.mapInArrow(_next_runs(width, length), RUN), f"runs{k}")
            ws.drop(f"runs{k - 1}")
    out = ws.keep(runs.mapInArrow(_windows(width), "doc_id long, th long, g1 long, g2 long, at int"), "windows")
    ws.drop(f"runs{len(levels) - 1}")
    return out


SURVEY = "doc_id long, th long, n_words long, fp1 long, fp2 long, anchors array<long>"


def dedup_substrings(docs: DataFrame, width: int = WIDTH, as_is: bool = False) -> DataFrame:
    """Every row of docs with n_words, n_removed, kept_text, and its other columns in the struct `rest`.

    A word goes if a window of `width` words over it also starts in a document with a smaller doc_id. Kept words are
    joined by one space; as_is leaves texts that lose nothing as they are.
    """
    spark = docs.sparkSession
    ship(spark)
    ws = Workspace(spark, "substrings")
    rest = [F.col(f"`{c}`") for c in docs.columns if c not in ("doc_id", "text")]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.struct(*rest, F.lit(0).alias("__")).alias("rest"), F.xxhash64("text").alias("th"))
    survey = ws.keep(rows.where("doc_id IS NOT NULL").select("doc_id", "th", "text").mapInArrow(_survey(width, lengths(width)[0]), SURVEY), "survey")
    # copies of earlier texts
    long = survey.where(F.col("n_words") >= width).select("doc_id", "th", "n_words", "fp1", "fp2")
    firsts = ws.keep(long.groupBy("fp1", "fp2", "n_words").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last").drop("last"), "firsts")
    copies = ws.keep(long.join(firsts, ["fp1", "fp2", "n_words"]).where("doc_id > first").select("doc_id", "th").distinct(), "copies")
    windows = _candidates(ws, rows, survey.select("doc_id", "th", "anchors").join(copies, ["doc_id", "th"], "left_anti"), width)
    ws.drop("survey")
    first = ws.keep(windows.groupBy("g1", "g2").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last").drop("last"), "first")
    taken = windows.join(first, ["g1", "g2"]).where("doc_id > first").groupBy("doc_id", "th").agg(F.collect_set("at").alias("starts"))
    removal = ws.keep(taken.select("doc_id", "th", F.lit(False).alias("copy"), "starts").union(copies.select("doc_id", "th", F.lit(True), F.array().cast("array<int>"))), "removal")
    ws.drop("windows", "copies", "first", "firsts")
    shared = filter_of(removal.select("doc_id"))
    some = pick(rows, shared).join(removal, ["doc_id", "th"], "left").select("doc_id", "text", "rest", F.coalesce("copy", F.lit(False)).alias("copy"), "starts")
    none = pick(rows, shared, among=False).select("doc_id", "text", "rest", F.lit(False).alias("copy"), F.lit(None).cast("array<int>").alias("starts"))
    kind = rows.schema["rest"].dataType.simpleString()
    return some.union(none).mapInArrow(_cut(width, as_is), f"doc_id long, rest {kind}, n_words long, n_removed long, kept_text string")


def repeat_lengths(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(length, n_windows, n_documents) of windows that repeat across documents, doubling until none survives."""
    spark = docs.sparkSession
    ship(spark)
    ws = Workspace(spark, "lengths")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("th"))
    survey = ws.keep(rows.where("doc_id IS NOT NULL").select("doc_id", "th", "text").mapInArrow(_survey(width, lengths(width)[0]), SURVEY).select("doc_id", "th", "anchors"), "survey")
    level = _candidates(ws, rows, survey, width)
    length, out = width, []
    while True:
        groups = level.groupBy("g1", "g2").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("g1", "g2")
        alive = ws.keep(level.join(groups, ["g1", "g2"]), f"alive{length}")
        n, d = alive.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
        if not n:
            return spark.createDataFrame(out, "length long, n_windows long, n_documents long")
        out.append((length, n, d))
        right = alive.select("doc_id", "th", (F.col("at") - length).alias("at"), F.col("g1").alias("r1"), F.col("g2").alias("r2"))
        level = alive.join(right, ["doc_id", "th", "at"]).select("doc_id", "th", F.xxhash64("g1", "r1").alias("g1"), F.xxhash64("g2", "r2", F.lit(1)).alias("g2"), "at")
        length *= 2


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_substrings(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without their repeated passages; a document of which nothing is left goes."""
    out = dedup_substrings(docs, as_is=True).where("n_removed = 0 OR n_removed < n_words")
    return whole(docs, out.withColumnRenamed("kept_text", "text"))


def whole(docs: DataFrame, out: DataFrame) -> DataFrame:
    """The columns of docs again, with n_chars following the text."""
    back = {c: F.col(c) if c in ("doc_id", "text") else F.col(f"rest.`{c}`") for c in docs.columns}
    if "n_chars" in back:
        back["n_chars"] = F.length("text").cast(docs.schema["n_chars"].dataType)
    return out.select(*[v.alias(c) for c, v in back.items()])


SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, p, md5(array_to_string(w[p : p + 49], ' ')) AS g
        FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS p FROM d WHERE len(w) >= 50)),
low AS (SELECT g, min(doc_id) AS first FROM win GROUP BY g),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, p + 50)) AS p FROM win JOIN low USING (g) WHERE doc_id > first),
marks AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id),
words AS (SELECT d.doc_id, w, coalesce(ps, []) AS ps, len(w) AS n FROM d LEFT JOIN marks USING (doc_id)),
kept AS (SELECT x.doc_id, string_agg(x.word, ' ' ORDER BY x.i) AS t
         FROM (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d) x
         WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.doc_id = x.doc_id AND g.p = x.i) GROUP BY x.doc_id)
SELECT words.doc_id, n AS n_words, CAST(len(ps) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM words LEFT JOIN kept USING (doc_id)
"""
