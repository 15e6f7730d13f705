"""Nearest neighbours by an inverted multi-index.

The two halves of a vector are quantised apart, so k centroids a half give k * k cells. A query walks the cells in the
order of summed half distances, with a heap over both sorted lists (the multi-sequence walk), until the cells hold `share`
of all entries; the entries of those cells are reranked by their exact Euclidean distance.

Centroids are fitted on at most `sample` vectors of smallest hash; their number grows with the fourth root of the
rows, up to `most`. Every row is indexed. The index is dealt into parts of about `part` rows: runs of neighbouring cells, and a
crowded cell (thousands of equal vectors) as several parts. A query goes to the parts that hold cells it visits, and there
meets the part's rows, which come first and are held while the queries stream past. A part gives at most `top` rows
a query, so nothing but (query, part) pairs grows with both, and nothing but cell counts reaches the driver.

`share` was measured against brute force (see the README): these vectors hold no clusters, so a high recall needs a large share;
on clustered data far less is enough.

Defined cases: vectors null, zero, or holding null or non-finite components take no part; vectors of different lengths have no
distance, so each length is searched on its own; null vec_id takes no part; ties go to the smaller vec_id; repeated rows
of one id are candidates each, a query's own id never is, and of a repeated query id the vector of smallest hash asks;
fewer candidates than `top`: all reached; empty table: empty result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign.llm.common import Workspace, drawn, ship, table
from weavealign.llm.words import lists

SAMPLE, SHARE, TOP, PART, ROUNDS, MOST = 20_000, 0.7, 10, 1 << 16, 12, 128
RESULT = "query_id long, rank int, vec_id long, score double"


def squared(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.maximum(0, (x * x).sum(1)[:, None] - 2 * x @ c.T + (c * c).sum(1)[None])


def kmeans(x: np.ndarray, k: int, rounds: int = ROUNDS, seed: int = 3) -> np.ndarray:
    same = np.unique(x, axis=0)
    c = same[np.random.default_rng(seed).permutation(len(same))[:k]]
    for _ in range(rounds):
        at = squared(x, c).argmin(1)
        n = np.bincount(at, minlength=len(c))
        s = np.zeros_like(c)
        np.add.at(s, at, x)
        c = np.where(n[:, None] > 0, s / np.maximum(1, n)[:, None], c)
    return c


def walk(left: np.ndarray, right: np.ndarray, count: np.ndarray, need: int) -> list[int]:
    """Cells by ascending left[i] + right[j] until they hold `need` entries; count: entries of each cell."""
    a, b = np.argsort(left, kind="stable"), np.argsort(right, kind="stable")
    k = len(right)
    heap, seen, out, have = [(left[a[0]] + right[b[0]], 0, 0)], {(0, 0)}, [], 0
    while heap and have < need:
        _, i, j = heapq.heappop(heap)
        cell = int(a[i] * k + b[j])
        out.append(cell)
        have += int(count[cell])
        for p, q in ((i + 1, j), (i, j + 1)):
            if p < len(left) and q < k and (p, q) not in seen:
                seen.add((p, q))
                heapq.heappush(heap, (left[a[p]] + right[b[q]], p, q))
    return out


def clean(vectors: DataFrame) -> DataFrame:
    """(vec_id, v) of the vectors that take part, with v in double precision."""
    v = F.col("embedding").cast("array<double>")
    good = F.col("vec_id").isNotNull() & v.isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.coalesce(good, F.lit(False))).select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v"))


def matrix(column: pa.Array, width: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def _halves(x: np.ndarray, c1: np.ndarray, c2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return squared(x[:, : c1.shape[1]], c1), squared(x[:, c1.shape[1] :], c2)


def deal(count: np.ndarray, part: int) -> tuple[np.ndarray, np.ndarray]:
    """(first part, number of parts) of each cell: small neighbours share a part, a crowded cell has several."""
    first, parts = np.zeros(len(count), np.int64), np.ones(len(count), np.int64)
    at, have = 0, 0
    for c, n in enumerate(count.tolist()):
        if have and have + n > part:
            at, have = at + 1, 0
        first[c], parts[c] = at, max(1, -(-n // part))
        have += n
        if parts[c] > 1:
            at, have = at + int(parts[c]), 0
    return first, parts


def _cells(shared):
    """(vec_id, v) -> with the cell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c1, c2 = shared.value
        for b in batches:
            left, right = _halves(matrix(b.column(1), c1.shape[1] + c2.shape[1]), c1, c2)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array((left.argmin(1) * len(c2) + right.argmin(1)).astype(np.int32))], ["vec_id", "v", "cell"])

    return run


def _routes(shared, need: int):
    """(vec_id, v) of queries -> (vec_id, v, cells as bits, parts)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c1, c2, count, first, parts = shared.value
        for b in filter(len, batches):
            left, right = _halves(matrix(b.column(1), c1.shape[1] + c2.shape[1]), c1, c2)
            bits, to = [], []
            for i in range(b.num_rows):
                seen = np.array(walk(left[i], right[i], count, need))
                mask = np.zeros(len(count), bool)
                mask[seen] = True
                bits.append(np.packbits(mask).tobytes())
                some = seen[count[seen] > 0]
                to.append(np.unique(np.concatenate([np.arange(first[c], first[c] + parts[c]) for c in some])) if len(some) else np.zeros(0, np.int64))
            size = [len(x) for x in to]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(bits, pa.binary()), lists(np.concatenate(to), np.array(size))], ["vec_id", "v", "cells", "parts"])

    return run


def nearest(d: np.ndarray, ids: np.ndarray, top: int) -> np.ndarray:
    """Places of the `top` smallest distances, ties to smaller ids."""
    if len(d) > top:
        k = np.flatnonzero(d <= np.partition(d, top - 1)[top - 1])
    else:
        k = np.arange(len(d))
    return k[np.lexsort((ids[k], d[k]))[:top]]


def _search(top: int):
    """Rows (part, asks, vec_id, v, cell, cells), a part's index rows before its queries -> (query_id, vec_id, score): the part's best for each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        at = None
        for b in filter(len, batches):
            part, asks = b.column(0).to_numpy(), b.column(1).to_numpy(zero_copy_only=False)
            ids, lengths = b.column(2).to_numpy(), b.column(3).value_lengths()
            x = matrix(b.column(3), lengths[0].as_py())
            out: list[tuple[int, np.ndarray, np.ndarray]] = []
            edges = np.flatnonzero(np.concatenate([[True], (part[1:] != part[:-1]) | (asks[1:] != asks[:-1])]))
            for lo, hi in zip(edges, [*edges[1:], len(part)], strict=True):
                if part[lo] != at:
                    at, held = part[lo], []
                if not asks[lo]:
                    held.append((ids[lo:hi], x[lo:hi], b.column(4).slice(lo, hi - lo).to_numpy()))
                    continue
                if not held:
                    continue
                if len(held) > 1:
                    held = [tuple(np.concatenate(c) for c in zip(*held, strict=True))]
                own, v, cell = held[0]
                for i in range(lo, hi):
                    visit = np.unpackbits(np.frombuffer(b.column(5)[i].as_py(), np.uint8)).astype(bool)
                    k = np.flatnonzero(visit[cell] & (own != ids[i]))
                    d = np.sqrt(((v[k] - x[i]) ** 2).sum(1))
                    best = nearest(d, own[k], top)
                    out.append((ids[i], own[k][best], d[best]))
            if out:
                size = [len(d) for _, _, d in out]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array([q for q, _, _ in out]), size)), pa.array(np.concatenate([w for _, w, _ in out])), pa.array(np.concatenate([d for _, _, d in out]))], ["query_id", "vec_id", "score"])

    return run


def centroids_for(rows: int, most: int = MOST) -> int:
    """Centroids of a half: cells of about 80 rows, until there are `most` centroids."""
    return int(min(most, max(8, round((rows / 80) ** 0.5))))


def _of_length(ws: Workspace, rows: DataFrame, queries: DataFrame, width: int, n: int, top: int, centroids: int | None, sample: int, share: float, part: int) -> DataFrame:
    """The search among vectors of one length, of which there are n."""
    spark = rows.sparkSession
    fit = drawn(rows.withColumn("h", F.xxhash64("vec_id", "v")), "h", sample).toPandas()  # `sample` rows at most
    x = np.stack(fit["v"])
    half, k = max(1, width // 2), centroids or centroids_for(n)
    c1, c2 = kmeans(x[:, :half], k), kmeans(x[:, half:] if width > 1 else np.zeros((len(x), 0)), k)
    cells = len(c1) * len(c2)
    index = ws.keep(rows.mapInArrow(_cells(spark.sparkContext.broadcast((c1, c2))), "vec_id long, v array<double>, cell int"), f"index{width}")
    count = np.zeros(cells, np.int64)
    for r in index.groupBy("cell").count().collect():  # one row a cell, the square of MOST at most
        count[r["cell"]] = r["count"]
    first, parts = deal(count, part)
    where = spark.createDataFrame([(int(c), int(first[c]), int(parts[c])) for c in np.flatnonzero(count)], "cell int, first long, parts long")
    stored = index.join(F.broadcast(where), "cell")  # one row a cell
    stored = stored.select((F.col("first") + F.pmod(F.xxhash64("vec_id", "v"), F.col("parts"))).alias("part"), F.lit(False).alias("asks"), "vec_id", "v", "cell", F.lit(None).cast("binary").alias("cells"))
    need = int(np.ceil(share * count.sum())) + top
    asked = queries.groupBy("vec_id").agg(F.min_by("v", F.xxhash64("v")).alias("v"))
    routes = asked.mapInArrow(_routes(spark.sparkContext.broadcast((c1, c2, count, first, parts)), need), "vec_id long, v array<double>, cells binary, parts array<long>")
    sent = routes.select(F.explode("parts").alias("part"), F.lit(True).alias("asks"), "vec_id", "v", F.lit(0).alias("cell"), "cells")
    met = stored.union(sent).repartition("part").sortWithinPartitions("part", "asks")
    return met.mapInArrow(_search(top), "query_id long, vec_id long, score double")


def search(vectors: DataFrame, queries: DataFrame, top: int = TOP, centroids: int | None = None, sample: int = SAMPLE, share: float = SHARE, part: int = PART) -> DataFrame:
    """(query_id, rank, vec_id, score): the nearest rows of vectors found for each row of queries, both (vec_id, embedding)."""
    spark = vectors.sparkSession
    ship(spark)
    ws = Workspace(spark, "multiindex")
    rows, asked, found = clean(vectors), clean(queries), None
    for r in rows.groupBy(F.size("v").alias("width")).agg(F.count(F.lit(1)).alias("n")).orderBy("width").collect():  # one row a length
        same = F.size("v") == r["width"]
        got = _of_length(ws, rows.where(same), asked.where(same), r["width"], r["n"], top, centroids, sample, share, part)
        found = got if found is None else found.union(got)
    if found is None:
        return spark.createDataFrame([], RESULT)
    # `top` rows a query and part: few enough for one window a query
    best = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id")).cast("int"))
    return best.where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return search(rows, rows.where(F.col("vec_id") % 100 == 0))
