"""Accuracy and cost measures."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from weavealign.kept import kept


def prf_columns(tp: Column, fp: Column, fn: Column) -> list[Column]:
    """precision, recall and f1, each 0 where undefined, rounded to 6."""
    p, r = F.when(tp + fp > 0, tp / (tp + fp)).otherwise(0.0), F.when(tp + fn > 0, tp / (tp + fn)).otherwise(0.0)
    f = F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0)
    return [F.round(x, 6).alias(n) for x, n in ((p, "precision"), (r, "recall"), (f, "f1"))]


def prf(predicted: DataFrame, gold: DataFrame, universe: DataFrame | None = None, by: list[str] | None = None) -> DataFrame:
    """tp, fp, fn, precision, recall, f1 of (src_id, tgt_id) pairs; universe limits the gold pairs that count as missed."""
    if universe is not None:
        gold = gold.join(universe.select("src_id", "tgt_id").distinct(), ["src_id", "tgt_id"], "left_semi")
    keys = ["src_id", "tgt_id", *(by or [])]
    both = predicted.select(*keys).distinct().withColumn("p", F.lit(1)).join(gold.select(*keys).distinct().withColumn("g", F.lit(1)), keys, "full_outer")
    c = lambda x: F.count_if(x)
    counted = both.groupBy(*(by or [])).agg(c(F.col("p").isNotNull() & F.col("g").isNotNull()).alias("tp"), c(F.col("g").isNull()).alias("fp"), c(F.col("p").isNull()).alias("fn"))
    return counted.select(*(by or []), "tp", "fp", "fn", *prf_columns(F.col("tp"), F.col("fp"), F.col("fn")))


def macro(rows: DataFrame, by: list[str]) -> DataFrame:
    """Plain means of each measure on its own."""
    return rows.groupBy(*by).agg(*[F.round(F.avg(c), 6).alias(c) for c in ("precision", "recall", "f1")])


#: 64-bit numbers of the bits that tell most pairs from gold ones, at any size of the input.
WORDS = 1 << 16


def blocking_report(pairs: DataFrame, gold: DataFrame, n: int, m: int) -> DataFrame:
    """pairs in all, candidates, reduction and recall, of distinct pairs, which are made once.

    Pairs are counted where they are made; only those on a bit that a gold pair has are moved to be joined with gold.
    """
    ids = ["src_id", "tgt_id"]
    times = kept(gold.groupBy(*ids).agg(F.count(F.lit(1)).alias("times")), "times")
    slot = F.pmod(F.xxhash64(*[F.col(c).cast("long") for c in ids]), F.lit(64 * WORDS))
    word, bit = F.floor(slot / 64).cast("int"), (slot % 64).cast("int")
    words = times.select(word.alias("k"), F.expr("1L").alias("one"), bit.alias("bit")).groupBy("k").agg(F.bit_or(F.expr("shiftleft(one, bit)")).alias("v"))
    words = words.union(times.sparkSession.range(WORDS).select(F.col("id").cast("int"), F.lit(0).cast("long"))).groupBy("k").agg(F.bit_or("v").alias("v"))
    bits = kept(words.agg(F.transform(F.sort_array(F.collect_list(F.struct("k", "v"))), lambda x: x["v"]).alias("bits")), "bits")
    seen = Observation()
    near = pairs.select(*ids).observe(seen, F.count(F.lit(1)).alias("candidates")).crossJoin(F.broadcast(bits))  # one row
    near = near.withColumns({"v": F.get("bits", word), "bit": bit}).where(F.expr("shiftright(v, bit) & 1L = 1L"))
    near = kept(near.select(*ids), "near")
    c = near.join(times, ids).agg(F.coalesce(F.sum("times"), F.lit(0)).alias("kept")).crossJoin(gold.agg(F.count(F.lit(1)).alias("gold")))  # single rows
    c = c.withColumn("candidates", F.lit(seen.get["candidates"]).cast("long"))
    return c.select(F.lit(n * m).cast("long").alias("all_pairs"), "candidates", F.round(1 - F.col("candidates") / (n * m), 6).alias("reduction"), F.round(F.col("kept") / F.col("gold"), 6).alias("recall"))


def mean_se(rows: DataFrame, value: str, by: list[str]) -> DataFrame:
    return rows.groupBy(*by).agg(F.round(F.avg(value), 6).alias("mean"), F.round(F.stddev_samp(value) / F.sqrt(F.count(value)), 6).alias("se"))


class StepTimer:
    """Wall seconds of named steps, and their shares."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def step(self, name: str):
        t = time.time()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.time() - t

    def shares(self) -> dict[str, float]:
        total = sum(self.seconds.values()) or 1.0
        return {k: v / total for k, v in self.seconds.items()}
