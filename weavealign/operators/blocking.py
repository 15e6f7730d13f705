"""Step 2: candidate pairs by MinHash-LSH with a threshold that relaxes itself, and its alternatives."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.functions.text import bands, minhash
from weavealign.kept import kept

K = 64


def s_curve(s: float, b: int, r: int) -> float:
    """The chance that two sets of Jaccard s meet in a band."""
    return 1 - (1 - s**r) ** b


def lsh_threshold(b: int, r: int) -> float:
    return (1 / b) ** (1 / r)


def choose_bands(t: float, k: int = K) -> tuple[int, int]:
    """(b, r) with b * r <= k whose threshold is nearest to t; of equals, the most rows."""
    grid = [(b, r) for r in range(1, k + 1) for b in range(1, k // r + 1)]
    return min(grid, key=lambda x: (round(abs(lsh_threshold(*x) - t), 9), -x[0] * x[1]))


def _task(df: DataFrame) -> list[str]:
    """Where there are several tasks, elements meet only within theirs."""
    return [c for c in df.columns if c == "task"]


def signatures(profiles: DataFrame, k: int = K) -> DataFrame:
    """(onto, elem_id, sig); elements without tokens have none and meet nobody."""
    return profiles.select(*_task(profiles), "onto", "elem_id", minhash(F.col("bag"), k).alias("sig")).where("sig IS NOT NULL")


def banded(sigs: DataFrame, b: int, r: int) -> DataFrame:
    return sigs.select(*_task(sigs), "onto", "elem_id", F.posexplode(bands(F.col("sig"), b, r)).alias("band", "bucket"))


def lsh_pairs(sigs: DataFrame, b: int, r: int) -> DataFrame:
    """(src_id, tgt_id, n_bands): sources (onto 0) meet the targets' index (onto 1) in (band, bucket)."""
    x = banded(sigs, b, r)
    on = [*_task(x), "band", "bucket"]
    src = x.where("onto = 0").select(*on, F.col("elem_id").alias("src_id"))
    tgt = x.where("onto = 1").select(*on, F.col("elem_id").alias("tgt_id"))
    return src.join(tgt, on).groupBy("src_id", "tgt_id").agg(F.count(F.lit(1)).alias("n_bands"))


def upper_bound(sigs: DataFrame, b: int, r: int) -> int:
    """Pairs with repeats that the buckets would make, from counts alone: nothing is paired."""
    n = banded(sigs, b, r).groupBy(*_task(sigs), "band", "bucket").agg(F.count_if(F.col("onto") == 0).alias("s"), F.count_if(F.col("onto") == 1).alias("t"))
    return int(n.agg(F.coalesce(F.sum(F.col("s") * F.col("t")), F.lit(0))).first()[0])


def adaptive(sigs: DataFrame, start: float = 0.95, step: float = 0.05, kappa: int = 5, least_share: float = 0.02, patience: int = 3, floor: float = 0.05, k: int = K) -> tuple[DataFrame, list[tuple]]:
    """(pairs, trace): the threshold falls until kappa * min(N, M) pairs, or saturation above least_share of N * M.

    One scalar a step comes to the driver. The bound from bucket counts is tried first; pairs are counted only where the bound
    reaches the goal, since the true count can't exceed it.
    """
    sizes = {r["onto"]: r["n"] for r in sigs.groupBy("onto").agg(F.count(F.lit(1)).alias("n")).collect()}
    n, m = sizes.get(0, 0), sizes.get(1, 0)
    goal, trace, seen, flat, last = kappa * min(n, m), [], set(), 0, -1
    t = start
    while t >= floor - 1e-9:
        b, r = choose_bands(t, k)
        if (b, r) not in seen:
            seen.add((b, r))
            bound = upper_bound(sigs, b, r)
            count = lsh_pairs(sigs, b, r).count() if bound >= goal or bound >= least_share * n * m else bound
            trace.append((len(trace), round(t, 2), b, r, bound, count))
            flat = flat + 1 if count <= last else 0
            last = max(last, count)
            if count >= goal or flat >= patience and count >= least_share * n * m:
                break
        t -= step
    b, r = (trace[-1][2], trace[-1][3]) if trace else choose_bands(start, k)
    return lsh_pairs(sigs, b, r), trace


#: Tokens of more possible meetings than 2^MEETINGS are dealt over cells of sources and targets, so that none is one task.
MEETINGS = 22


def overlap_pairs(profiles: DataFrame, q: int = 2) -> DataFrame:
    """(src_id, tgt_id, n_shared) with q shared tokens or more: the blocker of attribute overlap.

    Tokens are ordered from the rarest on. Of q shared tokens the first is not among the last q - 1 of either set. Pairs
    are made at their first shared token alone, from what precedes and follows it in both sets, so each is one row at
    once: no pair is gathered from its tokens, and only sets are moved. Tokens that one side alone has are left out.
    """
    task = _task(profiles)
    x = profiles.where("onto IN (0, 1)").select(*task, "onto", "elem_id", F.explode("bag").alias("token")).where("token IS NOT NULL")
    tokens = x.groupBy(*task, "token").agg((F.count_if(F.col("onto") == 0) * F.count_if(F.col("onto") == 1)).alias("meetings")).where("meetings > 0")
    key = F.shiftleft(F.ceil(F.log2("meetings")), 57) + F.monotonically_increasing_id()
    tokens = kept(tokens.select(*task, "token", key.alias("key")), "tokens")  # the ids must not change
    sets = x.join(tokens, [*task, "token"]).groupBy(*task, "onto", "elem_id").agg(F.sort_array(F.collect_set("key")).alias("keys")).where(F.size("keys") >= q)
    each = kept(sets, "sets").select("*", F.posexplode(F.slice("keys", F.lit(1), F.size("keys") - (q - 1))).alias("at", "key"))
    each = each.withColumn("cells", F.pow(F.lit(2.0), F.floor(F.greatest(F.lit(0), F.shiftright("key", 57) - MEETINGS + 1) / 2)).cast("long"))
    each = each.withColumn("own", F.pmod(F.xxhash64("elem_id"), "cells")).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("cells") - 1)))
    side = lambda o, i, k, own, other: each.where(F.col("onto") == o).select(*task, "key", F.col("own").alias(own), F.col("other").alias(other), F.col("elem_id").alias(i), F.slice("keys", F.lit(1), F.col("at")).alias(f"{k}0"), F.slice("keys", F.col("at") + 2, F.size("keys")).alias(f"{k}1"))
    met = side(0, "src_id", "x", "row", "col").join(side(1, "tgt_id", "y", "col", "row"), [*task, "key", "row", "col"])
    after = F.size(F.array_intersect("x1", "y1"))
    return met.where(~F.arrays_overlap("x0", "y0") & (after >= q - 1)).select("src_id", "tgt_id", (after + 1).cast("long").alias("n_shared"))


def all_pairs(profiles: DataFrame, most: int = 10_000_000) -> DataFrame:
    """No blocking: the ablation's N * M pairs, refused above `most`."""
    src, tgt = profiles.where("onto = 0").select(F.col("elem_id").alias("src_id")), profiles.where("onto = 1").select(F.col("elem_id").alias("tgt_id"))
    if src.count() * tgt.count() > most:
        raise ValueError(f"more than {most} pairs; use a blocker")
    return src.crossJoin(tgt)
