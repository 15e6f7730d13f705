"""Step 5: the classification ensemble, and the final alignment."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign.kept import folder, kept


def weights(n_soft: Column, n_functions: int) -> tuple[Column, Column]:
    """(generator, model): votes cast over functions plus one, and one over the same."""
    return n_soft / F.lit(float(n_functions + 1)), F.lit(1.0 / (n_functions + 1))


def ensemble(rows: DataFrame, n_functions: int, mode: str = "em") -> DataFrame:
    """rows (p_soft, n_soft, y_hard, p_dm) with p_final, y_final and decided_by.

    mode: em (all), em_nohard, lg (generator with hard labels; uncovered pairs stay null) or dm (the model alone).
    """
    ws, wd = weights(F.col("n_soft"), n_functions)
    s1, s0 = ws * F.coalesce("p_soft", F.lit(0.0)) + wd * F.col("p_dm"), ws * F.when(F.col("p_soft").isNotNull(), 1 - F.col("p_soft")).otherwise(0.0) + wd * (1 - F.col("p_dm"))
    p, by = s1 / (s0 + s1), F.when(ws * F.abs(F.coalesce("p_soft", F.lit(0.5)) - 0.5) > wd * F.abs(F.col("p_dm") - 0.5), "generator").otherwise("model")
    if mode == "dm":
        p, by = F.col("p_dm"), F.lit("model")
    if mode == "lg":
        p, by = F.col("p_soft"), F.when(F.col("n_soft") > 0, "generator")
    if mode in ("em", "lg"):
        p, by = F.coalesce(F.col("y_hard").cast("double"), p), F.when(F.col("y_hard").isNotNull(), "hard").otherwise(by)
    return rows.withColumn("p_final", p).withColumn("y_final", F.when(p.isNotNull(), (p > 0.5).cast("int"))).withColumn("decided_by", by)


def combine(p: Column, w: Column) -> Column:
    """The class of the largest weighted sum, from an array of class-probability arrays and an array of weights; ties to the first."""
    sums = F.aggregate(F.zip_with(p, w, lambda x, k: F.transform(x, lambda v: v * k)), F.transform(p[0], lambda _: F.lit(0.0)), lambda a, b: F.zip_with(a, b, lambda x, y: x + y))
    return F.array_position(sums, F.array_max(sums)).cast("int") - 1


def decision_share(final: DataFrame) -> DataFrame:
    n = final.groupBy("decided_by").agg(F.count(F.lit(1)).alias("n"))
    return n.select("decided_by", "n", F.round(F.col("n") / F.sum("n").over(Window.partitionBy()), 6).alias("share"))


def mutual_best(final: DataFrame) -> DataFrame:
    """Matches that are each other's best: one to one, by p_final, then smaller ids."""
    m = final.where("y_final = 1")
    rank = lambda a, b: F.row_number().over(Window.partitionBy(a).orderBy(F.desc(F.round("p_final", 9)), b))
    return m.withColumn("r1", rank("src_id", "tgt_id")).withColumn("r2", rank("tgt_id", "src_id")).where("r1 = 1 AND r2 = 1").drop("r1", "r2")


def greedy(final: DataFrame) -> DataFrame:
    """Matches taken from the best on, each element at most once: rounds of mutual bests among what is left, until none is left.

    Of the best matches left, that of the smallest ids is always a mutual best, so every round takes some. Each round is a
    table, so that plans don't grow with the rounds.
    """
    cols = ["src_id", "tgt_id", "y_final", "p_final"]
    left = kept(final.where("y_final = 1").select(*cols), "matches")
    out = folder(final.sparkSession, "taken")
    while not left.isEmpty():
        mutual_best(left).write.mode("append").parquet(out)
        taken = final.sparkSession.read.schema(left.schema).parquet(out)
        left = kept(left.join(taken.select("src_id"), "src_id", "left_anti").join(taken.select("tgt_id"), "tgt_id", "left_anti").select(*cols), "left")
    left.write.mode("append").parquet(out)  # where there is no match at all, so that there is a table
    return final.sparkSession.read.schema(left.schema).parquet(out)


def to_mappings(final: DataFrame, places: int = 6) -> DataFrame:
    return final.where("y_final = 1").select("src_id", "tgt_id", F.lit("equal").alias("relation"), F.round("p_final", places).alias("p"))
