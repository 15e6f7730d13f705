"""Baseline matchers of several families, as descriptive stand-ins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign.functions.text import edit_distance, hash31, jaccard


def _sides(profiles: DataFrame, cols: list[str]) -> tuple[DataFrame, DataFrame]:
    side = lambda o, p, key: profiles.where(F.col("onto") == o).select(F.col("elem_id").alias(key), *[F.col(c).alias(f"{p}_{c}") for c in cols])
    return side(0, "x", "src_id"), side(1, "y", "tgt_id")


def lexical_anchors(profiles: DataFrame) -> DataFrame:
    """Lexical index and logic: equal labels or names meet by equi-join; pairs whose parents disagree contradict the hierarchy and go."""
    x, y = _sides(profiles, ["primary_texts", "parent"])
    a, b = x.select("*", F.explode("x_primary_texts").alias("t")), y.select("*", F.explode("y_primary_texts").alias("t"))
    return a.join(b, "t").where(F.col("x_parent") == F.col("y_parent")).select("src_id", "tgt_id").distinct()


def weighted_lexical(pairs: DataFrame, profiles: DataFrame, least: float = 0.7, repair: bool = True) -> DataFrame:
    """Many matchers: the largest of weighted name, text and synonym similarities, mutual best; repair drops pairs whose parents contradict."""
    x, y = _sides(profiles, ["name", "label", "tokens", "synonyms", "parent"])
    w = pairs.select("src_id", "tgt_id").join(x, "src_id").join(y, "tgt_id")
    sim = F.greatest(1 - edit_distance(F.lower("x_name"), F.lower("y_name")), 0.98 * (1 - edit_distance(F.lower("x_label"), F.lower("y_label"))), 0.95 * jaccard(F.col("x_tokens"), F.col("y_tokens")), 0.9 * jaccard(F.col("x_synonyms"), F.col("y_synonyms")))
    s = w.withColumn("score", F.round(sim, 6)).where(F.col("score") >= least)
    if repair:
        s = s.where(F.col("x_parent") == F.col("y_parent"))
    top = lambda key: F.max("score").over(Window.partitionBy(key))
    return s.withColumn("bx", top("src_id")).withColumn("by", top("tgt_id")).where("score = bx AND score = by").select("src_id", "tgt_id", "score")


def mean_similarity(pairs: DataFrame, profiles: DataFrame, least: float = 0.6) -> DataFrame:
    """Unsupervised combination: the mean of edit, token and parent similarity, one round of propagation from the parents' mean, a cut."""
    x, y = _sides(profiles, ["label", "label_tokens", "parent"])
    w = pairs.select("src_id", "tgt_id").join(x, "src_id").join(y, "tgt_id")
    s = w.withColumn("s0", (1 - edit_distance(F.lower("x_label"), F.lower("y_label")) + jaccard(F.col("x_label_tokens"), F.col("y_label_tokens")) + (F.col("x_parent") == F.col("y_parent")).cast("double")) / 3)
    up = s.groupBy("x_parent", "y_parent").agg(F.avg("s0").alias("up"))
    return s.join(up, ["x_parent", "y_parent"]).withColumn("score", F.round(0.8 * F.col("s0") + 0.2 * F.col("up"), 6)).where(F.col("score") >= least).select("src_id", "tgt_id", "score")


def composite_columns(src: DataFrame, tgt: DataFrame) -> DataFrame:
    """Composite schema matcher over (parent, name, kind): the mean of name edit, suffix and type similarity, best both ways."""
    tail = lambda c: F.regexp_replace(c, r"^[a-z]+_", "")
    a = src.select(F.col("parent").alias("xt"), F.col("name").alias("xn"), "kind")
    b = tgt.select(F.col("parent").alias("yt"), F.col("name").alias("yn"), "kind")
    s = a.join(b, "kind").withColumn("score", F.round((1 - edit_distance(F.col("xn"), F.col("yn")) + 1 - edit_distance(tail(F.col("xn")), tail(F.col("yn")))) / 2, 6))
    top = lambda *k: F.max("score").over(Window.partitionBy(*k))
    return s.withColumn("bx", top("xt", "xn")).withColumn("by", top("yt", "yn")).where("score = bx AND score = by").select("xt", "xn", "yt", "yn", "score")


def quantile_profile(values: DataFrame, by: list[str], q: int = 10) -> DataFrame:
    """`quantiles` of `v` for each group, exact."""
    return values.groupBy(*by).agg(F.percentile("v", F.array(*[F.lit(i / q) for i in range(q + 1)])).alias("quantiles"))


def distribution_pairs(profiles: DataFrame, key: str, most: float = 0.2) -> DataFrame:
    """Columns whose quantile vectors lie near: mean absolute difference over the joint range, at most `most`."""
    a, b = profiles.select(F.col(key).alias("a"), F.col("quantiles").alias("qa")), profiles.select(F.col(key).alias("b"), F.col("quantiles").alias("qb"))
    span = F.greatest(F.array_max("qa"), F.array_max("qb")) - F.least(F.array_min("qa"), F.array_min("qb"))
    d = F.aggregate(F.zip_with("qa", "qb", lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, v: s + v) / F.size("qa") / F.greatest(span, F.lit(1e-9))
    return a.join(b, F.col("a") < F.col("b")).withColumn("distance", F.round(d, 6)).where(F.col("distance") <= most).select("a", "b", "distance")


def value_overlap(values: DataFrame, tolerance: int = 1) -> DataFrame:
    """(a, b, score): Jaccard of the distinct values of columns (col, v), where values match up to `tolerance` edits.

    Values meet by every piece that is left when up to one letter is cut, so it is an equi-join, not all pairs.
    """
    n = values.groupBy("col").agg(F.count(F.lit(1)).alias("n"))
    cuts = F.concat(F.array("v"), F.transform(F.sequence(F.lit(1), F.length("v")), lambda i: F.concat(F.substring("v", F.lit(1), i - 1), F.substring("v", i + 1, F.length("v")))))
    e = values.where("length(v) > 0").select("col", "v", F.explode(F.array_distinct(cuts)).alias("piece"))
    met = e.select(F.col("col").alias("a"), F.col("v").alias("va"), "piece").join(e.select(F.col("col").alias("b"), F.col("v").alias("vb"), "piece"), "piece").where((F.col("a") < F.col("b")) & (F.levenshtein("va", "vb") <= tolerance))
    shared = met.groupBy("a", "b").agg(F.count_distinct("va").alias("sa"), F.count_distinct("vb").alias("sb"))
    s = F.least("sa", "sb")
    j = shared.join(n.select(F.col("col").alias("a"), F.col("n").alias("na")), "a").join(n.select(F.col("col").alias("b"), F.col("n").alias("nb")), "b")
    return j.select("a", "b", F.round(s / (F.col("na") + F.col("nb") - s), 6).alias("score"))


def fixpoint(initial: DataFrame, src_edges: DataFrame, tgt_edges: DataFrame, rounds: int = 3) -> DataFrame:
    """Similarity propagation on (x, y, s): a pair gets its parents' similarity over the out-degree each round; rescaled by the maximum."""
    a, b = src_edges.select(F.col("parent").alias("px"), F.col("child").alias("x")), tgt_edges.select(F.col("parent").alias("py"), F.col("child").alias("y"))
    links = a.join(b, F.col("px").isNotNull() & F.col("py").isNotNull() & (F.col("x") != "") & (F.substring("x", 1, 1) == F.substring("y", 1, 1)))
    degree = links.groupBy("px", "py").agg(F.count(F.lit(1)).alias("d"))
    links = links.join(degree, ["px", "py"]).persist()
    initial = initial.persist()  # each round reads the last one several times
    s = initial
    for _ in range(rounds):
        sent = s.select(F.col("x").alias("px"), F.col("y").alias("py"), F.col("s").alias("ps")).join(links, ["px", "py"]).groupBy("x", "y").agg(F.sum(F.col("ps") / F.col("d")).alias("more"))
        grown = initial.withColumnRenamed("s", "s0").join(s, ["x", "y"], "full_outer").join(sent, ["x", "y"], "full_outer").withColumn("s", F.coalesce("s0", F.lit(0.0)) + F.coalesce("s", F.lit(0.0)) + F.coalesce("more", F.lit(0.0))).persist()
        top = grown.agg(F.max("s").alias("top"))
        s = grown.crossJoin(top).select("x", "y", (F.col("s") / F.col("top")).alias("s"))  # one row
    return s


def folds(pairs: DataFrame, y: str, parts: int = 4) -> DataFrame:
    """Stratified parts by hash order within each class: part 0 and 1 learn, 2 chooses, 3 reports."""
    h = hash31(F.concat_ws("|", F.col("src_id").cast("string"), F.col("tgt_id").cast("string")))
    return pairs.withColumn("part", F.ntile(parts).over(Window.partitionBy(y).orderBy(h, "src_id", "tgt_id")) - 1)
