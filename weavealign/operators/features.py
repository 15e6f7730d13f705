"""Step 4a: distances of a pair as features, and their ranking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.functions.text import cosine_distance, euclidean, ngram_vector
from weavealign.operators.labeling import term_score

FEATURES = [f"f{k:02d}" for k in range(1, 18)]
#: Those that need no learned vectors.
PLAIN = FEATURES[:9]
NEED = ["tokens", "name", "synonyms", "weights", "vec", "name_vec", "children"]


def term_frequency(profiles: DataFrame) -> DataFrame:
    """(onto, term, f) over name tokens."""
    return profiles.select("onto", F.explode("tokens").alias("term")).groupBy("onto", "term").agg(F.count(F.lit(1)).alias("f"))


def build_features(pairs: DataFrame, profiles: DataFrame) -> DataFrame:
    """(src_id, tgt_id, f01 .. f17): shared words and synonyms, edits, term score, and vector distances; 1 where a side has no such text.

    f07 to f09 use encoder A (character n-grams), f10 to f16 encoder B (columns b_*; without them these are 1), f17 encoder A on the
    names of sub-classes. All vectors come with the profile.
    """
    more = [c for c in profiles.columns if c.startswith("b_")]
    side = lambda o, x, key: profiles.where(F.col("onto") == o).select(F.col("elem_id").alias(key), *[F.col(c).alias(f"{x}_{c}") for c in NEED + more])
    w = pairs.select("src_id", "tgt_id").join(side(0, "x", "src_id"), "src_id").join(side(1, "y", "tgt_id"), "tgt_id")
    x, y = (lambda c: F.col(f"x_{c}")), (lambda c: F.col(f"y_{c}"))
    shared, syn = F.array_intersect("x_tokens", "y_tokens"), F.array_intersect("x_synonyms", "y_synonyms")
    both = lambda c: (F.size(x(c)) > 0) & (F.size(y(c)) > 0)
    b = lambda c, d=cosine_distance: F.when(both(f"b_{c}"), d(x(f"b_{c}"), y(f"b_{c}"))).otherwise(1.0) if f"b_{c}" in more else F.lit(1.0)
    under = [ngram_vector(F.lower(F.array_join(k("children"), " "))) for k in (x, y)]
    return w.select(
        "src_id", "tgt_id",
        F.size(shared).cast("double").alias("f01"),
        (F.size(shared) / F.greatest(F.lit(1), F.least(F.size("x_tokens"), F.size("y_tokens")))).alias("f02"),
        F.levenshtein(F.lower("x_name"), F.lower("y_name")).cast("double").alias("f03"),
        F.size(syn).cast("double").alias("f04"),
        (F.size(syn) / F.greatest(F.lit(1), F.least(F.size("x_synonyms"), F.size("y_synonyms")))).alias("f05"),
        F.coalesce(term_score(x, y), F.lit(0.0)).alias("f06"),
        cosine_distance(x("vec"), y("vec")).alias("f07"),
        cosine_distance(x("name_vec"), y("name_vec")).alias("f08"),
        euclidean(x("name_vec"), y("name_vec")).alias("f09"),
        b("name").alias("f10"), b("name", euclidean).alias("f11"),
        b("primary").alias("f12"), b("secondary").alias("f13"), b("synonyms").alias("f14"), b("prefix").alias("f15"), b("parent").alias("f16"),
        F.when(both("children"), cosine_distance(*under)).otherwise(1.0).alias("f17"),
    )


def anova_f(rows: DataFrame, y: str, features: list[str] = FEATURES) -> DataFrame:
    """(feature, f_value): between-class over within-class mean square, from one aggregation of sums and squares."""
    long = rows.select(y, F.explode(F.array(*[F.struct(F.lit(c).alias("feature"), F.col(c).alias("v")) for c in features])).alias("x")).select(y, "x.*")
    g = long.groupBy("feature", y).agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("s"), F.sum(F.col("v") * F.col("v")).alias("q"))
    t = g.groupBy("feature").agg(F.sum("n").alias("nn"), F.sum("s").alias("ss"), F.sum(F.col("s") * F.col("s") / F.col("n")).alias("b"), F.sum("q").alias("qq"), F.count(F.lit(1)).alias("k"))
    between = (F.col("b") - F.col("ss") * F.col("ss") / F.col("nn")) / (F.col("k") - 1)
    within = (F.col("qq") - F.col("b")) / (F.col("nn") - F.col("k"))
    return t.where("k > 1").select("feature", F.round(F.when(F.abs(within) > 1e-12, between / within), 4).alias("f_value"))
