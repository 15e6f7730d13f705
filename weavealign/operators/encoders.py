"""Word-level encoders: vectors of terms learned from the profiles themselves, averaged over the texts of a profile.

`indexed` (the default) adds up random index vectors of the words a term occurs with: two aggregates, no iteration, the
same on every run. `word2vec` and `pca` are alternatives for the swap experiment. Vectors are attached once an element, never a pair.
"""

from __future__ import annotations

from pyspark.ml.feature import PCA, Word2Vec
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weavealign.functions.text import hash31, split_name

DIM, PLACES = 32, 4
FIELDS = ("name", "primary", "secondary", "synonyms", "prefix", "parent")


def _words(e: DataFrame) -> F.Column:
    second = F.flatten(F.transform("secondary_texts", split_name))
    return F.array_distinct(F.concat("tokens", "label_tokens", "synonym_words", second, F.array("parent")))


def _unit(values: list) -> F.Column:
    a = F.array(*values)
    n = F.sqrt(F.aggregate(a, F.lit(0.0), lambda s, v: s + v * v))
    return F.transform(a, lambda v: F.when(n > 0, v / n).otherwise(0.0))


def indexed(e: DataFrame, dim: int = DIM) -> DataFrame:
    """(term, v): for each term the sum of the index vectors of all other words of the elements it occurs in, length one."""
    each = e.select("onto", "elem_id", F.explode(_words(e)).alias("term")).where("term IS NOT NULL")
    own = each.select("term").distinct()
    place = [hash31(F.concat("term", F.lit(f"|{k}"))) for k in range(PLACES)]
    sign = lambda h: F.when(h % 2 == 0, 1.0).otherwise(-1.0)
    own = own.withColumn("p", F.array(*[(h / 2).cast("long") % dim for h in place])).withColumn("g", F.array(*[sign(h) for h in place]))
    at = lambda d: F.aggregate(F.zip_with("p", "g", lambda p, g: F.when(p == d, g).otherwise(0.0)), F.lit(0.0), lambda s, v: s + v)
    own = own.select("term", *[at(d).alias(f"r{d}") for d in range(dim)])
    met = each.join(own, "term")
    total = met.groupBy("onto", "elem_id").agg(*[F.sum(f"r{d}").alias(f"s{d}") for d in range(dim)])
    sums = met.join(total, ["onto", "elem_id"]).groupBy("term").agg(*[F.sum(F.col(f"s{d}") - F.col(f"r{d}")).alias(f"v{d}") for d in range(dim)])
    return sums.select("term", _unit([F.col(f"v{d}") for d in range(dim)]).alias("v"))


def word2vec(e: DataFrame, dim: int = DIM, seed: int = 1) -> DataFrame:
    model = Word2Vec(vectorSize=dim, minCount=1, seed=seed, maxIter=2, numPartitions=1, inputCol="w", outputCol="o").fit(e.select(_words(e).alias("w")))
    return model.getVectors().select(F.col("word").alias("term"), vector_to_array("vector").alias("v"))


def pca(e: DataFrame, dim: int = 16) -> DataFrame:
    """Index vectors of four times the width, reduced to their main directions."""
    wide = indexed(e, 4 * DIM).select("term", array_to_vector("v").alias("x"))
    return PCA(k=dim, inputCol="x", outputCol="o").fit(wide).transform(wide).select("term", vector_to_array("o").alias("v"))


ENCODERS = {"indexed": indexed, "word2vec": word2vec, "pca": pca}


def attach(e: DataFrame, terms: DataFrame) -> DataFrame:
    """Profiles with b_name, b_primary, b_secondary, b_synonyms, b_prefix and b_parent: mean vectors of their words, empty where no word is known."""
    split = lambda c: F.flatten(F.transform(c, split_name))
    words = dict(zip(FIELDS, (F.col("tokens"), split("primary_texts"), split("secondary_texts"), split("synonyms"), F.col("prefix_tokens"), F.array("parent")), strict=True))
    named = lambda f: lambda t: F.struct(F.lit(f).alias("field"), t.alias("term"))
    each = e.select("onto", "elem_id", F.explode(F.concat(*[F.transform(c, named(f)) for f, c in words.items()])).alias("x")).select("onto", "elem_id", "x.field", "x.term")
    long = each.join(terms, "term").select("onto", "elem_id", "field", F.posexplode("v").alias("d", "x")).groupBy("onto", "elem_id", "field", "d").agg(F.avg("x").alias("x"))
    mean = long.groupBy("onto", "elem_id", "field").agg(F.transform(F.array_sort(F.collect_list(F.struct("d", "x"))), lambda r: r["x"]).alias("v"))
    wide = mean.groupBy("onto", "elem_id").pivot("field", list(FIELDS)).agg(F.first("v"))
    none = F.array().cast("array<double>")
    out = e.join(wide.select("onto", "elem_id", *[F.col(f).alias(f"b_{f}") for f in FIELDS]), ["onto", "elem_id"], "left")
    return out.withColumns({f"b_{f}": F.coalesce(f"b_{f}", none) for f in FIELDS})
