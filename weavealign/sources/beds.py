"""The testbeds in one form, so that every method runs on each: (profiles, gold) with task, onto 0 or 1 and ids unique over tasks.

catalogue: two ontologies; catalogue7: seven ontologies of the same kind, 21 tasks; documents: documents of even and odd sources,
gold by token-set Jaccard of 0.6 or more; schema: the columns of the given tables, gold by their keys; web: pages of three
domains, 3 tasks, gold by equal titles.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign import meet
from weavealign.functions.text import hash31
from weavealign.kept import kept
from weavealign.operators import profile as pf
from weavealign.sources import testbeds as tb

LEFT, RIGHT = ["lineitem", "orders", "nation", "labels", "conversations", "events"], ["part", "supplier", "customer", "region", "documents", "pages", "benchmark", "embeddings"]
KEYS = [("lineitem.l_partkey", "part.p_partkey"), ("lineitem.l_suppkey", "supplier.s_suppkey"), ("orders.o_custkey", "customer.c_custkey"), ("nation.n_regionkey", "region.r_regionkey"), ("nation.n_nationkey", "customer.c_nationkey"), ("nation.n_nationkey", "supplier.s_nationkey"), ("labels.doc_id", "documents.doc_id")]


#: Counters of tokens by hash, at any size of the input; common tokens that two prefixes must share, and one more for so many tokens.
COUNTERS, SHARED, EACH = 1 << 16, 4, 64


def jaccard_pairs(sets: DataFrame, percent: int) -> DataFrame:
    """(src_id, tgt_id) of which the token sets (onto, elem_id, tokens) reach the similarity, by prefixes in the order of rarity.

    Equal sets are one class: classes are paired, and only the ids of what matches are paired out. A match needs `need` common
    tokens, so the l-th of them lies at place n - need + l at the latest, in both sets and in any order that both share. Prefixes
    meet in cells of sources and targets of near sizes (see meet.py), where they are counted and parity bits of the whole sets
    compared at once, so no pair is moved unless both let it pass; what passes is compared by its whole sets. The order is that
    of hashed counters, so that no token is moved to be ranked. Tokens are compared by their 64-bit hashes.
    """
    s = sets.select("onto", "elem_id", F.size("tokens").alias("n"), F.transform("tokens", lambda t: F.xxhash64(t)).alias("h"), F.sha2(F.array_join(F.sort_array("tokens"), "\u0001"), 256).alias("key")).where("n > 0 AND onto IN (0, 1)")
    s = kept(s.withColumn("c", F.monotonically_increasing_id()), "sets")
    first = s.groupBy("key").agg(F.min("c").alias("c"), F.bool_or(F.col("onto") == 0).alias("src"), F.bool_or(F.col("onto") == 1).alias("tgt"))
    first = kept(first, "classes")
    ids = kept(s.select("key", "onto", "elem_id").join(first.select("key", "c"), "key").select("onto", "elem_id", "c"), "members")
    place = lambda h: F.pmod(h, F.lit(COUNTERS)).cast("int")
    counts = s.select(F.explode("h").alias("h")).groupBy(place(F.col("h")).alias("k")).agg(F.count(F.lit(1)).alias("f"))
    of = np.zeros(COUNTERS, np.int64)
    for r in counts.collect():  # COUNTERS rows at most
        of[r["k"]] = r["f"]
    p = s.select("c", "n", "h").mapInArrow(meet.prefixes(of, percent, SHARED, EACH), "c long, n int, prefix array<int>, parity binary")
    p = kept(p.join(first.select("c", "src", "tgt"), "c"), "prefixes")
    met = kept(meet.dealt(p, percent).mapInArrow(meet.near(percent, SHARED, EACH), "ca long, cb long"), "met")
    whole = lambda x: s.select(F.col("c").alias(f"c{x}"), F.col("n").alias(f"n{x}"), F.col("h").alias(f"h{x}"))
    common = F.size(F.array_intersect("ha", "hb"))
    same = met.join(whole("a"), "ca").join(whole("b"), "cb").where(100 * common >= percent * (F.col("na") + F.col("nb") - common)).select("ca", "cb")
    same = same.union(first.where("src AND tgt").select(F.col("c"), F.col("c")))
    x, y = (ids.where(F.col("onto") == o).select(F.col("c").alias(k), F.col("elem_id").alias(i)) for o, k, i in ((0, "ca", "src_id"), (1, "cb", "tgt_id")))
    return same.join(x, "ca").join(y, "cb").select("src_id", "tgt_id")


def _words(c: str, first: int, n: int) -> F.Column:
    return F.array_join(F.slice(F.split(F.trim(F.regexp_replace(c, r"\s+", " ")), " "), first, n), " ")


def documents(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    d = tb.document_elements(spark, sf_dir).withColumn("text", F.concat_ws(" ", "name", "comment"))
    e = d.select(F.lit(0).alias("task"), "onto", "elem_id", _words("text", 1, 8).alias("name"), _words("text", 1, 20).alias("label"), _words("text", 21, 60).alias("comment"), "parent")
    return e, jaccard_pairs(d.where(F.size("tokens") >= 5).select("onto", "elem_id", "tokens"), 60)


def schema(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    rows = [(o, t, f.name, f.dataType.simpleString()) for o, names in ((0, LEFT), (1, RIGHT)) for t in names for f in tb.table(spark, sf_dir, t).schema]
    c = spark.createDataFrame(rows, "onto int, parent string, name string, kind string")
    full = F.concat_ws(".", "parent", "name")
    e = c.select(F.lit(0).alias("task"), "onto", hash31(full).alias("elem_id"), "name", F.regexp_replace("name", "^[a-z]_", "").alias("label"), F.col("kind").alias("comment"), "parent")
    g = spark.createDataFrame(KEYS, "a string, b string")
    return e, g.select(hash31(F.col("a")).alias("src_id"), hash31(F.col("b")).alias("tgt_id"))


def web(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    html = tb.table(spark, sf_dir, "pages").select(F.col("page_id").alias("page"), F.regexp_extract("html", r"(?s)</h1>(.*)", 1).alias("body"))
    p = tb.web_elements(spark, sf_dir).join(html, F.col("elem_id") == F.col("page"))
    out = []
    for task, (a, b) in enumerate((("com", "net"), ("com", "org"), ("net", "org"))):
        for side, domain in ((0, a), (1, b)):
            out.append(p.where(F.col("onto") == domain).select(F.lit(task).alias("task"), F.lit(side).alias("onto"), (F.col("elem_id") * 8 + 2 * task + side).alias("elem_id"), _words("label", 1, 6).alias("name"), F.col("label"), F.regexp_replace(_words("body", 1, 40), "<[^>]*>", " ").alias("comment"), F.col("language").alias("parent")))
    e = out[0]
    for x in out[1:]:
        e = e.unionByName(x)
    key = F.lower(F.trim(F.regexp_replace(F.regexp_replace("label", "&[a-z]+;", " "), r"\s+", " ")))
    s = e.where("label <> ''").withColumn("k", key)
    g = s.where("onto = 0").select("task", "k", F.col("elem_id").alias("src_id")).join(s.where("onto = 1").select("task", "k", F.col("elem_id").alias("tgt_id")), ["task", "k"])
    return e, g.select("src_id", "tgt_id")


def _catalogue(e: DataFrame, spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    e = kept(e, "elements")
    return pf.complete(e, tb.lexicon(spark), tb.children(e), tb.entities(e), tb.trusted(e)), tb.gold(e)


def catalogue7(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """All 21 tasks at once; each pair of ontologies is a task of its own, the first one its source."""
    e = tb.catalogue(spark, sf_dir, F.regexp_extract("p_brand", r"(\d+)", 1).cast("int") % 7).withColumnRenamed("onto", "o")
    tasks = spark.createDataFrame([(k, *t) for k, t in enumerate((i, j) for i in range(7) for j in range(i + 1, 7))], "task int, i int, j int")
    both = e.join(F.broadcast(tasks), (F.col("o") == F.col("i")) | (F.col("o") == F.col("j")))  # 21 rows
    both = both.withColumn("onto", (F.col("o") == F.col("j")).cast("int"))
    both = both.withColumn("elem_id", hash31(F.concat_ws("|", "task", "onto", "gold_key")))
    # the noise of a target depends on its task; a source keeps the plain name
    keep = F.col("onto") == 0
    e = both.select("task", "onto", "elem_id", F.when(keep, F.col("gold_key")).otherwise(F.col("name")).alias("name"), F.when(keep, F.col("gold_key")).otherwise(F.col("label")).alias("label"), "comment", "parent", F.concat_ws("|", F.col("gold_key"), F.col("task").cast("string")).alias("gold_key"))
    return _catalogue(e, spark)


def testbed(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(profiles, gold) of a testbed."""
    if name == "catalogue":
        return _catalogue(tb.catalogue(spark, sf_dir).withColumn("task", F.lit(0)), spark)
    if name == "catalogue7":
        return catalogue7(spark, sf_dir)
    e, g = {"documents": documents, "schema": schema, "web": web}[name](spark, sf_dir)
    return pf.complete(e, tb.lexicon(spark)), g


NAMES = ("catalogue", "catalogue7", "documents", "schema", "web")
