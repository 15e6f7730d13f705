"""Step 1: one self-contained profile row for each element."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.functions.text import FUNCTION_WORDS, acronym, ngram_vector, root_noun, split_name, stems
from weavealign.kept import kept
from weavealign.sources import testbeds as tb


def with_names(e: DataFrame) -> DataFrame:
    """Tokens, stems, acronym and head noun of the name; primary texts (label and name, distinct, not empty), secondary and prefix texts."""
    texts = lambda *cs: F.array_distinct(F.filter(F.array(*[F.lower(c) for c in cs]), lambda t: t.isNotNull() & (t != "")))
    e = e.withColumn("tokens", split_name(F.col("name"))).withColumn("label_tokens", split_name(F.col("label")))
    e = e.withColumn("primary_texts", texts("label", "name")).withColumn("secondary_texts", texts("comment")).withColumn("prefix_tokens", F.slice("label_tokens", 1, 2))
    return e.withColumn("stems", stems(F.col("tokens"))).withColumn("acronym", acronym(F.col("label_tokens"))).withColumn("root_noun", root_noun(F.col("label_tokens")))


def with_synonyms(e: DataFrame, lexicon: DataFrame) -> DataFrame:
    """From a lexicon (term, synonym), read both ways: `synonyms`, the label with every word by its first and by its other name, and
    `synonym_words`, all of those words."""
    other = lexicon.select(F.col("synonym").alias("word"), F.col("term").alias("first"), F.col("synonym").alias("second")).union(lexicon.select("term", "term", "synonym"))
    each = e.select("onto", "elem_id", F.posexplode("label_tokens").alias("at", "word")).join(other, "word", "left")
    row = F.struct("at", F.coalesce("first", "word").alias("first"), F.coalesce("second", "word").alias("second"))
    found = each.groupBy("onto", "elem_id").agg(F.array_sort(F.collect_list(row)).alias("w"))
    phrases = F.array_distinct(F.array(F.array_join("w.first", " "), F.array_join("w.second", " ")))
    found = found.select("onto", "elem_id", phrases.alias("synonyms"), F.array_distinct(F.concat("w.first", "w.second")).alias("synonym_words"))
    empty = F.array().cast("array<string>")
    return e.join(found, ["onto", "elem_id"], "left").withColumns({c: F.coalesce(c, empty) for c in ("synonyms", "synonym_words")})


def with_structure(e: DataFrame, children: DataFrame | None = None) -> DataFrame:
    """Number of siblings under the same parent of the same ontology, and the sorted names of sub-classes (onto, elem_id, child)."""
    n = e.groupBy("onto", "parent").agg((F.count(F.lit(1)) - 1).alias("n_siblings"))
    out = e.join(n, ["onto", "parent"])
    if children is None:
        return out.withColumn("children", F.array().cast("array<string>"))
    own = children.groupBy("onto", "elem_id").agg(F.array_sort(F.collect_set("child")).alias("children"))
    return out.join(own, ["onto", "elem_id"], "left").withColumn("children", F.coalesce("children", F.array().cast("array<string>")))


def with_entities(e: DataFrame, links: DataFrame | None = None) -> DataFrame:
    """kb_ids: the entities of a knowledge base that links (onto, elem_id, entity) name."""
    if links is None:
        return e.withColumn("kb_ids", F.array().cast("array<string>"))
    own = links.groupBy("onto", "elem_id").agg(F.array_sort(F.collect_set("entity")).alias("kb_ids"))
    return e.join(own, ["onto", "elem_id"], "left").withColumn("kb_ids", F.coalesce("kb_ids", F.array().cast("array<string>")))


def with_trusted(e: DataFrame, alignment: DataFrame | None = None) -> DataFrame:
    """partners: the target elements that a trusted alignment (src_id, tgt_id) gives a source element."""
    none = F.array().cast("array<bigint>")
    if alignment is None:
        return e.withColumn("partners", none)
    own = alignment.groupBy(F.col("src_id").alias("elem_id")).agg(F.array_sort(F.collect_set("tgt_id")).alias("partners")).withColumn("onto", F.lit(0))
    return e.join(own, ["onto", "elem_id"], "left").withColumn("partners", F.coalesce("partners", none))


def with_term_weights(e: DataFrame) -> DataFrame:
    """weights: the map term -> 1 / frequency of the element's own name terms in its ontology, so that pairs carry no join on terms."""
    each = e.select("onto", "elem_id", F.explode("tokens").alias("term"))
    own = each.join(each.groupBy("onto", "term").agg(F.count(F.lit(1)).alias("f")), ["onto", "term"])
    weights = own.groupBy("onto", "elem_id").agg(F.map_from_entries(F.collect_set(F.struct("term", 1 / F.col("f")))).alias("weights"))
    return e.join(weights, ["onto", "elem_id"], "left")


def instance_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, parent, n, mean_qty, min_qty, max_qty, distinct_qty) of the catalogue's instances: one aggregation over the lines."""
    lines = tb.table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("p_partkey"), "l_quantity")
    parts = tb.table(spark, sf_dir, "part").select("p_partkey", F.col("p_name").alias("name"), F.lower("p_type").alias("parent"))
    return lines.join(parts, "p_partkey").groupBy("name", "parent").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg("l_quantity"), 6).alias("mean_qty"), F.min("l_quantity").alias("min_qty"), F.max("l_quantity").alias("max_qty"), F.count_distinct("l_quantity").alias("distinct_qty")
    )


def block_tokens(e: DataFrame, use: tuple[str, ...] = ("text", "synonyms", "structure")) -> DataFrame:
    """`bag`: the distinct tokens that blocking compares, from the chosen parts of the profile."""
    parts = {"text": F.concat("tokens", "label_tokens"), "synonyms": F.col("synonym_words"), "structure": F.array("parent")}
    stop = F.array(*map(F.lit, FUNCTION_WORDS))
    return e.withColumn("bag", F.array_sort(F.array_except(F.array_distinct(F.concat(*[parts[k] for k in use])), stop)))


def complete(e: DataFrame, lexicon: DataFrame, children: DataFrame | None = None, links: DataFrame | None = None, alignment: DataFrame | None = None) -> DataFrame:
    """The profile but for the corpus vectors: one self-contained row an element, vectors of encoder A once an element."""
    named = kept(with_names(e), "names")  # every step reads the elements twice or more
    p = kept(with_trusted(with_entities(with_structure(with_synonyms(named, lexicon), children), links), alignment), "elements")
    return kept(block_tokens(with_term_weights(p)).withColumn("vec", ngram_vector(F.lower("label"))).withColumn("name_vec", ngram_vector(F.lower("name"))), "profiles")


def catalogue_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = kept(tb.catalogue(spark, sf_dir), "catalogue")
    return complete(e, tb.lexicon(spark), tb.children(e), tb.entities(e), tb.trusted(e))
