"""The given tables as ontologies: elements, knowledge tables and gold matches; and N-Triples files.

Catalogue: element = distinct (type, name) of part for each side by brand number, named by both, under its noun as super-class;
target names are rewritten by a hash-chosen rule (unchanged, camel case, plural, synonym, acronym, a letter dropped,
opaque id). Beside it lie the knowledge sources as tables: lexicon, sub-classes, entities of a knowledge base, a trusted
alignment. The last three are derived from the gold key, each with some wrong rows, as real ones would be.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.functions.text import hash31

#: word, synonym
LEXICON = [
    ("small", "little"), ("large", "big"), ("new", "recent"), ("old", "aged"), ("hot", "warm"), ("cold", "chilly"), ("red", "crimson"), ("blue", "azure"),
    ("anvil", "forge"), ("bolt", "screw"), ("gear", "cog"), ("gizmo", "gadget"), ("plate", "sheet"), ("ring", "loop"), ("rod", "bar"), ("widget", "device"),
]
ELEMENT = ["onto", "elem_id", "name", "label", "parent", "gold_key"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lexicon(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LEXICON, "term string, synonym string")


def synonym_map() -> F.Column:
    return F.create_map(*[F.lit(x) for pair in LEXICON for x in pair])


def catalogue(spark: SparkSession, sf_dir: str, sides: F.Column | None = None) -> DataFrame:
    """(onto, elem_id, name, label, comment, parent, gold_key, n_parts): sides 0 (source) and 1 (renamed target).

    sides: the ontologies, by default brand numbers modulo 2; all but number 0 are renamed.
    """
    side = (F.regexp_extract("p_brand", r"(\d+)", 1).cast("int") % 2 if sides is None else sides).alias("onto")
    base = F.concat_ws(" ", F.lower("p_type"), "p_name").alias("base")
    e = table(spark, sf_dir, "part").groupBy(side, base).agg(F.count(F.lit(1)).alias("n_parts"))
    rule = hash31(F.col("base")) % 7
    kind, adjective, noun = (F.split("base", " ")[k] for k in range(3))
    renamed = (
        F.when(rule == 1, F.concat(F.initcap(kind), F.initcap(adjective), F.initcap(noun)))
        .when(rule == 2, F.concat("base", F.lit("s")))
        .when(rule == 3, F.concat_ws(" ", kind, adjective, synonym_map()[noun]))
        .when(rule == 4, F.upper(F.concat(F.substring(kind, 1, 1), F.substring(adjective, 1, 1), F.substring(noun, 1, 1))))
        .when(rule == 5, F.expr("substring(base, 1, length(base) - 1)"))
        .when(rule == 6, F.concat(F.lit("C"), F.lpad((hash31(F.col("base")) % 10000).cast("string"), 5, "0")))
        .otherwise(F.col("base"))
    )
    name = F.when(F.col("onto") == 0, F.col("base")).otherwise(renamed)
    label = F.when((F.col("onto") != 0) & rule.isin(4, 6), F.col("base")).otherwise(name)
    comment = F.when(hash31(F.concat_ws("|", "onto", "base")) % 3 > 0, F.concat_ws(" ", F.lit("a"), adjective, F.coalesce(F.when(F.col("onto") != 0, synonym_map()[noun]), noun), F.lit("of kind"), kind))
    return e.select("onto", hash31(F.concat_ws("|", "onto", "base")).alias("elem_id"), name.alias("name"), label.alias("label"), comment.alias("comment"), noun.alias("parent"), F.col("base").alias("gold_key"), "n_parts")


def children(elements: DataFrame) -> DataFrame:
    """(onto, elem_id, child): sub-classes of one element in thirteen; one target in five has a child of its own."""
    h = hash31(F.col("gold_key"))
    names = F.transform(F.sequence(F.lit(0), (h % 3).cast("int")), lambda i: F.concat(F.lit("part "), F.substring(F.md5(F.concat_ws("|", "gold_key", i).cast("binary")), 1, 6)))
    own = F.when((F.col("onto") != 0) & (h % 5 == 0), F.concat(names, F.array(F.lit("other part")))).otherwise(names)
    return elements.where(h % 13 == 0).select("onto", "elem_id", F.explode(own).alias("child"))


def entities(elements: DataFrame) -> DataFrame:
    """(onto, elem_id, entity): links into a knowledge base for one element in eight; one target link in five leads to another entity."""
    h = hash31(F.col("gold_key"))
    return elements.where(h % 8 == 3).select("onto", "elem_id", F.concat(F.lit("E"), F.when((F.col("onto") != 0) & (h % 5 == 0), (h + 8) % 3989).otherwise(h % 3989).cast("string")).alias("entity"))


def trusted(elements: DataFrame) -> DataFrame:
    """(src_id, tgt_id): an alignment that is trusted; it knows one gold pair in ten, and one in forty of its rows is wrong."""
    h = hash31(F.col("gold_key"))
    a = elements.where((F.col("onto") == 0) & (h % 10 == 1)).select(F.col("elem_id").alias("src_id"), "gold_key", "parent", h.alias("h"))
    b = elements.where("onto = 1").select(F.col("elem_id").alias("tgt_id"), F.col("gold_key").alias("tgt_key"), F.col("parent").alias("tgt_parent"))
    right = a.join(b, F.col("gold_key") == F.col("tgt_key")).where("h % 40 <> 1").select("src_id", "tgt_id")
    first = b.groupBy("tgt_parent").agg(F.min("tgt_id").alias("tgt_id"))
    wrong = a.where("h % 40 = 1").join(first, F.col("parent") == F.col("tgt_parent")).select("src_id", "tgt_id")
    return right.union(wrong)


def gold(elements: DataFrame) -> DataFrame:
    """(src_id, tgt_id) with equal keys on both sides."""
    a = elements.where("onto = 0").select(F.col("elem_id").alias("src_id"), "gold_key")
    return a.join(elements.where("onto = 1").select(F.col("elem_id").alias("tgt_id"), "gold_key"), "gold_key").select("src_id", "tgt_id")


def document_elements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(onto, elem_id, name, label, comment, parent, tokens): documents by parity of the source number; first line, first sentence and the rest."""
    d = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", F.coalesce("text", F.lit("")).alias("text"))
    tokens = F.array_distinct(F.filter(F.split(F.lower("text"), r"[^\p{L}\p{N}]+"), lambda t: t != ""))
    line = F.substring_index("text", "\n", 1)
    side = (F.regexp_extract("source", r"(\d+)", 1).cast("int") % 2).alias("onto")
    return d.select(side, F.col("doc_id").alias("elem_id"), line.alias("name"), F.substring_index("text", ".", 1).alias("label"), F.expr("substring(text, length(substring_index(text, '\n', 1)) + 2)").alias("comment"), F.col("lang").alias("parent"), tokens.alias("tokens"))


def web_elements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(onto, elem_id, label, language): pages by top-level domain; label is the title."""
    p = table(spark, sf_dir, "pages")
    host = F.regexp_extract("url", r"://([^/?#]*)", 1)
    title = F.trim(F.regexp_extract("html", r"<title>([^<]*)</title>", 1))
    return p.select(F.regexp_extract(host, r"([a-z]+)$", 1).alias("onto"), F.col("page_id").alias("elem_id"), title.alias("label"), F.regexp_extract("url", r"://[^/]*/([a-z][a-z])/", 1).alias("language"))


def schema_columns(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """(parent, name, kind): the columns of tables that hold a value, by counts over the whole tables; a column of nulls is no evidence."""
    out = None
    for t in names:
        d = table(spark, sf_dir, t)
        counts = d.agg(*[F.count(F.col(f"`{f.name}`")).alias(f"n{k}") for k, f in enumerate(d.schema)])  # one row
        column = lambda k, f: F.struct(F.lit(t).alias("parent"), F.lit(f.name).alias("name"), F.lit(f.dataType.simpleString()).alias("kind"), F.col(f"n{k}").alias("n"))  # noqa: E731, B023
        part = counts.select(F.explode(F.array(*[column(k, f) for k, f in enumerate(d.schema)])).alias("c")).where("c.n > 0").select("c.parent", "c.name", "c.kind")
        out = part if out is None else out.unionByName(part)
    return out


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o, o_kind) of an N-Triples file; lines that are no triple are left out. Splits by line, so any size reads in parallel."""
    return parse_ntriples(spark.read.text(path))


def parse_ntriples(lines: DataFrame) -> DataFrame:
    pattern = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"(?:@[A-Za-z-]+|\^\^<[^>]*>)?)\s*\.\s*$'
    t = lines.where(F.col("value").rlike(pattern))
    part = lambda k: F.regexp_extract("value", pattern, k)
    iri = part(3)
    text = F.regexp_replace(F.regexp_replace(part(4), r'\\"', '"'), r"\\n", "\n")
    return t.select(part(1).alias("s"), part(2).alias("p"), F.when(iri != "", iri).otherwise(text).alias("o"), F.when(iri != "", "iri").otherwise("literal").alias("o_kind"))


def triples_to_elements(triples: DataFrame) -> DataFrame:
    """(s, label, comment, parent): one row a subject, by a pivot over the last part of known predicates."""
    known = triples.withColumn("k", F.regexp_extract("p", r"([A-Za-z]+)$", 1)).where(F.col("k").isin("label", "comment", "subClassOf"))
    return known.groupBy("s").pivot("k", ["label", "comment", "subClassOf"]).agg(F.min("o")).withColumnRenamed("subClassOf", "parent")
