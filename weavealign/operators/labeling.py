"""Step 3: labelling functions vote on pairs (1 match, 0 non-match, -1 abstain); hard votes, merge and filter."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from weavealign.functions.text import cosine_distance, edit_distance

LfFn = Callable[[Callable[[str], Column], Callable[[str], Column]], Column]


@dataclass(frozen=True)
class Lf:
    name: str
    kind: str  # soft or hard
    source: str
    vote: LfFn


class Registry:
    """An ordered set of labelling functions; users add and drop their own."""

    def __init__(self, lfs: list[Lf] | None = None):
        self.lfs = {x.name: x for x in lfs or []}

    def add(self, name: str, kind: str, source: str):
        def register(fn: LfFn) -> LfFn:
            self.lfs[name] = Lf(name, kind, source, fn)
            return fn

        return register

    def drop(self, name: str) -> Registry:
        return Registry([x for x in self.lfs.values() if x.name != name])

    def subset(self, sources: tuple[str, ...]) -> Registry:
        return Registry([x for x in self.lfs.values() if x.source in sources])

    def columns(self, kind: str | None = None) -> list[str]:
        return [f"lf_{x.name}" for x in self.lfs.values() if kind in (None, x.kind)]


def when_one(c: Column) -> Column:
    """1 where true, else abstain."""
    return F.when(c, 1).otherwise(-1).cast("tinyint")


def by_distance(d: Column, near: float, far: float) -> Column:
    """1 up to near, 0 from far on, abstain between."""
    return F.when(d <= near, 1).when(d >= far, 0).otherwise(-1).cast("tinyint")


def least_edit(x, y) -> Column:
    """The smallest normalised edit distance over the primary texts of both sides; 1 where a side has none."""
    each = F.flatten(F.transform(x("primary_texts"), lambda a: F.transform(y("primary_texts"), lambda b: edit_distance(a, b))))
    return F.coalesce(F.array_min(each), F.lit(1.0))


def term_score(x, y) -> Column:
    """For each shared name term, the reciprocals of its frequencies in both ontologies, added up."""
    return F.aggregate(F.array_intersect(x("tokens"), y("tokens")), F.lit(0.0), lambda s, t: s + F.element_at(x("weights"), t) + F.element_at(y("weights"), t))


CORE = Registry()
CORE.add("same_name", "soft", "name")(lambda x, y: when_one(F.lower(x("name")) == F.lower(y("name"))))
CORE.add("same_tokens", "soft", "name")(lambda x, y: when_one(x("tokens") == y("tokens")))
CORE.add("same_stems", "soft", "name")(lambda x, y: when_one(x("stems") == y("stems")))
CORE.add("acronym_of", "soft", "name")(lambda x, y: when_one((x("acronym") == F.lower(y("name"))) | (y("acronym") == F.lower(x("name")))))
CORE.add("rare_shared_terms", "soft", "tf-idf")(lambda x, y: by_distance(-term_score(x, y), -0.06, -0.03))
CORE.add("shared_primary_text", "soft", "texts")(lambda x, y: when_one(F.arrays_overlap(x("primary_texts"), y("primary_texts"))))
CORE.add("near_primary_edit", "soft", "texts")(lambda x, y: by_distance(least_edit(x, y), 0.12, 0.6))
CORE.add("shared_synonym", "soft", "lexicon")(lambda x, y: when_one(F.arrays_overlap(x("synonyms"), y("synonyms"))))
CORE.add("same_head_noun", "soft", "lexicon")(lambda x, y: when_one(x("root_noun") == y("root_noun")))
CORE.add("same_parent", "soft", "structure")(lambda x, y: when_one(x("parent") == y("parent")))
CORE.add("near_sentence_vec", "soft", "embedding")(lambda x, y: by_distance(cosine_distance(x("vec"), y("vec")), 0.1, 0.6))
CORE.add("same_kb_entity", "soft", "kb")(lambda x, y: when_one(F.arrays_overlap(x("kb_ids"), y("kb_ids"))))
CORE.add("children_all_match", "hard", "structure")(lambda x, y: when_one((F.size(x("children")) > 0) & (x("children") == y("children"))))
CORE.add("trusted_alignment", "hard", "domain")(lambda x, y: when_one(F.array_contains(x("partners"), y("elem_id"))))

NEEDED = ["elem_id", "name", "label", "parent", "tokens", "label_tokens", "primary_texts", "stems", "acronym", "root_noun", "synonyms", "weights", "children", "kb_ids", "partners", "vec"]


def with_word_vectors(registry: Registry, near: float = 0.02, far: float = 0.6) -> Registry:
    """The registry and one more soft function: cosine distance of names by the vectors of encoder B."""
    out = Registry(list(registry.lfs.values()))
    out.add("near_name_word_vec", "soft", "embedding")(lambda x, y: F.when((F.size(x("b_name")) > 0) & (F.size(y("b_name")) > 0), by_distance(cosine_distance(x("b_name"), y("b_name")), near, far)).otherwise(-1))
    return out


def join_profiles(pairs: DataFrame, profiles: DataFrame) -> DataFrame:
    """Each pair with both profiles: ids meet first, profile columns follow (prefix x_ and y_)."""
    need = NEEDED + [c for c in profiles.columns if c.startswith("b_")]
    side = lambda onto, p, key: profiles.where(F.col("onto") == onto).select(F.col("elem_id").alias(key), *[F.col(c).alias(f"{p}_{c}") for c in need])
    return pairs.select("src_id", "tgt_id").join(side(0, "x", "src_id"), "src_id").join(side(1, "y", "tgt_id"), "tgt_id")


def apply_lfs(wide: DataFrame, registry: Registry = CORE) -> DataFrame:
    """The vote matrix: all functions in one projection."""
    x, y = (lambda c: F.col(f"x_{c}")), (lambda c: F.col(f"y_{c}"))
    return wide.select("src_id", "tgt_id", *[F.coalesce(f.vote(x, y), F.lit(-1)).cast("tinyint").alias(f"lf_{f.name}") for f in registry.lfs.values()])


def patterns(votes: DataFrame, columns: list[str]) -> DataFrame:
    """Distinct vote rows with counts: what the generator fits on, however many pairs there are."""
    return votes.groupBy(*columns).agg(F.count(F.lit(1)).alias("n"))


def total(cols: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, cols, F.lit(0))


def hard_majority(votes: DataFrame, hard: list[str], tie: str = "soft") -> DataFrame:
    """n_hard, and y_hard by majority of the hard votes; without votes null, at a tie null ('soft'), 1 ('match') or 0 ('nonmatch')."""
    ones, zeros = total([(F.col(c) == 1).cast("int") for c in hard]), total([(F.col(c) == 0).cast("int") for c in hard])
    at_tie = {"soft": F.lit(None).cast("int"), "match": F.lit(1), "nonmatch": F.lit(0)}[tie]
    y = F.when(ones + zeros == 0, F.lit(None).cast("int")).when(ones > zeros, 1).when(zeros > ones, 0).otherwise(at_tie)
    return votes.withColumn("n_hard", ones + zeros).withColumn("y_hard", y)


def majority_all(votes: DataFrame, columns: list[str]) -> DataFrame:
    """The plain baseline: every function counts one; ties and no votes are null."""
    ones, zeros = total([(F.col(c) == 1).cast("int") for c in columns]), total([(F.col(c) == 0).cast("int") for c in columns])
    return votes.withColumn("y_majority", F.when(ones > zeros, 1).when(zeros > ones, 0))


def merge_labels(votes: DataFrame) -> DataFrame:
    """p_train: the hard verdict where there is one, else the soft posterior, else null."""
    return votes.withColumn("p_train", F.coalesce(F.col("y_hard").cast("double"), F.col("p_soft")))


def filter_labels(labels: DataFrame, tau: float = 0.7) -> DataFrame:
    """0/1 at the larger side, where its probability is tau or more."""
    sure = F.greatest("p_train", 1 - F.col("p_train")) >= tau
    return labels.where(F.col("p_train").isNotNull() & sure).withColumn("y_train", (F.col("p_train") >= 0.5).cast("int"))


def lf_report(votes: DataFrame, gold: DataFrame, columns: list[str]) -> DataFrame:
    """For each function: votes, coverage, accuracy, and precision of its match and non-match votes."""
    y = votes.join(gold.withColumn("y", F.lit(1)), ["src_id", "tgt_id"], "left").withColumn("y", F.coalesce("y", F.lit(0)))
    long = y.unpivot(["src_id", "tgt_id", "y"], columns, "lf", "vote")
    count = lambda c: F.count_if(c)
    v = F.col("vote")
    r = long.groupBy("lf").agg(F.count(F.lit(1)).alias("n_pairs"), count(v >= 0).alias("n_votes"), count(v == F.col("y")).alias("n_right"), count(v == 1).alias("n_pos"), count((v == 1) & (F.col("y") == 1)).alias("n_pos_right"), count(v == 0).alias("n_neg"), count((v == 0) & (F.col("y") == 0)).alias("n_neg_right"))
    ratio = lambda a, b: F.round(F.when(F.col(b) > 0, F.col(a) / F.col(b)), 6)
    return r.select("lf", "n_votes", ratio("n_votes", "n_pairs").alias("coverage"), ratio("n_right", "n_votes").alias("accuracy"), ratio("n_pos_right", "n_pos").alias("pos_precision"), ratio("n_neg_right", "n_neg").alias("neg_precision"))
