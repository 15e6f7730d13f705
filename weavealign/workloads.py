"""The methods end to end, and the experiments on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.kept import folder, kept
from weavealign.operators import blocking as bl
from weavealign.operators import encoders as enc
from weavealign.operators import ensemble as en
from weavealign.operators import labeling as lb
from weavealign.operators import metrics as mt
from weavealign.operators import profile as pf
from weavealign.operators.discriminative import Discriminative, gaussian_bayes
from weavealign.operators.features import FEATURES, build_features
from weavealign.operators.labelmodel import LabelModel, prior_bound
from weavealign.sources import beds
from weavealign.sources import testbeds as tb

B, R = 21, 3
GNB = ["f02", "f05", "f06", "f07", "f08"]
#: The rounds that the SQL unrolls; by then the generator has settled on the catalogue.
SETTLED = {"iters": 30, "tol": 0.0}
BIG = lb.with_word_vectors(lb.CORE)
#: Forests that are trained side by side.
AT_ONCE = 6
SOURCES = ("name", "tf-idf", "texts", "lexicon", "structure", "embedding", "kb", "domain")


def profiles(spark: SparkSession, sf_dir: str, encoder: str | None = None) -> DataFrame:
    """The catalogue's profiles; with an encoder of encoders.ENCODERS also the vectors of encoder B."""
    p = pf.catalogue_profiles(spark, sf_dir)
    return p if encoder is None else kept(enc.attach(p, enc.ENCODERS[encoder](p)), "vectors")


def candidates(p: DataFrame) -> DataFrame:
    return bl.lsh_pairs(bl.signatures(p), B, R)


def votes(p: DataFrame, pairs: DataFrame, registry: lb.Registry = lb.CORE) -> DataFrame:
    return lb.apply_lfs(lb.join_profiles(pairs, p), registry)


def label(p: DataFrame, v: DataFrame, registry: lb.Registry = lb.CORE, **options) -> DataFrame:
    """Votes with p_soft, n_soft, y_hard, n_hard, p_train; the generator runs until it settles unless options (of LabelModel) say otherwise.

    The votes are read twice (patterns, posterior) and are a few bytes a pair, so they are kept as a table; that also keeps
    filters on later columns from being pushed through all labelling functions.
    """
    v = kept(v, "votes")
    soft, hard = registry.columns("soft"), registry.columns("hard")
    n = {r["onto"]: r["n"] for r in p.groupBy("onto").agg(F.count(F.lit(1)).alias("n")).collect()}
    model = LabelModel(soft, prior=prior_bound(n.get(0, 0), n.get(1, 0), v.count()), **options).fit(lb.patterns(v, soft))
    return lb.merge_labels(lb.hard_majority(model.predict(v), hard))


def labels(spark: SparkSession, sf_dir: str, **options) -> tuple[DataFrame, DataFrame]:
    p = profiles(spark, sf_dir)
    return p, label(p, votes(p, candidates(p)), **options)


def modelled(spark: SparkSession, sf_dir: str, model: str = "rf", tau: float = 0.7, registry: lb.Registry | None = None, pairs: DataFrame | None = None, encoder: str | None = "indexed", p: DataFrame | None = None, **options) -> tuple[DataFrame, DataFrame]:
    """(profiles, pairs with labels, features and p_dm): the model learns from confident weak labels and predicts every candidate.

    model gnb: Gaussian naive Bayes on the plain features, without encoder B, as its SQL has it.
    """
    plain = model == "gnb"
    p = profiles(spark, sf_dir, None if plain else encoder) if p is None else p
    rows = labelled(p, pairs, registry or (lb.CORE if plain else BIG), **options)
    return p, predicted(rows, model, tau)


def labelled(p: DataFrame, pairs: DataFrame | None, registry: lb.Registry, **options) -> DataFrame:
    """Pairs (by default the candidates) with labels and features, a table; `pairs` itself should be one, for it is read twice."""
    c = kept(candidates(p), "candidates") if pairs is None else pairs
    return kept(label(p, votes(p, c, registry), registry, **options).join(build_features(c, p), ["src_id", "tgt_id"]), "rows")


def predicted(rows: DataFrame, model: str, tau: float = 0.7) -> DataFrame:
    """rows with p_dm of a model that learns from those with confident labels."""
    train = lb.filter_labels(rows, tau)
    if model == "gnb":
        return kept(gaussian_bayes(train, rows, GNB), "predicted")
    return kept(Discriminative(model, hidden=(256, 256, 256) if model == "nn" else ()).fit(train).predict(rows), "predicted")


SYSTEMS = ("generator", "model", "ensemble")


def systems(p: DataFrame, pairs: DataFrame, encoder: str = "indexed", model: str = "rf") -> tuple[DataFrame, dict[str, DataFrame]]:
    """(pairs with all columns, matches of generator, model and ensemble) on the profiles of any testbed."""
    p = kept(enc.attach(p, enc.ENCODERS[encoder](p)), "vectors")
    _, rows = modelled(p.sparkSession, "", model, pairs=pairs, p=p)
    mode = {"generator": "lg", "model": "dm", "ensemble": "em"}
    return rows, {k: en.ensemble(rows, n_functions(BIG), mode[k]).where("y_final = 1").select("src_id", "tgt_id") for k in SYSTEMS}


def w_testbeds(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = beds.NAMES) -> DataFrame:
    """Generator, model, ensemble and ontology baselines on every testbed, over all gold and over covered pairs, and their macro means."""
    from weavealign.operators import baselines as bs

    done = []
    for name in names:
        p, g = beds.testbed(spark, sf_dir, name)
        g, c = kept(g, "gold"), kept(candidates(p), "candidates")
        rows, found = systems(p, c)
        covered = rows.where("n_soft + n_hard > 0").select("src_id", "tgt_id")
        hits = [(k, "full", v, g) for k, v in found.items()] + [(k, "covered", v.join(covered, ["src_id", "tgt_id"], "left_semi"), g.join(covered, ["src_id", "tgt_id"], "left_semi")) for k, v in found.items()]
        others = {"lexical and logic": bs.lexical_anchors(p), "multi-matcher with repair": bs.weighted_lexical(c, p), "multi-matcher without repair": bs.weighted_lexical(c, p, repair=False), "unsupervised": bs.mean_similarity(c, p)}
        hits += [(k, "full", v, g) for k, v in others.items()]
        # all systems in one aggregate
        mark = lambda df, k, u: df.select("src_id", "tgt_id", F.lit(k).alias("system"), F.lit(u).alias("universe"))
        r = mt.prf(_rows([mark(v, k, u) for k, u, v, _ in hits]), _rows([mark(own, k, u) for k, u, _, own in hits]), by=["system", "universe"])
        done += [tuple((x.asDict() | {"testbed": name})[k] for k in _MEASURES) for x in r.collect()]  # a row a system
    all_ = spark.createDataFrame(done, ", ".join(f"{k} {t}" for k, t in _MEASURES.items()))
    mean = mt.macro(all_, ["system", "universe"]).select(F.lit("macro mean").alias("testbed"), "system", "universe", *[F.lit(None).cast("long").alias(k) for k in ("tp", "fp", "fn")], "precision", "recall", "f1")
    return all_.unionByName(mean)


_MEASURES = {"testbed": "string", "system": "string", "universe": "string", "tp": "long", "fp": "long", "fn": "long", "precision": "double", "recall": "double", "f1": "double"}


def w_blocking_testbeds(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = beds.NAMES) -> DataFrame:
    """The two blockers on every testbed."""
    out = []
    for name in names:
        p, g = beds.testbed(spark, sf_dir, name)
        g = kept(g, "gold")
        n = {r["onto"]: r["n"] for r in p.groupBy("task", "onto").agg(F.count(F.lit(1)).alias("n")).groupBy("onto").agg(F.sum("n").alias("n")).collect()}
        every = p.groupBy("task").agg((F.count_if(F.col("onto") == 0) * F.count_if(F.col("onto") == 1)).alias("n")).agg(F.sum("n")).first()[0]
        for kind, c in (("lsh", candidates(p)), ("overlap", bl.overlap_pairs(p, 3))):
            r = mt.blocking_report(c, g, 1, int(every)).withColumn("testbed", F.lit(name)).withColumn("blocker", F.lit(kind))
            r = r.withColumn("elements", F.lit(int(sum(n.values()))))
            out.append(spark.createDataFrame(r.collect(), r.schema))  # one row; what it took is given back before the next
    return _rows(out)


def w_encoders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ensemble with each word-level encoder."""
    p, out = pf.catalogue_profiles(spark, sf_dir), []
    c = kept(candidates(p), "candidates")
    for name in enc.ENCODERS:
        _, found = systems(p, c, name)
        out.append(mt.prf(found["ensemble"], tb.gold(p)).withColumn("encoder", F.lit(name)))
    return _rows(out)


def w_more_unlabelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The model learned on the pairs of one, seven and all 21 tasks, tested on the first."""
    p, g = beds.testbed(spark, sf_dir, "catalogue7")
    own, out = p.where("task = 0").select("elem_id"), []
    first = kept(candidates(p.where("task = 0")), "candidates")
    gold = g.join(own, g["src_id"] == own["elem_id"], "left_semi")
    for n in (1, 7, 21):
        part = p.where(F.col("task") < n)
        _, found = systems(part, kept(candidates(part), "candidates"))
        out.append(mt.prf(found["model"].join(first, ["src_id", "tgt_id"], "left_semi"), gold).withColumn("tasks", F.lit(n)))
    return _rows(out)


def n_functions(registry: lb.Registry = lb.CORE) -> int:
    return len(registry.columns("soft"))


def checked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ensemble that SQL can follow: the settled generator and Gaussian naive Bayes on its labels."""
    return en.ensemble(modelled(spark, sf_dir, "gnb", **SETTLED)[1], n_functions())


def flagship(spark: SparkSession, sf_dir: str, model: str = "gnb") -> DataFrame:
    """Mappings of the ensemble; gnb learns in one pass, the other models use all features and encoder B."""
    _, rows = modelled(spark, sf_dir, model)
    return en.to_mappings(en.ensemble(rows, n_functions(lb.CORE if model == "gnb" else BIG)))


def _rows(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def w_datasets(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat, docs, web = tb.catalogue(spark, sf_dir), tb.document_elements(spark, sf_dir), tb.web_elements(spark, sf_dir)
    one = lambda name, df: df.agg(F.lit(name).alias("testbed"), F.count_distinct("onto").cast("long").alias("ontologies"), F.count(F.lit(1)).alias("elements"))
    return _rows([one("catalogue", cat), one("documents", docs), one("web", web)])


def w_blocking(spark: SparkSession, sf_dir: str) -> DataFrame:
    """LSH at the fixed bands, LSH with the adaptive threshold, and token overlap, on the catalogue."""
    p = profiles(spark, sf_dir)
    g, sizes = tb.gold(p), {r["onto"]: r["count"] for r in p.groupBy("onto").count().collect()}
    sigs = bl.signatures(p)
    found = {"lsh": bl.lsh_pairs(sigs, B, R), "adaptive": bl.adaptive(sigs)[0], "overlap": bl.overlap_pairs(p, 3)}
    return _rows([mt.blocking_report(v, g, sizes.get(0, 0), sizes.get(1, 0)).withColumn("blocker", F.lit(k)) for k, v in found.items()])


def w_ensemble(spark: SparkSession, sf_dir: str, model: str = "gnb") -> DataFrame:
    """Generator, model and ensemble on all gold pairs and on the pairs the generator covers."""
    p, rows = modelled(spark, sf_dir, model)
    g, met = kept(tb.gold(p), "gold"), "n_soft + n_hard > 0"
    gold = {"full": g, "covered": g.join(rows.where(met), ["src_id", "tgt_id"], "left_semi")}
    each = [(mode, name) for mode in ("lg", "dm", "em", "em_nohard") for name in gold]
    mark = lambda df, mode, name: df.select("src_id", "tgt_id", F.lit(mode).alias("mode"), F.lit(name).alias("universe"))
    hit = lambda mode, name: en.ensemble(rows, n_functions(), mode).where("y_final = 1").where(met if name == "covered" else F.lit(True))
    # all in one aggregate; one that has neither matches nor gold keeps its row of zeros
    r = mt.prf(_rows([mark(hit(*k), *k) for k in each]), _rows([mark(gold[k[1]], *k) for k in each]), by=["mode", "universe"])
    measures = [c for c in r.columns if c not in ("mode", "universe")]
    return spark.createDataFrame(each, "mode string, universe string").join(r, ["mode", "universe"], "left").fillna(0, measures).select(*measures, "mode", "universe")


def w_model_selection(spark: SparkSession, sf_dir: str) -> DataFrame:
    plain, p = profiles(spark, sf_dir), profiles(spark, sf_dir, "indexed")
    few, rows = labelled(plain, None, lb.CORE), labelled(p, None, BIG)  # all but naive Bayes learn from the same rows
    out = []
    for model in ("gnb", "lr", "rf", "gbt", "nn"):
        found = predicted(few if model == "gnb" else rows, model)
        out.append(mt.prf(found.where("p_dm > 0.5"), tb.gold(p)).withColumn("model", F.lit(model)))
    return _rows(out)


def w_source_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The generator with ever more knowledge sources."""
    p = profiles(spark, sf_dir)
    c, g, out = candidates(p), tb.gold(p), []
    for k in range(1, len(SOURCES) + 1):
        r = lb.CORE.subset(SOURCES[:k])
        lab = label(p, votes(p, c, r), r)
        out.append(mt.prf(lab.where("p_train > 0.5"), g).withColumn("sources", F.lit(k)).withColumn("added", F.lit(SOURCES[k - 1])))
    return _rows(out)


def w_weak_vs_gold(spark: SparkSession, sf_dir: str, shares: tuple[float, ...] = tuple(k / 20 for k in range(1, 16)), folds: int = 10) -> DataFrame:
    """A forest on weak against gold labels with growing parts of the candidates, tested on a held-out quarter, in stratified folds.

    A row a fold, and for all folds (fold null) the means and their standard errors. Parts are cut by a hash of fold and pair
    at the quantiles of each class.
    """
    from concurrent.futures import ThreadPoolExecutor

    from weavealign.functions.text import hash31

    p = profiles(spark, sf_dir, "indexed")
    g = kept(tb.gold(p), "gold")
    rows = labelled(p, None, BIG).join(g.withColumn("y_gold", F.lit(1)), ["src_id", "tgt_id"], "left").fillna(0, ["y_gold"])
    rows = kept(rows.withColumns({f"u{k}": hash31(F.concat_ws("|", F.lit(k), "src_id", "tgt_id")) for k in range(folds)}).hint("rebalance"), "drawn")  # few files where there are few rows
    at = [*shares, 0.75]
    cuts = {r["y_gold"]: r for r in rows.groupBy("y_gold").agg(*[F.percentile_approx(f"u{k}", at).alias(f"u{k}") for k in range(folds)]).collect()}  # a row a class
    cut = lambda k, i: F.when(F.col("y_gold") == 1, cuts[1][f"u{k}"][i] if 1 in cuts else 0).otherwise(cuts[0][f"u{k}"][i] if 0 in cuts else 0)
    test = lambda k: rows.where(F.col(f"u{k}") > cut(k, -1))
    paths = []

    def forest(k: int, i: int, kind: str) -> None:
        part = rows.where(F.col(f"u{k}") <= cut(k, i))
        train, y = (lb.filter_labels(part), "y_train") if kind == "weak" else (part, "y_gold")
        hit = Discriminative("rf", FEATURES).fit(train, y).predict(test(k)).where("p_dm > 0.5")
        paths.append(path := folder(spark, "hits"))
        kept(hit.select("src_id", "tgt_id", F.lit(kind).alias("labels"), F.lit(shares[i]).alias("share"), F.lit(k).alias("fold")), "hits", path)

    each = [(k, i, kind) for k in range(folds) for i in range(len(shares)) for kind in ("weak", "gold")]
    with ThreadPoolExecutor(AT_ONCE) as pool:  # a forest on so few rows keeps no executor busy
        list(pool.map(lambda x: forest(*x), each))
    keys = spark.createDataFrame([(kind, shares[i], k) for k, i, kind in each], "labels string, share double, fold int")
    hits = spark.read.schema("src_id long, tgt_id long, labels string, share double, fold int").parquet(*paths)
    held = _rows([test(k).where("y_gold = 1").select("src_id", "tgt_id", F.lit(k).alias("fold")) for k in range(folds)])
    r = mt.prf(hits, held.join(F.broadcast(keys), "fold"), by=keys.columns)
    r = kept(keys.join(r, keys.columns, "left").fillna(0), "folds")
    mean = keys.select("labels", "share").distinct()
    for c in ("precision", "recall", "f1"):
        mean = mean.join(mt.mean_se(r, c, ["labels", "share"]).withColumnsRenamed({"mean": c, "se": f"{c}_se"}), ["labels", "share"])
    return r.unionByName(mean, allowMissingColumns=True)


def w_noblocking(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = profiles(spark, sf_dir)
    out = []
    for name, pairs in (("lsh", None), ("none", bl.all_pairs(p))):
        _, rows = modelled(spark, sf_dir, "gnb", pairs=pairs, p=p)
        out.append(mt.prf(en.ensemble(rows, n_functions()).where("y_final = 1"), tb.gold(p)).withColumn("blocking", F.lit(name)))
    return _rows(out)


def w_baselines(spark: SparkSession, sf_dir: str) -> DataFrame:
    from weavealign.operators import baselines as bs

    p = profiles(spark, sf_dir, "indexed")
    c, g = kept(candidates(p), "candidates"), tb.gold(p)
    _, rows = modelled(spark, sf_dir, "rf", pairs=c, p=p)
    found = {
        "ensemble": en.ensemble(rows, n_functions()).where("y_final = 1"),
        "lexical and logic": bs.lexical_anchors(p),
        "multi-matcher with repair": bs.weighted_lexical(c, p),
        "multi-matcher without repair": bs.weighted_lexical(c, p, repair=False),
        "unsupervised mean": bs.mean_similarity(c, p),
    }
    return _rows([mt.prf(v, g).withColumn("system", F.lit(k)) for k, v in found.items()])


def w_runtime(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds and shares of the steps, each forced on its own."""
    t = mt.StepTimer()
    with t.step("profiles"):
        p = profiles(spark, sf_dir).cache()
        p.count()
    with t.step("blocking"):
        c = candidates(p).cache()
        c.count()
    with t.step("labels"):
        lab = label(p, votes(p, c)).cache()
        lab.count()
    with t.step("training"):
        rows = lab.join(build_features(c, p), ["src_id", "tgt_id"]).cache()
        dm = Discriminative("rf").fit(lb.filter_labels(rows)).predict(rows).cache()
        dm.count()
    with t.step("ensemble"):
        en.ensemble(dm, n_functions()).count()
    for x in (p, c, lab, rows, dm):
        x.unpersist()
    s = t.shares()
    return spark.createDataFrame([(k, float(t.seconds[k]), float(s[k])) for k in t.seconds], "step string, seconds double, share double")


def w_kappa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates and recall of the adaptive blocker as kappa grows."""
    p = profiles(spark, sf_dir)
    g, sizes = tb.gold(p), {r["onto"]: r["count"] for r in p.groupBy("onto").count().collect()}
    sigs = bl.signatures(p).cache()
    return _rows([mt.blocking_report(bl.adaptive(sigs, kappa=k, least_share=1.0)[0], g, sizes.get(0, 0), sizes.get(1, 0)).withColumn("kappa", F.lit(k)) for k in (1, 5, 20)])


def w_custom_lf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What one more labelling function changes: labels and the arguments same in, one call to register it."""
    p = profiles(spark, sf_dir)
    c, g = candidates(p), tb.gold(p)
    more = lb.Registry(list(lb.CORE.lfs.values()))
    more.add("same_label_and_parent", "soft", "user")(lambda x, y: lb.when_one((F.lower(x("label")) == F.lower(y("label"))) & (x("parent") == y("parent"))))
    return _rows([mt.prf(label(p, votes(p, c, r), r).where("p_train > 0.5"), g).withColumn("registry", F.lit(n)) for n, r in (("core", lb.CORE), ("with own", more))])


def w_containment(spark: SparkSession, sf_dir: str, width: int = 5) -> DataFrame:
    """(item_id, doc_id): documents that hold a benchmark passage, whole and verbatim.

    The passage's second to sixth words are whole words of such a document too, so pairs meet by an equi-join on hashes of
    `width` words; only then texts are compared. Passages of fewer words than that needs are compared with every document.
    """
    words = F.split(F.trim(F.regexp_replace("text", r"\s+", " ")), " ")
    docs, items = tb.table(spark, sf_dir, "documents").select("doc_id", "text"), tb.table(spark, sf_dir, "benchmark").select("item_id", "text")
    window = lambda w, i: F.xxhash64(F.array_join(F.slice(w, i, width), " "))
    keyed = items.withColumn("w", words)
    long, short = keyed.where(F.size("w") >= width + 2), keyed.where(F.size("w") < width + 2)
    grams = docs.select("doc_id", words.alias("w")).where(F.size("w") >= width).select("doc_id", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - width + 1), lambda i: window(F.col("w"), i)))).alias("k"))
    met = grams.join(long.select("item_id", window(F.col("w"), F.lit(2)).alias("k")), "k").select("item_id", "doc_id").distinct()
    found = met.join(items.withColumnRenamed("text", "passage"), "item_id").join(docs.withColumnRenamed("text", "body"), "doc_id").where(F.col("body").contains(F.col("passage")))
    rest = short.select("item_id", F.col("text").alias("passage")).join(docs.withColumnRenamed("text", "body"), F.col("body").contains(F.col("passage")))
    return found.select("item_id", "doc_id").union(rest.select("item_id", "doc_id"))
