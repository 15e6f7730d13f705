"""The registered queries and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign import surface
from weavealign import workloads as w
from weavealign.functions import text as tx
from weavealign.operators import baselines as bs
from weavealign.operators import blocking as bl
from weavealign.operators import ensemble as en
from weavealign.operators import features as ft
from weavealign.operators import labeling as lb
from weavealign.operators import labelmodel as lm
from weavealign.operators import metrics as mt
from weavealign.operators import profile as pf
from weavealign.oracles import catalogue as oc
from weavealign.sources import beds
from weavealign.sources import testbeds as tb
from weavealign.streaming import votes as st

QUERIES: dict = {}
SQL: dict[str, str] = {}
SOFT, HARD = lb.CORE.columns("soft"), lb.CORE.columns("hard")
EM3, SETTLED = {"iters": 3, "tol": 0.0}, w.SETTLED


def query(name: str, sql: str | None = None):
    def register(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return register


def prof(tail: str) -> str:
    return f"WITH {oc.PROFILES} SELECT {tail} FROM prof"


def join(c) -> F.Column:
    return F.array_join(c, " ")


# profiles
query("profile_elements", f"WITH {oc.ELEMENTS} SELECT onto, elem_id, name, label, comment, parent, gold_key, n_parts FROM cat")(tb.catalogue)
query("profile_split_name", prof("onto, elem_id, array_to_string(tokens, ' ') AS tokens"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join("tokens").alias("tokens")))
query("profile_stems", prof("onto, elem_id, array_to_string(stems, ' ') AS stems"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join("stems").alias("stems")))
query("profile_acronyms", prof("onto, elem_id, acronym"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", "acronym"))
query("profile_root_noun", prof("onto, elem_id, root_noun"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", "root_noun"))
query("profile_pool_texts", prof("onto, elem_id, array_to_string(list_sort(primary_texts), '|') AS texts"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", F.array_join(F.array_sort("primary_texts"), "|").alias("texts")))
query("profile_synonyms", prof("onto, elem_id, array_to_string(list_sort(synonyms), '|') AS synonyms, array_to_string(list_sort(synonym_words), ' ') AS words"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", F.array_join(F.array_sort("synonyms"), "|").alias("synonyms"), join(F.array_sort("synonym_words")).alias("words")))
query("profile_kb", prof("onto, elem_id, coalesce(entity, '') AS entity"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join("kb_ids").alias("entity")))
query("profile_children", prof("onto, elem_id, array_to_string(children, '|') AS children"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", F.array_join("children", "|").alias("children")))
query("profile_trusted", f"WITH {oc.PROFILES} SELECT src_id, tgt_id FROM al")(lambda s, d: w.profiles(s, d).where("onto = 0").select(F.col("elem_id").alias("src_id"), F.explode("partners").alias("tgt_id")))
query("profile_prefix", prof("onto, elem_id, array_to_string(label_tokens[1:2], ' ') AS prefix, coalesce(lower(comment), '') AS secondary"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join("prefix_tokens").alias("prefix"), F.array_join("secondary_texts", "|").alias("secondary")))


@query("profile_word_vec")
def profile_word_vec(s, d):
    """Term vectors of encoder B, a row a term and place."""
    from weavealign.operators import encoders

    return encoders.indexed(w.profiles(s, d)).select("term", F.posexplode("v").alias("place", "value")).withColumn("value", F.round("value", 6))


query("profile_structure", prof("onto, elem_id, parent, n_siblings"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", "parent", "n_siblings"))
query(
    "profile_stats",
    "SELECT p_name AS name, lower(p_type) AS parent, count(*) AS n, round(avg(l_quantity), 6) AS mean_qty, min(l_quantity) AS min_qty, max(l_quantity) AS max_qty, count(DISTINCT l_quantity) AS distinct_qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2",
)(pf.instance_stats)
query("profile_ngram_vec", prof("onto, elem_id, array_to_string(list_transform(vec, lambda v: CAST(v AS BIGINT)), ' ') AS vec"))(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join(F.transform("vec", lambda v: v.cast("long"))).alias("vec")))
query("profile_web", r"SELECT regexp_extract(regexp_extract(url, '://([^/?#]*)', 1), '([a-z]+)$', 1) AS onto, page_id AS elem_id, trim(regexp_extract(html, '<title>([^<]*)</title>', 1)) AS label, regexp_extract(url, '://[^/]*/([a-z][a-z])/', 1) AS language FROM pages")(tb.web_elements)


@query("ntriples_roundtrip", """WITH t(s, p, o, k) AS (SELECT 'http://x/' || elem_id, u.p, u.o, u.k FROM (WITH """ + oc.ELEMENTS + """ SELECT * FROM cat) c, LATERAL (VALUES ('label', c.label, 'literal'), ('subClassOf', 'http://x/' || c.parent, 'iri')) u(p, o, k)) SELECT p AS predicate, k AS o_kind, count(*) AS n, count(DISTINCT o) AS n_objects FROM t GROUP BY ALL""")
def ntriples_roundtrip(s, d):
    c = tb.catalogue(s, d)
    subject = F.concat(F.lit("<http://x/"), F.col("elem_id"), F.lit("> "))
    lines = c.select(F.explode(F.array(F.concat(subject, F.lit('<http://y/label> "'), "label", F.lit('"@en .')), F.concat(subject, F.lit("<http://y/subClassOf> <http://x/"), "parent", F.lit("> .")))).alias("value"))
    t = tb.parse_ntriples(lines)
    return t.groupBy(F.regexp_extract("p", r"([A-Za-z]+)$", 1).alias("predicate"), "o_kind").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("o").alias("n_objects"))


# blocking
SIGS = oc.PROFILES + ", " + oc.signature("bags")
query("block_tokens", f"WITH {oc.PROFILES} SELECT onto, elem_id, array_to_string(bag, ' ') AS bag FROM bags")(lambda s, d: w.profiles(s, d).select("onto", "elem_id", join("bag").alias("bag")))
query("block_minhash_sig", f"WITH {SIGS} SELECT onto, elem_id, array_to_string(sig, ',') AS sig FROM sigs")(lambda s, d: bl.signatures(w.profiles(s, d)).select("onto", "elem_id", F.array_join("sig", ",").alias("sig")))
query("block_bands", f"WITH {SIGS}, {oc.banded()} SELECT onto, elem_id, band, bucket FROM banded")(lambda s, d: bl.banded(bl.signatures(w.profiles(s, d)), w.B, w.R).select("onto", "elem_id", F.col("band").cast("long").alias("band"), "bucket"))
query("block_candidates_fixed", f"WITH {oc.CANDIDATES} SELECT src_id, tgt_id, n_bands FROM pairs")(lambda s, d: w.candidates(w.profiles(s, d)))
query("block_overlap", f"WITH {oc.PROFILES}, x AS (SELECT onto, elem_id, unnest(bag) AS t FROM bags) SELECT a.elem_id AS src_id, b.elem_id AS tgt_id, count(*) AS n_shared FROM x a JOIN x b USING (t) WHERE a.onto = 0 AND b.onto = 1 GROUP BY 1, 2 HAVING count(*) >= 3")(lambda s, d: bl.overlap_pairs(w.profiles(s, d), 3))
query("block_all_pairs_count", f"WITH {oc.ELEMENTS} SELECT count(*) AS n FROM cat a JOIN cat b ON a.onto = 0 AND b.onto = 1")(lambda s, d: bl.all_pairs(tb.catalogue(s, d)).agg(F.count(F.lit(1)).alias("n")))
query(
    "block_s_curve",
    f"WITH {oc.CANDIDATES}, c AS (SELECT round({oc.jac('a.bag', 'b.bag')} * 20) / 20 AS s FROM pairs JOIN bags a ON a.onto = 0 AND a.elem_id = src_id JOIN bags b ON b.onto = 1 AND b.elem_id = tgt_id) SELECT round(s, 6) AS s, count(*) AS n, round(1 - pow(1 - pow(s, 3), 21), 6) AS p FROM c GROUP BY s",
)(lambda s, d: _curve(w.profiles(s, d)))
query("block_jaccard", f"WITH {oc.CANDIDATES} SELECT src_id, tgt_id, round({oc.jac('a.bag', 'b.bag')}, 6) AS jaccard, round(len(list_filter(range(1, {oc.K} + 1), lambda i: x.sig[i] = y.sig[i])) / {oc.K}.0, 6) AS estimate FROM pairs JOIN bags a ON a.onto = 0 AND a.elem_id = src_id JOIN bags b ON b.onto = 1 AND b.elem_id = tgt_id JOIN sigs x ON x.onto = 0 AND x.elem_id = src_id JOIN sigs y ON y.onto = 1 AND y.elem_id = tgt_id")(
    lambda s, d: _jaccards(w.profiles(s, d))
)
query("blocking_report", f"WITH {oc.CANDIDATES}, n AS (SELECT (SELECT count(*) FROM cat WHERE onto = 0) * (SELECT count(*) FROM cat WHERE onto = 1) AS a) SELECT a AS all_pairs, (SELECT count(*) FROM pairs) AS candidates, round(1 - (SELECT count(*) FROM pairs) / a::DOUBLE, 6) AS reduction, round((SELECT count(*) FROM gold JOIN pairs USING (src_id, tgt_id)) / (SELECT count(*) FROM gold)::DOUBLE, 6) AS recall FROM n")(lambda s, d: _report(s, d))


def _curve(p):
    """Candidates by Jaccard of their bags, in steps of a twentieth, and the chance that such a pair meets."""
    side = lambda o, key, c: p.where(F.col("onto") == o).select(F.col("elem_id").alias(key), F.col("bag").alias(c))
    near = w.candidates(p).join(side(0, "src_id", "ba"), "src_id").join(side(1, "tgt_id", "bb"), "tgt_id").select((F.round(tx.jaccard(F.col("ba"), F.col("bb")) * 20) / 20).alias("s"))
    return near.groupBy("s").agg(F.count(F.lit(1)).alias("n")).select(F.round("s", 6).alias("s"), "n", F.round(1 - F.pow(1 - F.pow("s", F.lit(w.R)), F.lit(w.B)), 6).alias("p"))


def _jaccards(p):
    c = bl.signatures(p).join(p.select("onto", "elem_id", "bag"), ["onto", "elem_id"])
    x = c.where("onto = 0").select(F.col("elem_id").alias("src_id"), F.col("sig").alias("sa"), F.col("bag").alias("ba"))
    y = c.where("onto = 1").select(F.col("elem_id").alias("tgt_id"), F.col("sig").alias("sb"), F.col("bag").alias("bb"))
    return w.candidates(p).join(x, "src_id").join(y, "tgt_id").select("src_id", "tgt_id", F.round(tx.jaccard(F.col("ba"), F.col("bb")), 6).alias("jaccard"), F.round(tx.jaccard_estimate(F.col("sa"), F.col("sb")), 6).alias("estimate"))


def _report(s, d):
    p = w.profiles(s, d)
    n = {r["onto"]: r["count"] for r in p.groupBy("onto").count().collect()}
    return mt.blocking_report(w.candidates(p), tb.gold(p), n.get(0, 0), n.get(1, 0))


@query("block_adaptive_trace")
def block_adaptive_trace(s, d):
    sigs = bl.signatures(w.profiles(s, d))
    return s.createDataFrame(bl.adaptive(sigs)[1], "step int, t double, b int, r int, bound long, candidates long")


query("block_adaptive_pairs")(lambda s, d: bl.adaptive(bl.signatures(w.profiles(s, d)))[0])


@query("block_ablation")
def block_ablation(s, d):
    """Candidates and recall with text alone, with synonyms, with structure."""
    e = pf.with_structure(pf.with_synonyms(pf.with_names(tb.catalogue(s, d)), tb.lexicon(s)))
    n, out = {r["onto"]: r["count"] for r in e.groupBy("onto").count().collect()}, []
    for use in (("text",), ("text", "synonyms"), ("text", "synonyms", "structure")):
        p = pf.block_tokens(e, use)
        out.append(mt.blocking_report(w.candidates(p), tb.gold(p), n.get(0, 0), n.get(1, 0)).withColumn("bag", F.lit("+".join(use))))
    return w._rows(out)


# labelling functions
def _votes(s, d):
    p = w.profiles(s, d)
    return w.votes(p, w.candidates(p))


def _lf(name: str):
    query(f"lf_{name}", f"WITH {oc.VOTES} SELECT lf_{name} AS vote, count(*) AS n FROM votes GROUP BY 1")(lambda s, d: _votes(s, d).groupBy(F.col(f"lf_{name}").cast("int").alias("vote")).agg(F.count(F.lit(1)).alias("n")))


for _name in oc.VOTES_SQL:
    _lf(_name)
ALL = SOFT + HARD
query("vote_matrix", f"WITH {oc.VOTES} SELECT * FROM votes")(lambda s, d: _votes(s, d).select("src_id", "tgt_id", *[F.col(f"lf_{c}").cast("int") for c in oc.VOTES_SQL]))
query("vote_patterns", f"WITH {oc.VOTES} SELECT {', '.join(SOFT)}, count(*) AS n FROM votes GROUP BY {', '.join(SOFT)}")(lambda s, d: lb.patterns(_votes(s, d).select(*[F.col(c).cast("int") for c in SOFT]), SOFT))
LABEL = f"WITH {oc.LABELS} SELECT src_id, tgt_id, "
query("label_posterior", LABEL + "n_soft, round(p_soft, 6) AS p_soft FROM labels")(lambda s, d: w.labels(s, d, **SETTLED)[1].select("src_id", "tgt_id", "n_soft", F.round("p_soft", 6).alias("p_soft")))
query("label_hard_majority", LABEL + "n_hard, y_hard FROM labels")(lambda s, d: w.labels(s, d, **SETTLED)[1].select("src_id", "tgt_id", "n_hard", "y_hard"))
query("label_merge", LABEL + "round(p_train, 6) AS p_train FROM labels")(lambda s, d: w.labels(s, d, **SETTLED)[1].select("src_id", "tgt_id", F.round("p_train", 6).alias("p_train")))
query("label_filter", LABEL + "CAST(p_train >= 0.5 AS INT) AS y_train FROM labels WHERE p_train IS NOT NULL AND greatest(p_train, 1 - p_train) >= 0.7")(lambda s, d: lb.filter_labels(w.labels(s, d, **SETTLED)[1]).select("src_id", "tgt_id", "y_train"))
_one, _zero = " + ".join(f"CAST({c} = 1 AS INT)" for c in ALL), " + ".join(f"CAST({c} = 0 AS INT)" for c in ALL)
query("label_majority_all", f"WITH {oc.VOTES} SELECT src_id, tgt_id, CASE WHEN {_one} > {_zero} THEN 1 WHEN {_zero} > {_one} THEN 0 END AS y_majority FROM votes")(lambda s, d: lb.majority_all(_votes(s, d), ALL).select("src_id", "tgt_id", "y_majority"))
query("label_counts", f"WITH {oc.LABELS} SELECT count(*) AS n_pairs, count(p_train) AS n_covered, count(*) FILTER (greatest(p_train, 1 - p_train) >= 0.7) AS n_sure FROM labels")(lambda s, d: w.labels(s, d, **SETTLED)[1].agg(F.count(F.lit(1)).alias("n_pairs"), F.count("p_train").alias("n_covered"), F.count_if(F.greatest("p_train", 1 - F.col("p_train")) >= 0.7).alias("n_sure")))


@query("label_single_generative")
def label_single_generative(s, d):
    """The usual way: hard and soft functions alike in one generative model."""
    r = lb.Registry([lb.Lf(x.name, "soft", x.source, x.vote) for x in lb.CORE.lfs.values()])
    p = w.profiles(s, d)
    return mt.prf(w.label(p, w.votes(p, w.candidates(p), r), r).where("p_train > 0.5"), tb.gold(p))


query("labelmodel_moments")(lambda s, d: lm.moments(lb.patterns(_votes(s, d), SOFT), SOFT))
query("labelmodel_dependencies")(lambda s, d: lm.dependencies(lb.patterns(_votes(s, d), SOFT), SOFT))


@query("labelmodel_em3")
def labelmodel_em3(s, d):
    p = w.profiles(s, d)
    v = w.votes(p, w.candidates(p))
    n = {r["onto"]: r["count"] for r in p.groupBy("onto").count().collect()}
    pats = lb.patterns(v, SOFT).cache()
    m = lm.LabelModel(SOFT, prior=lm.prior_bound(n.get(0, 0), n.get(1, 0), pats.agg(F.sum("n")).first()[0] or 0), **EM3).fit(pats)
    t = s.createDataFrame(m.parameters(), "lf string, a0 double, a1 double, p0 double, p1 double")
    return t.select("lf", *[F.round(c, 6).alias(c) for c in ("a0", "a1", "p0", "p1")])


SQL["labelmodel_em3"] = f"WITH {oc.labels(3)} SELECT lf, round(a0, 6) AS a0, round(a1, 6) AS a1, round(p0, 6) AS p0, round(p1, 6) AS p1 FROM t3"
_long = " UNION ALL ".join(f"SELECT '{c}' AS lf, {c} AS vote, y FROM yv" for c in ALL)
query(
    "lf_report",
    f"WITH {oc.VOTES}, yv AS (SELECT votes.*, CAST(g.src_id IS NOT NULL AS INT) AS y FROM votes LEFT JOIN gold g USING (src_id, tgt_id)), long AS ({_long}) SELECT lf, count(*) FILTER (vote >= 0) AS n_votes, round(count(*) FILTER (vote >= 0) / count(*)::DOUBLE, 6) AS coverage, "
    + ", ".join(f"round(count(*) FILTER ({a}) / nullif(count(*) FILTER ({b}), 0)::DOUBLE, 6) AS {n}" for n, a, b in (("accuracy", "vote = y", "vote >= 0"), ("pos_precision", "vote = 1 AND y = 1", "vote = 1"), ("neg_precision", "vote = 0 AND y = 0", "vote = 0")))
    + " FROM long GROUP BY lf",
)(lambda s, d: (lambda p: lb.lf_report(w.votes(p, w.candidates(p)), tb.gold(p), ALL))(w.profiles(s, d)))
query("lf_histogram", f"WITH {oc.VOTES} SELECT {' + '.join(f'CAST({c} >= 0 AS INT)' for c in ALL)} AS n_lfs, count(*) AS n FROM votes GROUP BY 1")(lambda s, d: _votes(s, d).groupBy(lb.total([(F.col(c) >= 0).cast("int") for c in ALL]).alias("n_lfs")).agg(F.count(F.lit(1)).alias("n")))

# unary functions on labelled documents
UNARY = {"low_letter_share": ("letters / n < 0.9", 1), "repetitive_words": ("uniq / words < 0.3", 1), "repeated_lines": ("ulines / lines < 0.8", 1), "pipe_table": ("pipes > 0", 1), "too_short": ("n_chars < 200", 1), "clean_prose": ("letters / n >= 0.95 AND uniq / words >= 0.5", 0)}


def _unary(s, d):
    t = tb.table(s, d, "documents").join(tb.table(s, d, "labels").select("doc_id", "quality"), "doc_id")
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")
    lines = F.split("text", "\n")
    c = t.select("doc_id", "quality", F.col("n_chars"), F.length(F.regexp_replace("text", r"[^\p{L}\s]", "")).cast("double").alias("letters"), F.greatest(F.lit(1), F.length("text")).cast("double").alias("n"), F.greatest(F.lit(1), F.size(words)).cast("double").alias("words"), F.size(F.array_distinct(words)).cast("double").alias("uniq"), F.size(lines).cast("double").alias("lines"), F.size(F.array_distinct(lines)).cast("double").alias("ulines"), (F.length("text") - F.length(F.replace("text", F.lit("|")))).alias("pipes"))
    return c.select("doc_id", "quality", *[F.when(F.expr(e), y).otherwise(-1).alias(f"lfq_{k}") for k, (e, y) in UNARY.items()])


_UNARY = r"""c AS (SELECT doc_id, quality, n_chars, CAST(length(regexp_replace(text, '[^\p{L}\s]', '', 'g')) AS DOUBLE) AS letters, CAST(greatest(1, length(text)) AS DOUBLE) AS n,
  CAST(greatest(1, len(list_filter(regexp_split_to_array(lower(text), '\s+'), lambda x: x <> ''))) AS DOUBLE) AS words, CAST(len(list_distinct(list_filter(regexp_split_to_array(lower(text), '\s+'), lambda x: x <> ''))) AS DOUBLE) AS uniq,
  CAST(len(string_split(text, chr(10))) AS DOUBLE) AS lines, CAST(len(list_distinct(string_split(text, chr(10)))) AS DOUBLE) AS ulines, length(text) - length(replace(text, '|', '')) AS pipes FROM documents JOIN labels USING (doc_id)),
u AS (SELECT doc_id, quality, """ + ", ".join(f"CASE WHEN {e} THEN {y} ELSE -1 END AS lfq_{k}" for k, (e, y) in UNARY.items()) + " FROM c)"
query("lfq_votes", f"WITH {_UNARY} SELECT doc_id, {', '.join(f'lfq_{k}' for k in UNARY)} FROM u")(lambda s, d: _unary(s, d).drop("quality"))
_ulong = " UNION ALL ".join(f"SELECT 'lfq_{k}' AS lf, lfq_{k} AS vote, 1 - quality AS y FROM u" for k in UNARY)
query("lfq_report", f"WITH {_UNARY}, long AS ({_ulong}) SELECT lf, count(*) FILTER (vote >= 0) AS n_votes, count(*) FILTER (vote = y) AS n_right FROM long GROUP BY lf")(
    lambda s, d: _unary(s, d).unpivot(["quality"], [f"lfq_{k}" for k in UNARY], "lf", "vote").groupBy("lf").agg(F.count_if(F.col("vote") >= 0).alias("n_votes"), F.count_if(F.col("vote") == 1 - F.col("quality")).alias("n_right"))
)


@query("lfq_generator")
def lfq_generator(s, d):
    """The generator on independent gold: agreement with quality labels, against the plain majority."""
    v, cols = _unary(s, d), [f"lfq_{k}" for k in UNARY]
    m = lm.LabelModel(cols, prior=0.15, iters=50).fit(lb.patterns(v, cols))
    p = lb.majority_all(m.predict(v), cols)
    return p.agg(F.count(F.lit(1)).alias("n"), F.count_if((F.coalesce("p_soft", F.lit(0.0)) > 0.5) == (F.col("quality") == 0)).alias("generator_right"), F.count_if((F.coalesce("y_majority", F.lit(0)) == 1) == (F.col("quality") == 0)).alias("majority_right"))


# features and models
query("feature_terms", f"WITH {oc.PROFILES} SELECT onto, term, count(*) AS f FROM (SELECT onto, unnest(tokens) AS term FROM prof) GROUP BY ALL")(lambda s, d: ft.term_frequency(w.profiles(s, d)))
_FEATURES = f"""feat AS (SELECT src_id, tgt_id, CAST(len(list_intersect(x.tokens, y.tokens)) AS DOUBLE) AS f01, len(list_intersect(x.tokens, y.tokens)) / greatest(1, least(len(x.tokens), len(y.tokens)))::DOUBLE AS f02, CAST(levenshtein(lower(x.name), lower(y.name)) AS DOUBLE) AS f03,
 CAST(len(list_intersect(x.synonyms, y.synonyms)) AS DOUBLE) AS f04, len(list_intersect(x.synonyms, y.synonyms)) / greatest(1, least(len(x.synonyms), len(y.synonyms)))::DOUBLE AS f05, coalesce(sc.score, 0) AS f06,
 {oc.cosd('x.vec', 'y.vec')} AS f07, {oc.cosd('x.name_vec', 'y.name_vec')} AS f08, list_distance(x.name_vec, y.name_vec) AS f09
 FROM pairs JOIN prof x ON x.onto = 0 AND x.elem_id = src_id JOIN prof y ON y.onto = 1 AND y.elem_id = tgt_id LEFT JOIN sc USING (src_id, tgt_id))"""
_FEAT = f"{oc.CANDIDATES}{oc.SCORES}, {_FEATURES}"
_CHECKED = list(ft.PLAIN)


def _features(s, d):
    p = w.profiles(s, d)
    return ft.build_features(w.candidates(p), p)


query("feat_checked", f"WITH {_FEAT} SELECT src_id, tgt_id, {', '.join(f'round({c}, 6) AS {c}' for c in _CHECKED)} FROM feat")(lambda s, d: _features(s, d).select("src_id", "tgt_id", *[F.round(c, 6).alias(c) for c in _CHECKED]))
query("feat_full")(_features)
query(
    "anova_f",
    f"""WITH {_FEAT}, y AS (SELECT feat.*, CAST(g.src_id IS NOT NULL AS INT) AS y FROM feat LEFT JOIN gold g USING (src_id, tgt_id)), long AS ({' UNION ALL '.join(f"SELECT '{c}' AS feature, {c} AS v, y FROM y" for c in _CHECKED)}),
g1 AS (SELECT feature, y, count(*) AS n, sum(v) AS s, sum(v * v) AS q FROM long GROUP BY ALL), t AS (SELECT feature, sum(n) AS nn, sum(s) AS ss, sum(s * s / n) AS b, sum(q) AS qq, count(*) AS k FROM g1 GROUP BY 1)
SELECT feature, round(CASE WHEN abs((qq - b) / (nn - k)) > 1e-12 THEN (b - ss * ss / nn) / (k - 1) / ((qq - b) / (nn - k)) END, 4) AS f_value FROM t WHERE k > 1""",
)(lambda s, d: ft.anova_f(_features(s, d).join(tb.gold(w.profiles(s, d)).withColumn("y", F.lit(1)), ["src_id", "tgt_id"], "left").fillna(0, ["y"]), "y", _CHECKED))


@query("rfe_order")
def rfe_order(s, d):
    from weavealign.operators.discriminative import elimination_order

    _, rows = w.modelled(s, d)  # the forest's pairs, with all 17 features
    return s.createDataFrame(list(enumerate(elimination_order(lb.filter_labels(rows)))), "position int, feature string")


for _m in ("lr", "rf", "gbt", "nn"):
    query(f"model_{_m}")(lambda s, d, m=_m: (lambda pr: mt.prf(pr[1].where("p_dm > 0.5"), tb.gold(pr[0])))(w.modelled(s, d, m)))


@query("model_rf_gold")
def model_rf_gold(s, d):
    """The forest on gold labels of three quarters, tested on the last."""
    from weavealign.operators.discriminative import Discriminative

    p, rows = w.modelled(s, d, "gnb")
    rows = rows.drop("p_dm").join(tb.gold(p).withColumn("y_gold", F.lit(1)), ["src_id", "tgt_id"], "left").fillna(0, ["y_gold"])
    f = bs.folds(rows, "y_gold").withColumn("part", F.col("part"))
    test = f.where("part = 3")
    return mt.prf(Discriminative("rf").fit(f.where("part < 3"), "y_gold").predict(test).where("p_dm > 0.5"), tb.gold(p), test)


@query("feature_selection")
def feature_selection(s, d):
    """What recursive elimination keeps, chosen on held-out weak labels."""
    from weavealign.operators.discriminative import recursive_elimination

    rows = w.labelled(w.profiles(s, d, "indexed"), None, w.BIG)  # no model's predictions are asked for
    y = lb.filter_labels(rows).withColumn("u", tx.hash31(F.concat_ws("|", "src_id", "tgt_id")) % 4)
    kept = recursive_elimination(y.where("u < 3"), y.where("u = 3"))
    return s.createDataFrame([(k,) for k in kept], "feature string")


def _gnb() -> str:
    """The generator's labels, the features, and naive Bayes on both, as SQL: dm (.., p_dm)."""
    train = "SELECT f.*, CAST(p_train >= 0.5 AS INT) AS y FROM labels JOIN feat f USING (src_id, tgt_id) WHERE p_train IS NOT NULL AND greatest(p_train, 1 - p_train) >= 0.7"
    par = ", ".join(f"avg({f}) FILTER (y = {c}) AS m{c}_{f}, avg({f} * {f}) FILTER (y = {c}) - avg({f}) FILTER (y = {c}) * avg({f}) FILTER (y = {c}) AS v{c}_{f}" for c in (0, 1) for f in w.GNB)
    def logp(c):
        terms = "".join(f" - ln(greatest(coalesce(v{c}_{f}, 1.0), 0.001)) / 2 - pow({f} - coalesce(m{c}_{f}, 0.0), 2) / (2 * greatest(coalesce(v{c}_{f}, 1.0), 0.001))" for f in w.GNB)
        return f"(ln((n{c} + 1) / (n0 + n1 + 2)::DOUBLE){terms})"
    return f"""{oc.LABELS}, {_FEATURES}, tr AS ({train}), par AS (SELECT count(*) FILTER (y = 0) AS n0, count(*) FILTER (y = 1) AS n1, {par} FROM tr),
dm AS (SELECT labels.*, 1 / (1 + exp(least(700.0, {logp(0)} - {logp(1)}))) AS p_dm FROM labels JOIN feat USING (src_id, tgt_id), par)"""


_DM = _gnb()
query("model_gnb", f"WITH {_DM}, hit AS (SELECT * FROM dm WHERE p_dm > 0.5), {oc.prf('hit')}")(lambda s, d: (lambda pr: mt.prf(pr[1].where("p_dm > 0.5"), tb.gold(pr[0])))(w.modelled(s, d, "gnb", **SETTLED)))
query("model_gnb_probability", f"WITH {_DM} SELECT src_id, tgt_id, round(p_dm, 5) AS p_dm FROM dm")(lambda s, d: w.modelled(s, d, "gnb", **SETTLED)[1].select("src_id", "tgt_id", F.round("p_dm", 5).alias("p_dm")))

# ensemble
J = len(SOFT)
_cast = " + ".join(f"CAST({c} >= 0 AS INT)" for c in SOFT)
query("ensemble_weights", f"WITH {oc.VOTES} SELECT {_cast} AS n_soft, count(*) AS n, round(({_cast}) / {J + 1}.0, 6) AS w_soft, round(1 / {J + 1}.0, 6) AS w_dm FROM votes GROUP BY {_cast}")(
    lambda s, d: _votes(s, d).groupBy(lb.total([(F.col(c) >= 0).cast("int") for c in SOFT]).alias("n_soft")).agg(F.count(F.lit(1)).alias("n")).select("n_soft", "n", *[F.round(c, 6).alias(n) for c, n in zip(en.weights(F.col("n_soft"), J), ("w_soft", "w_dm"), strict=True)])
)
_ens = f"""{_DM},
sc2 AS (SELECT *, n_soft / ({J} + 1.0::DOUBLE) * coalesce(p_soft, 0) + p_dm / ({J} + 1.0::DOUBLE) AS s1, n_soft / ({J} + 1.0::DOUBLE) * coalesce(1 - p_soft, 0) + (1 - p_dm) / ({J} + 1.0::DOUBLE) AS s0 FROM dm),
fin AS (SELECT *, coalesce(CAST(y_hard AS DOUBLE), s1 / (s0 + s1)) AS p_final, CASE WHEN y_hard IS NOT NULL THEN 'hard' WHEN n_soft * abs(coalesce(p_soft, 0.5) - 0.5) > abs(p_dm - 0.5) THEN 'generator' ELSE 'model' END AS decided_by FROM sc2)"""
_HIT = "hit AS (SELECT * FROM fin WHERE p_final > 0.5)"
query("ensemble_gnb", f"WITH {_ens} SELECT src_id, tgt_id, round(p_final, 5) AS p_final, CAST(p_final > 0.5 AS INT) AS y_final FROM fin")(lambda s, d: w.checked(s, d).select("src_id", "tgt_id", F.round("p_final", 5).alias("p_final"), "y_final"))
query("decision_share", f"WITH {_ens} SELECT decided_by, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM fin GROUP BY 1")(lambda s, d: en.decision_share(w.checked(s, d)))
query("mappings", f"WITH {_ens} SELECT src_id, tgt_id, 'equal' AS relation, round(p_final, 5) AS p FROM fin WHERE p_final > 0.5")(lambda s, d: en.to_mappings(w.checked(s, d), 5))
query("flagship_mappings")(lambda s, d: w.flagship(s, d, "rf"))
query("one_to_one_mutual", f"WITH {_ens}, r AS (SELECT src_id, tgt_id, row_number() OVER (PARTITION BY src_id ORDER BY round(p_final, 5) DESC, tgt_id) AS r1, row_number() OVER (PARTITION BY tgt_id ORDER BY round(p_final, 5) DESC, src_id) AS r2 FROM fin WHERE p_final > 0.5) SELECT src_id, tgt_id FROM r WHERE r1 = 1 AND r2 = 1")(lambda s, d: en.mutual_best(w.checked(s, d)).select("src_id", "tgt_id"))
query("one_to_one_greedy")(lambda s, d: en.greedy(w.checked(s, d)).select("src_id", "tgt_id"))
query("prf_full", f"WITH {_ens}, {_HIT}, {oc.prf('hit')}")(lambda s, d: mt.prf(w.checked(s, d).where("y_final = 1"), tb.gold(tb.catalogue(s, d))))
query("prf_candidates", f"WITH {_ens}, {_HIT}, gc AS (SELECT gold.* FROM gold SEMI JOIN pairs USING (src_id, tgt_id)), {oc.prf('hit', 'gc')}")(lambda s, d: (lambda p: mt.prf(w.checked(s, d).where("y_final = 1"), tb.gold(p), w.candidates(p)))(w.profiles(s, d)))
query("prf_covered", f"WITH {_ens}, hit AS (SELECT * FROM fin WHERE p_final > 0.5 AND n_soft + n_hard > 0), gc AS (SELECT gold.* FROM gold SEMI JOIN (SELECT * FROM fin WHERE n_soft + n_hard > 0) c USING (src_id, tgt_id)), {oc.prf('hit', 'gc')}")(
    lambda s, d: (lambda f: mt.prf(f.where("y_final = 1 AND n_soft + n_hard > 0"), tb.gold(tb.catalogue(s, d)), f.where("n_soft + n_hard > 0")))(w.checked(s, d))
)


@query("ensemble_bagging")
def ensemble_bagging(s, d):
    """Five forests on hash samples of the weak labels, combined by the mean of their class probabilities."""
    from weavealign.operators.discriminative import bagged

    p, rows = w.modelled(s, d, "gnb")
    out = bagged(lb.filter_labels(rows).drop("p_dm"), rows.drop("p_dm"), 5)
    return mt.prf(en.ensemble(out, w.n_functions()).where("y_final = 1"), tb.gold(p))


query("ensemble_general_k", "SELECT o_orderkey, CASE WHEN 0.5 * a + 0.3 * b >= 0.5 * (1 - a) + 0.3 * (1 - b) THEN 0 ELSE 1 END AS y FROM (SELECT o_orderkey, (o_orderkey % 7) / 7.0::DOUBLE AS a, (o_custkey % 5) / 5.0::DOUBLE AS b FROM orders)")(
    lambda s, d: tb.table(s, d, "orders").select("o_orderkey", (F.col("o_orderkey") % 7 / 7.0).alias("a"), (F.col("o_custkey") % 5 / 5.0).alias("b")).select("o_orderkey", en.combine(F.array(F.array("a", 1 - F.col("a")), F.array("b", 1 - F.col("b"))), F.array(F.lit(0.5), F.lit(0.3))).alias("y"))
)

# baselines
query("om_lexical_logic", f"WITH {oc.PROFILES} SELECT DISTINCT x.elem_id AS src_id, y.elem_id AS tgt_id FROM prof x JOIN prof y ON x.onto = 0 AND y.onto = 1 AND x.parent = y.parent AND len(list_intersect(x.primary_texts, y.primary_texts)) > 0")(lambda s, d: bs.lexical_anchors(w.profiles(s, d)))
_sim = f"round(greatest(1 - {oc.edit('lower(x.name)', 'lower(y.name)')}, 0.98 * (1 - {oc.edit('lower(x.label)', 'lower(y.label)')}), 0.95 * {oc.jac('x.tokens', 'y.tokens')}, 0.9 * {oc.jac('x.synonyms', 'y.synonyms')}), 6)"
for _n, _where in (("om_multi_repair", " AND x.parent = y.parent"), ("om_multi_norepair", "")):
    query(_n, f"WITH {oc.CANDIDATES}, s AS (SELECT src_id, tgt_id, {_sim} AS score FROM pairs JOIN prof x ON x.onto = 0 AND x.elem_id = src_id JOIN prof y ON y.onto = 1 AND y.elem_id = tgt_id WHERE {_sim} >= 0.7{_where}) SELECT src_id, tgt_id, score FROM s QUALIFY score = max(score) OVER (PARTITION BY src_id) AND score = max(score) OVER (PARTITION BY tgt_id)")(
        lambda s, d, r=bool(_where): (lambda p: bs.weighted_lexical(w.candidates(p), p, repair=r))(w.profiles(s, d))
    )
query("om_unsupervised")(lambda s, d: (lambda p: bs.mean_similarity(w.candidates(p), p))(w.profiles(s, d)))
LEFT, RIGHT = ["lineitem", "orders", "nation", "labels", "conversations", "events"], ["part", "supplier", "customer", "region", "documents", "pages", "benchmark", "embeddings"]
query("sm_composite")(lambda s, d: bs.composite_columns(tb.schema_columns(s, d, LEFT), tb.schema_columns(s, d, RIGHT)))


@query("sm_distribution")
def sm_distribution(s, d):
    parts = [tb.table(s, d, t).select(F.lit(c).alias("col"), F.col(c).cast("double").alias("v")) for t, c in (("lineitem", "l_partkey"), ("part", "p_partkey"), ("lineitem", "l_suppkey"), ("supplier", "s_suppkey"), ("orders", "o_custkey"), ("customer", "c_custkey"), ("customer", "c_acctbal"), ("supplier", "s_acctbal"), ("orders", "o_totalprice"))]
    return bs.distribution_pairs(bs.quantile_profile(w._rows(parts), ["col"]), "col")


@query("sm_jaccard_leven")
def sm_jaccard_leven(s, d):
    parts = [tb.table(s, d, t).select(F.lit(c).alias("col"), F.col(c).alias("v")).distinct() for t, c in (("region", "r_name"), ("nation", "n_name"), ("part", "p_type"), ("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("documents", "lang"), ("documents", "source"), ("conversations", "role"))]
    return bs.value_overlap(w._rows(parts))


_split = f"WITH {oc.CANDIDATES}, y AS (SELECT src_id, tgt_id, CAST(g.src_id IS NOT NULL AS INT) AS y FROM pairs LEFT JOIN gold g USING (src_id, tgt_id)) SELECT src_id, tgt_id, y, CAST(ntile(4) OVER (PARTITION BY y ORDER BY {oc.h31('''src_id || '|' || tgt_id''')}, src_id, tgt_id) - 1 AS INT) AS part FROM y"


def _folds(s, d):
    p = w.profiles(s, d)
    y = w.candidates(p).select("src_id", "tgt_id").join(tb.gold(p).withColumn("y", F.lit(1)), ["src_id", "tgt_id"], "left").fillna(0, ["y"])
    return p, bs.folds(y, "y")


query("em_split", _split)(lambda s, d: _folds(s, d)[1])


@query("em_classic")
def em_classic(s, d):
    """Supervised: learners on half of the gold, the best on a quarter, reported on the last quarter."""
    from weavealign.operators.discriminative import Discriminative

    p, f = _folds(s, d)
    rows = ft.build_features(w.candidates(p), p).join(f, ["src_id", "tgt_id"]).cache()
    score = lambda m, part: mt.prf(m.predict(rows.where(F.col("part") == part)).where("p_dm > 0.5"), tb.gold(p), rows.where(F.col("part") == part))
    models = {k: Discriminative(k).fit(rows.where("part < 2"), "y") for k in ("lr", "rf")}
    best = max(models, key=lambda k: (score(models[k], 2).first()["f1"], k))
    return score(models[best], 3).withColumn("learner", F.lit(best))


# workloads
query("w_datasets", f"""WITH {oc.ELEMENTS} SELECT 'catalogue' AS testbed, count(DISTINCT onto) AS ontologies, count(*) AS elements FROM cat UNION ALL SELECT 'documents', count(DISTINCT CAST(regexp_extract(source, '(\\d+)', 1) AS INT) % 2), count(*) FROM documents
UNION ALL SELECT 'web', count(DISTINCT regexp_extract(regexp_extract(url, '://([^/?#]*)', 1), '([a-z]+)$', 1)), count(*) FROM pages""")(w.w_datasets)
for _n in ("w_blocking", "w_ensemble", "w_model_selection", "w_source_sweep", "w_weak_vs_gold", "w_noblocking", "w_baselines", "w_runtime", "w_kappa", "w_custom_lf", "w_blocking_testbeds", "w_encoders", "w_more_unlabelled"):
    query(_n)(getattr(w, _n))
query("w_containment", "SELECT item_id, doc_id FROM benchmark JOIN documents ON contains(documents.text, benchmark.text)")(w.w_containment)
for _bed in beds.NAMES:
    query(f"w_testbed_{_bed}")(lambda s, d, b=_bed: w.w_testbeds(s, d, (b,)).where("testbed <> 'macro mean'"))
for _bed in ("documents", "web"):
    query(f"gold_{_bed}")(lambda s, d, b=_bed: beds.testbed(s, d, b)[1])
SQL["gold_documents"] = r"""WITH t AS (SELECT CAST(regexp_extract(source, '(\d+)', 1) AS INT) % 2 AS onto, doc_id, list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '')) AS k FROM documents)
SELECT a.doc_id AS src_id, b.doc_id AS tgt_id FROM t a JOIN t b ON a.onto = 0 AND b.onto = 1 AND len(a.k) >= 5 AND len(b.k) >= 5 AND least(len(a.k), len(b.k)) * 100 >= 60 * greatest(len(a.k), len(b.k)) AND 100 * len(list_intersect(a.k, b.k)) >= 60 * (len(a.k) + len(b.k) - len(list_intersect(a.k, b.k)))"""

# operators around the methods
query("op_anti_lost_gold", f"WITH {oc.CANDIDATES} SELECT gold.* FROM gold ANTI JOIN pairs USING (src_id, tgt_id)")(lambda s, d: (lambda p: tb.gold(p).join(w.candidates(p), ["src_id", "tgt_id"], "left_anti"))(w.profiles(s, d)))
query("op_topk_candidates", f"WITH {oc.CANDIDATES} SELECT src_id, tgt_id, n_bands FROM pairs QUALIFY row_number() OVER (PARTITION BY src_id ORDER BY n_bands DESC, tgt_id) <= 3")(lambda s, d: w.candidates(w.profiles(s, d)).withColumn("r", F.row_number().over(Window.partitionBy("src_id").orderBy(F.desc("n_bands"), "tgt_id"))).where("r <= 3").drop("r"))
query("op_topk_tokens", f"WITH {oc.PROFILES} SELECT t AS token, count(*) AS n FROM (SELECT unnest(bag) AS t FROM bags) GROUP BY 1 ORDER BY n DESC, t LIMIT 10")(lambda s, d: w.profiles(s, d).select(F.explode("bag").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "token").limit(10))
query("op_cube", "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY CUBE (p_type, p_brand)")(lambda s, d: tb.table(s, d, "part").cube("p_type", "p_brand").agg(F.count(F.lit(1)).alias("n")))
query("op_rollup", "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)")(lambda s, d: tb.table(s, d, "part").rollup("p_type", "p_brand").agg(F.count(F.lit(1)).alias("n")))
query("op_pivot_votes", "SELECT lf, count(*) FILTER (vote = 1) AS n_match, count(*) FILTER (vote = 0) AS n_non, count(*) FILTER (vote = -1) AS n_abstain FROM (SELECT event_type AS lf, CASE WHEN value < 15 THEN 0 WHEN value > 70 THEN 1 ELSE -1 END AS vote FROM events) GROUP BY 1")(
    lambda s, d: st.with_votes(tb.table(s, d, "events")).groupBy("lf").pivot("vote", [1, 0, -1]).agg(F.count(F.lit(1))).select("lf", *[F.coalesce(F.col(f"`{k}`"), F.lit(0)).alias(n) for k, n in ((1, "n_match"), (0, "n_non"), (-1, "n_abstain"))])
)
query("op_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: tb.table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("op_intersect_aligns", f"WITH {oc.PROFILES}, n AS (SELECT x.elem_id AS src_id, y.elem_id AS tgt_id FROM prof x JOIN prof y ON x.onto = 0 AND y.onto = 1 AND lower(x.name) = lower(y.name)) SELECT * FROM n INTERSECT SELECT * FROM gold")(
    lambda s, d: (lambda p: p.where("onto = 0").select(F.col("elem_id").alias("src_id"), F.lower("name").alias("k")).join(p.where("onto = 1").select(F.col("elem_id").alias("tgt_id"), F.lower("name").alias("k")), "k").select("src_id", "tgt_id").intersect(tb.gold(p)))(w.profiles(s, d))
)

# streaming: the stream drained over the same file is the batch result
query("st_tumbling_votes", "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M:%S') AS start, event_type AS lf, count(*) AS n, count(*) FILTER (value < 15 OR value > 70) AS n_votes FROM events GROUP BY ALL")(lambda s, d: st.drain(st.tumbling(st.event_stream(s, d))))
query("st_sliding_votes", "SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, lf, sum(v)::BIGINT AS n_votes FROM (SELECT unnest([time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 1 DAY]) AS b, event_type AS lf, CAST(value < 15 OR value > 70 AS INT) AS v FROM events) GROUP BY ALL")(lambda s, d: st.drain(st.sliding(st.event_stream(s, d))))
query("st_session", "SELECT user_id AS curator, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g")(lambda s, d: st.drain_files(st.sessions(st.ended(st.event_stream(s, d)))))
query("st_dedup", "SELECT event_id FROM events")(lambda s, d: st.drain_files(st.deduplicated(st.event_stream(s, d)).select("event_id")))
QUERIES |= surface.QUERIES
SQL |= surface.SQL
