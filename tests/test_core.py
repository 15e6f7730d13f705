import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from weavealign import meet
from weavealign import queries as q
from weavealign import workloads as w
from weavealign.functions import text as tx
from weavealign.operators import blocking as bl
from weavealign.operators import encoders
from weavealign.operators import ensemble as en
from weavealign.operators import labeling as lb
from weavealign.operators import metrics as mt
from weavealign.operators import profile as pf
from weavealign.operators.labelmodel import LabelModel
from weavealign.plans import checks
from weavealign.sources import beds
from weavealign.sources import testbeds as tb

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["profile_elements", "profile_stems", "profile_synonyms", "block_candidates_fixed", "vote_matrix", "label_posterior", "lf_report", "mappings", "model_gnb", "prf_covered", "feat_checked", "profile_trusted", "gold_documents", "w_containment", "om_multi_repair", "st_tumbling_votes", "sm_tree", "q_imbalance", "op_asof_signup", "op_window_growth", "op_grouping_sets", "op_window_ranks", "op_range_edit_join", "udf_arrow_vote"])
def test_oracle(spark, name):
    got = q.QUERIES[name](spark, SF)
    cols = sorted(got.columns)
    norm = lambda rows: sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    c = duckdb.connect()
    for t in "nation part lineitem documents labels pages events benchmark".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    cur = c.execute(q.SQL[name])
    at = [[x[0] for x in cur.description].index(k) for k in cols]
    assert norm([tuple(r[k] for k in cols) for r in got.collect()]) == norm([tuple(r[i] for i in at) for r in cur.fetchall()])


def test_greedy_takes_all_there_is(spark):
    """A chain on which every round can take one pair only: more rounds than any fixed number of them."""
    rows = [(k // 2 + k % 2, k // 2, 1, 1 - k / 1000) for k in range(105)]
    got = {tuple(r) for r in en.greedy(spark.createDataFrame(rows, "src_id long, tgt_id long, y_final int, p_final double")).select("src_id", "tgt_id").collect()}
    assert got == {(k, k) for k in range(53)}
    assert en.greedy(spark.createDataFrame(rows, "src_id long, tgt_id long, y_final int, p_final double").where("y_final = 0")).count() == 0


@pytest.mark.parametrize("model", ["gnb", "rf", "nn"])
def test_rows_of_a_model_are_read_from_a_table(spark, model):
    """What a model learns from and predicts is read, not made again behind every step."""
    plans = []
    real = w.Discriminative.fit
    fit = lambda self, train, *y: plans.append(train) or real(self, train, *y)
    with pytest.MonkeyPatch.context() as m:
        m.setattr(w.Discriminative, "fit", fit)
        m.setattr(w, "gaussian_bayes", lambda train, rows, f: plans.append(train) or rows)
        p = spark.createDataFrame([(o, o * 100 + k, f"word{k} x{k % 3}", f"word{k} x{k % 3}", None, "y") for o in (0, 1) for k in range(8)], "onto int, elem_id long, name string, label string, comment string, parent string")
        p = pf.complete(p, tb.lexicon(spark))
        w.modelled(spark, "", model, p=p if model == "gnb" else encoders.attach(p, encoders.indexed(p)))
    assert plans[0]._jdf.queryExecution().optimizedPlan().toString().count("Relation [") == 1


def test_names(spark):
    row = spark.createDataFrame([("SmallRings_of-Gold2",)], "n string").select(tx.split_name(F.col("n")).alias("t")).select("t", tx.acronym(F.col("t")).alias("a"), tx.stems(F.col("t")).alias("s")).first()
    assert row["t"] == ["small", "rings", "of", "gold", "2"] and row["a"] == "srg2" and row["s"][1] == "ring"


def test_signature_ignores_order(spark):
    df = spark.createDataFrame([(["car", "automobile"],), (["automobile", "car"],)], "bag array<string>").select(tx.minhash(F.col("bag"), 8).alias("s"))
    assert len({tuple(r["s"]) for r in df.collect()}) == 1


def test_bands_and_curve():
    assert bl.choose_bands(0.5, 64)[0] * bl.choose_bands(0.5, 64)[1] <= 64
    assert bl.s_curve(0.9, 21, 3) > bl.s_curve(0.3, 21, 3)


def test_generator_recovers_planted_parameters():
    rng = np.random.default_rng(0)
    n, acc, prop = 60_000, np.array([0.9, 0.8, 0.7, 0.85]), np.array([0.8, 0.6, 0.7, 0.5])
    y = rng.random(n) < 0.3
    voted, right = rng.random((n, 4)) < prop, rng.random((n, 4)) < acc
    votes = np.where(voted, np.where(right, y[:, None], ~y[:, None]).astype(int), -1)
    rows, counts = np.unique(votes, axis=0, return_counts=True)
    m = LabelModel(list("abcd"), prior=0.3, iters=300, tol=1e-10).fit_votes(rows, counts.astype(float))
    assert np.abs(m.acc - acc).max() < 0.05 and np.abs(m.prop - prop).max() < 0.03
    assert all(b >= a - 1e-6 * abs(a) for a, b in zip(m.history, m.history[1:], strict=False))


def test_hard_soft_contract(spark):
    rows = spark.createDataFrame([(1, 0.1, 3, 1, 0.2), (2, None, 0, None, 0.8), (3, 0.55, 4, None, 0.5), (4, 0.5, 4, None, 0.5)], "id int, p_soft double, n_soft int, y_hard int, p_dm double")
    got = {r["id"]: r for r in en.ensemble(rows, 4).collect()}
    assert got[1]["y_final"] == 1 and got[1]["decided_by"] == "hard"
    assert got[2]["y_final"] == 1 and got[2]["decided_by"] == "model"
    assert got[3]["y_final"] == 1 and got[4]["y_final"] == 0
    ws, wd = (spark.range(1).select(c).first()[0] for c in en.weights(F.lit(2), 4))
    assert (ws, wd) == (0.4, 0.2)
    kept = lb.filter_labels(spark.createDataFrame([(0.55,), (0.9,), (0.1,), (None,)], "p_train double"))
    assert sorted(r["y_train"] for r in kept.collect()) == [0, 1]


def test_hard_tie(spark):
    v = spark.createDataFrame([(1, 0), (1, -1), (-1, -1)], "a int, b int")
    assert [r["y_hard"] for r in lb.hard_majority(v, ["a", "b"]).collect()] == [None, 1, None]
    assert lb.hard_majority(v, ["a", "b"], "match").first()["y_hard"] == 1


def test_prf(spark):
    g = spark.createDataFrame([(1, 1), (2, 2)], "src_id int, tgt_id int")
    r = mt.prf(spark.createDataFrame([(1, 1), (3, 3)], g.schema), g).first()
    assert (r["tp"], r["fp"], r["fn"], r["f1"]) == (1, 1, 1, 0.5)


def test_ntriples(spark):
    lines = ['<http://a/x> <http://b#label> "A \\"b\\""@en .', "<http://a/x> <http://b#subClassOf> <http://a/y> .", "# no triple"]
    e = tb.triples_to_elements(tb.parse_ntriples(spark.createDataFrame([(x,) for x in lines], "value string"))).first()
    assert e["label"] == 'A "b"' and e["parent"] == "http://a/y"


def test_blocking_plan_and_adaptive(spark):
    p = w.profiles(spark, SF)
    sigs = bl.signatures(p)
    checks.assert_no_cartesian(bl.lsh_pairs(sigs, w.B, w.R))
    pairs, trace = bl.adaptive(sigs)
    assert pairs.count() == trace[-1][5] and trace == sorted(trace)


def test_flagship(spark):
    assert w.flagship(spark, SF).count() > 0


def test_another_model_makes_other_mappings(spark):
    """Pairs without votes, and pairs where the generator is undecided, follow the model."""
    rows = spark.createDataFrame([(1, 1, None, 0, None, 0.9), (2, 2, 0.5, 1, None, 0.9), (3, 3, 0.9, 4, None, 0.4), (4, 4, None, 0, None, 0.2)], "src_id int, tgt_id int, p_soft double, n_soft int, y_hard int, p_dm double")
    found = lambda r: {m["src_id"] for m in en.to_mappings(en.ensemble(r, 4)).collect()}
    assert found(rows) == {1, 2, 3} and found(rows.withColumn("p_dm", 1 - F.col("p_dm"))) == {3, 4}


def test_every_function_casts_each_vote_it_can(spark):
    """Two small ontologies on which every labelling function acts."""
    kind = "onto int, elem_id long, name string, label string, comment string, parent string"
    rows = [(0, 1, "small ring", "small ring", None, "ring"), (0, 2, "red anvil", "red anvil", "a red one", "anvil"), (1, 11, "SmallRing", "small ring", None, "ring"), (1, 12, "SR", "small loop", "", "loop"), (1, 13, "zzz qqq www", "zzz qqq www", None, "x"), (1, 14, "small rings", "small rings", None, "y"), (1, 15, "Red Anvil", "red anvil", None, "anvil")]
    lexicon = spark.createDataFrame([("ring", "loop")], "term string, synonym string")
    sub = spark.createDataFrame([(0, 1, "k1"), (1, 11, "k1")], "onto int, elem_id long, child string")
    link = spark.createDataFrame([(0, 1, "E1"), (1, 11, "E1")], "onto int, elem_id long, entity string")
    known = spark.createDataFrame([(2, 13)], "src_id long, tgt_id long")
    p = pf.complete(spark.createDataFrame(rows, kind), lexicon, sub, link, known)
    pairs = p.where("onto = 0").select(F.col("elem_id").alias("src_id")).crossJoin(p.where("onto = 1").select(F.col("elem_id").alias("tgt_id")))
    v = {(r["src_id"], r["tgt_id"]): r for r in w.votes(p, pairs).collect()}
    cast = {c: {r[c] for r in v.values()} for c in lb.CORE.columns()}
    assert all(x - {-1} for x in cast.values()) and {0, 1} <= cast["lf_near_primary_edit"] and {0, 1} <= cast["lf_rare_shared_terms"] and {0, 1} <= cast["lf_near_sentence_vec"]
    assert v[1, 11]["lf_children_all_match"] == 1 and v[1, 12]["lf_children_all_match"] == -1 and v[2, 13]["lf_trusted_alignment"] == 1 and v[1, 13]["lf_trusted_alignment"] == -1
    assert v[1, 12]["lf_shared_synonym"] == 1 and v[1, 12]["lf_acronym_of"] == 1 and v[1, 14]["lf_same_stems"] == 1 and v[1, 14]["lf_same_parent"] == -1 and v[1, 11]["lf_same_kb_entity"] == 1


def test_word_vectors_bring_synonyms_together(spark):
    p = w.profiles(spark, SF)
    vec = {r["term"]: np.array(r["v"]) for r in encoders.indexed(p).collect()}
    assert all(abs(np.linalg.norm(x) - 1) < 1e-9 for x in vec.values())
    near = np.mean([vec[a] @ vec[b] for a, b in tb.LEXICON if a in vec and b in vec])
    far = np.mean([vec[a] @ vec[b] for a, _ in tb.LEXICON for _, b in tb.LEXICON if a in vec and b in vec and (a, b) not in tb.LEXICON])
    assert near > far
    row = encoders.attach(p, encoders.indexed(p)).first()
    assert len(row["b_name"]) == encoders.DIM and len(row["b_parent"]) == encoders.DIM


def test_jaccard_pairs_by_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = [(int(i % 2), int(i), [f"t{x}" for x in rng.choice(12, rng.integers(1, 9), replace=False)]) for i in range(60)]
    got = {tuple(r) for r in beds.jaccard_pairs(spark.createDataFrame(rows, "onto int, elem_id long, tokens array<string>"), 60).collect()}
    want = {(a, b) for o, a, x in rows for q, b, y in rows if o == 0 and q == 1 and 100 * len(set(x) & set(y)) >= 60 * len(set(x) | set(y))}
    assert got == want and got


def test_jaccard_pairs_move_only_sets_that_nearly_match(spark, monkeypatch):
    """Copies, near copies and ids that are null; sets that merely share a common token are not moved to be compared."""
    rng, tables = np.random.default_rng(3), {}
    sets = [(int(k % 2), k, sorted({f"w{v}" for v in rng.zipf(1.3, 60) % 4000})) for k in range(300)]
    sets += [(1 - o, 1000 + k, t) for o, k, t in sets[:20]] + [(1 - o, 2000 + k, [*t[:-3], f"x{k}"]) for o, k, t in sets[20:60]] + [(1, None, sets[0][2])]
    monkeypatch.setattr(beds, "kept", lambda df, name, *a, f=beds.kept: tables.setdefault(name, f(df, name, *a)))
    got = sorted(map(tuple, beds.jaccard_pairs(spark.createDataFrame(sets, "onto int, elem_id long, tokens array<string>"), 60).collect()), key=repr)
    near = lambda x, y: 100 * len(x & y) >= 60 * len(x | y)
    want = sorted(((a, b) for p, a, x in sets if p == 0 for q, b, y in sets if q == 1 and near(set(x), set(y))), key=repr)
    assert got == want and (0, None) in got
    assert tables["met"].count() < 2 * len(want)


def test_tasks_stay_apart(spark):
    p, gold = beds.testbed(spark, SF, "catalogue7")
    side = {r["elem_id"]: (r["task"], r["onto"]) for r in p.select("elem_id", "task", "onto").collect()}
    pairs = w.candidates(p).collect()
    assert len({t for t, _ in side.values()}) == 21 and all(side[r["src_id"]] == (side[r["tgt_id"]][0], 0) for r in pairs)
    assert all(side[r["src_id"]][0] == side[r["tgt_id"]][0] for r in gold.collect())


def test_containment_needs_the_whole_passage(spark, tmp_path):
    """Two passages with one opening of 60 characters."""
    head = "x" * 60
    spark.createDataFrame([(1, head + " one"), (2, head + " two")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([(10, f"a {head} one b"), (11, f"a {head} else")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert [tuple(r) for r in q.QUERIES["w_containment"](spark, str(tmp_path)).select("item_id", "doc_id").collect()] == [(1, 10)]


def test_w_ensemble_is_one_aggregate_over_tables(spark):
    """Each row is what the measures give on its own, and no step that made the pairs is left in the plan."""
    got = w.w_ensemble(spark, SF)
    assert got._jdf.queryExecution().optimizedPlan().toString().count("Join FullOuter") == 1
    p, rows = w.modelled(spark, SF, "gnb")
    covered, g = rows.where("n_soft + n_hard > 0"), tb.gold(p)
    want = []
    for mode in ("lg", "dm", "em", "em_nohard"):
        hit = en.ensemble(rows, w.n_functions(), mode).where("y_final = 1")
        want += [(*mt.prf(hit, g).first(), mode, "full"), (*mt.prf(hit.join(covered, ["src_id", "tgt_id"], "left_semi"), g, covered).first(), mode, "covered")]
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(want, key=repr) and got.columns[-2:] == ["mode", "universe"]


def test_label_runs_the_generator_until_it_settles(spark):
    p = w.profiles(spark, SF).cache()
    v = w.votes(p, w.candidates(p)).cache()
    ids = ["src_id", "tgt_id"]
    more = w.label(p, v, iters=500, tol=1e-12).select(*ids, F.col("p_soft").alias("settled"))
    far = lambda lab: lab.join(more, ids).agg(F.max(F.abs(F.col("p_soft") - F.col("settled")))).first()[0]
    assert far(w.label(p, v)) < 0.01
    assert far(w.label(p, v, **q.SETTLED)) < 0.01


@pytest.mark.parametrize("name", ["st_session", "st_dedup"])
def test_stream_results_stay_with_the_executors(spark, name):
    """The result lies in files, not in a memory table of the driver, and no session is left open at the end of the data."""
    got = q.QUERIES[name](spark, SF)
    assert "FileScan parquet" in got._jdf.queryExecution().executedPlan().toString()
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{SF}/events.parquet'")
    assert sorted(tuple(r) for r in got.collect()) == sorted(tuple(r) for r in c.execute(q.SQL[name]).fetchall())


@pytest.mark.parametrize("name", ["block_s_curve", "ensemble_weights"])
def test_figures_come_from_the_catalogue(spark, name):
    """The counts add up to the candidates."""
    got = q.QUERIES[name](spark, SF)
    assert got.agg(F.sum("n")).first()[0] == q.QUERIES["block_candidates_fixed"](spark, SF).count()
    test_oracle(spark, name)


def test_composite_columns_are_read(spark, tmp_path):
    """A column takes part if the table holds a value of it."""
    spark.createDataFrame([(1, None), (2, None)], "a_key long, a_none long").write.parquet(f"{tmp_path}/t.parquet")
    assert [tuple(r) for r in tb.schema_columns(spark, str(tmp_path), ["t"]).collect()] == [("t", "a_key", "bigint")]
    assert "FileScan parquet" in q.QUERIES["sm_composite"](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_feature_selection_trains_no_model_that_it_does_not_read(spark, monkeypatch):
    from weavealign import queries, workloads
    from weavealign.operators.features import FEATURES

    rows = spark.createDataFrame([(k, k, float(k % 2), *[float(k % 2 + j * (k % 3)) for j in range(17)]) for k in range(48)], "src_id long, tgt_id long, p_train double, " + ", ".join(f"{f} double" for f in FEATURES))
    monkeypatch.setattr(workloads, "profiles", lambda *a: None)
    monkeypatch.setattr(workloads, "labelled", lambda *a, **k: rows)
    monkeypatch.setattr(workloads, "predicted", lambda *a: 1 / 0)
    found = {r["feature"] for r in queries.feature_selection(spark, "").collect()}
    assert found and found <= set(FEATURES)


def test_overlap_pairs_are_made_once(spark, monkeypatch):
    """Each pair at its first shared token, with cells or without, and not gathered from its tokens."""
    import random

    draw = random.Random(1)
    bags = [(k % 2, k % 3 % 2, k, [f"t{min(draw.randrange(30), draw.randrange(30))}" for _ in range(draw.randrange(8))]) for k in range(120)]
    bags = [(t, o, k, sorted(set(b)) + [None] * (k % 5 == 0)) for t, o, k, b in bags]
    p = spark.createDataFrame(bags, "task int, onto int, elem_id long, bag array<string>")
    want = {(a, b, n) for s, o, a, x in bags for t, u, b, y in bags if (s, o, u) == (t, 0, 1) and (n := len(set(x) & set(y) - {None})) >= 3}
    for most in (22, 3):
        monkeypatch.setattr(bl, "MEETINGS", most)
        got = bl.overlap_pairs(p, 3)
        assert sorted(map(tuple, got.collect())) == sorted(want) and want
        assert "Aggregate" not in got._jdf.queryExecution().optimizedPlan().toString()
    pairs, gold = spark.createDataFrame([(1, 2), (3, 4)], "src_id long, tgt_id long"), spark.createDataFrame([(1, 2), (1, 2), (5, 6)], "src_id long, tgt_id long")
    assert tuple(mt.blocking_report(pairs, gold, 2, 5).first()) == (10, 2, 0.8, 0.666667)


def test_jaccard_pairs_are_not_gathered_from_their_tokens(spark, monkeypatch):
    """Prefixes meet in cells of several blocks, sizes far apart among them, and what passes is moved without an aggregate of pairs."""
    rng, plans = np.random.default_rng(4), {}
    sets = [(int(k % 2), k, sorted({f"w{v}" for v in rng.zipf(1.2, int(rng.choice([1, 2, 9, 40, 250]))) % 900})) for k in range(240)]
    sets += [(1 - o, 1000 + k, t[: len(t) - len(t) // 3]) for o, k, t in sets[:80]]
    monkeypatch.setattr(meet, "TOKENS", 300)
    monkeypatch.setattr(beds, "kept", lambda df, name, *a, f=beds.kept: plans.update({name: df._jdf.queryExecution().optimizedPlan().toString()}) or f(df, name, *a))
    got = sorted(map(tuple, beds.jaccard_pairs(spark.createDataFrame(sets, "onto int, elem_id long, tokens array<string>"), 60).collect()))
    want = sorted((a, b) for p, a, x in sets if p == 0 for q, b, y in sets if q == 1 and x and 100 * len(set(x) & set(y)) >= 60 * len(set(x) | set(y)))
    assert got == want and len(want) > 100
    assert "Aggregate" not in plans["met"]


def test_weak_vs_gold_learns_from_every_part_in_every_fold(spark, monkeypatch):
    """15 parts, 10 folds of one class balance, both kinds of labels, on features of all encoders; and a part may have one class."""
    import inspect

    from weavealign.operators.discriminative import Discriminative
    from weavealign.operators.features import FEATURES

    cols = "src_id long, tgt_id long, p_train double, " + ", ".join(f"{f} double" for f in FEATURES)
    rows = spark.createDataFrame([(k, k if k % 8 == 0 else k + 1, 0.9 if k % 8 == 0 else 0.1, *[float(k % 8 == 0)] * 17) for k in range(640)], cols)
    encoders, fits, tests = [], [], []

    class Forest:
        def __init__(self, model, features):
            assert (model, features) == ("rf", FEATURES)

        def fit(self, train, y):
            fits.append((y, {(r["src_id"], r["c"]) for r in train.select("src_id", F.col(y).alias("c")).collect()}))
            return self

        def predict(self, test):
            tests.append({r["src_id"] for r in test.collect()})
            return test.withColumn("p_dm", F.col("f01"))

    monkeypatch.setattr(w, "Discriminative", Forest)
    monkeypatch.setattr(w, "AT_ONCE", 1)
    monkeypatch.setattr(w, "labelled", lambda *a, **k: rows)
    monkeypatch.setattr(w, "profiles", lambda s, d, encoder=None: encoders.append(encoder))
    monkeypatch.setattr(w.tb, "gold", lambda p: rows.where("src_id = tgt_id").select("src_id", "tgt_id"))
    given = {k: x.default for k, x in inspect.signature(w.w_weak_vs_gold).parameters.items()}
    assert given["shares"] == tuple(k / 20 for k in range(1, 16)) and given["folds"] == 10
    shares = given["shares"][::7]
    got = w.w_weak_vs_gold(spark, "", shares, 2).collect()
    assert encoders == ["indexed"] and len(fits) == 12 and {(r["labels"], r["share"], r["fold"]) for r in got} == {(x, s, k) for x in ("weak", "gold") for s in shares for k in (0, 1, None)}
    for n, (y, part) in enumerate(fits):
        share = shares[n // 2 % 3]
        assert y == ("y_train", "y_gold")[n % 2] and abs(sum(c for _, c in part) - 80 * share) <= 1 and abs(len(part) - 640 * share) <= 2
        assert not {k for k, _ in part} & tests[n]
        assert share < 0.75 or len(part) + len(tests[n]) == 640
    assert all((r["tp"], r["fp"], r["fn"]) in ((20, 0, 0), (None, None, None)) and r["f1"] == 1 and r["f1_se"] in (None, 0) for r in got) and len(got) == 18
    model = Discriminative("rf").fit(rows.where("src_id % 8 = 1").withColumn("y_train", F.lit(0)))
    assert model.predict(rows).where("p_dm > 0.5").count() == 0


def test_blocking_report_moves_only_pairs_that_may_be_gold(spark, monkeypatch):
    """All pairs are counted where they are made; gold given twice counts twice, and an empty blocker keeps none."""
    tables = {}
    monkeypatch.setattr(mt, "kept", lambda df, name, f=mt.kept: tables.setdefault(name, f(df, name)))
    pairs = spark.range(40_000).select((F.col("id") % 200).alias("src_id"), F.floor(F.col("id") / 200).alias("tgt_id"))
    gold = spark.createDataFrame([(k, 2 * k) for k in range(150)] + [(3, 6)], "src_id long, tgt_id long")
    assert tuple(mt.blocking_report(pairs, gold, 300, 300).first()) == (90_000, 40_000, round(1 - 4 / 9, 6), round(101 / 151, 6))
    assert tables["near"].count() < 400
    tables.clear()
    assert tuple(mt.blocking_report(pairs.where("src_id < 0"), gold, 300, 300).first()) == (90_000, 0, 1.0, 0.0)
