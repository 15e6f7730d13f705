import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from weavealign.llm import crf, forest, hmm, mixture, multiindex, near, packing, substrings, toxicity, trust

SF = "/root/testdata/sf0.001"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ODD = "doc_id long, text string, lang string, source string, n_chars long, n_words long, comp string, rest int, size string"
LONG = " ".join(f"w{i}" for i in range(60))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, ties, repeated rows and columns whose names clash with inner ones."""
    very = " ".join(f"x{i % 9973}" for i in range(400_000))
    rows = [(1, LONG), (2, LONG), (2, LONG), (3, f"a b {LONG.upper()} tail"), (4, None), (5, ""), (6, " \n\t "), (None, LONG), (7, very), (8, "one two"), (9, "one two"), (10, f"head x {LONG} y")]
    return spark.createDataFrame([(i, t, None, None if i in (3, None) else "s", 0, 1, "c", 2, "z") for i, t in rows], ODD)


def docs_of(spark):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}


def removed(docs, width=50):
    first, words = {}, {i: WORDS.findall(t or "") for i, t in docs.items()}
    for i in sorted(words):
        for p in range(len(words[i]) - width + 1):
            first.setdefault(tuple(words[i][p : p + width]), i)
    out = {}
    for i, x in words.items():
        gone = set()
        for p in range(len(x) - width + 1):
            if first[tuple(x[p : p + width])] < i:
                gone.update(range(p, p + width))
        out[i] = (len(x), len(gone), hashlib.sha256(" ".join(y for k, y in enumerate(x) if k not in gone).encode()).hexdigest())
    return out


def test_op3_brute_force(spark):
    want = removed(docs_of(spark))
    assert {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substrings.op3(spark, SF).collect()} == want


def test_op3_odd(spark, odd):
    got = defaultdict(list)
    for r in substrings.dedup_substrings(odd).collect():
        got[r["doc_id"]].append((r["n_words"], r["n_removed"]))
    assert got[1] == [(60, 0)] and got[2] == [(60, 60)] * 2 and got[4] == got[5] == got[6] == [(0, 0)] and got[None] == [(60, 0)]
    assert got[10] == [(62, 60)] and got[3] == [(63, 0)] and got[7][0][0] == 400_000
    assert substrings.stage(spark, odd, SF).columns == odd.columns
    assert substrings.dedup_substrings(odd.limit(0)).count() == 0
    assert substrings.repeat_lengths(odd).first()["length"] == 50


def shingles(text):
    w = WORDS.findall((text or "").translate(LOWER))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_op7_brute_force(spark):
    sets = {i: shingles(t) for i, t in docs_of(spark).items()}
    ids, comp = sorted(sets), {i: i for i in sets}

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            common = len(sets[a] & sets[b])
            if common and 100 * common >= 75 * (len(sets[a]) + len(sets[b]) - common):
                x, y = sorted((root(a), root(b)))
                comp[y] = x
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near.op7(spark, SF).collect()} == {i: (len(sets[i]), root(i)) for i in ids}


def test_op7_odd(spark, odd):
    got = defaultdict(set)
    rows = near.near_duplicates(odd).collect()
    for r in rows:
        got[r["doc_id"]].add((r["n_shingles"], r["component_id"]))
    assert len(rows) == odd.count() and got[2] == {(56, 1)} and got[3] == {(59, 1)} and got[4] == {(0, 4)} and got[9] == {(1, 8)} and got[None] == {(56, None)}
    assert near.stage(spark, odd, SF).columns == odd.columns and near.near_duplicates(odd.limit(0)).count() == 0


def test_op7_edited_copies(spark):
    """Copies of one text with own edits: linked with the text, hardly with each other."""
    rng = np.random.default_rng(1)
    base, rows = [f"t{i}" for i in range(150)], []
    for d in range(300):
        w = list(base)
        for p in rng.choice(150, rng.integers(0, 7), replace=False):
            w[p] = f"e{d}_{p}"
        rows.append((d, " ".join(w)))
    sets = {i: shingles(t) for i, t in rows}
    comp = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                if comp[a] != comp[b] and 100 * (c := len(sets[a] & sets[b])) >= 75 * (len(sets[a]) + len(sets[b]) - c):
                    lo, hi = sorted((comp[a], comp[b]))
                    comp = {k: lo if v == hi else v for k, v in comp.items()}
                    changed = True
    got = near.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == comp


def test_op7_parity_bits_shut_out_pairs_on_rare_shingles(spark):
    """Of two sets of 100, a link leaves room for 28 differences: bits that differ in 64 places exclude it where they meet."""
    kinds = "s long, rep long, n int, l int, at int, comp long, head long, strict boolean, room long, end long, cold int, dead int, q0 long, q1 long, q2 long, q3 long"
    row = lambda rep, q: (5, rep, 100, 1, 0, rep, 1, False, 0, near.FAR, 15, 0, q, 0, 0, 0)
    pairs = lambda q: [tuple(r) for r in near._open_pairs(spark.createDataFrame([row(1, 0), row(2, q)], kinds), 75).collect()]
    assert pairs((1 << 28) - 1) == [(1, 2)] and pairs(-1) == []


def test_op7_parity_bits_tell_large_sets_apart(spark):
    """Two texts of about 400 shingles that share two thirds of all are no pair; 256 bits could not tell. Larger sets than bits can tell apart have none."""
    import pyarrow as pa
    from types import SimpleNamespace

    words = [f"w{i}" for i in range(404)]
    other = [f"x{i}" if i % 26 == 5 else w for i, w in enumerate(words)]  # 16 words, 80 shingles
    near_copy = [f"y{i}" if i % 52 == 5 else w for i, w in enumerate(words)]  # 8 words, 40 shingles
    long = [f"z{i}" for i in range(2 * near.BITS + 5)]
    texts = [" ".join(w) for w in (words, other, near_copy, long)]
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3, 4]), pa.array([1, 2, 3, 4]), pa.array(texts)], ["doc_id", "th", "text"])
    none = SimpleNamespace(value=(np.zeros(near.COUNTERS, np.uint8), np.zeros(near.COUNTERS, np.float32)))
    made = [r for b in near._profile(5, 75, none)(iter([batch])) for r in b.to_pylist()]
    assert [r["n"] for r in made[:3]] == [400] * 3 and {made[3][q] for q in near.QUADS} == {None}
    sets = [shingles(t) for t in texts]
    assert 3 * len(sets[0] & sets[1]) >= 2 * len(sets[0] | sets[1]) and 4 * len(sets[0] & sets[1]) < 3 * len(sets[0] | sets[1])
    assert 4 * len(sets[0] & sets[2]) >= 3 * len(sets[0] | sets[2])
    kinds = "s long, rep long, n int, l int, at int, comp long, head long, strict boolean, room long, end long, cold int, dead int, " + ", ".join(f"{q} long" for q in near.QUADS)
    row = lambda r: (5, r["doc_id"], r["n"], 1, 0, r["doc_id"], 1, False, 0, near.FAR, 60, 0, *[r[q] for q in near.QUADS])
    pairs = lambda i: [tuple(r) for r in near._open_pairs(spark.createDataFrame([row(made[0]), row(made[i])], kinds), 75).collect()]
    assert pairs(1) == [] and pairs(2) == [(1, 3)]


def test_worker_functions_give_memory_back(monkeypatch):
    """A Python worker lives on after its partition and must not hold what it no longer uses."""
    import pyarrow as pa

    from weavealign.llm import common

    calls = []
    monkeypatch.setattr(common, "release", lambda: calls.append(1))
    texts = pa.RecordBatch.from_arrays([pa.array([1]), pa.array(["some words of a text"])], ["doc_id", "text"])
    assert sum(b.num_rows for b in near._count(5)(iter([texts.select([1])]))) == 1
    assert sum(b.num_rows for b in packing._tokenise("byte_bpe_50k.json", 2048, 512)(iter([texts]))) == 1
    assert len(calls) == 2


def test_op1_rules_and_links(spark):
    page = lambda i, u, links=(): (i, u, "".join(f'<a href="{x}">x</a>' for x in links))
    rows = [
        page(1, "http://Good.com/a", ["https://fine.org/x"]), page(2, "http://bad.net/es/1?q#z"), page(3, "https://spam.org/p", ["http://bad.net/es/1"]), page(4, "http://fine.org/y"),
        page(5, "http://a.example.com/en/9"), page(6, "http://www.example.com/en/9"), page(7, None), page(8, "no scheme"), page(9, "http://quiet.org"), (10, "http://spam.org/q", None),
    ]
    got = {r["page_id"]: r for r in trust.judge_urls(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert (got[1]["host"], got[1]["rule"], got[1]["verdict"]) == ("good.com", "com/", "allow")
    assert (got[2]["path"], got[2]["rule"], got[2]["verdict"]) == ("/es/1", "net/es/", "block")
    assert got[3]["verdict"] == got[10]["verdict"] == "block" and got[4]["verdict"] == got[9]["verdict"] == "allow"
    assert (got[5]["rule"], got[5]["verdict"], got[6]["rule"], got[6]["verdict"]) == ("example.com/en/", "block", "www.example.com/en/", "allow")
    assert (got[7]["host"], got[8]["path"], got[7]["rule"], got[9]["path"]) == ("", "", None, "")


def test_op2_targets(spark, odd):
    rows = mixture.op2(spark, SF).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["source_size"], r["target"]].append(r)
    assert all(0 <= r["taken"] <= 2 * r["size"] for r in rows)
    assert all(abs(sum(r["taken"] for r in v) - t) <= 1 for (_, t), v in by.items())
    assert abs(sum(t for _, t in by) - 1.5 * sum(s for s, _ in by)) < 1e-3
    assert sorted(map(tuple, rows), key=repr) == sorted(map(tuple, mixture.op2(spark, SF).collect()), key=repr)
    small = odd.where("doc_id IS NULL OR doc_id < 7")
    assert mixture.stage(spark, small, SF).columns == odd.columns and mixture.mix(odd.limit(0)).count() == 0


def test_op4_counts(spark, odd):
    def brute(text):
        w, seen, dup = WORDS.findall(text or ""), set(), 0
        for x in (text or "").split("\n"):
            if WORDS.search(x):
                dup += x in seen
                seen.add(x)
        g = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        c, cov = Counter(g), set()
        for i, x in enumerate(g):
            if c[x] > 1:
                cov.update((i, i + 1, i + 2))
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(cov)

    docs = docs_of(spark)
    for r in forest.op4(spark, SF).collect():
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == brute(docs[r["doc_id"]])
        assert not (r["base_failed"] and r["kept"])
    assert forest.statistics(odd).count() == odd.count()


def test_op5_round_trip(spark, odd):
    from weavealign import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    docs = docs_of(spark)
    ids = {i: np.array([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4") for i, x in docs.items()}
    got, ends = packing.op5(spark, SF).collect(), defaultdict(int)
    for r in got:
        assert zlib.crc32(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"] and r["doc_tokens"] == len(ids[r["doc_id"]])
        ends[r["doc_id"]] += r["length"]
    assert dict(ends) == {i: len(x) for i, x in ids.items()}
    seqs = defaultdict(list)
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 2048
    assert sum(ends.values()) / (2048 * len(seqs)) > 0.95
    assert packing.pack(odd.where("doc_id < 7")).where("doc_tokens = 1").count() == 2


def test_op6_base_and_exact_forward(spark):
    m = hmm.Hmm(np.full(6, 1 / 6), states=3)
    x, total = np.array([1, 4, 2], "<u2"), 0.0
    for s in np.ndindex(3, 3, 3):
        p = m.start[s[0]] * m.emit[x[0], s[0]]
        for k in (1, 2):
            p *= m.move[s[k - 1], s[k]] * m.emit[x[k], s[k]]
        total += p
    assert abs(hmm.log10_likelihood(m, x, np.array([3]))[0] - np.log10(total)) < 1e-9
    docs, c = docs_of(spark), Counter()
    toks = {i: [*WORDS.findall((t or "").translate(LOWER)), None] for i, t in docs.items()}
    for i, x in toks.items():
        if zlib.crc32(str(i).encode()) % 7 != 2:
            c.update(x)
    n, v = sum(c.values()), len(c)
    for r in hmm.op6(spark, SF).collect():
        want = sum(np.log10((c[w] + 1) / (n + v + 1)) for w in toks[r["doc_id"]])
        assert abs(r["base_score"] - want) < 1e-6 * abs(want) and r["n_known"] == sum(c[w] > 0 for w in toks[r["doc_id"]]) and r["train_tokens"] == n and r["score"] < 0


def test_op6_expectations_by_enumeration(spark):
    """Expected starts, moves and emissions of chains of several lengths, all paths added up; and over partitions as in one."""
    rng = np.random.default_rng(4)
    m = hmm.Hmm(np.full(5, 0.2), states=2)
    m.start, m.move = np.array([0.3, 0.7]), np.array([[0.8, 0.2], [0.4, 0.6]])
    seqs = [rng.integers(0, 5, n).astype("<u2") for n in (4, 1, 3, 4)]
    begin, moves, emits, ll = np.zeros(2), np.zeros((2, 2)), np.zeros((5, 2)), 0.0
    for x in seqs:
        paths = {s: m.start[s[0]] * m.emit[x[0], s[0]] * np.prod([m.move[s[k - 1], s[k]] * m.emit[x[k], s[k]] for k in range(1, len(x))]) for s in np.ndindex(*[2] * len(x))}
        z = sum(paths.values())
        ll += np.log(z)
        for s, p in paths.items():
            begin[s[0]] += p / z
            for k in range(len(x)):
                emits[x[k], s[k]] += p / z
                if k:
                    moves[s[k - 1], s[k]] += p / z
    b, mv, seen, by, own = hmm.expect(m, np.concatenate(seqs), np.array([len(x) for x in seqs]))
    full = np.zeros((5, 2))
    full[seen] = by
    assert np.allclose(b, begin, atol=1e-5) and np.allclose(mv, moves, atol=1e-5) and np.allclose(full, emits, atol=1e-5) and abs(own - ll) < 1e-4
    big = hmm.Hmm(np.full(hmm.SYMBOLS, 1 / hmm.SYMBOLS), states=2)
    rows = spark.createDataFrame([(rng.integers(0, 900, int(n)).astype("<u2").tobytes(), True) for n in rng.integers(1, 300, 40)], "symbols binary, train boolean")
    shared = spark.sparkContext.broadcast(big)
    got = [{r["key"]: np.frombuffer(r["counts"], "<f8") for r in rows.repartition(k).mapInArrow(hmm._expectations(shared), "key int, counts binary").repartition(2, "key").mapInArrow(hmm._add, "key int, counts binary").collect()} for k in (1, 5)]
    assert got[0].keys() == got[1].keys() and all(np.allclose(got[0][k], got[1][k], rtol=1e-3, atol=1e-3) for k in got[0])
    _, steps = hmm.train(rows, np.full(hmm.SYMBOLS, 1 / hmm.SYMBOLS), states=2)
    assert all(y >= x - 1e-4 * abs(x) for x, y in zip(steps, steps[1:], strict=False))


def test_op6_odd(spark, odd):
    got = defaultdict(list)
    for r in hmm.score_texts(odd).collect():
        got[r["doc_id"]].append((r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]))
        assert r["score"] < 0 and r["base_score"] < 0
    assert got[4] == got[5] and got[4][0][1] == 1 and len(got[2]) == 2 and got[None][0][0] is False and got[7][0][1] == 400_001
    assert hmm.score_texts(odd.limit(0)).count() == 0
    alone = hmm.score_texts(odd.where("doc_id IS NULL")).first()
    assert alone["train_tokens"] == 0 and alone["n_known"] == 0 and alone["n_tokens"] == 61


def test_op8_recall_and_odd(spark):
    e = spark.read.parquet(f"{SF}/embeddings.parquet").toPandas()
    x, ids = np.stack(e["embedding"]).astype(float), e["vec_id"].to_numpy()
    got = multiindex.op8(spark, SF).toPandas()
    hit = 0
    for i, g in got.groupby("query_id"):
        d = np.sqrt(((x - x[ids == i][0]) ** 2).sum(1))
        d[ids == i] = np.inf
        assert np.allclose(g.sort_values("rank")["score"], d[[np.flatnonzero(ids == k)[0] for k in g.sort_values("rank")["vec_id"]]])
        hit += len(set(ids[np.lexsort((ids, d))[:10]]) & set(g["vec_id"]))
    assert hit / len(got) >= 0.9
    nan = float("nan")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [None, 1.0]), (None, [1.0, 1.0]), (7, [0.5, 0.5])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    out = multiindex.search(v, v.where("vec_id = 0"), share=1.0).orderBy("rank").collect()
    assert [r["vec_id"] for r in out] == [1, 2, 7] and multiindex.search(v.limit(0), v.limit(0)).count() == 0


def test_op8_lengths_crowds_and_parts(spark):
    """Vectors of several lengths, a repeated id, a crowd of equal vectors and many small parts: as brute force, with all cells walked."""
    rng = np.random.default_rng(8)
    rows = [(i, [float(np.float32(a)) for a in rng.normal(size=4)]) for i in range(300)] + [(i, [1.0, 2.0, 3.0, 4.0]) for i in range(300, 420)]
    rows += [(i, [float(i), 1.0]) for i in range(420, 432)] + [(7, [0.5, 0.5, 0.5, 0.5]), (440, [3.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit("x"))
    got = defaultdict(list)
    for r in multiindex.search(v, v.where("vec_id % 10 = 0"), share=1.0, centroids=4, part=32).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["score"], r["vec_id"]))
    want = {}
    for q, x in rows:
        if q % 10 == 0:
            same = sorted((float(np.sqrt(((np.array(y) - np.array(x)) ** 2).sum())), i) for i, y in rows if i != q and len(y) == len(x))[:10]
            if same:
                want[q] = same
    assert got.keys() == want.keys()
    for q in want:
        assert [i for _, i in got[q]] == [i for _, i in want[q]] and np.allclose([a for a, _ in got[q]], [a for a, _ in want[q]])


def test_op8_deals_every_cell():
    first, parts = multiindex.deal(np.array([3, 0, 40, 2, 9, 70, 1]), 10)
    assert list(parts) == [1, 1, 4, 1, 1, 7, 1] and all(first[c] + parts[c] <= first[c + 1] or parts[c] == 1 for c in range(6))


@pytest.mark.parametrize(("op", "column", "mod", "out", "least"), [(crf.op9, "quality", 3, 1, 0.95), (toxicity.op10, "toxic", 4, 2, 0.85)])
def test_held_out_accuracy(spark, op, column, mod, out, least):
    sf = "/root/testdata/sf0.01"
    y = {r["doc_id"]: r[column] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = op(spark, sf).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % mod == out) and 0 <= r["score"] <= 1 for r in rows)
    held = [r["predicted"] == y[r["doc_id"]] for r in rows if r["held_out"] and r["doc_id"] in y]
    assert np.mean(held) >= least


def test_classifiers_odd(spark, odd):
    no = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert crf.score_quality(odd, crf.fit_quality(odd, no)).count() == odd.count()
    assert toxicity.score_toxicity(odd, toxicity.fit_toxicity(odd, no)).where(F.col("score") == 0.5).count() == odd.count()


def test_crf_marginals_by_enumeration():
    rng = np.random.default_rng(2)
    node, edge = rng.normal(size=5), rng.normal(size=(2, 2))
    p, _, _ = crf.marginals(node, edge, np.array([0, 3]), np.array([3, 2]))
    for lo, n in ((0, 3), (3, 2)):
        z, good = 0.0, np.zeros(n)
        for y in np.ndindex(*[2] * n):
            w = np.exp(sum((2 * y[k] - 1) * node[lo + k] / 2 for k in range(n)) + sum(edge[y[k], y[k + 1]] for k in range(n - 1)))
            z += w
            good += w * np.array(y)
        assert np.allclose(p[lo : lo + n], good / z)


def test_op6_learns_from_late_words(spark):
    """Two topics that differ only after the first 300 words of each text."""
    import random

    rng, rows = random.Random(1), []
    for i in range(60):
        topic = "ab"[i % 2]
        rows.append((i, " ".join(["f"] * 300 + [f"{topic}{rng.randrange(40)}" for _ in range(300)])))
    got = hmm.score_texts(spark.createDataFrame(rows, "doc_id long, text string")).where("held_out").agg({"score": "sum", "base_score": "sum", "n_tokens": "sum"}).first()
    gain = (got["sum(score)"] - got["sum(base_score)"]) / got["sum(n_tokens)"]
    assert gain > 0.42
