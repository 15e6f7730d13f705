"""The methods against brute force, and odd inputs."""

import hashlib
import math
import random
import re
import zlib
from bisect import bisect_right
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from weavealign.llm import common, crf, forest, mixture, near, packing, substrings, toxicity, trust

SF = "/root/testdata/sf0.001"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, ties, repeated rows, and columns whose names clash with inner ones."""
    line = " ".join(f"w{i}" for i in range(60))
    rows = [(1, line), (2, line), (2, line), (4, None), (5, ""), (6, " \n\t "), (None, line), (7, " ".join(f"x{i % 997}" for i in range(60_000)) + "\n" + "y" * 9000), (8, "one two")]
    kind = "doc_id long, text string, lang string, source string, n_chars long, score double, rest int, row int, size string, th string, tie int, pass int"
    return spark.createDataFrame([(i, t, None, None if i == 1 else "s", 0, 0.5, 2, 3, "z", "h", 1, 2) for i, t in rows], kind)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, (i + 1) % 2) for i in range(9)] + [(None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")


# URL filter
def judged(pages):
    """Rules, seeds and masses, host by host."""
    link = re.compile(r"""\b(?:href|src)\s*=\s*["']?((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)""", re.I)
    split = lambda u: re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", u or "")
    parts = {i: (m[1].translate(LOWER), m[2]) if (m := split(u)) else ("", "") for i, u, _ in pages}
    ruled, edges = {}, set()
    for i, _, html in pages:
        host, path = parts[i]
        fits = [r for r in trust.RULES if (host == r[0] or host.endswith("." + r[0])) and path.startswith(r[1])]
        ruled[i] = max(fits, key=lambda r: len(r[0] + r[1])) if fits else None
        for x in link.findall(html or ""):
            to = re.search(r"//([^/?#]*)", x)[1].lower()
            if host and to and to != host:
                edges.add((host, to))
    by = defaultdict(list)
    for i, (host, _) in parts.items():
        by[host].append(ruled[i][2] if ruled[i] else None)
    good = {h for h, v in by.items() if h and 2 * v.count("allow") > len(v)}
    bad = {h for h, v in by.items() if h and 2 * v.count("block") > len(v)}
    mass = []
    for seeds, way in ((good, edges), (bad, {(b, a) for a, b in edges})):
        start = {h: trust.MASS // len(seeds) for h in seeds}
        degree, now = Counter(a for a, _ in way), dict(start)
        for _ in range(trust.ROUNDS if edges and good | bad else 0):
            new = defaultdict(int)
            for a, b in way:
                new[b] += now.get(a, 0) // degree[a] * trust.DAMPING // 100
            for h, x in start.items():
                new[h] += x * (100 - trust.DAMPING) // 100
            now = new
        mass.append(now)
    t, d = mass
    blocked = {h for h in d if d[h] > trust.FLOOR and d[h] > trust.MARGIN * t.get(h, 0)}
    return {i: (*parts[i], "".join(ruled[i][:2]) if ruled[i] else None, ruled[i][2] if ruled[i] else "block" if parts[i][0] in blocked else "allow") for i, _, _ in pages}


def linked_pages(n=1500, hosts=260, seed=3):
    rng = random.Random(seed)
    ends = ["com", "net", "org", "example.com", "www.example.com", "info"]
    name = [f"h{k}.{rng.choice(ends)}" for k in range(hosts)]
    out = []
    for i in range(n):
        k = min(int(rng.expovariate(0.02)), hosts - 1)
        # hosts link to neighbours: what is blocked infects its surroundings
        links = [f"{rng.choice(['http:', 'https:', ''])}//{name[(k + rng.randrange(-9, 10)) % hosts]}/p" for _ in range(rng.randrange(4))] + ["/local", "about:blank"]
        path = rng.choice(["/", "/es/a", "/fr/b", "/en/c", "/es/", "/x?y", ""])
        out.append((i, f"http://{name[k].upper() if rng.random() < 0.1 else name[k]}{path}", "".join(f"<a href='{x}'>" for x in links)))
    return out + [(n, None, None), (n + 1, "no scheme", "<a href=//h1.com>"), (n + 2, "http://x.net", "<a href=http://h1.com/a" + "z" * 60_000 + ">")]


def test_op1_linked_hosts(spark, tmp_path):
    rows = linked_pages()
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    pages.write.parquet(f"{tmp_path}/pages.parquet")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in trust.op1(spark, str(tmp_path)).collect()}
    want = judged(rows)
    assert got == want
    by_mass = {v[3] for v in want.values() if v[2] is None}
    assert by_mass == {"allow", "block"}
    c = duckdb.connect()
    c.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    assert {r[0]: tuple(r[1:]) for r in c.execute(f"SELECT page_id, host, path, rule, verdict FROM ({trust.SQL})").fetchall()} == want


def test_op1_odd(spark):
    kind = "page_id long, url string, html string, host string, rule string, trust int"
    rows = [(1, "http://a.org/x", "<a href=//b.org>", "c", "r", 1)] * 2 + [(None, None, None, None, None, None)]
    got = trust.judge_urls(spark.createDataFrame(rows, kind)).collect()
    assert sorted((r["page_id"] or 0, r["verdict"]) for r in got) == [(0, "allow"), (1, "allow"), (1, "allow")]
    assert trust.judge_urls(spark.createDataFrame([], kind)).count() == 0


# mixture
def brute_mix(docs, weights=(3, 1, 2)):
    """docs: (id, source, size) -> (targets by source, id -> [(pass, first word, words, first slot)])."""
    size = Counter()
    for _, s, n in docs:
        size[s] += n
    order = sorted(size, key=lambda s: (s is None, s or ""))
    w = {s: weights[k % 3] for k, s in enumerate(order)}
    capped, total = {}, 1.5 * sum(size.values())
    while True:
        left = [s for s in order if s not in capped]
        level = (total - sum(capped.values())) / max(1, sum(w[s] for s in left))
        over = {s: 2.0 * size[s] for s in left if w[s] * level > 2 * size[s]}
        if not over:
            break
        capped |= over
    target = {s: capped.get(s, w[s] * level) for s in order}
    take = {s: math.floor(target[s] + 0.5) for s in order}
    block = {s: max(1, min(sum(take.values()) // mixture.SLOTS, take[s] // mixture.FINE)) for s in order}
    points = {s: (take[s] + block[s] // 2) // block[s] for s in order}
    keys = sorted((s for s in order if points[s]), key=lambda s: "n" if s is None else "s" + s)
    ends, n = [], 0
    for s in keys:
        n += points[s]
        ends.append(n)
    slots = defaultdict(list)
    for i in range(n):
        slots[keys[bisect_right(ends, ((i + 1) * mixture.GOLDEN % 2**32) * n >> 32)]].append(i)
    out = defaultdict(list)
    for s in order:
        at, end = 0, min(2 * size[s], len(slots[s]) * block[s])
        for i, _, k in sorted((d for d in docs if d[1] == s), key=lambda d: hashlib.md5(str(d[0]).encode()).hexdigest()):
            for p in (0, 1):
                lo = at + p * size[s]
                hi = min(lo + k, end)
                if lo < hi:
                    out[i].append((p, 0, hi - lo, slots[s][lo // block[s]]))
            at += k
    return target, out


def test_op2_follows_the_schedule(spark, tmp_path):
    docs = [(r["doc_id"], r["source"], len(WORDS.findall(r["text"] or ""))) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    target, pieces = brute_mix(docs)
    rows = {r["doc_id"]: r for r in mixture.op2(spark, SF).collect()}
    for i, s, n in docs:
        r = rows[i]
        assert r["size"] == n and abs(r["target"] - target[s]) < 1e-6 * max(1, target[s])
        assert r["taken"] == sum(p[2] for p in pieces[i]) and r["slot"] == min((p[3] for p in pieces[i]), default=None)
    # a schedule of other points takes other words
    few = {r["doc_id"]: r["words"] for r in mixture.mix(spark.read.parquet(f"{SF}/documents.parquet"), slots=64).groupBy("doc_id").agg(F.sum("words").alias("words")).collect()}
    assert few != {i: rows[i]["taken"] for i in few}


def test_op2_small_and_hot_sources_come_near_their_targets(spark):
    rows = [(i, "hot", "a " * 900) for i in range(400)] + [(1000 + i, f"s{i}", "b " * (i + 1)) for i in range(30)] + [(2000, None, "c"), (2001, "none", None)]
    got = mixture.mix(spark.createDataFrame(rows, "doc_id long, source string, text string")).groupBy("source_size", "target").agg(F.sum("words").alias("words")).collect()
    assert len(got) >= 30
    for r in got:
        assert abs(r["words"] - r["target"]) <= 4 + 0.005 * r["target"]


def test_op2_odd(spark, odd):
    out = mixture.mix(odd).collect()
    assert {r["doc_id"] for r in out} == {1, 2, 4, 5, 6, 7, 8, None} and all(0 <= r["words"] <= r["size"] for r in out)
    assert mixture.stage(spark, odd.limit(0), SF).count() == 0 and mixture.stage(spark, odd, SF).columns == odd.columns


# quality rules
def path_length(tree, x):
    feature, cut, left, path = tree
    at = 0
    while feature[at] >= 0:
        at = left[at] + int(x[feature[at]] >= cut[at])
    return path[at]


def test_op4_scores_threshold_and_verdicts(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    stats = forest.statistics(docs).where("n_words > 0").withColumn("h", F.xxhash64("doc_id", *forest.COUNTS)).toPandas().sort_values(["h", *forest.COUNTS], kind="stable", ignore_index=True)
    x = forest.features({c: stats[c].to_numpy() for c in forest.COUNTS})
    f = forest.Forest(x)
    sizes = [len(t[0]) for t in f.trees]
    assert len(f.trees) == forest.TREES and max(sizes) > 10
    mean = np.array([np.mean([path_length(t, row) for t in f.trees]) for row in x])
    want = dict(zip(stats["doc_id"], 2 ** (-mean / float(forest.average_path(f.psi))), strict=True))
    rows = forest.op4(spark, SF).collect()
    assert all(abs(r["anomaly"] - want[r["doc_id"]]) < 1e-9 for r in rows if r["n_words"])
    good = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").where("quality = 1").collect()}
    known = sorted(r["anomaly"] for r in rows if r["n_words"] >= 50 and r["doc_id"] in good)
    cut = rows[0]["threshold"]
    assert sum(a <= cut for a in known) >= (1 - forest.LOSS) * len(known)
    lower = cut - 1 / forest.BINS
    assert cut == forest.LEAST or sum(math.floor(a * forest.BINS) / forest.BINS < lower for a in known) < (1 - forest.LOSS) * len(known)
    for r in rows:
        failed = r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"]
        assert r["base_failed"] == failed and r["kept"] == (not failed and r["anomaly"] <= cut)


def test_op4_a_planted_anomaly_goes(spark):
    rng = random.Random(2)
    prose = [" ".join("".join(rng.choices("abcdefghij", k=rng.randrange(3, 9))) for _ in range(120)) for _ in range(300)]
    junk = " ".join("#|$%&*" * 3 + str(k) for k in range(120))
    docs = spark.createDataFrame([*enumerate(prose), (999, junk)], "doc_id long, text string")
    known = spark.createDataFrame([(i, 1) for i in range(200)], "doc_id long, quality int")
    rows = {r["doc_id"]: r for r in forest.judge_quality(docs, known).collect()}
    assert not rows[999]["kept"] and not rows[999]["base_failed"] and sum(rows[i]["kept"] for i in range(300)) >= 295


def test_op4_odd(spark, odd, labels):
    got = forest.judge_quality(odd, labels).collect()
    assert len(got) == odd.count() and all(r["base_failed"] for r in got if r["doc_id"] in (4, 5, 6, 8))
    assert forest.judge_quality(odd.limit(0), labels).count() == 0
    assert {r["threshold"] for r in forest.judge_quality(odd, labels.limit(0)).collect()} == {1.0}


def test_drawn_takes_the_smallest_hashes(spark):
    rows = spark.range(20_000).select(F.xxhash64("id").alias("h"), "id")
    got = [r["id"] for r in common.drawn(rows, "h", 100).collect()]
    assert got == [r["id"] for r in rows.orderBy("h").limit(100).collect()] and common.drawn(rows, "h", 30_000).count() == 20_000


# packing
def test_op5_odd(spark, odd):
    got = packing.pack(odd).collect()
    seqs, whole = defaultdict(list), Counter()
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
        whole[r["doc_id"]] += r["length"]
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= packing.CAPACITY
    tokens = {r["doc_id"]: r["doc_tokens"] for r in got}
    assert whole[4] == whole[5] == 1 and whole[2] == 2 * tokens[2] and whole[None] == tokens[None] and tokens[7] > 30_000
    assert packing.pack(odd.limit(0)).count() == 0


def test_op5_raises_the_window_count():
    sizes = np.array([1025] * 5)
    slot = packing.windows_of(sizes, 2048)
    assert len(set(slot)) == 5


# classifiers
def test_op9_gradient_by_differences():
    rng = np.random.default_rng(5)
    size = np.array([3, 1, 4, 2])
    start, z = np.cumsum(size) - size, rng.normal(size=(10, 6))
    label, theta = np.array([1.0, 0.0, 0.0, 1.0]), rng.normal(size=10)
    _, g = crf.objective(theta, z, start, size, label)
    for k in range(len(theta)):
        step = np.zeros(len(theta))
        step[k] = 1e-6
        slope = (crf.objective(theta + step, z, start, size, label)[0] - crf.objective(theta - step, z, start, size, label)[0]) / 2e-6
        assert abs(slope - g[k]) < 1e-6


def test_op9_scores_by_enumeration(spark):
    docs, known = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    model = crf.fit_quality(docs, known)
    checked = 0
    rows = {r["doc_id"]: r["score"] for r in crf.op9(spark, SF).collect()}
    for r in docs.select("doc_id", "text").collect():
        data = np.frombuffer((r["text"] or "").encode(), np.uint8)
        off = np.array([0, len(data)])
        w = next(crf.iter_words(data, off), None)
        x, weight, row = crf.line_features(w, off)
        if not 1 <= len(row) <= 10:
            continue
        node, e, z, good = np.clip(model.node(x), -30, 30), model.edge, 0.0, np.zeros(len(row))
        for y in np.ndindex(*[2] * len(row)):
            p = math.exp(sum((2 * y[k] - 1) * node[k] / 2 for k in range(len(y))) + sum(e[y[k - 1], y[k]] for k in range(1, len(y))))
            z += p
            good += p * np.array(y)
        share = min(max(float((good / z * weight).sum() / weight.sum()), 1e-6), 1 - 1e-6)
        want = 1 / (1 + math.exp(-(model.platt[0] * math.log(share / (1 - share)) + model.platt[1])))
        assert abs(rows[r["doc_id"]] - want) < 1e-6
        checked += 1
    assert checked > 20


def test_classifiers_learn_from_odd_rows(spark, odd, labels):
    model = crf.fit_quality(odd, labels)
    got = crf.score_quality(odd, model).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    assert crf.score_quality(odd.limit(0), model).count() == 0 and crf.fit_quality(odd.limit(0), labels).platt[1] == 0
    tox = toxicity.fit_toxicity(odd, labels)
    got = toxicity.score_toxicity(odd, tox).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    assert toxicity.score_toxicity(odd.limit(0), tox).count() == 0


def test_classifiers_take_one_text_of_a_repeated_id(spark):
    rows = [(0, "aa bb"), (0, "cc dd"), (3, "ee ff")]
    known = spark.createDataFrame([(0, 1), (3, 0)], "doc_id long, toxic int")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [sorted((r["doc_id"], r["text"], r["y"]) for r in crf.training_rows(d, known, "toxic", 4, 9, 10).collect()) for d in (docs, docs.orderBy(F.desc("text")).repartition(3))]
    assert got[0] == got[1] and len(got[0]) == 2


def plain_ftrl(examples, labels, epochs, alpha, beta, l1, l2):
    """The published per-coordinate update, a coordinate at a time; the bias has no penalty."""
    z, n = defaultdict(float), defaultdict(float)

    def weight(i):
        a, b = (0, 0) if i == "bias" else (l1, l2)
        return 0.0 if abs(z[i]) <= a else -(z[i] - math.copysign(a, z[i])) / ((beta + math.sqrt(n[i])) / alpha + b)

    order = np.random.default_rng(5)
    for _ in range(epochs):
        for k in order.permutation(len(examples)):
            at = [*examples[k], "bias"]
            w = {i: weight(i) for i in at}
            g = 1 / (1 + math.exp(-sum(w.values()))) - labels[k]
            for i in at:
                s = (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / alpha
                z[i] += g - s * w[i]
                n[i] += g * g
    return {i: weight(i) for i in list(z)}


def test_op10_ftrl_against_the_plain_update():
    rng = np.random.default_rng(1)
    y = (rng.random(80) < 0.3).astype(float)
    xs = [np.unique(np.concatenate([rng.integers(0, 40, 6), [50 if v else 51]])) for v in y]
    got = toxicity.ftrl(xs, y, epochs=3, l1=0.5, places=64)
    want = plain_ftrl(xs, y, 3, toxicity.ALPHA, toxicity.BETA, 0.5, toxicity.L2)
    assert abs(got[-1] - want.pop("bias")) < 1e-9 and all(abs(got[i] - w) < 1e-9 for i, w in want.items())
    assert got[50] > 0 > got[51] and (got[:-1] == 0).sum() > 20


def test_op10_scores_against_a_plain_scorer(spark):
    docs, known = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{SF}/labels.parquet")
    model = toxicity.fit_toxicity(docs, known)
    full, mask = 2**64, 2**64 - 1
    weight = dict(zip(model.place.tolist(), model.weight.tolist(), strict=True))

    def mixed(h):
        h ^= h >> 33
        h = h * 0xFF51AFD7ED558CCD & mask
        h ^= h >> 33
        h = h * 0xC4CEB9FE1A85EC53 & mask
        return h ^ h >> 33

    def word(t, base=0x9E3779B97F4A7C15 | 1):
        return mixed((sum((c + 1) * pow(base, k, full) for k, c in enumerate(t)) + len(t)) % full)

    places = [b for b in range(128) if not chr(b).isalnum()]
    rows = {r["doc_id"]: r["score"] for r in toxicity.op10(spark, SF).collect()}
    for r in docs.limit(40).collect():
        raw = bytes(32 if b in places else b + 32 if 65 <= b <= 90 else b for b in (r["text"] or "").encode())
        h = [word(t) for t in raw.split()]
        at = {x >> 44 for x in h} | {mixed((a * 0xA24BAED4963EE407 + b) & mask) >> 44 for a, b in zip(h, h[1:])} | {mixed((a * 0x9FB21C651E98DF25 + b) & mask) >> 44 for a, b in zip(h, h[2:])}
        want = 1 / (1 + math.exp(-(model.bias + sum(weight.get(p, 0.0) for p in at))))
        assert abs(rows[r["doc_id"]] - want) < 1e-6


def test_op10_finds_the_held_out_toxic(spark):
    sf = "/root/testdata/sf0.1"
    y = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    held = [(r["predicted"], y[r["doc_id"]]) for r in toxicity.op10(spark, sf).collect() if r["held_out"] and r["doc_id"] in y]
    hit = sum(p and t for p, t in held)
    assert sum(t for _, t in held) > 50
    assert hit / sum(t for _, t in held) >= 0.7 and hit / sum(p for p, _ in held) >= 0.9


# the whole pipeline
def components(sets):
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            c = len(sets[a] & sets[b])
            if c and 100 * c >= 75 * (len(sets[a]) + len(sets[b]) - c):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: find(i) for i in ids}


def test_pipeline_against_brute_force(spark):
    from weavealign import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = {r["doc_id"]: (r["text"], r["source"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    good = {r["doc_id"] for r in crf.op9(spark, SF).collect() if r["score"] >= 0.5}
    docs = {i: v for i, v in docs.items() if i in good}
    # near duplicates
    words = {i: WORDS.findall((t or "").translate(LOWER)) for i, (t, _) in docs.items()}
    comp = components({i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set() for i, w in words.items()})
    docs = {i: v for i, v in docs.items() if comp[i] == i}
    # repeated passages
    words, first, kept = {i: WORDS.findall(t or "") for i, (t, _) in docs.items()}, {}, {}
    for i in sorted(words):
        for p in range(len(words[i]) - 49):
            first.setdefault(tuple(words[i][p : p + 50]), i)
    for i, w in words.items():
        gone = {k for p in range(len(w) - 49) if first[tuple(w[p : p + 50])] < i for k in range(p, p + 50)}
        if not gone or len(gone) < len(w):
            kept[i] = (docs[i][0] if not gone else " ".join(x for k, x in enumerate(w) if k not in gone), docs[i][1])
    # mixture
    size = {i: len(WORDS.findall(t or "")) for i, (t, _) in kept.items()}
    _, pieces = brute_mix([(i, s, size[i]) for i, (_, s) in kept.items()])
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    want = Counter()
    for i, got in pieces.items():
        for _, lo, n, _ in got:
            text = kept[i][0] if n == size[i] else " ".join(WORDS.findall(kept[i][0])[lo : lo + n])
            ids = np.array([*t.encode(text, add_special_tokens=False).ids, 1], "<u4")
            full = len(ids) // 2048 * 2048
            for a, b in [(a, a + 2048) for a in range(0, full, 2048)] + [(a, min(a + 512, len(ids))) for a in range(full, len(ids), 512)]:
                want[i, a, b - a, zlib.crc32(ids[a:b].tobytes()), len(ids)] += 1
    rows = corpus_pipeline.run(spark, SF).collect()
    assert Counter((r["doc_id"], r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in rows) == want
    fill = Counter()
    for r in rows:
        fill[r["sequence_id"]] += r["length"]
    assert max(fill.values()) <= 2048


@pytest.mark.parametrize("stage", [crf.stage, near.stage, substrings.stage, mixture.stage])
def test_stages_on_odd_rows(spark, odd, stage):
    out = stage(spark, odd, SF)
    assert out.columns == odd.columns and out.count() <= 2 * odd.count()
    assert stage(spark, odd.limit(0), SF).count() == 0


def test_pipeline_on_odd_rows(spark, odd, tmp_path):
    odd.write.parquet(f"{tmp_path}/documents.parquet")
    odd.limit(0).write.parquet(f"{tmp_path}/empty/documents.parquet")
    for at in (tmp_path, tmp_path / "empty"):
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0
    assert corpus_pipeline.run(spark, f"{tmp_path}/empty").count() == 0
