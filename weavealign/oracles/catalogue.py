"""DuckDB CTEs that rebuild the catalogue testbed, its profiles, candidates, votes and generator."""

from __future__ import annotations

from weavealign.functions.text import FUNCTION_WORDS, PRIME
from weavealign.sources.testbeds import LEXICON

K, B, R = 64, 21, 3


def h31(x: str) -> str:
    return f"CAST(('0x' || substr(md5({x}), 1, 7)) AS BIGINT)"


def split(x: str) -> str:
    spaced = rf"regexp_replace(regexp_replace({x}, '([a-z])([A-Z])', '\1 \2', 'g'), '([A-Za-z])([0-9])', '\1 \2', 'g')"
    return rf"list_filter(regexp_split_to_array(lower({spaced}), '[^\p{{L}}\p{{N}}]+'), lambda t: t <> '')"


def stem(t: str) -> str:
    one = rf"regexp_replace({t}, '(ss|i)es$', '\1')"
    two = f"CASE WHEN regexp_matches({one}, '[^s]s$') THEN substr({one}, 1, length({one}) - 1) ELSE {one} END"
    return rf"regexp_replace({two}, '([a-z]{{3}})(ing|ed)$', '\1')"


def stems(x: str) -> str:
    return f"list_transform({x}, lambda t: {stem('t')})"


def case(pairs: list[tuple[str, str]], x: str) -> str:
    return f"CASE {x} " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in pairs) + " END"


def jac(a: str, b: str) -> str:
    return f"(len(list_intersect({a}, {b})) / greatest(1, len(list_distinct(list_concat({a}, {b}))))::DOUBLE)"


def edit(a: str, b: str) -> str:
    return f"(levenshtein({a}, {b}) / greatest(1, length({a}), length({b}))::DOUBLE)"


def vector(x: str, dim: int = 32) -> str:
    grams = f"CASE WHEN length({x}) >= 3 THEN list_transform(range(1, length({x}) - 1), lambda i: {h31(f'substr({x}, i, 3)')} % {dim}) ELSE [] END"
    return f"list_transform(range(0, {dim}), lambda d: CAST(len(list_filter({grams}, lambda g: g = d)) AS DOUBLE))"


def cosd(a: str, b: str) -> str:
    n = f"(sqrt(list_dot_product({a}, {a})) * sqrt(list_dot_product({b}, {b})))"
    return f"(CASE WHEN {n} > 0 THEN abs(1 - list_dot_product({a}, {b}) / {n}) ELSE 1.0 END)"


_rule = h31("base")
_full = "list_filter(label_tokens, lambda t: t NOT IN (" + ", ".join(f"'{w}'" for w in FUNCTION_WORDS) + "))"
_canon = f"list_transform(label_tokens, lambda t: coalesce({case([(b, a) for a, b in LEXICON], 't')}, t))"
_second = f"list_transform(canon, lambda t: coalesce({case(LEXICON, 't')}, t))"
_key = h31("gold_key")
ELEMENTS = rf"""
e0 AS (SELECT CAST(regexp_extract(p_brand, '(\d+)', 1) AS INT) % 2 AS onto, lower(p_type) || ' ' || p_name AS base, count(*) AS n_parts FROM part GROUP BY ALL),
e1 AS (SELECT *, {_rule} % 7 AS rule, split_part(base, ' ', 1) AS k, split_part(base, ' ', 2) AS a, split_part(base, ' ', 3) AS n FROM e0),
e2 AS (SELECT *, CASE WHEN onto = 0 THEN base WHEN rule = 1 THEN upper(k[1]) || k[2:] || upper(a[1]) || a[2:] || upper(n[1]) || n[2:] WHEN rule = 2 THEN base || 's'
    WHEN rule = 3 THEN k || ' ' || a || ' ' || {case(LEXICON, 'n')} WHEN rule = 4 THEN upper(k[1] || a[1] || n[1]) WHEN rule = 5 THEN substr(base, 1, length(base) - 1)
    WHEN rule = 6 THEN 'C' || lpad(CAST({_rule} % 10000 AS VARCHAR), 5, '0') ELSE base END AS name FROM e1),
cat AS (SELECT onto, {h31("onto || '|' || base")} AS elem_id, name, CASE WHEN onto = 1 AND rule IN (4, 6) THEN base ELSE name END AS label,
    CASE WHEN {h31("onto || '|' || base")} % 3 > 0 THEN 'a ' || a || ' ' || CASE WHEN onto = 1 THEN {case(LEXICON, 'n')} ELSE n END || ' of kind ' || k END AS comment,
    n AS parent, base AS gold_key, n_parts FROM e2),
gold AS (SELECT s.elem_id AS src_id, t.elem_id AS tgt_id FROM cat s JOIN cat t USING (gold_key) WHERE s.onto = 0 AND t.onto = 1)"""
PROFILES = (
    ELEMENTS
    + f""",
p1 AS (SELECT *, {_key} AS hk, {split('name')} AS tokens, {split('label')} AS label_tokens, list_distinct([lower(label), lower(name)]) AS primary_texts FROM cat),
p2 AS (SELECT *, {stems('tokens')} AS stems, CASE WHEN len({_full}) > 1 THEN array_to_string(list_transform({_full}, lambda t: t[1]), '') END AS acronym,
    {stem('label_tokens[-1]')} AS root_noun, {_canon} AS canon,
    CASE WHEN hk % 13 = 0 THEN list_sort(list_concat(list_transform(range(0, hk % 3 + 1), lambda i: 'part ' || substr(md5(gold_key || '|' || i), 1, 6)), CASE WHEN onto = 1 AND hk % 5 = 0 THEN ['other part'] ELSE [] END)) ELSE [] END AS children,
    CASE WHEN hk % 8 = 3 THEN 'E' || CASE WHEN onto = 1 AND hk % 5 = 0 THEN (hk + 8) % 3989 ELSE hk % 3989 END END AS entity FROM p1),
prof AS (SELECT *, list_distinct([array_to_string(canon, ' '), array_to_string({_second}, ' ')]) AS synonyms, list_distinct(list_concat(canon, {_second})) AS synonym_words,
    count(*) OVER (PARTITION BY onto, parent) - 1 AS n_siblings, {vector('lower(label)')} AS vec, {vector('lower(name)')} AS name_vec FROM p2),
al AS (SELECT s.elem_id AS src_id, t.elem_id AS tgt_id FROM cat s JOIN cat t USING (gold_key) WHERE s.onto = 0 AND t.onto = 1 AND {h31('gold_key')} % 10 = 1 AND {h31('gold_key')} % 40 <> 1
    UNION ALL SELECT s.elem_id, f.tgt_id FROM cat s JOIN (SELECT parent, min(elem_id) AS tgt_id FROM cat WHERE onto = 1 GROUP BY parent) f USING (parent) WHERE s.onto = 0 AND {h31('s.gold_key')} % 40 = 1),
tf AS (SELECT onto, term, count(*) AS f FROM (SELECT onto, unnest(tokens) AS term FROM prof) GROUP BY ALL),
bags AS (SELECT onto, elem_id, list_sort(list_distinct(list_filter(list_concat(tokens, label_tokens, synonym_words, [parent]), lambda t: t NOT IN ({", ".join(f"'{w}'" for w in FUNCTION_WORDS)})))) AS bag FROM prof)"""
)


def signature(source: str) -> str:
    """sigs from a relation (onto, elem_id, bag)."""
    x = f"list_transform(bag, lambda t: {h31('t')})"
    return f"""sx AS (SELECT onto, elem_id, {x} AS x FROM {source} WHERE len(bag) > 0),
sigs AS (SELECT onto, elem_id, list_transform(range(0, {K}), lambda i: list_min(list_transform(x, lambda t: (t * ((i + 1) * 48271 % {PRIME}) + (i + 1) * 69621) % {PRIME}))) AS sig FROM sx)"""


def banded(b: int = B, r: int = R) -> str:
    return f"""banded AS (SELECT onto, elem_id, band, {h31(f"array_to_string(sig[band * {r} + 1 : band * {r} + {r}], ',')")} AS bucket FROM sigs, range(0, {b}) x(band)),
pairs AS (SELECT s.elem_id AS src_id, t.elem_id AS tgt_id, count(*) AS n_bands FROM banded s JOIN banded t USING (band, bucket) WHERE s.onto = 0 AND t.onto = 1 GROUP BY ALL)"""


CANDIDATES = PROFILES + ", " + signature("bags") + ", " + banded()


def one(c: str) -> str:
    return f"CASE WHEN {c} THEN 1 ELSE -1 END"


def near(d: str, lo: float, hi: float) -> str:
    return f"CASE WHEN {d} <= {lo} THEN 1 WHEN {d} >= {hi} THEN 0 ELSE -1 END"


def over(a: str, b: str) -> str:
    return f"len(list_intersect({a}, {b})) > 0"


_edits = f"list_min(flatten(list_transform(x.primary_texts, lambda a: list_transform(y.primary_texts, lambda b: {edit('a', 'b')}))))"
VOTES_SQL = {
    "same_name": one("lower(x.name) = lower(y.name)"),
    "same_tokens": one("x.tokens = y.tokens"),
    "same_stems": one("x.stems = y.stems"),
    "acronym_of": one("x.acronym = lower(y.name) OR y.acronym = lower(x.name)"),
    "rare_shared_terms": near("-coalesce(sc.score, 0)", -0.06, -0.03),
    "shared_primary_text": one(over("x.primary_texts", "y.primary_texts")),
    "near_primary_edit": near(_edits, 0.12, 0.6),
    "shared_synonym": one(over("x.synonyms", "y.synonyms")),
    "same_head_noun": one("x.root_noun = y.root_noun"),
    "same_parent": one("x.parent = y.parent"),
    "near_sentence_vec": near(cosd("x.vec", "y.vec"), 0.1, 0.6),
    "same_kb_entity": one("x.entity = y.entity"),
    "children_all_match": one("len(x.children) > 0 AND x.children = y.children"),
    "trusted_alignment": one("al.src_id IS NOT NULL"),
}
HARD = ["lf_children_all_match", "lf_trusted_alignment"]
SOFT = [f"lf_{k}" for k in VOTES_SQL if f"lf_{k}" not in HARD]
SCORES = """, sh AS (SELECT src_id, tgt_id, unnest(list_intersect(x.tokens, y.tokens)) AS term FROM pairs JOIN prof x ON x.onto = 0 AND x.elem_id = src_id JOIN prof y ON y.onto = 1 AND y.elem_id = tgt_id),
sc AS (SELECT src_id, tgt_id, sum(1.0::DOUBLE / a.f + 1.0::DOUBLE / b.f) AS score FROM sh JOIN tf a ON a.onto = 0 AND a.term = sh.term JOIN tf b ON b.onto = 1 AND b.term = sh.term GROUP BY ALL)"""
VOTES = (
    CANDIDATES
    + SCORES
    + ", votes AS (SELECT src_id, tgt_id, "
    + ", ".join(f"{v} AS lf_{k}" for k, v in VOTES_SQL.items())
    + " FROM pairs JOIN prof x ON x.onto = 0 AND x.elem_id = src_id JOIN prof y ON y.onto = 1 AND y.elem_id = tgt_id LEFT JOIN sc USING (src_id, tgt_id) LEFT JOIN al USING (src_id, tgt_id))"
)


def em(rounds: int) -> str:
    """Unrolled expectation-maximisation over patterns in long form, then every pair's posterior."""
    soft = ", ".join(SOFT)
    long = " UNION ALL ".join(f"SELECT pid, n, '{c}' AS lf, {c} AS vote FROM pats" for c in SOFT)
    theta = f"t0 AS (SELECT DISTINCT lf, 0.5 AS p0, 0.5 AS p1, 0.7 AS a0, 0.7 AS a1 FROM long)"
    clip = lambda c: f"least(1 - 1e-6, greatest(1e-6, {c}))"
    out = f"""
, pats AS MATERIALIZED (SELECT {soft}, count(*) AS n, row_number() OVER () AS pid FROM votes GROUP BY {soft}),
long AS MATERIALIZED ({long}),
prior AS (SELECT least(0.5, greatest(1e-4, least((SELECT count(*) FROM cat WHERE onto = 0), (SELECT count(*) FROM cat WHERE onto = 1)) / greatest(1, count(*))::DOUBLE)) AS pi FROM pairs),
{theta}"""
    term = f"""CASE vote WHEN 1 THEN ln({clip('p1')} * {clip('a1')}) - ln({clip('p0')} * (1 - {clip('a0')}))
        WHEN 0 THEN ln({clip('p1')} * (1 - {clip('a1')})) - ln({clip('p0')} * {clip('a0')}) ELSE ln(1 - {clip('p1')}) - ln(1 - {clip('p0')}) END"""
    for k in range(rounds + 1):
        out += f""",
q{k} AS MATERIALIZED (SELECT pid, 1 / (1 + exp(-(ln(any_value(pi) / (1 - any_value(pi))) + sum({term})))) AS q FROM long JOIN t{k} USING (lf), prior GROUP BY pid)"""
        if k < rounds:
            w = {0: "(1 - q) * n", 1: "q * n"}
            cols = ", ".join(f"(sum(CASE WHEN vote >= 0 THEN {w[y]} ELSE 0 END) + 0.1) / (sum({w[y]}) + 0.2) AS p{y}, (sum(CASE WHEN vote = {y} THEN {w[y]} ELSE 0 END) + 0.1) / (sum(CASE WHEN vote >= 0 THEN {w[y]} ELSE 0 END) + 0.2) AS a{y}" for y in (0, 1))
            out += f", t{k + 1} AS MATERIALIZED (SELECT lf, {cols} FROM long JOIN q{k} USING (pid) GROUP BY lf)"
    ones, zeros = " + ".join(f"CAST({c} = 1 AS INT)" for c in HARD), " + ".join(f"CAST({c} = 0 AS INT)" for c in HARD)
    n_soft = " + ".join(f"CAST(v.{c} >= 0 AS INT)" for c in SOFT)
    return out + f""",
soft AS (SELECT v.*, {n_soft} AS n_soft, CASE WHEN {n_soft} > 0 THEN q END AS p_soft, {ones} + {zeros} AS n_hard,
    CASE WHEN {ones} > {zeros} THEN 1 WHEN {zeros} > {ones} THEN 0 END AS y_hard FROM votes v JOIN pats p ON {' AND '.join(f'v.{c} = p.{c}' for c in SOFT)} JOIN q{rounds} USING (pid)),
labels AS (SELECT *, coalesce(CAST(y_hard AS DOUBLE), p_soft) AS p_train FROM soft)"""


#: Rounds after which the generator has settled on the catalogue; the SQL unrolls them.
SETTLED = 30


def labels(rounds: int = SETTLED) -> str:
    return VOTES + em(rounds).replace("CAST(lf_", "CAST(v.lf_")


LABELS = labels()


def prf(pred: str, gold: str = "gold") -> str:
    return f"""counts AS (SELECT count(*) FILTER (p.src_id IS NOT NULL AND g.src_id IS NOT NULL) AS tp, count(*) FILTER (g.src_id IS NULL) AS fp, count(*) FILTER (p.src_id IS NULL) AS fn
    FROM (SELECT DISTINCT src_id, tgt_id FROM {pred}) p FULL JOIN (SELECT DISTINCT src_id, tgt_id FROM {gold}) g ON p.src_id = g.src_id AND p.tgt_id = g.tgt_id),
pr AS (SELECT *, CASE WHEN tp + fp > 0 THEN tp / (tp + fp)::DOUBLE ELSE 0 END AS p, CASE WHEN tp + fn > 0 THEN tp / (tp + fn)::DOUBLE ELSE 0 END AS r FROM counts)
SELECT tp, fp, fn, round(p, 6) AS precision, round(r, 6) AS recall, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f1 FROM pr"""
