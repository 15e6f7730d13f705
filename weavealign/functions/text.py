"""Column functions over names, texts and token sets; all built-in expressions, no UDF."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2_147_483_647
#: Words that an acronym may skip, and that blocking leaves out.
FUNCTION_WORDS = ["a", "an", "and", "as", "at", "by", "for", "in", "of", "on", "or", "the", "to", "with"]


def hash31(c: Column) -> Column:
    """A 28-bit number from md5, reproducible in any SQL engine."""
    return F.conv(F.substring(F.md5(c.cast("binary")), 1, 7), 16, 10).cast("long")


def split_name(c: Column) -> Column:
    """Lower-case tokens of a name: camel case, digits and punctuation separate."""
    spaced = F.regexp_replace(F.regexp_replace(c, r"([a-z])([A-Z])", "$1 $2"), r"([A-Za-z])([0-9])", "$1 $2")
    return F.filter(F.split(F.lower(spaced), r"[^\p{L}\p{N}]+"), lambda t: t != "")


def stem(token: Column) -> Column:
    """The first steps of suffix stripping: plural, -ing, -ed."""
    t = F.regexp_replace(token, r"(ss|i)es$", "$1")
    t = F.when(t.rlike("[^s]s$"), F.substring(t, F.lit(1), F.length(t) - 1)).otherwise(t)
    return F.regexp_replace(t, r"([a-z]{3})(ing|ed)$", "$1")


def stems(tokens: Column) -> Column:
    return F.transform(tokens, stem)


def acronym(tokens: Column) -> Column:
    """First letters of a name of two words or more, function words left out; else null."""
    full = F.filter(tokens, lambda t: ~t.isin(FUNCTION_WORDS))
    return F.when(F.size(full) > 1, F.array_join(F.transform(full, lambda t: F.substring(t, 1, 1)), ""))


def root_noun(tokens: Column) -> Column:
    return stem(F.element_at(tokens, -1))


def jaccard(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)) / F.greatest(F.lit(1), F.size(F.array_union(a, b)))


def once(c: Column, use) -> Column:
    """use(c), with c bound to a variable, so that it is evaluated once however often use refers to it."""
    return F.transform(F.array(c), use)[0]


def token_hashes(tokens: Column) -> Column:
    return F.transform(tokens, hash31)


def minhash(tokens: Column, k: int) -> Column:
    """K minima of (a * x + b) mod PRIME over the token hashes; null for an empty set. No shuffle: one row, one signature."""
    one = lambda x: lambda i: F.array_min(F.transform(x, lambda t: (t * ((i + 1) * 48_271 % PRIME) + (i + 1) * 69_621) % PRIME))
    every = F.sequence(F.lit(0).cast("long"), F.lit(k - 1).cast("long"))
    return F.when(F.size(tokens) > 0, once(token_hashes(tokens), lambda x: F.transform(every, one(x))))


def jaccard_estimate(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, v: s + v) / F.size(a)


def bands(signature: Column, b: int, r: int) -> Column:
    """The bucket of each band: a hash of its r rows."""
    return F.transform(F.sequence(F.lit(0), F.lit(b - 1)), lambda i: hash31(F.array_join(F.slice(signature, i * r + 1, r), ",")))


def shingles(tokens: Column, w: int) -> Column:
    """Runs of w tokens; w = 1 are the tokens."""
    n = F.size(tokens)
    return F.when(n >= w, F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), n - w + 1)), lambda i: F.array_join(F.slice(tokens, i, w), " "))).otherwise(F.array().cast("array<string>"))


def ngram_vector(c: Column, dim: int = 32) -> Column:
    """Hashed counts of character 3-grams, all zero for shorter texts."""
    n = F.length(c)
    grams = F.when(n >= 3, F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), n - 2)), lambda i: hash31(F.substring(c, i, F.lit(3))) % dim)).otherwise(F.array().cast("array<bigint>"))
    return once(grams, lambda x: F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: F.size(F.filter(x, lambda g: g == d)).cast("double")))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)


def cosine_distance(a: Column, b: Column) -> Column:
    """1 - cosine; 1 where a side is zero."""
    n = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(n > 0, F.abs(1 - dot(a, b) / n)).otherwise(1.0)


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v))


def edit_distance(a: Column, b: Column) -> Column:
    """Levenshtein distance over the longer length."""
    return F.levenshtein(a, b) / F.greatest(F.lit(1), F.length(a), F.length(b))
