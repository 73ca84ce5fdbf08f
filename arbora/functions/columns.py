"""Column functions: token sets and distances of sets, vectors and strings."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NOT_WORD = "[^\\p{L}\\p{N}]+"


def words(text: Column) -> Column:
    """Lower-case words in order."""
    return F.filter(F.split(F.lower(text), NOT_WORD), lambda w: w != "")


def word_tokens(text: Column) -> Column:
    """The set of words."""
    return F.array_distinct(words(text))


def char_ngrams(text: Column, n: int) -> Column:
    """The set of n-character substrings; a shorter text is one."""
    last = F.greatest(F.length(text) - n + 1, F.lit(1))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), last), lambda i: F.substring(text, i, F.lit(n))))


def jaccard_micro(common: Column, a: Column, b: Column) -> Column:
    """Jaccard distance in micro-units from sizes, integers throughout."""
    union = (a + b - common).cast("long")
    apart = F.lit(1_000_000).cast("long") * (a + b - 2 * common).cast("long")
    return F.when(union == 0, F.lit(0).cast("long")).otherwise(F.call_function("div", apart, union))


def jaccard(a: Column, b: Column) -> Column:
    return jaccard_micro(F.size(F.array_intersect(a, b)), F.size(a), F.size(b))


def euclid(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: ((x - y) * (x - y)).cast("double")), F.lit(0.0), lambda s, x: s + x))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x * y).cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    return 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def edit(a: Column, b: Column, most: int) -> Column:
    """Edit distance up to `most`, else null."""
    d = F.levenshtein(a, b, most)
    return F.when(d >= 0, d)


def random_micro(a: Column, b: Column) -> Column:
    """A reproducible distance in 1..1000000 for a pair of ids."""
    return F.lit(1).cast("long") + (a * 7919 + b * 104729 + a * b * 31) % 1_000_000
