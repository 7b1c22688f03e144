"""Similarities of two values: DOUBLE in [0, 1], null if either is missing. Missing is a state of its own, not 0."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from tessella.functions.text import char_grams, gram_set, normal_name, words


def _both(a: Column, b: Column, s: Column) -> Column:
    return F.when(a.isNotNull() & b.isNotNull(), s)


def plain(x: Column) -> Column:
    """Lower case, all but letters and digits as single blanks, none at the ends."""
    return F.trim(F.regexp_replace(F.lower(x), r"[^\p{L}\p{N}]+", " "))


def same(x: Column, y: Column) -> Column:
    return _both(x, y, (x == y).cast("double"))


def sim_exact(a: Column, b: Column) -> Column:
    return same(plain(a), plain(b))


def jaccard(x: Column, y: Column) -> Column:
    """Of two arrays without repeats; 0 if both are empty."""
    both = F.size(F.array_intersect(x, y))
    of = F.size(x) + F.size(y) - both
    return F.when(of > 0, both / of).otherwise(F.lit(0.0))


def sim_trigram(a: Column, b: Column) -> Column:
    """Cosine of the sets of character trigrams."""
    x, y = F.array_distinct(char_grams(normal_name(a))), F.array_distinct(char_grams(normal_name(b)))
    return _both(a, b, F.size(F.array_intersect(x, y)) / F.sqrt(F.size(x) * F.size(y)))


def cosine_of_sets(x: Column, y: Column) -> Column:
    """Of two arrays without repeats, neither empty."""
    return _both(x, y, F.size(F.array_intersect(x, y)) / F.sqrt(F.size(x) * F.size(y)))


def sim_token_jaccard(a: Column, b: Column) -> Column:
    return _both(a, b, jaccard(F.array_distinct(words(a)), F.array_distinct(words(b))))


def sim_levenshtein(a: Column, b: Column) -> Column:
    most = F.greatest(F.length(a), F.length(b))
    return _both(a, b, F.when(most > 0, 1 - F.levenshtein(a, b) / most).otherwise(F.lit(1.0)))


def sim_numeric(a: Column, b: Column) -> Column:
    most = F.greatest(F.abs(a), F.abs(b))
    return _both(a, b, F.when(most > 0, F.greatest(F.lit(0.0), 1 - F.abs(a - b) / most)).otherwise(F.lit(1.0)))


def sim_temporal(a: Column, b: Column, scale_seconds: float = 86400.0) -> Column:
    gap = F.abs(F.unix_micros(a.cast("timestamp")) - F.unix_micros(b.cast("timestamp"))) / 1e6
    return _both(a, b, 1 - F.least(F.lit(1.0), gap / scale_seconds))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)


def sim_vector_cosine(a: Column, b: Column) -> Column:
    return _both(a, b, dot(a, b) / F.sqrt(dot(a, a) * dot(b, b)))


def sim_equal(a: Column, b: Column) -> Column:
    """1 or 0 by the values as they are."""
    return same(a, b)


def sim_soundex(a: Column, b: Column) -> Column:
    return _both(a, b, (F.soundex(a) == F.soundex(b)).cast("double"))


def similarity_bin(a: Column, b: Column, s: Column, bins: int = 10) -> Column:
    """0 to bins-1; -1 both missing, -2 one missing."""
    return F.when(a.isNull() & b.isNull(), -1).when(a.isNull() | b.isNull(), -2).otherwise(F.least(F.floor(s * bins), F.lit(bins - 1))).cast("int")


#: Similarities of something that is made of each value alone (null of null only): what is made, and how two of these compare. Joins
#: make it once a record, not once a pair.
MADE_ONCE = {sim_trigram: (gram_set, cosine_of_sets), sim_exact: (plain, same)}
#: The same for joins of blocks (``block_similarities``): what is made of each value, and the name of the comparison in arrays.
KERNELS = {sim_trigram: (gram_set, "grams"), sim_exact: (plain, "same"), sim_equal: (lambda x: x.cast("string"), "same"), sim_numeric: (lambda x: x.cast("double"), "number")}
#: Which similarity suits which inferred type.
SIM_BY_TYPE = {"string": sim_trigram, "text": sim_token_jaccard, "number": sim_numeric, "timestamp": sim_temporal, "vector": sim_vector_cosine, "key": sim_exact}
