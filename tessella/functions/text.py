"""Column functions on names and texts."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def normal_name(c: Column) -> Column:
    """Lower case, separators as blanks, padded by two blanks before and one after."""
    return F.concat(F.lit("  "), F.translate(F.lower(c), "_-.", "   "), F.lit(" "))


def char_grams(c: Column, n: int = 3) -> Column:
    """All runs of ``n`` characters, in order, with repeats; none for shorter strings and null."""
    last = F.length(c) - n + 1
    return F.when(last >= 1, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.substring(c, i, F.lit(n)))).otherwise(F.array().cast("array<string>"))


def gram_set(c: Column) -> Column:
    """The distinct runs of three characters of a name (``normal_name``), each as one number of characters of at most 21 bits; null of null."""
    # what a lambda names is found once; an expression inside of it would be found anew for every gram
    named = lambda x, f: F.transform(F.array(x), f)[0]
    codes = lambda s: F.transform(F.sequence(F.lit(1), F.length(s)), lambda i: F.ascii(F.substring(s, i, F.lit(1))).cast("long"))
    grams = lambda k: F.transform(F.sequence(F.lit(0), F.size(k) - 3), lambda i: k[i].bitwiseOR(F.shiftleft(k[i + 1], 21)).bitwiseOR(F.shiftleft(k[i + 2], 42)))
    return F.when(c.isNotNull(), F.array_distinct(named(normal_name(c), lambda s: named(codes(s), grams))))


def words(c: Column) -> Column:
    """Letters and digits in runs, lower-cased."""
    return F.regexp_extract_all(F.lower(F.coalesce(c, F.lit(""))), F.lit(r"[\p{L}\p{N}]+"), 0)


def word_grams(c: Column, n: int = 3) -> Column:
    """Distinct runs of ``n`` words; a text of fewer words, but some, is one gram."""
    # the words are shifted and zipped: inside a lambda they would be found anew for every gram
    w = words(c)
    k = F.size(w) - n + 1
    rows = F.arrays_zip(w, *[F.slice(w, i + 1, F.greatest(F.size(w), F.lit(1))) for i in range(1, n)])
    grams = F.transform(F.slice(rows, 1, F.greatest(k, F.lit(1))), lambda x: F.concat_ws(" ", *[x[str(i)] for i in range(n)]))
    return F.array_distinct(F.when(F.size(w) > 0, grams).otherwise(F.array().cast("array<string>")))
