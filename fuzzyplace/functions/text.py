"""Edit distance, q-grams and the filters that bound edit distance by shared grams.

A gram is written ``text:occurrence``: the k-th time that a text is met in a string it counts as a
gram of its own, so gram collections are sets and a node's set holds every member's. Strings are
padded with q-1 marks on both sides, hence a string of n characters has n + q - 1 grams.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The padding marks.
FRONT, BACK = "#", "$"


def edit_distance(a: Column, b: Column) -> Column:
    """Fewest insertions, deletions and substitutions between two strings."""
    return F.levenshtein(a, b)


def within_edits(a: Column, b: Column, tau: int | Column) -> Column:
    """Whether two strings are within ``tau`` edits; the length test comes first.

    The banded form is used, and equality where the threshold is the constant 0.
    """
    if isinstance(tau, int) and tau == 0:
        return a == b
    return (F.abs(F.length(a) - F.length(b)) <= tau) & (banded_edits(a, b, tau) >= 0)


def banded_edits(a: Column, b: Column, tau: int | Column) -> Column:
    """The edit distance up to ``tau`` (a number or a column), -1 beyond; only the band around the diagonal is computed."""
    return F.levenshtein(a, b, tau) if isinstance(tau, int) else F.call_function("levenshtein", a, b, tau)


def plain_grams(s: Column, q: int = 2, pad: bool = True) -> Column:
    """The grams of a string in order, repeats included."""
    full = F.concat(F.lit(FRONT * (q - 1)), s, F.lit(BACK * (q - 1))) if pad else s
    count = F.length(full) - (q - 1)
    return F.when(count > 0, F.transform(F.sequence(F.lit(1), F.greatest(count, F.lit(1))), lambda i: F.substring(full, i, q))).otherwise(F.array().cast("array<string>"))


def qgrams(s: Column, q: int = 2, pad: bool = True, counted: bool = True) -> Column:
    """The gram set of a string: ``text:occurrence``, or distinct texts without counters."""
    grams = plain_grams(s, q, pad)
    if not counted:
        return F.array_distinct(grams)
    return F.transform(grams, lambda g, i: F.concat(g, F.lit(":"), F.size(F.filter(F.slice(grams, F.lit(1), i + 1), lambda z: z == g)).cast("string")))


def min_shared_grams(len_a: Column, len_b: Column, tau: int | Column, q: int = 2) -> Column:
    """Fewest grams that two strings within ``tau`` edits share; no restriction if it is 0 or less."""
    return F.greatest(len_a, len_b) - 1 - (F.lit(tau) - 1 if isinstance(tau, int) else tau - 1) * q


def shared_grams(a: Column, b: Column) -> Column:
    """Size of the intersection of two gram sets."""
    return F.size(F.array_intersect(a, b))


def passes_gram_filter(grams_a: Column, grams_b: Column, len_a: Column, len_b: Column, tau: int | Column, q: int = 2) -> Column:
    """Whether the shared grams reach the bound."""
    bound = min_shared_grams(len_a, len_b, tau, q)
    return (bound <= 0) | (shared_grams(grams_a, grams_b) >= bound)


def passes_length_filter(len_a: Column, len_b: Column, tau: int | Column) -> Column:
    """Whether two lengths are within ``tau`` of one another."""
    return F.abs(len_a - len_b) <= tau


def is_ascii(s: Column) -> Column:
    """Whether every character of a string takes one byte."""
    return F.octet_length(s) == F.length(s)
