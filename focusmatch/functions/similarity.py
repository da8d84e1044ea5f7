"""String similarities as column expressions, and the decay of influence."""

from __future__ import annotations

import math

from pyspark.sql import Column, functions as F

# fixed values: accented letters of the languages at hand and their plain forms
ACCENTED = "çíèéñöäüóêúáôûàâîïëùœ"
PLAIN = "cieenoauoeuaouaaiieuo"


def fold(text: Column) -> Column:
    """Lower case without accents."""
    return F.replace(F.translate(F.lower(text), ACCENTED, PLAIN), F.lit("ß"), F.lit("ss"))


def edit_distance(a: Column, b: Column) -> Column:
    """Edit operations over the longer length; 0 for two empty strings, null with a null."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(F.length(a) + F.length(b) == 0, F.lit(0.0)).otherwise(F.levenshtein(a, b) / longest)


def edit_similarity(a: Column, b: Column, form: str = "reciprocal") -> Column:
    """``reciprocal``: 1 / (1 + distance), never below one half; ``complement``: 1 - distance."""
    d = edit_distance(a, b)
    return 1 / (1 + d) if form == "reciprocal" else 1 - d


def allowed_operations(threshold: float, longest: Column, form: str = "reciprocal") -> Column:
    """Most operations with which the similarity can still exceed ``threshold``."""
    share = 1 / threshold - 1 if form == "reciprocal" else 1 - threshold
    return (F.ceil(longest * F.lit(share) + F.lit(1e-9)) - 1).cast("int")


def edit_similarity_over(a: Column, b: Column, threshold: float, form: str = "reciprocal") -> Column:
    """The edit similarity where it exceeds ``threshold``, else null.

    The lengths alone rule out most pairs; for the rest, counting stops at the most
    operations that matter.  The exact value is tested at last, so the answer is
    that of the plain expression.
    """
    longest = F.greatest(F.length(a), F.length(b))
    if threshold <= 0:
        s = edit_similarity(a, b, form)
        return F.when(s > threshold, s)
    most = F.greatest(allowed_operations(threshold, longest, form), F.lit(0))
    ops = F.call_function("levenshtein", a, b, most)
    d = F.when(F.length(a) + F.length(b) == 0, F.lit(0.0)).otherwise(ops / longest)
    s = 1 / (1 + d) if form == "reciprocal" else 1 - d
    return F.when((F.abs(F.length(a) - F.length(b)) <= most) & (ops >= 0), F.when(s > threshold, s))


def blend(edit: Column, tree: Column) -> Column:
    """1 if either is 1, the mean of both, or the edit similarity where the tree has no answer."""
    return F.when(tree.isNull(), edit).when((edit == 1) | (tree == 1), F.lit(1.0)).otherwise((edit + tree) / 2)


def grams(text: Column, q: int) -> Column:
    """Distinct q-grams of a text; a shorter text is its only gram."""
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - q + 1, F.lit(1))), lambda k: F.substring(text, k, q)))


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, F.lit(0.0)).otherwise(F.size(F.array_intersect(a, b)) / union)


def gram_similarity(a: Column, b: Column, q: int = 3) -> Column:
    return jaccard(grams(a, q), grams(b, q))


def token_similarity(a: Column, b: Column) -> Column:
    """Jaccard similarity of words; words part at spaces and at changes to upper case."""
    words = lambda x: F.array_distinct(F.filter(F.split(F.lower(F.regexp_replace(x, "([a-z0-9])([A-Z])", "$1 $2")), "[^a-z0-9]+"), lambda w: w != ""))
    return jaccard(words(a), words(b))


def sound_similarity(a: Column, b: Column) -> Column:
    return (F.soundex(a) == F.soundex(b)).cast("double")


def vector_similarity(a: Column, b: Column) -> Column:
    """Cosine of two arrays; 0 where one has no length."""
    dot = lambda x, y: F.aggregate(F.zip_with(x.cast("array<double>"), y.cast("array<double>"), lambda p, r: p * r), F.lit(0.0), lambda s, v: s + v)
    size = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(size > 0, dot(a, b) / size).otherwise(F.lit(0.0))


SCORERS = {"edit": edit_similarity, "complement": lambda a, b: edit_similarity(a, b, "complement"), "qgram": gram_similarity, "token": token_similarity, "soundex": sound_similarity}


def gauss(x: Column, a: float = 1.0, b: float = 0.0, sigma: float = 1.0) -> Column:
    """a * exp(-((x - b) / sigma)^2)."""
    y = (x - b) / sigma
    return a * F.exp(-(y * y))


def radius_for(tolerance: float, sigma: float = 1.0) -> int:
    """Smallest radius beyond which a single influence is below ``tolerance``."""
    r = 0
    while math.exp(-(((r + 1) / sigma) ** 2)) >= tolerance:
        r += 1
    return r


def f1(p: Column, r: Column) -> Column:
    """2 / (1/R + 1/P); 0 if either is 0."""
    return F.when((p > 0) & (r > 0), 2 / (1 / r + 1 / p)).otherwise(F.lit(0.0))
