"""Text expressions: tokens, trigrams, names and canonical values, all native."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Values longer than this are known by their digest.
LONG = 64


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def tokens(text: Column) -> Column:
    """Lower-case tokens of a value: whole words, so that ``Brand#13`` stays findable, and their parts."""
    low = F.lower(text)
    both = F.concat(F.split(low, r"\s+", -1), F.split(low, r"[^a-z0-9]+", -1))
    return F.array_sort(F.array_distinct(F.filter(both, lambda t: t != "")))


def trigrams(text: Column) -> Column:
    """Distinct three-character grams; a shorter text is its own gram."""
    grams = F.transform(F.sequence(F.lit(1), F.length(text) - 2), lambda i: F.substring(text, i, F.lit(3)))
    return F.array_distinct(F.when(F.length(text) < 3, F.array(text)).otherwise(grams))


def dice(a: Column, b: Column) -> Column:
    """Twice the common grams by all grams."""
    return 2.0 * F.size(F.array_intersect(a, b)) / (F.size(a) + F.size(b))


def edit_similarity(a: Column, b: Column) -> Column:
    return 1.0 - F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b), F.lit(1))


def longest_common(a: Column, b: Column) -> Column:
    """Length of the longest common substring of two short names."""
    starts = F.sequence(F.lit(1), F.length(a))
    longest = lambda i: F.array_max(F.transform(F.sequence(F.lit(0), F.length(a) - i + 1), lambda n: F.when(F.instr(b, F.substring(a, i, n)) > 0, n).otherwise(0)))
    return F.when((F.length(a) > 0) & (F.length(b) > 0), F.array_max(F.transform(starts, longest))).otherwise(0)


def canonical(col: Column, type_class: str) -> Column:
    """A value's text, the same for the same value of any type of its class; long texts by their digest."""
    if type_class == "time":
        return F.date_format(col.cast("timestamp"), "yyyy-MM-dd HH:mm:ss")
    if type_class == "real":
        return col.cast("decimal(28,6)").cast("string")
    if type_class == "text":
        short = F.trim(col)
        return F.when(F.length(short) > LONG, F.md5(short)).otherwise(short)
    return col.cast("string")
