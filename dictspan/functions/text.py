"""Text functions as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def folded(text: Column | str) -> Column:
    """Lower case, and a question mark for everything that is not printable ASCII: one byte per character."""
    return F.regexp_replace(F.lower(F.col(text) if isinstance(text, str) else text), "[^\\x20-\\x7e]", "?")


def normalized(text: Column | str, lower: bool = False, squeeze: bool = False, ascii_fold: bool = False) -> Column:
    """Optional normalisation of documents and entities; without options the text itself."""
    c = F.col(text) if isinstance(text, str) else text
    if lower:
        c = F.lower(c)
    if squeeze:
        c = F.trim(F.regexp_replace(c, "\\s+", " "))
    return F.regexp_replace(c, "[^\\x20-\\x7e]", "?") if ascii_fold else c


def upto(first, last) -> Column:
    """sequence(first, last), empty where last is less than first (Spark would count down)."""
    first, last = (F.lit(x) if isinstance(x, int) else x for x in (first, last))
    return F.when(last >= first, F.sequence(first.cast("int"), last.cast("int"))).otherwise(F.array().cast("array<int>"))


def within(a: Column, b: Column, bound: Column | int) -> Column:
    """Edit distance of two strings if it is at most ``bound``, else -1; the bound may vary by row."""
    if isinstance(bound, int):
        return F.levenshtein(a, b, bound)
    d = F.levenshtein(a, b)
    return F.when(d <= bound, d).otherwise(F.lit(-1))
