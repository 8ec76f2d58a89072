"""Terms of posts and keyword predicates, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPLIT = r"[^\p{L}\p{N}]+"


def tokens(content: Column) -> Column:
    """Lower-case parts between other characters than letters and digits, in order; null and empty text have none."""
    return F.filter(F.split(F.lower(F.coalesce(content, F.lit(""))), SPLIT), lambda t: t != "")


def terms(content: Column) -> Column:
    return F.array_distinct(tokens(content))


def contains_all(found: Column, wanted) -> Column:
    out = F.lit(True)
    for t in wanted:
        out = out & F.array_contains(found, t)
    return out


def contains_any(found: Column, wanted) -> Column:
    return F.arrays_overlap(found, F.array(*(F.lit(t) for t in wanted)))


def contains_none(found: Column, wanted) -> Column:
    return ~contains_any(found, wanted)


def phrase(content: Column, text: str) -> Column:
    """The words of ``text`` one after another."""
    words = [w for w in text.lower().split() if w]
    return F.concat(F.lit(" "), F.array_join(tokens(content), " "), F.lit(" ")).contains(f" {' '.join(words)} ")
